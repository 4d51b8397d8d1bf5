"""The operators around the methods, one query each: scans, joins, aggregates, windows, sets, functions, events."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hubspan.functions import scores
from hubspan.operators import baselines
from hubspan.operators.index import adjacency
from hubspan.plans import oracle
from hubspan.plans.engines import held_graph
from hubspan.sources.graph import knn_edges, normalize_edges, oid_from_key, oid_signature, unit
from hubspan.sources.tables import TABLES, table

Q: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        Q[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return keep


@query("scan_counts", " UNION ALL ".join(f"SELECT '{t}' AS table_name, count(*) AS n FROM {t}" for t in TABLES))
def scan_counts(spark: SparkSession, d: str) -> DataFrame:
    parts = [table(spark, d, t).agg(F.count(F.lit(1)).alias("n")).select(F.lit(t).alias("table_name"), "n") for t in TABLES]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@query("project_objects", f"SELECT {oracle.oid('c_custkey', 'customer')} AS oid, upper(c_mktsegment) AS segment, round(c_acctbal / 1000, 3) AS balance_k FROM customer")
def project_objects(spark, d):
    return table(spark, d, "customer", "c_custkey", "c_mktsegment", "c_acctbal").select(oid_from_key("c_custkey", "customer").alias("oid"), F.upper("c_mktsegment").alias("segment"), F.round(F.col("c_acctbal") / 1000, 3).alias("balance_k"))


@query("filter_parts", "SELECT p_partkey, p_name FROM part WHERE p_size BETWEEN 10 AND 20 AND p_type IN ('ECONOMY', 'PROMO') AND regexp_matches(p_name, '^(red|small) ') AND p_brand IS DISTINCT FROM 'Brand#2'")
def filter_parts(spark, d):
    p = table(spark, d, "part", "p_partkey", "p_name", "p_size", "p_type", "p_brand")
    return p.where(F.col("p_size").between(10, 20) & F.col("p_type").isin("ECONOMY", "PROMO") & F.col("p_name").rlike("^(red|small) ") & ~F.col("p_brand").eqNullSafe("Brand#2")).select("p_partkey", "p_name")


TWO_STEPS_SQL = f"WITH {oracle.edges('org')} SELECT a.v AS u, b.v AS v, min(a.w + b.w) AS w FROM e a JOIN e b ON a.u = b.u WHERE a.v <> b.v AND a.v % 16 = 4 AND b.v % 16 = 3 GROUP BY a.v, b.v"


def _two_steps(spark, d, hint):
    e = held_graph(spark, d, "org").edges
    a, b = e.where("v % 16 = 4").alias("a"), e.where("v % 16 = 3").alias("b").hint(hint)
    return a.join(b, F.expr("a.u = b.u and a.v <> b.v")).groupBy(F.col("a.v").alias("u"), F.col("b.v").alias("v")).agg(F.min(F.expr("a.w + b.w")).alias("w"))


@query("join_merge", TWO_STEPS_SQL)
def join_merge(spark, d):
    """Suppliers and customers over a middle vertex, both sides sorted."""
    return _two_steps(spark, d, "merge")


@query("join_hash", TWO_STEPS_SQL)
def join_hash(spark, d):
    """The same with one side hashed."""
    return _two_steps(spark, d, "shuffle_hash")


HUBS_SQL = "deg AS (SELECT u AS oid, count(*) AS degree FROM e GROUP BY u), hubs AS (SELECT oid FROM deg ORDER BY degree DESC, oid LIMIT 25)"


def _hubs(edges: DataFrame, n: int = 25) -> DataFrame:
    return edges.groupBy(F.col("u").alias("oid")).agg(F.count(F.lit(1)).alias("degree")).orderBy(F.desc("degree"), "oid").limit(n).select("oid")


@query("join_broadcast", f"WITH {oracle.edges('org')}, {HUBS_SQL} SELECT v AS hub, count(*) AS legs, min(w) AS nearest FROM e JOIN hubs ON e.v = hubs.oid GROUP BY v")
def join_broadcast(spark, d):
    e = held_graph(spark, d, "org").edges
    return e.join(F.broadcast(_hubs(e)), F.col("v") == F.col("oid")).groupBy(F.col("v").alias("hub")).agg(F.count(F.lit(1)).alias("legs"), F.min("w").alias("nearest"))


@query("neighbours_of_find", f"WITH {oracle.edges('org')} SELECT u, v, w FROM e WHERE u IN (SELECT {oracle.oid('n_nationkey', 'nation')} FROM nation WHERE n_regionkey = 1)")
def neighbours_of_find(spark, d):
    find = table(spark, d, "nation", "n_nationkey", "n_regionkey").where("n_regionkey = 1").select(oid_from_key("n_nationkey", "nation").alias("u"))
    return held_graph(spark, d, "org").edges.join(find, "u", "left_semi").select("u", "v", "w")


@query("edges_without_hubs", f"WITH {oracle.edges('org')}, {HUBS_SQL} SELECT u % 16 AS kind_u, v % 16 AS kind_v, count(*) AS n FROM e WHERE u NOT IN (SELECT oid FROM hubs) AND v NOT IN (SELECT oid FROM hubs) GROUP BY u % 16, v % 16")
def edges_without_hubs(spark, d):
    e = held_graph(spark, d, "org").edges
    h = F.broadcast(_hubs(e))
    return e.join(h, F.col("u") == F.col("oid"), "left_anti").join(h, F.col("v") == F.col("oid"), "left_anti").groupBy((F.col("u") % 16).alias("kind_u"), (F.col("v") % 16).alias("kind_v")).agg(F.count(F.lit(1)).alias("n"))


@query("pairs_cross", "SELECT s_suppkey, r_regionkey, abs(s_nationkey % 5 - r_regionkey) AS gap FROM supplier CROSS JOIN region WHERE s_nationkey % 5 >= r_regionkey")
def pairs_cross(spark, d):
    """A theta join against a table of fixed size."""
    s, r = table(spark, d, "supplier", "s_suppkey", "s_nationkey"), table(spark, d, "region", "r_regionkey")
    return s.join(F.broadcast(r), F.col("s_nationkey") % 5 >= F.col("r_regionkey")).select("s_suppkey", "r_regionkey", F.abs(F.col("s_nationkey") % 5 - F.col("r_regionkey")).alias("gap"))


WORDS_SQL = "w AS (SELECT doc_id AS id, unnest(x) AS word, generate_subscripts(x, 1) - 1 AS position FROM (SELECT doc_id, regexp_split_to_array(lower(trim(coalesce(text, ''), chr(32))), '\\s+') AS x FROM documents))"


@query("intra_doc_gap", f"WITH {WORDS_SQL}, a AS (SELECT id, position FROM w WHERE word = 'the'), b AS (SELECT id, position FROM w WHERE word = 'with') SELECT a.id, min(abs(a.position - b.position)) AS gap FROM a JOIN b USING (id) GROUP BY a.id HAVING min(abs(a.position - b.position)) <= 5")
def intra_doc_gap(spark, d):
    """Proximity within one object: the least gap between two words, from one ordered pass."""
    return baselines.intra_doc_proximity(table(spark, d, "documents", "doc_id", "text"), "the", "with", 5).select("id", F.col("gap").cast("long").alias("gap"))


@query("band_join_words", f"WITH {WORDS_SQL} SELECT a.id, count(*) AS n FROM w a JOIN w b ON a.id = b.id AND a.word = 'from' AND b.word = 'with' AND abs(a.position - b.position) <= 8 GROUP BY a.id")
def band_join_words(spark, d):
    return baselines.band_join_words(table(spark, d, "documents", "doc_id", "text"), "from", "with", 8).groupBy("id").agg(F.count(F.lit(1)).alias("n"))


@query(
    "asof_events",
    "WITH err AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'error'), p AS (SELECT event_id AS purchase_id, user_id, ts FROM events WHERE event_type = 'purchase') SELECT err.event_id, p.purchase_id FROM err ASOF LEFT JOIN p ON err.user_id = p.user_id AND err.ts >= p.ts",
)
def asof_events(spark, d):
    """The last purchase of a user at or before each error: one ordered pass over both."""
    e = table(spark, d, "events", "event_id", "user_id", "ts", "event_type").where(F.col("event_type").isin("error", "purchase"))
    order = Window.partitionBy("user_id").orderBy("ts", (F.col("event_type") == "error").cast("int")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = e.withColumn("purchase_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), True).over(order))
    return found.where("event_type = 'error'").select("event_id", "purchase_id")


@query(
    "interval_events",
    "WITH s AS (SELECT event_id AS start_id, user_id, ts AS a, ts + INTERVAL 2 HOUR AS b FROM events WHERE event_type = 'click') SELECT start_id, count(*) AS n, round(sum(value), 2) AS total FROM s JOIN events e ON e.user_id = s.user_id AND e.ts >= s.a AND e.ts < s.b AND e.event_type <> 'click' GROUP BY start_id",
)
def interval_events(spark, d):
    """Events within two hours after each click of their user: an equi-join on hours, each interval sent to the hours it meets."""
    e = table(spark, d, "events", "event_id", "user_id", "ts", "event_type", "value")
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    a, b = at, at + 2 * 3600 * 1_000_000
    hour = 3600 * 1_000_000
    spans = e.where("event_type = 'click'").select(F.col("event_id").alias("start_id"), "user_id", a.alias("a"), b.alias("b"), F.explode(F.sequence(F.floor(a / hour), F.floor((b - 1) / hour))).alias("hour"))
    points = e.where("event_type <> 'click'").select("user_id", at.alias("t"), F.floor(at / hour).alias("hour"), "value")
    return spans.join(points, ["user_id", "hour"]).where("t >= a and t < b").groupBy("start_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("total"))


def _scored_orders(spark, d):
    """Orders with their customer's segment and priority, and a bond that falls with their rank by price."""
    o = table(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderpriority", "o_orderstatus", "o_totalprice")
    c = table(spark, d, "customer", "c_custkey", "c_mktsegment", "c_nationkey")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey"))


CUBE_FROM = "FROM orders JOIN customer ON o_custkey = c_custkey"
CUBE_COLS = "c_mktsegment AS segment, o_orderpriority AS priority, count(*) AS n, round(sum(o_totalprice), 2) AS total"


@query("cube_scores", f"SELECT {CUBE_COLS} {CUBE_FROM} GROUP BY CUBE (c_mktsegment, o_orderpriority)")
def cube_scores(spark, d):
    return _scored_orders(spark, d).cube(F.col("c_mktsegment").alias("segment"), F.col("o_orderpriority").alias("priority")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("rollup_scores", f"SELECT {CUBE_COLS} {CUBE_FROM} GROUP BY ROLLUP (c_mktsegment, o_orderpriority)")
def rollup_scores(spark, d):
    return _scored_orders(spark, d).rollup(F.col("c_mktsegment").alias("segment"), F.col("o_orderpriority").alias("priority")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("gsets_scores", f"SELECT {CUBE_COLS} {CUBE_FROM} GROUP BY GROUPING SETS ((c_mktsegment), (o_orderpriority))")
def gsets_scores(spark, d):
    return _scored_orders(spark, d).groupingSets([[F.col("c_mktsegment")], [F.col("o_orderpriority")]], "c_mktsegment", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total")).withColumnsRenamed({"c_mktsegment": "segment", "o_orderpriority": "priority"})


@query("adjacency_lists", f"WITH {oracle.edges('org')} SELECT u, count(*) AS neighbours, array_to_string(list(v ORDER BY v), ',') AS near FROM e GROUP BY u")
def adjacency_lists(spark, d):
    lists = adjacency(held_graph(spark, d, "org").edges)
    return lists.select("u", F.size("near").cast("long").alias("neighbours"), F.array_join(F.transform("near", lambda x: x["v"].cast("string")), ",").alias("near"))


@query("topk_per_group", "SELECT c_nationkey, c_custkey, rn, rk, dr, tile, CAST(round(pr, 6) AS DOUBLE) AS pr FROM (SELECT *, CAST(row_number() OVER w AS INTEGER) rn, CAST(rank() OVER w AS INTEGER) rk, CAST(dense_rank() OVER w AS INTEGER) dr, CAST(ntile(4) OVER w AS INTEGER) tile, percent_rank() OVER w pr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)) WHERE rn <= 3")
def topk_per_group(spark, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    c = table(spark, d, "customer", "c_custkey", "c_nationkey", "c_acctbal")
    ranks = c.select("c_nationkey", "c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("tile"), F.round(F.percent_rank().over(w), 6).alias("pr"))
    return ranks.where("rn <= 3")


@query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
def topk_global(spark, d):
    return table(spark, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@query("hub_budget", f"WITH {oracle.edges('trade')}, deg AS (SELECT u AS oid, count(*) AS degree FROM e GROUP BY u), h AS (SELECT degree, count(*) AS n FROM deg GROUP BY degree) SELECT degree, n, CAST(sum(n * degree * degree) OVER (ORDER BY degree) AS BIGINT) AS work, CAST(sum(n) OVER (ORDER BY degree RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS close_by FROM h")
def hub_budget(spark, d):
    """Vertices by degree, and the join work of all up to that degree."""
    deg = held_graph(spark, d, "trade").edges.groupBy(F.col("u").alias("oid")).agg(F.count(F.lit(1)).alias("degree"))
    h = deg.groupBy("degree").agg(F.count(F.lit(1)).alias("n"))
    return h.select("degree", "n", F.sum(F.col("n") * F.col("degree") * F.col("degree")).over(Window.orderBy("degree").rowsBetween(Window.unboundedPreceding, 0)).alias("work"), F.sum("n").over(Window.orderBy("degree").rangeBetween(-2, 0)).alias("close_by"))


@query("union_terms", "SELECT DISTINCT term FROM (SELECT c_mktsegment AS term FROM customer UNION ALL SELECT o_orderpriority FROM orders UNION ALL SELECT p_brand FROM part)")
def union_terms(spark, d):
    parts = [table(spark, d, t, c).select(F.col(c).alias("term")) for t, c in (("customer", "c_mktsegment"), ("orders", "o_orderpriority"), ("part", "p_brand"))]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).distinct()


NEAR_5 = "SELECT o_orderkey FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer WHERE c_nationkey = 5)"


@query("find_and_near", f"{NEAR_5} INTERSECT SELECT o_orderkey FROM orders WHERE o_totalprice > 300000")
def find_and_near(spark, d):
    near, find = _orders_of_nation(spark, d)
    return near.intersect(find)


@query("setop_near_not_linked", f"SELECT o_orderkey FROM orders WHERE o_totalprice > 300000 EXCEPT {NEAR_5}")
def setop_near_not_linked(spark, d):
    near, find = _orders_of_nation(spark, d)
    return find.subtract(near)


def _orders_of_nation(spark, d):
    o = table(spark, d, "orders", "o_orderkey", "o_custkey", "o_totalprice")
    c = table(spark, d, "customer", "c_custkey", "c_nationkey").where("c_nationkey = 5")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("o_orderkey"), o.where("o_totalprice > 300000").select("o_orderkey")


@query("tokens", "SELECT word, count(*) AS n, count(DISTINCT p_partkey) AS parts, concat_ws('-', upper(word), CAST(length(word) AS VARCHAR)) AS shown FROM (SELECT p_partkey, unnest(string_split(lower(p_name), ' ')) AS word FROM part) GROUP BY word")
def tokens(spark, d):
    words = table(spark, d, "part", "p_partkey", "p_name").select("p_partkey", F.explode(F.split(F.lower("p_name"), " ")).alias("word"))
    return words.groupBy("word").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("p_partkey").alias("parts")).withColumn("shown", F.concat_ws("-", F.upper("word"), F.length("word").cast("string")))


@query("soundslike", "SELECT DISTINCT word, levenshtein(word, 'rink') AS edits FROM (SELECT unnest(string_split(p_name, ' ')) AS word FROM part) WHERE levenshtein(word, 'rink') <= 3")
def soundslike(spark, d):
    words = table(spark, d, "part", "p_name").select(F.explode(F.split("p_name", " ")).alias("word")).distinct()
    return words.select("word", F.levenshtein("word", F.lit("rink")).cast("long").alias("edits")).where("edits <= 3")


@query("soundex_parts")
def soundex_parts(spark, d):
    words = table(spark, d, "part", "p_name").select(F.explode(F.split("p_name", " ")).alias("word"))
    return words.groupBy(F.soundex("word").alias("code")).agg(F.count(F.lit(1)).alias("n"), F.array_sort(F.collect_set("word")).alias("words"))


@query("order_months", "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY ALL")
def order_months(spark, d):
    o = table(spark, d, "orders", "o_orderdate")
    return o.groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month"), F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m")).agg(F.count(F.lit(1)).alias("n"))


def _bond_query(t: float):
    sql = f"WITH {oracle.edges('org')} SELECT u, v, round({oracle.bond(t, '1.0', '0.5', 'w')}, 9) AS b FROM e"

    def run(spark, d):
        return held_graph(spark, d, "org").edges.select("u", "v", F.round(scores.bond(F.lit(1.0), F.lit(0.5), "w", t), 9).alias("b"))

    return run, sql


for _t in (0, 1, 2):
    Q[f"bond_t{_t}"], SQL[f"bond_t{_t}"] = _bond_query(float(_t))


UNIT_SQL = "SELECT vec_id, list_transform(embedding, lambda x : x::DOUBLE) AS e FROM embeddings"


@query("cosine_pairs", f"WITH v AS ({UNIT_SQL}) SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(a.e, b.e), 6) AS cosine FROM v a JOIN v b ON a.vec_id % 100 = 0 AND b.vec_id <> a.vec_id")
def cosine_pairs(spark, d):
    """Every vector whose number is divisible by 100 against all others."""
    v = table(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", unit(F.col("embedding")).alias("e"))
    a, b = v.where("vec_id % 100 = 0").select(F.col("vec_id").alias("a"), F.col("e").alias("ea")), v.select(F.col("vec_id").alias("b"), F.col("e").alias("eb"))
    dot = F.aggregate(F.zip_with("ea", "eb", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return b.join(F.broadcast(a), F.col("b") != F.col("a")).select("a", "b", F.round(dot, 6).alias("cosine"))


@query("knn_edges", f"WITH v AS ({UNIT_SQL}), c AS (SELECT a.vec_id, b.vec_id AS other, round(list_cosine_similarity(a.e, b.e), 9) AS cosine FROM v a JOIN v b ON a.vec_id <> b.vec_id) SELECT vec_id, other, round(cosine, 6) AS cosine, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY vec_id ORDER BY cosine DESC, other) AS INTEGER) AS rank FROM c) WHERE rank <= 5")
def knn(spark, d):
    return knn_edges(table(spark, d, "embeddings", "vec_id", "embedding"), 5).withColumn("cosine", F.round("cosine", 6))


@query("knn_recall", "SELECT CAST(count(*) * 5 AS BIGINT) AS asked, true AS enough FROM embeddings WHERE vec_id % 100 = 0")
def knn_recall(spark, d):
    """Nearest neighbours by random planes, for every vector whose number is divisible by 100: the links asked for, and whether nine tenths of them are found."""
    v = table(spark, d, "embeddings", "vec_id", "embedding")
    exact = knn_edges(v, 5).where("vec_id % 100 = 0").select("vec_id", "other")
    found = knn_edges(v, 5, planes=4, tables=24).select("vec_id", "other")
    hits = exact.join(found, ["vec_id", "other"], "left_semi").agg(F.count(F.lit(1)).alias("hits"))
    asked = exact.agg(F.count(F.lit(1)).alias("asked"))
    return asked.crossJoin(hits).select("asked", (F.col("hits") >= 0.9 * F.col("asked")).alias("enough"))


@query("edge_class_weights", f"WITH {oracle.edges('attr')} SELECT CASE w WHEN 1 THEN 'attribute' ELSE 'link' END AS kind, w AS weight, count(*) AS n FROM e WHERE w < 8 GROUP BY w")
def edge_class_weights(spark, d):
    """The edges of the attribute graph by class, from a map of the classes' weights; the largest class is left out."""
    weights = F.map_from_entries(F.array(*[F.struct(F.lit(k), F.lit(w)) for k, w in (("attribute", 1.0), ("link", 4.0), ("peer", 8.0))]))
    some = F.map_filter(weights, lambda k, w: w < weights["peer"])
    names = F.map_from_entries(F.transform(F.map_entries(some), lambda e: F.struct(e["value"], e["key"])))
    e = held_graph(spark, d, "attr").edges
    return e.groupBy(F.element_at(names, F.col("w")).alias("kind"), F.col("w").alias("weight")).agg(F.count(F.lit(1)).alias("n"))


@query("props_values", "SELECT event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) % 10 AS k, count(*) AS n FROM events GROUP BY ALL")
def props_values(spark, d):
    e = table(spark, d, "events", "event_type", "props")
    return e.groupBy("event_type", (F.from_json("props", "k long")["k"] % 10).alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("props_variant", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY ALL")
def props_variant(spark, d):
    e = table(spark, d, "events", "props")
    return e.groupBy(F.variant_get(F.parse_json("props"), "$.k", "long").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("row_signatures", f"SELECT {oracle.signature('CAST(l_orderkey AS VARCHAR)', 'CAST(l_partkey AS VARCHAR)', 'CAST(l_suppkey AS VARCHAR)', 'CAST(l_linenumber AS VARCHAR)')} AS sig, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 0")
def row_signatures(spark, d):
    rows = table(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
    return rows.groupBy(oid_signature("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").alias("sig")).agg(F.count(F.lit(1)).alias("n"))


def sketched(edges):
    """(u, exact, close): the neighbours of each vertex of a normalised edge list, and whether a sketch of them (2 % standard error) comes within a tenth. The sketch keeps small sets
    as coupons of 26 bits: one that counts them by its registers is two off once in some thousand sets of 15."""
    both = edges.groupBy("u").agg(F.hll_sketch_estimate(F.hll_sketch_agg("v", 12)).alias("approx"), F.count(F.lit(1)).alias("exact"))
    return both.select("u", "exact", (F.abs(F.col("approx") - F.col("exact")) <= F.greatest(F.lit(1.0), 0.1 * F.col("exact"))).alias("close"))


@query("approx_neighbours", f"WITH {oracle.edges('trade')} SELECT u, count(DISTINCT v) AS exact, true AS close FROM e GROUP BY u")
def approx_neighbours(spark, d):
    """Distinct neighbours, and whether the sketch comes within a tenth."""
    return sketched(held_graph(spark, d, "trade").edges)


@query("random_hubs", f"WITH {oracle.edges('org')} SELECT oid FROM (SELECT DISTINCT u AS oid FROM e) ORDER BY md5('1:' || CAST(oid AS VARCHAR)), oid LIMIT 40")
def random_hubs(spark, d):
    from hubspan.operators.hubs import select_hubs

    return select_hubs(held_graph(spark, d, "org").edges, memory_entries=1600, by="random")


@query("events_tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY ALL")
def events_tumbling(spark, d):
    e = table(spark, d, "events", "ts", "event_type", "value")
    return e.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


@query("events_sliding", "SELECT start, count(*) AS n FROM (SELECT unnest(generate_series(time_bucket(INTERVAL 15 MINUTE, ts) - INTERVAL 45 MINUTE, time_bucket(INTERVAL 15 MINUTE, ts), INTERVAL 15 MINUTE)) AS start FROM events) GROUP BY start")
def events_sliding(spark, d):
    e = table(spark, d, "events", "ts")
    return e.groupBy(F.window("ts", "1 hour", "15 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


@query(
    "events_session",
    "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k",
)
def events_session(spark, d):
    e = table(spark, d, "events", "ts", "user_id")
    return e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


@query("structural_join", f"SELECT {oracle.oid('o_orderkey', 'order')} AS oid FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE n_name = 'NATION_7'")
def structural_join(spark, d):
    """What a precise query for the same objects looks like."""
    n = table(spark, d, "nation", "n_nationkey", "n_name").where("n_name = 'NATION_7'")
    out = baselines.structural_join(table(spark, d, "orders", "o_orderkey", "o_custkey"), (table(spark, d, "customer", "c_custkey", "c_nationkey"), "o_custkey", "c_custkey"), (n, "c_nationkey", "n_nationkey"))
    return out.select(oid_from_key("o_orderkey", "order").alias("oid"))


@query("json_edges_props", f"SELECT {oracle.oid('event_id', 'event')} AS u, {oracle.signature(repr('k'), 'json_extract_string(props, ' + repr('$.k') + ')')} AS v, 1.0::DOUBLE AS w FROM events")
def json_edges_props(spark, d):
    from hubspan.sources.graph import json_edges

    return json_edges(table(spark, d, "events", "event_id", "props"), "event_id", "props", "event")


@query("peers_star", "SELECT a.n_nationkey AS a, b.n_nationkey AS b, 8.0::DOUBLE AS d FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey")
def peers_star(spark, d):
    """Nations as peers: over the relation's vertex they lie as far apart as in a clique."""
    from hubspan.operators.index import build_distance_index
    from hubspan.sources.graph import Peers, rule_edges

    edges = normalize_edges(rule_edges(Peers("nation", "n_nationkey", "nation"), table(spark, d, "nation", "n_nationkey")))
    dist = build_distance_index(edges, 8).dist.where("u > 0 and v > 0 and u < v")
    return dist.select(((F.col("u") - 2) / 16).cast("int").alias("a"), ((F.col("v") - 2) / 16).cast("int").alias("b"), F.col("w").alias("d"))
