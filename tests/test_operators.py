from __future__ import annotations

import json
import math
import random

import pandas as pd
import pytest
from pyspark.sql import functions as F

from hubspan.functions import scores
from hubspan.operators import baselines, compress, hubs, keywords, measures, separators
from hubspan.operators.index import build_distance_index
from hubspan.operators.scale import degree_deciles, scale_graph
from hubspan.plans import sql as sql_surface
from hubspan.plans.engines import engine, held_graph, of_kind
from hubspan.plans.workloads import SEARCHES
from hubspan.sources import graph as sources
from hubspan.sources import tables
from hubspan.sources.graph import normalize_edges
from hubspan.sources.tables import edges_from_rows
from tests.graphs import random_graphs


def ids(spark, some, rank=1.0):
    return spark.createDataFrame([(x, rank) for x in some], "oid long, rank double")


def scored(spark, edges, find, near, k=12, how="additive", t=2.0):
    e = keywords.Engine(None, edges, build_distance_index(edges, k), k)
    found = scores.score(scores.bonds(e.distances(find, near), find, near, t), how)
    return {r.f: r.score for r in scores.with_unreached(found, find).collect()}


def test_one_near_beats_two_farther(spark):
    """One object at 1 counts twice as much as two at 2."""
    edges = normalize_edges(edges_from_rows(spark, [(1, 10, 1), (2, 10, 2), (2, 11, 2)]))
    got = scored(spark, edges, ids(spark, [1, 2]), ids(spark, [10, 11]), k=2)
    assert got == {1: 1.0, 2: 0.5}


def test_self_match_and_unreachable(spark):
    edges = normalize_edges(edges_from_rows(spark, [(1, 2, 3), (5, 6, 1)]))
    assert scored(spark, edges, ids(spark, [1], 0.5), ids(spark, [1], 0.5)) == {1: 0.25}
    assert scored(spark, edges, ids(spark, [1, 5]), ids(spark, [2]), t=0.0) == {1: 1.0, 5: 0.0}


def test_beliefs_with_a_sure_bond(spark):
    edges = normalize_edges(edges_from_rows(spark, [(1, 2, 1), (1, 3, 2)]))
    assert scored(spark, edges, ids(spark, [1]), ids(spark, [2, 3]), how="beliefs") == {1: 1.0}


def test_scores_stay_in_range(spark):
    edges = normalize_edges(edges_from_rows(spark, random_graphs(6, 9, 2)))
    v = [r.u for r in edges.select("u").distinct().collect()]
    for how in ("maximum", "beliefs"):
        assert all(0 <= x <= 1 for x in scored(spark, edges, ids(spark, v), ids(spark, v[::2], 0.7), how=how).values())
    assert max(scored(spark, edges, ids(spark, v), ids(spark, v[::2])).values()) > 1


def test_user_score(spark):
    edges = normalize_edges(edges_from_rows(spark, [(1, 2, 1), (1, 3, 2)]))
    assert scored(spark, edges, ids(spark, [1]), ids(spark, [2, 3]), how=F.count) == {1: 2}
    @F.pandas_udf("double")
    def spread(b: pd.Series) -> float:
        return float(b.max() - b.min())

    assert scored(spark, edges, ids(spark, [1]), ids(spark, [2, 3]), how=spread) == {1: 0.75}


def test_bond_and_ranks_are_checked(spark):
    with pytest.raises(ValueError, match="negative"):
        scores.bond("a", "b", "d", -1)
    with pytest.raises(Exception, match="between 0 and 1"):
        scores.object_set(spark.createDataFrame([(1, 1.5)], "oid long, rank double"), "rank").collect()
    got = scores.object_set(spark.createDataFrame([(1, 0.5), (1, 0.75), (None, 1.0)], "oid long, rank double"), "rank").collect()
    assert [(r.oid, r["rank"]) for r in got] == [(1, 0.75)]


def test_rank_results(spark):
    s = spark.createDataFrame([(3, 2.0), (1, 2.0), (2, 0.5), (4, 0.0)], "f long, score double")
    got = [(r.oid, r["rank"], r.score_int) for r in scores.rank_results(s, 3).orderBy("rank").collect()]
    assert got == [(1, 1, 100), (3, 2, 100), (2, 3, 25)]
    assert [r.score_int for r in scores.rank_results(spark.createDataFrame([(1, 0.0)], "f long, score double")).collect()] == [0]


def test_two_by_three_probes():
    assert measures.probe_count("pairs", 2, 3) == 12 and measures.probe_count("buffered", 2, 3) == 5
    assert measures.probe_count("pairs", 1, 1, 1, 1) == 0 and measures.probe_count("pairs", 1, 1, 1) == 1
    assert measures.probe_count("clustered", 6500, 1) == 2
    assert measures.most_hubs(250_000) == 176
    assert abs(measures.fitted_exponent([(1, 3), (2, 12), (4, 48)]) - 2) < 1e-9


def test_joint_objects_lead(spark, sf):
    ranked = SEARCHES["find_near_w1"].run(spark, sf).orderBy("rank").collect()
    e = engine(spark, sf, "trade", 12, online=True)
    joint = {r.oid for r in baselines.all_participants(e.edges, of_kind(e, "order"), of_kind(e, "supplier", "key in ('3', '7')")).collect()}
    top = [r.oid for r in ranked]
    assert joint and all(x in joint for x in top[: min(10, len(joint))])


def test_own_orders_first(spark, sf):
    ranked = SEARCHES["find_near_w8"].run(spark, sf).orderBy("rank").collect()
    own = {r.o_orderkey for r in spark.read.parquet(f"{sf}/orders.parquet").where("o_custkey = 5").collect()}
    lead = [int(r.key) for r in ranked if r.score_int == 100]
    assert set(lead) == own
    assert ranked[len(own)].score > 0


def test_keywords_mix_labels_and_values(spark):
    objects = spark.createDataFrame([(1, "movie", "1", None), (2, "title", "2", "Face Off"), (3, "person", "3", "Off Road"), (4, "movie", "4", None)], "oid long, label string, key string, value string")
    index = keywords.keyword_index(objects)
    assert {r.oid for r in keywords.keyword_set(index, ["Movie", "off"]).collect()} == {1, 2, 3, 4}
    assert {r.oid for r in keywords.keyword_set(index, ["face off"]).collect()} == {2}
    ranks = {r.oid: r["rank"] for r in keywords.keyword_set(index, ["face", "off"], "idf").collect()}
    assert ranks[2] == 1.0 and 0 < ranks[3] < 1
    assert [r.label for r in keywords.categories(objects).collect()] == ["movie", "person", "title"]


def test_boolean_forms(spark):
    a = spark.createDataFrame([(1, 1.0), (2, 0.5)], "f long, score double")
    b = spark.createDataFrame([(2, 0.5), (3, 0.25)], "f long, score double")
    got = lambda *x: {r.f: r.score for r in keywords.boolean_near(*x).collect()}
    assert got([a, b], "and") == {1: 0, 2: 0.5, 3: 0}
    assert got([a, b], "and", "product") == {1: 0, 2: 0.25, 3: 0}
    assert got([a, b], "or") == {1: 1, 2: 0.5, 3: 0.25}
    assert got([a, b], "or", "noisy") == {1: 1, 2: 0.75, 3: 0.25}
    assert got([a], "not") == {1: 0, 2: 0.5}
    with pytest.raises(ValueError, match="not"):
        keywords.boolean_near([a, b], "not")


def test_many_of_one_word_do_not_outrank_both(spark):
    """An object near all of one group but none of the other leads by sums, and not by and."""
    edges = normalize_edges(edges_from_rows(spark, [(1, 10 + i, 1) for i in range(5)] + [(2, 10, 1), (2, 20, 1)]))
    find, many, one = ids(spark, [1, 2]), ids(spark, range(10, 15)), ids(spark, [20])
    alike = scored(spark, edges, find, many.unionByName(one), k=1)
    assert alike[1] > alike[2]
    e = keywords.Engine(None, edges, build_distance_index(edges, 1), 1)
    groups = [scores.score(scores.bonds(e.distances(find, n), find, n), "maximum") for n in (many, one)]
    both = {r.f: r.score for r in keywords.boolean_near(groups, "and").collect()}
    assert both[2] > both[1]


def test_nearest_only_is_the_maximum(spark, sf):
    e = engine(spark, sf, "org", 12)
    find, near = of_kind(e, "customer"), of_kind(e, "supplier")
    fast = {r.f: r.score for r in keywords.nearest_only(e, find, near).collect()}
    slow = {r.f: r.score for r in scores.score(scores.bonds(e.distances(find, near), find, near), "maximum").collect()}
    assert fast == pytest.approx(slow)


def test_compression_round_trip(spark):
    edges = normalize_edges(edges_from_rows(spark, [*random_graphs(5, 9, 8), (-7, 3, 1.25), (5, 2**40, 2)]))
    back = compress.decompress(compress.compress(edges))
    assert back.exceptAll(edges).count() == 0 and edges.exceptAll(back).count() == 0
    told = {r.u: r.bytes for r in compress.delta_bytes(edges).collect()}
    assert told == {r.u: len(r.payload) for r in compress.compress(edges).collect()}
    report = compress.compression_report(build_distance_index(edges, 12).dist, edges)
    assert report["compressed_input_to_raw"] < 1 < report["index_to_compressed_input"]
    assert compress.compressed_bytes(edges.limit(0)) == 0


def test_join_from_blobs_is_a_round(spark):
    edges = normalize_edges(edges_from_rows(spark, [(u, v, 4.0) for u, v, _ in random_graphs(4, 9, 8)]))
    got = {(r.u, r.v): r.w for r in compress.joined_from_blobs(compress.compress(edges), 8).collect()}
    assert got == {(r.u, r.v): r.w for r in build_distance_index(edges, 8).dist.collect()}


def test_scaled_graph_keeps_its_character(spark, sf):
    edges = held_graph(spark, sf, "org").edges
    big = scale_graph(edges, 3)
    assert 2.7 < big.count() / edges.count() <= 3.0
    a, b = ({r.kind: r.deciles for r in degree_deciles(x).collect()} for x in (edges, big))
    assert a.keys() == b.keys()
    assert all(abs(x - y) <= 2 + 0.5 * x for k in (3, 6) for x, y in zip(a[k], b[k], strict=True))
    assert big.exceptAll(scale_graph(edges, 3)).count() == 0
    assert scale_graph(edges, 1).count() == edges.count()


def test_components_and_separators(spark):
    path = [(i, i + 1, 1) for i in range(30)] + [(100, 101, 1)]
    edges = normalize_edges(edges_from_rows(spark, path))
    comp = {r.oid: r.component for r in separators.components(edges, ids(spark, [500]).select("oid")).collect()}
    assert {comp[i] for i in range(31)} == {0} and comp[101] == 100 and comp[500] == 500
    chain = edges.where("u < 50 and v < 50")
    r = separators.separator_report(chain, ids(spark, [15])).first()
    assert (r.vertices, r.separator, r.parts, r.largest, r.separates, r.balanced) == (31, 1, 2, 15, True, True)
    assert not separators.separator_report(chain, ids(spark, [1])).first().balanced
    assert separators.separates(chain, ids(spark, [5]).select("oid"), ids(spark, [1, 2]).select("oid"), ids(spark, [7]).select("oid"))
    assert not separators.separates(chain, ids(spark, [5]).select("oid"), ids(spark, [1]).select("oid"), ids(spark, [4]).select("oid"))


def test_tree_separators_halve(spark, sf):
    edges = edges_from_rows(spark, [(i, (i - 1) // 2, 1) for i in range(1, 63)] + [(1000 + i, 1000, 1) for i in range(1, 9)])
    found = {(r.tree, r.level): r.oid for r in hubs.tree_separators(edges).collect() if r.level == 0}
    assert found[1000, 0] == 1000
    part = separators.separator_report(edges.where("u < 1000"), ids(spark, [found[0, 0]])).first()
    assert part.largest <= 62 / 2
    assert hubs.select_hubs(edges, memory_entries=9, by="tree_separator").count() == 3


def test_star_and_clique_peers_agree(spark, sf):
    rows = tables.table(spark, sf, "nation", "n_nationkey")
    star = build_distance_index(normalize_edges(sources.rule_edges(sources.Peers("nation", "n_nationkey", "nation", 8.0, "star"), rows)), 8).dist.where("u > 0 and v > 0")
    clique = normalize_edges(sources.rule_edges(sources.Peers("nation", "n_nationkey", "nation", 8.0, "clique"), rows))
    assert star.exceptAll(clique).count() == 0 and clique.exceptAll(star).count() == 0
    with pytest.raises(ValueError, match="shorter"):
        sources.rule_edges(sources.Peers("nation", "n_nationkey", "nation", 1.0, "star"), rows)


def test_value_and_cell_identity(spark, sf):
    rows = tables.table(spark, sf, "customer", "c_custkey", "c_mktsegment")
    by_value = sources.rule_objects(sources.Attribute("customer", "c_custkey", "customer", "c_mktsegment"), rows)
    by_cell = sources.rule_objects(sources.Attribute("customer", "c_custkey", "customer", "c_mktsegment", identity="cell"), rows)
    assert by_value.count() == rows.select("c_mktsegment").distinct().count() and by_cell.select("oid").distinct().count() == rows.count()


def test_spec_from_json(spark, sf):
    text = json.dumps([{"rule": "entity", "table": "nation", "key": "n_nationkey", "kind": "nation"}, {"rule": "link", "table": "nation", "left": "n_nationkey", "left_kind": "nation", "right": "n_regionkey", "right_kind": "region"}])
    g = sources.build_graph(lambda n, *c: tables.table(spark, sf, n, *c), sources.spec_of(text))
    assert g.edges.count() == 50 and g.objects.count() == 25


def test_edge_files_and_source(spark, tmp_path, sf):
    rows = [(1, 2, 3.0), (2, 3, 4.5)]
    df = edges_from_rows(spark, rows)
    for fmt in ("parquet", "orc", "json", "csv"):
        writer = df.write.option("header", True) if fmt == "csv" else df.write
        writer.format(fmt).save(str(tmp_path / fmt))
        assert sorted(tuple(r) for r in tables.read_edges(spark, str(tmp_path / fmt), fmt).collect()) == rows
    with pytest.raises(ValueError, match="format"):
        tables.read_edges(spark, "x", "xml")
    tables.register_edge_source(spark)
    got = spark.read.format("proximity_edges").options(path=f"{sf}/nation.parquet", u="n_nationkey", v="n_regionkey", least="4").load()
    assert got.count() == 25 and {r.w for r in got.collect()} == {4.0}


def test_small_graphs_are_built(spark, sf):
    for name in ("doc", "web", "conv", "act", "vec", "attr"):
        g = held_graph(spark, sf, name)
        assert g.edges.where("w < 1 or u = v").count() == 0 and g.edges.count() > 0
        known = g.objects.select("oid")
        assert g.edges.select(F.col("u").alias("oid")).join(known, "oid", "left_anti").where("oid > 0").count() == 0, name


def test_knn_buckets_only_leave_out(spark, sf):
    v = tables.table(spark, sf, "embeddings", "vec_id", "embedding")
    exact = {(r.vec_id, r.other) for r in sources.knn_edges(v, 5).collect()}
    found = [len({(r.vec_id, r.other) for r in sources.knn_edges(v, 5, planes=3, tables=n).collect()} & exact) / len(exact) for n in (1, 6)]
    assert found[0] < found[1] and found[1] > 0.5


def test_dom_trees(spark):
    pages = spark.createDataFrame([(1, "<html><body><p>a<b>c</b></p><br><p>d</p></body></html>"), (2, None)], "page_id long, html string")
    got = {(r.parent, r.child, r.tag) for r in sources.dom_edges(pages).collect()}
    assert got == {(0, 1, "body"), (1, 2, "p"), (2, 3, "b"), (1, 4, "br"), (1, 5, "p")}


def test_sql_functions_agree(spark, sf):
    e = engine(spark, sf, "org", 12)
    sql_surface.register_engine(spark, e)
    got = spark.sql("select * from find_near('order', 'customer', '5', 25)").orderBy("rank").collect()
    assert got == SEARCHES["find_near_w8"].run(spark, sf).orderBy("rank").collect()
    with pytest.raises(ValueError, match="hubs"):
        sql_surface.register_engine(spark, engine(spark, sf, "trade", 12, online=True))
    near = {}
    for r in e.edges.where("u % 16 in (1, 2, 4)").collect():
        near.setdefault(r.u, []).append((r.v, r.w))
    spark.udtf.register("near_objects", sql_surface.near_objects_function(near))
    rows = spark.sql("select * from near_objects(1L, 8D)").collect()
    assert (1, 0.0) in {tuple(r) for r in rows} and all(r.d <= 8 for r in rows)


def test_word_gaps_against_all_pairs(spark):
    rng = random.Random(3)
    docs = [(i, " ".join(rng.choice("abcde") for _ in range(rng.randint(0, 30)))) for i in range(60)] + [(60, None), (61, "")]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    want = {}
    for i, t in docs:
        w = (t or "").split()
        gaps = [abs(x - y) for x in range(len(w)) for y in range(len(w)) if w[x] == "a" and w[y] == "b"]
        if gaps:
            want[i] = min(gaps)
    assert {r.id: r.gap for r in baselines.intra_doc_proximity(df, "a", "b").collect()} == want
    band = baselines.band_join_words(df, "a", "b", 3).count()
    assert band == sum(sum(abs(x - y) <= 3 for x, a in enumerate(t.split()) for y, b in enumerate(t.split()) if a == "a" and b == "b") for _, t in docs if t)


def test_growth_measures(spark, sf):
    edges = held_graph(spark, sf, "org").edges
    h = hubs.select_hubs(edges, fraction=0.025)
    with_hubs = build_distance_index(edges, 12, h, stats=True)
    plain = build_distance_index(edges, 12, stats=True)
    assert with_hubs.stats.final_ratio < plain.stats.final_ratio
    assert measures.hub_memory(with_hubs)["dense_bytes"] == 8 * h.count() ** 2
    assert measures.self_join_work(edges) > measures.avoided_pairs(edges, h).first().avoided
    assert measures.cluster_replication(edges.select(F.col("u").alias("oid"), (F.col("v") % 16).alias("cluster")).distinct()) > 1
    assert math.isclose(measures.recall_at(spark.createDataFrame([(1, 1), (2, 2)], "oid long, rank int"), ids(spark, [2, 3]).select("oid")), 0.5)


def test_ranks_over_all_rows(spark):
    rng = random.Random(5)
    rows = [(i, float(rng.randint(0, 40))) for i in range(500)]
    got = scores.rank_results(spark.createDataFrame(rows, "f long, score double").repartition(7), None).collect()
    want = {f: r + 1 for r, (f, _) in enumerate(sorted(rows, key=lambda x: (-x[1], x[0])))}
    assert {r.oid: r["rank"] for r in got} == want
    assert scores.rank_results(spark.createDataFrame([], "f long, score double"), None).count() == 0


def test_popularity_places_are_gapless(spark, sf, monkeypatch):
    from hubspan.operators import scale

    monkeypatch.setattr(scale, "NUMBERED", 40)
    edges = held_graph(spark, sf, "org").edges
    deg = {r.u: r["count"] for r in edges.groupBy("u").count().collect()}
    held: dict = {}
    for r in scale.popularity(edges, 5).collect():
        assert r.kind == r.oid % 16
        held.setdefault((r.kind, r.grade), []).append((r.place, r.members, deg[r.oid]))
    for some in held.values():
        assert sorted(p for p, _, _ in some) == list(range(len(some))) and {m for _, m, _ in some} == {len(some)}
    for kind in {k for k, _ in held}:
        tops = [(g, min(d for _, _, d in held[kind, g]), max(d for _, _, d in held[kind, g])) for k, g in sorted(held) if k == kind]
        assert all(a[2] < b[1] for a, b in zip(tops, tops[1:], strict=False))


def test_probes_are_counted_on_the_sets(spark, sf):
    e = engine(spark, sf, "org", 12)
    find, near = of_kind(e, "customer"), of_kind(e, "nation")
    h = {r.oid for r in e.index.hubs.collect()}
    f, n = ([r.oid for r in x.collect()] for x in (find, near))
    fh, nh = len(h & {*f}), len(h & {*n})
    assert nh and {r.plan: r.probes for r in measures.counted_probes(e.index, find, near).collect()} == {x: measures.probe_count(x, len(f), len(n), fh, nh) for x in ("pairs", "buffered", "clustered")}


def test_members_beyond_the_range_are_refused(spark):
    df = spark.createDataFrame([(1, 0), (1, sources.MEMBERS - 1), (2, 0)], "a long, b long")
    assert df.select(sources.member_id("a", "b")).distinct().count() == 3
    with pytest.raises(Exception, match="numbered"):
        spark.createDataFrame([(1, sources.MEMBERS)], "a long, b long").select(sources.member_id("a", "b")).collect()
    some = spark.createDataFrame([(1, "a", "x"), (1, "a", "x"), (2, "a", "y"), (2, "b", "y")], "oid long, label string, key string")
    assert [(r.oid, r.n) for r in sources.colliding(some).collect()] == [(2, 2)]


def test_whole_index_on_coded_lists(spark):
    edges = normalize_edges(edges_from_rows(spark, [*random_graphs(4, 9, 8), (-7, 3, 1.25), (5, 2**40, 2)]))
    want = {(r.u, r.v): r.w for r in build_distance_index(edges, 9).dist.collect()}
    assert {(r.u, r.v): r.w for r in compress.decompress(compress.build_from_blobs(edges, 9)).collect()} == want
    small = compress.joined_from_blobs(compress.compress(edges), 9, flush=5)
    assert small.exceptAll(compress.joined_from_blobs(compress.compress(edges), 9)).count() == 0 and small.count() > 0


def test_frequent_words_are_searched_too(spark):
    docs = spark.createDataFrame([(i, f"common word{i}", "en", "s") for i in range(60)], "doc_id long, text string, lang string, source string")
    g = sources.document_graph(docs)
    e = keywords.Engine(g.objects, g.edges, None, 4)
    assert keywords.find_near(e, e.terms(["document"]), e.terms(["common"]), k_top=None).where("score > 0").count() == 60
    assert keywords.find_near(e, e.terms(["document"]), e.terms(["word7"]), k_top=None).where("score > 0").count() == 1


def test_blocks_of_vectors_miss_nothing(spark, sf, monkeypatch):
    v = tables.table(spark, sf, "embeddings", "vec_id", "embedding").limit(150)
    whole = sources.knn_edges(v, 5).collect()
    monkeypatch.setattr(sources, "BLOCK", 40)
    key = lambda r: (r.vec_id, r["rank"])
    assert sorted(sources.knn_edges(v, 5).collect(), key=key) == sorted(whole, key=key)


def test_searches_go_as_far_as_the_cap(spark):
    chain = normalize_edges(edges_from_rows(spark, [(i, i + 1, 1) for i in range(80)]))
    assert baselines.multi_source(chain, ids(spark, [0]), 80).agg(F.max("d")).first()[0] == 80
    with pytest.raises(ValueError, match="too many"):
        baselines.all_pairs(chain, most=20)


def test_nearest_vectors_are_block_products(spark, monkeypatch):
    """All nearest neighbours as a brute force finds them, ties by id, over several blocks; no pair is a row of the plan."""
    import numpy as np

    monkeypatch.setattr(sources, "BLOCK", 20)
    rng = np.random.default_rng(3)
    rows = rng.integers(-2, 3, (70, 4)).astype(float)
    v = spark.createDataFrame([(i, x) for i, x in enumerate(rows.tolist())], "vec_id long, embedding array<float>")
    found = sources.knn_edges(v, 5)
    assert "zip_with" not in found._jdf.queryExecution().optimizedPlan().toString()
    norm = np.linalg.norm(rows, axis=1, keepdims=True)
    unit = np.divide(rows, norm, out=np.zeros_like(rows), where=norm > 0)
    cosine = np.round(unit @ unit.T, 9)
    wanted = {(i, j, r + 1) for i in range(70) for r, j in enumerate(sorted((j for j in range(70) if j != i), key=lambda j, i=i: (-cosine[i, j], j))[:5])}
    assert {(r.vec_id, r.other, r["rank"]) for r in found.collect()} == wanted
