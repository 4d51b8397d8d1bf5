"""What the index is compared with: searches at query time, all pairs in memory, recursion in SQL, precise joins, and proximity of words within a document."""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hubspan.scratch import cut

#: A graph of up to so many edges is sent whole to the tasks of the best-first search.
LOCAL_EDGES = 2_000_000
#: Vertices of a graph whose distances are closed in one matrix; of larger ones, so many entries of the matrix at a time.
ROOM, STRIP = 4000, 1_000_000
#: Spark's limits of a recursion.
RECURSION = ("spark.sql.cteRecursionRowLimit", "spark.sql.cteRecursionLevelLimit")


def sssp_bounded(edges: DataFrame, sources: DataFrame, k: float, target: int | None = None) -> DataFrame:
    """(src, v, d, reads): best-first search from each source up to k, optionally only until a target is settled; reads counts the neighbour entries looked at.

    The neighbour lists go to the tasks; those of a graph of more than LOCAL_EDGES edges stay where they are, and all searches settle their nearest vertices together, by joins.
    """
    if edges.limit(LOCAL_EDGES + 1).count() > LOCAL_EDGES:
        return _settled_by_joins(edges, sources, k, target)
    table = edges.toPandas().sort_values("u")
    u, v, w = table["u"].to_numpy(), table["v"].to_numpy(), table["w"].to_numpy()
    sent = edges.sparkSession.sparkContext.broadcast((u, v, w))

    def run(batches):
        u, v, w = sent.value
        for b in batches:
            out = []
            for src in b["oid"].tolist():
                best, settled, queue, reads = {src: 0.0}, set(), [(0.0, src)], 0
                while queue:
                    d, x = heapq.heappop(queue)
                    if x in settled:
                        continue
                    settled.add(x)
                    if x == target:
                        break
                    lo, hi = np.searchsorted(u, x, "left"), np.searchsorted(u, x, "right")
                    reads += hi - lo
                    for y, e in zip(v[lo:hi].tolist(), w[lo:hi].tolist(), strict=True):
                        if d + e <= k and d + e < best.get(y, np.inf):
                            best[y] = d + e
                            heapq.heappush(queue, (d + e, y))
                out += [(src, y, best[y], reads) for y in settled]
            yield pd.DataFrame(out, columns=["src", "v", "d", "reads"])

    return sources.select("oid").distinct().mapInPandas(run, "src long, v long, d double, reads long")


def _settled_by_joins(edges: DataFrame, sources: DataFrame, k: float, target: int | None = None) -> DataFrame:
    """The same for a graph of any size. What lies less than the least weight beyond the nearest open vertex of any search cannot get shorter, so a round settles all of it, and looks
    at its neighbours once."""
    least = edges.agg(F.min("w")).first()[0]
    e = edges.select(F.col("u").alias("_u"), F.col("v").alias("_v"), F.col("w").alias("_w"))
    state = cut(sources.select(F.col("oid").alias("src"), F.col("oid").alias("v")).distinct().select("src", "v", F.lit(0.0).alias("d"), F.lit(False).alias("done")))
    while (nearest := state.where("not done").agg(F.min("d")).first()[0]) is not None:
        now = ~F.col("done") & (F.col("d") < nearest + least)
        step = state.where(now).join(e, F.col("v") == F.col("_u")).where(F.col("d") + F.col("_w") <= k).select("src", F.col("_v").alias("v"), (F.col("d") + F.col("_w")).alias("d"), F.lit(False).alias("done"))
        both = state.select("src", "v", "d", (F.col("done") | now).alias("done")).unionByName(step)
        state = cut(both.groupBy("src", "v").agg(F.min("d").alias("d"), F.max("done").alias("done")))
    found = state.select("src", "v", "d")
    if target is not None:
        # A search takes vertices by distance, then by id, and ends at its target without looking at the target's neighbours.
        goal = found.where(F.col("v") == target).select(F.col("src").alias("_s"), F.col("d").alias("_g"))
        found = found.join(goal, F.col("src") == F.col("_s"), "left").where(F.col("_g").isNull() | (F.col("d") < F.col("_g")) | ((F.col("d") == F.col("_g")) & (F.col("v") <= target))).select("src", "v", "d")
    looked = found.where(F.col("v") != target) if target is not None else found
    entries = edges.groupBy(F.col("u").alias("_u")).agg(F.count(F.lit(1)).alias("n"))
    reads = looked.join(entries, F.col("v") == F.col("_u")).groupBy(F.col("src").alias("_s")).agg(F.sum("n").alias("reads"))
    return found.join(reads, F.col("src") == F.col("_s"), "left").select("src", "v", "d", F.coalesce("reads", F.lit(0)).alias("reads"))


def multi_source(edges: DataFrame, sources: DataFrame, k: float) -> DataFrame:
    """(src, v, d): distances up to k from each source, by joining the frontier with the edges until nothing gets shorter, which at least every k over the least weight rounds is the
    case. Only rows improved in a round are joined in the next."""
    state = sources.select(F.col("oid").alias("src"), F.col("oid").alias("v"), F.lit(0.0).alias("d")).distinct().withColumn("changed", F.lit(True))
    e = edges.select(F.col("u").alias("_u"), F.col("v").alias("_v"), F.col("w").alias("_w"))
    while True:
        step = state.where("changed").join(e, F.col("v") == F.col("_u")).where(F.col("d") + F.col("_w") <= k).select("src", F.col("_v").alias("v"), (F.col("d") + F.col("_w")).alias("d"), F.lit(None).cast("double").alias("was"))
        both = state.select("src", "v", "d", F.col("d").alias("was")).unionByName(step).groupBy("src", "v").agg(F.min("d").alias("d"), F.min("was").alias("was"))
        state = cut(both.select("src", "v", "d", (F.col("was").isNull() | (F.col("d") < F.col("was"))).alias("changed")))
        if not state.where("changed").limit(1).count():
            break
    return state.select("src", "v", "d")


def set_distances_online(edges: DataFrame, find: DataFrame, near: DataFrame, k: float) -> DataFrame:
    """(f, n, d) without an index: searches start from the smaller side."""
    f, n = find.select("oid").distinct(), near.select("oid").distinct()
    swap = f.count() < n.count()
    start, goal = (f, n) if swap else (n, f)
    reached = multi_source(edges, start, k).join(goal.withColumnRenamed("oid", "v"), "v", "left_semi")
    return reached.select(F.col("src" if swap else "v").alias("f"), F.col("v" if swap else "src").alias("n"), "d")


def all_pairs(edges: DataFrame, most: int | None = None) -> DataFrame:
    """(u, v, w): all shortest distances of a graph by relaxing over each vertex in turn, one pass a vertex. The cap cannot cut the work, as a pass needs all pairs.

    The matrix of up to ROOM vertices is closed at once. Of a larger graph the tasks make strips of it, some sources at a time, relaxed over all edges until nothing gets shorter; a
    graph of over LOCAL_EDGES edges is searched by joins. Graphs of over `most` vertices are refused, if it is given.
    """
    vertices = cut(edges.select(F.col("u").alias("oid")).unionByName(edges.select(F.col("v").alias("oid"))).distinct())
    n = vertices.count()
    if most is not None and n > most:
        raise ValueError(f"over {most} vertices are too many for one matrix")
    if n > ROOM:
        return _strips(edges, n) if edges.limit(LOCAL_EDGES + 1).count() <= LOCAL_EDGES else multi_source(edges, vertices, np.inf).where("src <> v").select(F.col("src").alias("u"), "v", F.col("d").alias("w"))
    table = edges.select("u", "v", "w").toPandas()
    names = np.unique(np.concatenate([table["u"], table["v"]]))
    from hubspan.operators.hubs import closed

    m = closed(names, table, np.inf)
    np.fill_diagonal(m, np.inf)
    i, j = np.nonzero(np.isfinite(m))
    return edges.sparkSession.createDataFrame(pd.DataFrame({"u": names[i], "v": names[j], "w": m[i, j]}), "u long, v long, w double")


def _strips(edges: DataFrame, n: int) -> DataFrame:
    table = edges.select("u", "v", "w").toPandas()
    names = np.unique(np.concatenate([table["u"], table["v"]]))
    tail, head = np.searchsorted(names, table["u"]), np.searchsorted(names, table["v"])
    order = np.argsort(head, kind="stable")
    heads, start = np.unique(head[order], return_index=True)
    spark = edges.sparkSession
    sent = spark.sparkContext.broadcast((names, tail[order], table["w"].to_numpy()[order], heads, start))

    def run(batches):
        names, tail, w, heads, start = sent.value
        step = max(1, STRIP // max(len(names), len(tail)))
        for b in batches:
            some = b.column(0).to_numpy()
            for o in range(0, len(some), step):
                own = some[o : o + step]
                m = np.full((len(names), len(own)), np.inf)
                m[own, np.arange(len(own))] = 0.0
                while True:
                    less = np.minimum(m[heads], np.minimum.reduceat(m[tail] + w[:, None], start, axis=0))
                    if not (less < m[heads]).any():
                        break
                    m[heads] = less
                m[own, np.arange(len(own))] = np.inf
                j, i = np.nonzero(np.isfinite(m.T))
                yield pa.RecordBatch.from_arrays([pa.array(names[own[j]]), pa.array(names[i]), pa.array(m[i, j])], ["u", "v", "w"])

    parts = max(spark.sparkContext.defaultParallelism, n // 256)
    return spark.range(0, n, 1, parts).mapInArrow(run, "u long, v long, w double")


def closure_sql(edges: DataFrame, sources: DataFrame, k: float) -> DataFrame:
    """(src, v, d): all walks up to k by recursion in SQL, and the least of each pair. Every walk is made, not only the short ones: this is what the index avoids. Spark ends a recursion
    at a million rows; that limit is lifted while the walks are made."""
    spark = edges.sparkSession
    edges.select("u", "v", "w").createOrReplaceTempView("_closure_edges")
    sources.select("oid").distinct().createOrReplaceTempView("_closure_sources")
    before = {name: spark.conf.get(name, None) for name in RECURSION}
    try:
        for name in RECURSION:
            spark.conf.set(name, "-1")
        return cut(
            spark.sql(
                f"""
                with recursive walk(src, v, d) as (
                    select oid, oid, cast(0 as double) from _closure_sources
                    union all
                    select walk.src, e.v, walk.d + e.w from walk join _closure_edges e on walk.v = e.u where walk.d + e.w <= {float(k)!r}
                )
                select src, v, min(d) as d from walk group by src, v
                """
            )
        )
    finally:
        for name, value in before.items():
            if value is None:
                spark.conf.unset(name)
            else:
                spark.conf.set(name, value)


def structural_join(start: DataFrame, *steps: tuple[DataFrame, str, str]) -> DataFrame:
    """A precise query: tables joined along keys, each step (table, column of what is there, column of the table)."""
    out = start
    for other, left, right in steps:
        out = out.join(other, F.col(left) == F.col(right))
    return out


def all_participants(edges: DataFrame, find: DataFrame, near: DataFrame) -> DataFrame:
    """(oid): Find objects with an edge to every Near object."""
    n = near.select(F.col("oid").alias("v")).distinct()
    want = n.agg(F.count(F.lit(1)).alias("want"))
    tied = edges.join(n, "v", "left_semi").join(find.select(F.col("oid").alias("u")).distinct(), "u", "left_semi").groupBy("u").agg(F.count_distinct("v").alias("have"))
    return tied.crossJoin(F.broadcast(want)).where("have = want").select(F.col("u").alias("oid"))


def word_positions(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, position, word) by white space, lower-cased."""
    return docs.select(F.col(id_col).alias("id"), F.posexplode(F.split(F.lower(F.trim(F.coalesce(text_col, F.lit("")))), r"\s+")).alias("position", "word")).where("word <> ''")


def intra_doc_proximity(docs: DataFrame, find: str, near: str, within: int | None = None) -> DataFrame:
    """(id, gap): the least number of positions between two words of a document. One pass in order of position, each place looking back to the last of the other word."""
    rows = word_positions(docs).where(F.col("word").isin(find, near))
    order = Window.partitionBy("id").orderBy("position").rowsBetween(Window.unboundedPreceding, -1)
    last = [F.last(F.when(F.col("word") == x, F.col("position")), True).over(order).alias(n) for x, n in ((find, "lf"), (near, "ln"))]
    gaps = rows.select("id", "word", "position", *last).select("id", (F.col("position") - F.when(F.col("word") == find, F.col("ln")).otherwise(F.col("lf"))).alias("gap"))
    best = gaps.groupBy("id").agg(F.min("gap").alias("gap")).where("gap is not null")
    return best.where(F.col("gap") <= within) if within is not None else best


def band_join_words(docs: DataFrame, find: str, near: str, within: int) -> DataFrame:
    """(id, p1, p2): places of both words at most `within` positions apart, by an equi-join on stretches of the document."""
    rows = word_positions(docs)
    width = max(within, 1)
    left = rows.where(F.col("word") == find).select("id", F.col("position").alias("p1"), F.explode(F.array(*[F.floor(F.col("position") / width) + i for i in (-1, 0, 1)])).alias("stretch"))
    right = rows.where(F.col("word") == near).select("id", F.col("position").alias("p2"), F.floor(F.col("position") / width).alias("stretch"))
    return left.join(right, ["id", "stretch"]).where(F.abs(F.col("p1") - F.col("p2")) <= within).select("id", "p1", "p2")
