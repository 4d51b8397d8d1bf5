"""Choosing hubs, and the distances between them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hubspan.scratch import cut

#: A square matrix in memory up to this number of hubs; more are closed by joins, as rows up to k only.
LOCAL_HUBS = 2000
HUB_SCHEMA = "h long, g long, w double"


def degrees(edges: DataFrame) -> DataFrame:
    """(oid, degree), one scan."""
    return edges.groupBy(F.col("u").alias("oid")).agg(F.count(F.lit(1)).alias("degree"))


def select_hubs(edges: DataFrame, memory_entries: int | None = None, fraction: float | None = None, by: str = "degree", given: DataFrame | None = None, seed: int = 1, budget: int | None = None, k: float = 12.0, samples: int = 64) -> DataFrame:
    """(oid): up to sqrt(memory_entries) hubs, or a fraction of the vertices.

    by: "degree" (highest, the default), "random", "given", "sampled_paths" (most often on shortest paths from sampled sources), "tree_separator" (centroids of a forest,
    recursively), "budget" (as many of the highest degrees as needed for the rest's squared degrees to fit `budget`).
    """
    if by == "given":
        return given.select("oid").distinct()
    deg = degrees(edges)
    if by == "budget":
        return _by_budget(deg, budget)
    if fraction is not None:
        most = int(deg.count() * fraction)
    elif memory_entries is not None:
        most = int(memory_entries**0.5)
    else:
        raise ValueError("say memory_entries or fraction")
    if by == "degree":
        return deg.orderBy(F.desc("degree"), F.asc("oid")).limit(most).select("oid")
    if by == "random":
        return deg.orderBy(F.md5(F.concat_ws(":", F.lit(seed), "oid")), "oid").limit(most).select("oid")
    if by == "sampled_paths":
        return path_counts(edges, k, samples, seed).orderBy(F.desc("paths"), F.asc("oid")).limit(most).select("oid")
    if by == "tree_separator":
        return tree_separators(edges).orderBy("level", "oid").limit(most).select("oid")
    raise ValueError(f"unknown choice {by!r}")


def _by_budget(deg: DataFrame, budget: int) -> DataFrame:
    """Hubs are the vertices above the degree at which what is left fits: the histogram of degrees is summed from below."""
    histogram = deg.groupBy("degree").agg(F.count(F.lit(1)).alias("n"))
    running = histogram.withColumn("work", F.sum(F.col("n") * F.col("degree") * F.col("degree")).over(Window.orderBy("degree").rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    fits = running.where(F.col("work") <= budget).agg(F.coalesce(F.max("degree"), F.lit(0)).alias("top"))
    return deg.crossJoin(F.broadcast(fits)).where(F.col("degree") > F.col("top")).select("oid")


def hub_matrix(seeds: DataFrame, hubs: DataFrame, k: float, mode: str = "auto") -> DataFrame:
    """(h, g, w): all distances between hubs up to k, 0 on the diagonal, from the index's hub-to-hub rows (u, v, w).

    "local": one numpy matrix, closed in place, a vertex at a time; only with few hubs. "distributed": the rows are joined with themselves until nothing changes.
    """
    n = hubs.count()
    if mode == "auto":
        mode = "local" if n <= LOCAL_HUBS else "distributed"
    spark = seeds.sparkSession
    if mode == "local":
        if n > 4 * LOCAL_HUBS:
            raise ValueError(f"{n} hubs are too many for one matrix")
        names = np.array(sorted(r["oid"] for r in hubs.select("oid").distinct().collect()), dtype=np.int64)
        return matrix_rows(spark, names, closed(names, seeds.toPandas(), k), k)
    zero = hubs.select(F.col("oid").alias("u"), F.col("oid").alias("v"), F.lit(0.0).alias("w"))
    from hubspan.operators.index import joined, zapped

    tagged = cut(seeds.select("u", "v", "w", F.lit(False).alias("hu"), F.lit(False).alias("hv"), F.lit(True).alias("changed")))
    while True:
        tagged = cut(zapped(tagged, joined(tagged, k, 0.0, 1, "cap", "auto", True, False)))
        if not tagged.where("changed").limit(1).count():
            break
    return tagged.select("u", "v", "w").unionByName(zero).select(F.col("u").alias("h"), F.col("v").alias("g"), "w")


def closed(names: np.ndarray, rows: pd.DataFrame, k: float) -> np.ndarray:
    """All distances among the named vertices; what exceeds k is infinite."""
    m = np.full((len(names), len(names)), np.inf)
    if len(rows):
        np.minimum.at(m, (np.searchsorted(names, rows["u"]), np.searchsorted(names, rows["v"])), rows["w"].to_numpy())
    np.fill_diagonal(m, 0.0)
    for i in range(len(names)):
        near = np.flatnonzero(m[:, i] <= k)
        m[near] = np.minimum(m[near], m[near, i][:, None] + m[i][None, :])
    m[m > k] = np.inf
    return m


def matrix_rows(spark: SparkSession, names: np.ndarray, m: np.ndarray, k: float) -> DataFrame:
    i, j = np.nonzero(m <= k)
    return spark.createDataFrame(pd.DataFrame({"h": names[i], "g": names[j], "w": m[i, j]}), HUB_SCHEMA) if len(i) else spark.createDataFrame([], HUB_SCHEMA)


def save_hubs(hubs_dist: DataFrame, path: str) -> None:
    hubs_dist.write.mode("overwrite").parquet(path)


def load_hubs(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(HUB_SCHEMA).parquet(path)


def path_counts(edges: DataFrame, k: float, samples: int = 64, seed: int = 1) -> DataFrame:
    """(oid, paths): how many shortest paths, one from each sampled source to each vertex within k, have the vertex inside."""
    from hubspan.operators.baselines import multi_source

    sources = edges.select(F.col("u").alias("oid")).distinct().orderBy(F.md5(F.concat_ws(":", F.lit(seed), "oid")), "oid").limit(samples)
    reached = cut(multi_source(edges, sources, k))
    steps = reached.join(edges, reached["v"] == edges["u"]).select("src", edges["v"].alias("to"), edges["u"].alias("from"), (F.col("d") + F.col("w")).alias("d2"))
    goal = reached.select(F.col("src").alias("s2"), F.col("v").alias("to2"), F.col("d"))
    parents = cut(steps.join(goal, (F.col("src") == F.col("s2")) & (F.col("to") == F.col("to2")) & (F.abs(F.col("d2") - F.col("d")) < 1e-9)).groupBy("src", "to").agg(F.min("from").alias("from")))
    walk = parents.where("from <> src").groupBy("src", F.col("from").alias("at")).agg(F.count(F.lit(1)).alias("n"))
    total = None
    while True:
        walk = cut(walk)
        part = walk.groupBy(F.col("at").alias("oid")).agg(F.sum("n").alias("paths"))
        total = part if total is None else total.unionByName(part)
        walk = walk.join(parents.withColumnRenamed("src", "ps"), (F.col("src") == F.col("ps")) & (F.col("at") == F.col("to"))).where("from <> src").groupBy("src", F.col("from").alias("at")).agg(F.sum("n").alias("n"))
        if not walk.limit(1).count():
            break
    return total.groupBy("oid").agg(F.sum("paths").alias("paths"))


def tree_separators(edges: DataFrame) -> DataFrame:
    """(tree, oid, level): the centroids of each tree of a forest; level 0 cuts the tree so that no part has over half of it, level 1 cuts those parts, and so on.

    A tree is a component; one tree at a time must fit in a task (for data such as pages, a tree a document).
    """
    from hubspan.operators.separators import components

    comp = components(edges)
    one = edges.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).where("u <> v").distinct()
    rows = one.join(comp, F.col("u") == F.col("oid")).select(F.col("component").alias("tree"), "u", "v")
    return rows.groupBy("tree").applyInPandas(_centroids, "tree long, oid long, level int")


def _centroids(rows: pd.DataFrame) -> pd.DataFrame:
    near: dict[int, set[int]] = {}
    for u, v in zip(rows["u"].tolist(), rows["v"].tolist(), strict=True):
        near.setdefault(u, set()).add(v)
        near.setdefault(v, set()).add(u)
    out, todo = [], [(min(near), 0)]
    tree = int(rows["tree"].iloc[0])
    while todo:
        start, level = todo.pop()
        order, parent = [start], {start: None}
        for x in order:
            for y in near[x]:
                if y not in parent:
                    parent[y] = x
                    order.append(y)
        size = dict.fromkeys(order, 1)
        for x in reversed(order):
            if parent[x] is not None:
                size[parent[x]] += size[x]
        whole, at = len(order), start
        while True:
            heavy = next((y for y in sorted(near[at]) if parent.get(y) == at and size[y] * 2 > whole), None)
            if heavy is None:
                break
            at = heavy
        out.append((tree, at, level))
        for y in near.pop(at):
            near[y].discard(at)
            if y in near:
                todo.append((y, level + 1))
    return pd.DataFrame(out, columns=["tree", "oid", "level"])
