"""Costs of building and asking an index, and accuracy."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hubspan.operators.counting import pairs_among
from hubspan.operators.index import DistIndex


def probe_count(plan: str, find: int, near: int, find_hubs: int = 0, near_hubs: int = 0) -> int:
    """Stored neighbourhoods read by a set query. Pair by pair a pair needs two less one for each hub; with one side held in memory each non-hub once; clustered, the Find side is one scan."""
    f, n = find - find_hubs, near - near_hubs
    if plan == "pairs":
        return f * near + n * find
    if plan == "buffered":
        return f + n
    if plan == "clustered":
        return 1 + n
    raise ValueError(f"unknown plan {plan!r}")


def counted_probes(index: DistIndex, find: DataFrame, near: DataFrame) -> DataFrame:
    """(plan, probes): the stored neighbourhoods that a set query reads, counted on the sets (oid) themselves: one for each end of each pair that is no hub; one for each object of either
    side that is no hub; one pass over the Find side's clusters and one for each Near object that is no hub."""
    hubs = index.hubs.select("oid").distinct()

    def sizes(ids: DataFrame, name: str) -> DataFrame:
        own = ids.select("oid").distinct()
        return own.join(hubs.withColumn("hub", F.lit(1)), "oid", "left").agg(F.count(F.lit(1)).alias(name), F.count("hub").alias(f"{name}_hubs"))

    both = sizes(find, "f").crossJoin(F.broadcast(sizes(near, "n")))
    f, n = F.col("f") - F.col("f_hubs"), F.col("n") - F.col("n_hubs")
    rows = F.array(*[F.struct(F.lit(p).alias("plan"), x.cast("long").alias("probes")) for p, x in (("pairs", f * F.col("n") + n * F.col("f")), ("buffered", f + n), ("clustered", 1 + n))])
    return both.select(F.explode(rows).alias("r")).select("r.*")


def avoided_pairs(edges: DataFrame, hubs: DataFrame) -> DataFrame:
    """One row: hubs, and the tuples that joining through them would have made, the sum of their squared degrees."""
    deg = edges.groupBy(F.col("u").alias("oid")).agg(F.count(F.lit(1)).alias("degree"))
    return deg.join(hubs.select("oid"), "oid", "left_semi").agg(F.count(F.lit(1)).alias("hubs"), F.coalesce(F.sum(F.col("degree") * F.col("degree")), F.lit(0)).alias("avoided"))


def hub_memory(index: DistIndex) -> dict[str, float]:
    """Bytes of the square matrix, bytes of the rows up to k, hubs, and their share of the vertices."""
    n = index.hubs.count()
    vertices = index.dist.select(F.col("u").alias("x")).unionByName(index.dist.select(F.col("v").alias("x"))).distinct().count()
    rows = index.hubs_dist.count() if index.links is None else n + pairs_among(index.links, index.hubs, index.k)
    return {"hubs": n, "dense_bytes": 8 * n * n, "sparse_bytes": 24 * rows, "share": n / max(vertices, 1)}


def hub_memory_of(edges: DataFrame, hubs: DataFrame, k: float) -> dict[str, float]:
    """The same for any choice of hubs, before an index over them is built: their distances within k are counted and not made."""
    n = hubs.select("oid").distinct().count()
    return {"hubs": n, "dense_bytes": 8 * n * n, "sparse_bytes": 24 * (n + pairs_among(edges, hubs, k)), "share": n / max(edges.select("u").distinct().count(), 1)}


def most_hubs(memory_bytes: int, entry_bytes: int = 8) -> int:
    return math.isqrt(memory_bytes // entry_bytes)


def cluster_replication(clusters: DataFrame) -> float:
    """Memberships over objects."""
    row = clusters.agg(F.count(F.lit(1)).alias("m"), F.count_distinct("oid").alias("o")).first()
    return row["m"] / max(row["o"], 1)


def fitted_exponent(points: list[tuple[float, float]]) -> float:
    """Least-squares slope of log y over log x: 1 for linear growth, 2 for quadratic."""
    xs, ys = [math.log(x) for x, _ in points], [math.log(y) for _, y in points]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys, strict=True)) / sum((x - mx) ** 2 for x in xs)


def exactness_errors(found: DataFrame, truth: DataFrame, k: float) -> int:
    """Pairs (u, v, w) up to k on which two tables differ."""
    a = found.where(F.col("w") <= k).select("u", "v", F.round("w", 6).alias("w"))
    b = truth.where(F.col("w") <= k).select("u", "v", F.round("w", 6).alias("w"))
    return a.exceptAll(b).count() + b.exceptAll(a).count()


def recall_at(ranked: DataFrame, relevant: DataFrame, k: int = 10) -> float:
    """Share of the relevant objects (oid), or of k of them, among the first k ranks."""
    hits = ranked.where(F.col("rank") <= k).join(relevant.select("oid").distinct(), "oid", "left_semi").count()
    return hits / max(min(k, relevant.select("oid").distinct().count()), 1)


def self_join_work(edges: DataFrame) -> int:
    """Tuples of the first round without a cap: the sum of squared degrees."""
    deg = edges.groupBy("u").agg(F.count(F.lit(1)).alias("d"))
    return int(deg.agg(F.coalesce(F.sum(F.col("d") * F.col("d")), F.lit(0))).first()[0])
