"""Connected components by alternating star contraction, all in DataFrame joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hubspan.scratch import cut


def _stars(edges: DataFrame, both: bool) -> DataFrame:
    """One contraction: each node hands its neighbours (the larger ones if `both`, else the smaller ones and itself) to its least neighbour."""
    down = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    near = down.unionByName(down.select(F.col("v").alias("u"), F.col("u").alias("v"))) if both else down
    least = near.groupBy("u").agg(F.min("v").alias("m"))
    if both:
        least = least.withColumn("m", F.least("u", "m"))
    moved = near.join(least, "u").where(F.col("v") > F.col("u") if both else F.col("v") != F.col("m")).select(F.col("v").alias("a"), F.col("m").alias("b"))
    if not both:
        moved = moved.unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return moved.where("a <> b").distinct()


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) for every end of an edge (a, b); root is the smallest node reachable.

    Rounds grow with the logarithm of the longest chain. Nodes without an edge do not appear; null ends and loops are ignored; no edges give no rows.
    """
    now = cut(edges.select("a", "b").where("a <> b").distinct())
    mark = None
    for _ in range(max_rounds):
        now = cut(_stars(_stars(now, True), False))
        seen = now.agg(F.count(F.lit(1)), F.sum(F.hash("a", "b").cast("long")), F.sum(F.xxhash64("b", "a").cast("decimal(38,0)"))).first()
        if seen == mark:
            break
        mark = seen
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
