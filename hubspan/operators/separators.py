"""Connected components, and how well a vertex set separates a graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hubspan.scratch import cut


def iterate(state: DataFrame, step, max_rounds: int = 100):
    """A fixpoint: `step` maps the state to (next state, number of changes); the state is checkpointed each round, and no change ends it."""
    state = cut(state)
    for _ in range(max_rounds):
        state, changed = step(state)
        if not changed:
            return state
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def _handed(pairs: DataFrame, up: bool) -> DataFrame:
    """Pairs (x, least) after every vertex has handed neighbours to the least vertex it knows: its larger neighbours (`up`), or itself and its smaller ones."""
    far = pairs.unionByName(pairs.select(F.col("y").alias("x"), F.col("x").alias("y"))) if up else pairs
    low = far.groupBy("x").agg(F.min("y").alias("low")).select("x", F.least("x", "low").alias("low"))
    passed = far.join(low, "x").where("y > x" if up else "y <> low").select(F.col("y").alias("x"), F.col("low").alias("y"))
    if not up:
        passed = passed.unionByName(low.select("x", F.col("low").alias("y")))
    return passed.where("x <> y").distinct()


def components(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """(oid, component): the least id that a vertex is connected to.

    Neighbours are handed to ever smaller vertices until all of a component hang on its least one (alternating stars), which takes rounds in the logarithm of the longest chain.
    """
    pairs = edges.select(F.greatest("u", "v").alias("x"), F.least("u", "v").alias("y")).where("x <> y").distinct()

    seen = None

    def step(state: DataFrame):
        nonlocal seen
        after, before = cut(_handed(_handed(state, True), False)), seen
        seen = after.agg(F.count(F.lit(1)), F.sum(F.xxhash64("x", "y").cast("decimal(38,0)"))).first()
        return after, seen != before

    stars = iterate(pairs, step)
    found = stars.select(F.col("x").alias("oid"), F.col("y").alias("component")).unionByName(stars.select(F.col("y").alias("oid"), F.col("y").alias("component")).distinct())
    ids = edges.select(F.col("u").alias("oid")).unionByName(edges.select(F.col("v").alias("oid")))
    if vertices is not None:
        ids = ids.unionByName(vertices.select("oid"))
    return ids.distinct().join(found, "oid", "left").select("oid", F.coalesce("component", "oid").alias("component"))


def without(edges: DataFrame, gone: DataFrame) -> DataFrame:
    """Edges that touch none of the vertices (oid)."""
    g = gone.select(F.col("oid").alias("_g"))
    return edges.join(g, F.col("u") == F.col("_g"), "left_anti").join(g, F.col("v") == F.col("_g"), "left_anti")


def separator_report(edges: DataFrame, separator: DataFrame) -> DataFrame:
    """One row: vertices, size of the separator, parts left, the largest part's size, whether it separates, and whether two sides of at least a third each can be formed from the parts."""
    vertices = edges.select(F.col("u").alias("oid")).unionByName(edges.select(F.col("v").alias("oid"))).distinct()
    rest = vertices.join(separator.select("oid"), "oid", "left_anti")
    parts = cut(components(without(edges, separator), rest).groupBy("component").agg(F.count(F.lit(1)).alias("n")))
    total = vertices.count()
    chosen = vertices.join(separator.select("oid").distinct(), "oid", "left_semi").count()
    summary = parts.agg(F.count(F.lit(1)).alias("parts"), F.coalesce(F.max("n"), F.lit(0)).alias("largest"), F.coalesce(F.sum("n"), F.lit(0)).alias("rest"))
    third = F.lit(total / 3)
    # Parts by size, the largest first, fill one side until it has a third; the other side has what is left.
    side = F.when(F.col("largest") >= third, F.col("largest")).otherwise(F.least(F.col("rest"), third + F.col("largest")))
    balanced = F.when(F.col("largest") >= third, F.col("rest") - F.col("largest") >= third).otherwise((F.col("rest") >= 2 * third) | (F.col("rest") - side >= third))
    return summary.select(F.lit(total).alias("vertices"), F.lit(chosen).alias("separator"), "parts", "largest", (F.col("parts") > 1).alias("separates"), balanced.alias("balanced"))


def separates(edges: DataFrame, separator: DataFrame, one: DataFrame, other: DataFrame) -> bool:
    """Whether all paths between two disjoint vertex sets go through the separator."""
    gone = separator.select("oid")
    comp = components(without(edges, separator), one.unionByName(other).join(gone, "oid", "left_anti"))
    a = comp.join(one.join(gone, "oid", "left_anti"), "oid", "left_semi").select("component").distinct()
    b = comp.join(other.join(gone, "oid", "left_anti"), "oid", "left_semi").select("component").distinct()
    return not a.intersect(b).limit(1).count()
