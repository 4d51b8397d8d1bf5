"""A larger graph with the character of a small one."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hubspan.scratch import cut

#: Bits of an id that hold the kind.
KIND = 16


#: Vertices that one window numbers, about.
NUMBERED = 10_000


def popularity(edges: DataFrame, grades: int = 20) -> DataFrame:
    """(oid, kind, grade, place, members): each vertex's grade by degree among those of its kind, its place in the grade, and the grade's size.

    Grades come from the histogram of degrees, so vertices of one degree share one. Places are numbered within buckets of a grade, behind those of the buckets before.
    """
    deg = cut(edges.groupBy(F.col("u").alias("oid")).agg(F.count(F.lit(1)).alias("degree")).withColumn("kind", F.pmod("oid", F.lit(KIND))))
    histogram = deg.groupBy("kind", "degree").agg(F.count(F.lit(1)).alias("n"))
    below = F.sum("n").over(Window.partitionBy("kind").orderBy("degree").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("n")
    steps = histogram.select("kind", "degree", "n", F.floor(below * grades / F.sum("n").over(Window.partitionBy("kind"))).alias("grade"))
    steps = steps.withColumn("members", F.sum("n").over(Window.partitionBy("kind", "grade"))).drop("n")
    bucket = F.pmod(F.xxhash64("oid"), F.floor(F.col("members") / NUMBERED) + 1)
    graded = cut(deg.join(steps, ["kind", "degree"]).select("oid", "kind", "grade", "members", bucket.alias("bucket")))
    group = ["kind", "grade", "bucket"]
    sizes = graded.groupBy(*group).agg(F.count(F.lit(1)).alias("n"))
    before = sizes.select(*group, (F.sum("n").over(Window.partitionBy("kind", "grade").orderBy("bucket")) - F.col("n")).alias("before"))
    inside = F.row_number().over(Window.partitionBy(*group).orderBy("oid"))
    return graded.withColumn("inside", inside).join(before, group).select("oid", "kind", "grade", (F.col("before") + F.col("inside") - 1).alias("place"), "members")


def scale_graph(edges: DataFrame, s: int, seed: int = 1, grades: int = 20) -> DataFrame:
    """A graph of s times the vertices and about s times the edges (both directions).

    Every copy of a vertex keeps its number of links, and each link goes to a vertex of the same kind and popularity as before, drawn by hash from all copies, so popular ones
    stay popular and the copies hang together; nothing is copied blindly. The same seed gives the same graph.
    """
    if s == 1:
        return edges.select("u", "v", "w")
    grade = popularity(edges, grades)
    one = edges.where("u < v")
    copies = one.select("u", "v", "w", F.explode(F.sequence(F.lit(0), F.lit(s - 1))).alias("copy"))
    draw = F.xxhash64("u", "v", "copy", F.lit(seed))
    there = grade.select(F.col("oid").alias("_v"), "kind", "grade", "members")
    drawn = copies.join(there, F.col("v") == F.col("_v")).select("u", "w", "copy", "kind", "grade", F.pmod(draw, F.col("members")).alias("place"), F.pmod(F.shiftright(draw, 33), F.lit(s)).alias("to"))
    goal = grade.select("kind", "grade", "place", F.col("oid").alias("v"))
    moved = drawn.join(goal, ["kind", "grade", "place"])
    a, b = _copied("u", "copy", s), _copied("v", "to", s)
    return moved.select(a.alias("u"), b.alias("v"), "w").where("u <> v").select(F.explode(F.array(F.struct("u", "v", "w"), F.struct(F.col("v").alias("u"), F.col("u").alias("v"), "w"))).alias("e")).select("e.*").groupBy("u", "v").agg(F.min("w").alias("w"))


def _copied(oid: str, copy: str, s: int):
    """The id of a copy: key * s + copy, with the same kind."""
    kind = F.pmod(F.col(oid), F.lit(KIND))
    return ((F.col(oid) - kind) / KIND * s + F.col(copy)).cast("long") * KIND + kind


def degree_deciles(edges: DataFrame) -> DataFrame:
    """(kind, deciles of the degree)."""
    deg = edges.groupBy("u").agg(F.count(F.lit(1)).alias("degree"))
    return deg.groupBy(F.pmod("u", F.lit(KIND)).alias("kind")).agg(F.percentile_approx("degree", [i / 10 for i in range(1, 10)], 10_000).alias("deciles"))
