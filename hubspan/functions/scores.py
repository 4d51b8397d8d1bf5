"""Bonds between objects, scores over a Near set, and ranks."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hubspan.scratch import cut


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def bond(rank_f: Column | str, rank_n: Column | str, distance: Column | str, t: float = 2.0) -> Column:
    """Product of both ranks over the distance to the power t; at distance 0 (an object of both sets) the product itself. t = 0 leaves distance out."""
    if t < 0:
        raise ValueError("the exponent must not be negative")
    both, d = _col(rank_f) * _col(rank_n), _col(distance)
    return F.when(d == 0, both).otherwise(both / F.pow(d, F.lit(float(t))))


def additive(b: Column) -> Column:
    return F.sum(b)


def maximum(b: Column) -> Column:
    return F.max(b)


def beliefs(b: Column) -> Column:
    """One minus the product of the doubts; a bond of 1 gives 1."""
    return F.lit(1.0) - F.product(F.lit(1.0) - b)


HOW: dict[str, Callable[[Column], Column]] = {"additive": additive, "maximum": maximum, "beliefs": beliefs}
#: The same from each bond once and the number of times that it occurs.
COUNTED: dict[str, Callable[[Column, Column], Column]] = {
    "additive": lambda b, n: additive(b * n),
    "maximum": lambda b, n: maximum(b),
    "beliefs": lambda b, n: F.lit(1.0) - F.product(F.pow(F.lit(1.0) - b, n)),
}


def object_set(rows: DataFrame, rank: str | None = None) -> DataFrame:
    """(oid, rank): each object once with its highest rank, 1 if none is given; ranks outside 0 to 1 are refused."""
    r = F.lit(1.0) if rank is None else F.when(F.col(rank).between(0, 1), F.col(rank)).otherwise(F.raise_error(F.lit("ranks lie between 0 and 1"))).cast("double")
    return rows.where("oid is not null").select("oid", r.alias("rank")).groupBy("oid").agg(F.max("rank").alias("rank"))


def bonds(pairs: DataFrame, find: DataFrame, near: DataFrame, t: float = 2.0) -> DataFrame:
    """(f, n, b) for pairs (f, n, d) in reach; out of reach there is no row, so it adds nothing for any t."""
    f = find.select(F.col("oid").alias("f"), F.col("rank").alias("rf"))
    n = near.select(F.col("oid").alias("n"), F.col("rank").alias("rn"))
    return pairs.join(f, "f").join(n, "n").select("f", "n", bond("rf", "rn", "d", t).alias("b"))


def score(pairs: DataFrame, how: str | Callable[[Column], Column] = "additive") -> DataFrame:
    """(f, score) from (f, n, b); `how` is additive, maximum, beliefs, or a function from the bond column to an aggregate."""
    make = HOW[how] if isinstance(how, str) else how
    return pairs.groupBy("f").agg(make(F.col("b")).alias("score"))


def with_unreached(scores: DataFrame, find: DataFrame) -> DataFrame:
    """Every Find object; those that reach nothing have score 0."""
    return find.select(F.col("oid").alias("f")).join(scores, "f", "left").select("f", F.coalesce("score", F.lit(0.0)).alias("score"))


def _numbered(rows: DataFrame, order: list[Column]) -> DataFrame:
    """The rows with their rank over all and the best score: ranges in order, numbered each by itself, behind the sizes of the ranges before."""
    dealt = cut(rows.repartitionByRange(*order).withColumn("range", F.spark_partition_id()))
    sizes = dealt.groupBy("range").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.select(F.col("range").alias("r"), (F.sum("n").over(Window.orderBy("range")) - F.col("n")).alias("before"))
    inside = F.row_number().over(Window.partitionBy("range").orderBy(*order))
    return dealt.withColumn("inside", inside).join(F.broadcast(before), F.col("range") == F.col("r")).withColumn("rank", (F.col("before") + F.col("inside")).cast("int")).drop("range", "r", "before", "inside").crossJoin(F.broadcast(dealt.agg(F.max("score").alias("best"))))


def rank_results(scores: DataFrame, k: int | None = 10, scale_to: int = 100, objects: DataFrame | None = None) -> DataFrame:
    """(oid, label, key, score, rank, score_int): the k best by score, then by id; the best score becomes `scale_to`, the others in proportion, rounded."""
    rounded = scores.select(F.col("f").alias("oid"), F.round("score", 9).alias("score"))
    order = [F.desc("score"), F.asc("oid")]
    if k is not None:
        # The k best have the best score among them, so the scores are made once.
        few = Window.orderBy(*order)
        ranked = rounded.orderBy(*order).limit(k).withColumn("rank", F.row_number().over(few)).withColumn("best", F.first("score").over(few))
    else:
        ranked = _numbered(rounded, order)
    ranked = ranked.withColumn("score_int", F.when(F.col("best") > 0, F.floor(F.col("score") / F.col("best") * scale_to + 0.5)).otherwise(0).cast("int")).drop("best")
    if objects is None:
        return ranked
    return ranked.join(objects.select("oid", "label", "key"), "oid", "left").select("oid", "label", "key", "score", "rank", "score_int")
