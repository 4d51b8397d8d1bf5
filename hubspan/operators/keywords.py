"""From keywords to object sets, and Find/Near search."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hubspan.functions import scores
from hubspan.operators import counting
from hubspan.operators.baselines import set_distances_online
from hubspan.operators.index import DistIndex
from hubspan.operators.query import set_distances

TOKEN = r"[a-z0-9_#\x{80}-\x{10FFFF}-]+"


def keyword_index(objects: DataFrame) -> DataFrame:
    """(term, oid, kind): each object by its label, and each atomic one by its whole value and the words of it, lower-cased."""
    by_label = objects.where("label is not null").select(F.lower("label").alias("term"), "oid", F.lit("label").alias("kind"))
    value = F.lower("value")
    words = F.array_distinct(F.concat(F.array(value), F.regexp_extract_all(value, F.lit(TOKEN), 0)))
    by_value = objects.where("value is not null").select(F.explode(words).alias("term"), "oid", F.lit("value").alias("kind"))
    return by_label.unionByName(by_value).distinct()


def categories(objects: DataFrame) -> DataFrame:
    """The labels, each once, in order."""
    return objects.select("label").where("label is not null").distinct().orderBy("label")


def keyword_set(index: DataFrame, terms: list[str], rank: str | None = None) -> DataFrame:
    """(oid, rank): objects that match any of the terms by label or value. Ranks are 1, or with rank="idf" higher for rarer terms, the rarest of these getting 1."""
    hits = index.where(F.col("term").isin([t.lower() for t in terms]))
    if rank is None:
        return hits.select("oid").distinct().withColumn("rank", F.lit(1.0))
    if rank != "idf":
        raise ValueError(f"unknown ranking {rank!r}")
    frequency = hits.groupBy("term").agg(F.count_distinct("oid").alias("df"))
    least = frequency.agg(F.min("df").alias("least"))
    ranked = frequency.crossJoin(F.broadcast(least)).select("term", ((1 + F.log(F.col("least").cast("double"))) / (1 + F.log(F.col("df").cast("double")))).alias("rank"))
    return hits.join(ranked, "term").groupBy("oid").agg(F.max("rank").alias("rank"))


@dataclass
class Engine:
    """A graph's objects and edges, its keyword index, and its distance index (none: distances are searched at query time). With `folded`, the graph with its twins folded and an index
    over it, scores are made without the pairs of both sets."""

    objects: DataFrame
    edges: DataFrame
    index: DistIndex | None
    k: float
    keywords: DataFrame | None = None
    folded: counting.Folded | None = None

    def distances(self, find: DataFrame, near: DataFrame, plan: str = "auto") -> DataFrame:
        if self.index is None or plan == "online":
            return set_distances_online(self.edges, find, near, self.k)
        return set_distances(self.index, find, near, plan)

    def scores(self, find: DataFrame, near: DataFrame, how: str | Callable[[Column], Column] = "additive", t: float = 2.0, plan: str = "auto") -> DataFrame:
        """(f, score) of the Find objects that reach a Near object."""
        if self.folded is not None and plan == "auto":
            return counting.scored(self.folded, find, near, how, t)
        return scores.score(scores.bonds(self.distances(find, near, plan), find, near, t), how)

    def terms(self, words: list[str], rank: str | None = None) -> DataFrame:
        if self.keywords is None:
            self.keywords = keyword_index(self.objects)
        return keyword_set(self.keywords, words, rank)


def find_near(engine: Engine, find: DataFrame | list[str], near: DataFrame | list[str], how: str | Callable[[Column], Column] = "additive", t: float = 2.0, k_top: int | None = 10, plan: str = "auto", keep_unreached: bool = True) -> DataFrame:
    """(oid, label, key, score, rank, score_int): Find objects in order of their proximity to the Near objects; sets are keywords or (oid, rank)."""
    f = engine.terms(find) if isinstance(find, list) else find
    n = engine.terms(near) if isinstance(near, list) else near
    scored = engine.scores(f, n, how, t, plan)
    if keep_unreached:
        scored = scores.with_unreached(scored, f)
    return scores.rank_results(scored, k_top, objects=engine.objects)


def nearest_only(engine: Engine, find: DataFrame, near: DataFrame, t: float = 2.0) -> DataFrame:
    """(f, score): the maximum score when all Near ranks are equal. Only each object's nearest Near object counts, so the Near set is one source and its size no longer matters."""
    edges = engine.edges
    source = F.lit(-1).cast("long")
    virtual = near.select(source.alias("u"), F.col("oid").alias("v"), F.lit(0.0).alias("w"))
    from hubspan.operators.baselines import multi_source

    reached = multi_source(edges.select("u", "v", "w").unionByName(virtual), edges.sparkSession.range(1).select(source.alias("oid")), engine.k).where("v <> -1")
    return reached.join(find.select(F.col("oid").alias("v"), "rank"), "v").select(F.col("v").alias("f"), scores.bond("rank", F.lit(1.0), "d", t).alias("score"))


def boolean_near(groups: list[DataFrame], op: str = "and", form: str = "fuzzy") -> DataFrame:
    """(f, score) from scores (f, score) of several Near groups, each between 0 and 1 and missing where 0: and is the minimum (or the product), or the maximum (or the noisy or), not the complement of the only group."""
    tagged = [g.select("f", F.least(F.lit(1.0), F.col("score")).alias("score")) for g in groups]
    rows = tagged[0]
    for g in tagged[1:]:
        rows = rows.unionByName(g)
    n = len(groups)
    if op == "and":
        value = F.min("score") if form == "fuzzy" else F.product("score")
        return rows.groupBy("f").agg(F.when(F.count(F.lit(1)) == n, value).otherwise(0.0).alias("score"))
    if op == "or":
        value = F.max("score") if form == "fuzzy" else 1 - F.product(1 - F.col("score"))
        return rows.groupBy("f").agg(value.alias("score"))
    if op == "not" and n == 1:
        return rows.select("f", (1 - F.col("score")).alias("score"))
    raise ValueError(f"{op!r} of {n} groups")
