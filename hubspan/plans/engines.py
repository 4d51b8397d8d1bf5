"""Graphs, hubs and indexes on the given tables, built once for a session and folder."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hubspan.operators.counting import Folded, folded_index
from hubspan.operators.hubs import select_hubs
from hubspan.operators.index import DistIndex, build_distance_index
from hubspan.operators.keywords import Engine, keyword_index
from hubspan.scratch import cut, release, stored
from hubspan.sources.graph import Graph, graph

#: Share of the vertices that may be hubs.
HUB_SHARE = 0.025

_held: dict[tuple, object] = {}


def _once(spark: SparkSession, key: tuple, make):
    full = (spark.sparkContext.applicationId, *key)
    if full not in _held:
        for old in [k for k in _held if k[0] != full[0]]:
            del _held[old]
        _held[full] = make()
    return _held[full]


def held_graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    def make() -> Graph:
        g = graph(spark, sf_dir, name)
        edges = stored(g.edges, "edges")
        release(spark)
        return Graph(g.objects, edges)

    return _once(spark, (sf_dir, "graph", name), make)


def held_hubs(spark: SparkSession, sf_dir: str, name: str, share: float = HUB_SHARE) -> DataFrame:
    return _once(spark, (sf_dir, "hubs", name, share), lambda: cut(select_hubs(held_graph(spark, sf_dir, name).edges, fraction=share)))


def held_index(spark: SparkSession, sf_dir: str, name: str, k: float, share: float | None = HUB_SHARE) -> DistIndex:
    def make() -> DistIndex:
        edges = held_graph(spark, sf_dir, name).edges
        hubs = held_hubs(spark, sf_dir, name, share) if share else None
        return build_distance_index(edges, k, hubs)

    return _once(spark, (sf_dir, "index", name, k, share), make)


def held_folded(spark: SparkSession, sf_dir: str, name: str, k: float) -> Folded:
    """The graph with its twins folded and an index with few hubs over it, for counts, scores and whole neighbourhoods."""
    return _once(spark, (sf_dir, "folded", name, k), lambda: folded_index(held_graph(spark, sf_dir, name).edges, k))


def engine(spark: SparkSession, sf_dir: str, name: str, k: float, share: float | None = HUB_SHARE, online: bool = False, folded: bool = False) -> Engine:
    """A search engine on a named graph; online ones have no index, and folded ones that of the folded graph, with keywords when they are first asked for."""

    def make() -> Engine:
        g = held_graph(spark, sf_dir, name)
        if folded:
            return Engine(g.objects, g.edges, None, k, folded=held_folded(spark, sf_dir, name, k))
        return Engine(g.objects, g.edges, None if online else held_index(spark, sf_dir, name, k, share), k, cut(keyword_index(g.objects)))

    return _once(spark, (sf_dir, "engine", name, k, share, online, folded), make)


def of_kind(e: Engine, label: str, where: str = "true") -> DataFrame:
    """(oid, rank 1) of the objects of a label."""
    return e.objects.where((F.col("label") == label) & F.expr(where)).select("oid").distinct().withColumn("rank", F.lit(1.0))
