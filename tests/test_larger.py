"""What only larger tables show."""

from __future__ import annotations

from pyspark.sql import functions as F

from hubspan.operators import baselines, hubs, query
from hubspan.operators.index import build_distance_index
from hubspan.plans import queries, relational
from hubspan.sources.graph import normalize_edges
from tests.graphs import random_graphs


def test_sketches_of_many_small_sets_are_close(spark):
    edges = spark.range(20_000).select(F.col("id").alias("u"), F.explode(F.sequence(F.lit(0), F.lit(14))).alias("i")).select("u", (F.col("u") * 15 + F.col("i")).alias("v"), F.lit(4.0).alias("w"))
    found = relational.sketched(edges).groupBy("exact", "close").count().collect()
    assert [tuple(r) for r in found] == [(15, True, 20_000)]


def _rows(df):
    return sorted(tuple(r) for r in df.collect())


def _some_edges(spark):
    return normalize_edges(spark.createDataFrame(random_graphs(3, 14, 5), "u long, v long, w double")).localCheckpoint()


def test_recursion_goes_beyond_a_row_limit(spark):
    edges = _some_edges(spark)
    some = spark.createDataFrame([(0,), (1003,)], "oid long")
    want = _rows(baselines.multi_source(edges, some, 5))
    spark.conf.set("spark.sql.cteRecursionRowLimit", "20")
    try:
        assert _rows(baselines.closure_sql(edges, some, 5)) == want
        assert spark.conf.get("spark.sql.cteRecursionRowLimit") == "20"
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")


def test_best_first_by_joins_is_the_search_in_a_task(spark, monkeypatch):
    edges = _some_edges(spark)
    some = spark.createDataFrame([(0,), (5,), (1003,), (77,)], "oid long")
    for target in (None, 7):
        want = _rows(baselines.sssp_bounded(edges, some, 7, target))
        with monkeypatch.context() as m:
            m.setattr(baselines, "LOCAL_EDGES", 10)
            assert _rows(baselines.sssp_bounded(edges, some, 7, target)) == want


def test_all_pairs_in_strips_and_by_joins(spark, monkeypatch):
    edges = _some_edges(spark)
    want = _rows(baselines.all_pairs(edges))
    monkeypatch.setattr(baselines, "ROOM", 10)
    assert _rows(baselines.all_pairs(edges)) == want
    monkeypatch.setattr(baselines, "LOCAL_EDGES", 10)
    assert _rows(baselines.all_pairs(edges)) == want


def test_distances_over_more_hubs_than_a_matrix_has(spark, monkeypatch):
    """All pairs of hubs are not made for a query that enters few of them."""
    edges = _some_edges(spark)
    some = hubs.select_hubs(edges, fraction=0.3).localCheckpoint()
    plain = build_distance_index(edges, 8).dist.localCheckpoint()
    find, near = (plain.select(F.col("u").alias("oid")).distinct().where(x).localCheckpoint() for x in ("oid % 2 = 0", "oid % 3 = 0"))
    want = _rows(query.set_distances(build_distance_index(edges, 8, some), find, near))
    monkeypatch.setattr(hubs, "LOCAL_HUBS", 2)
    monkeypatch.setattr(hubs, "hub_matrix", lambda *a: 1 / 0)
    index = build_distance_index(edges, 8, some)
    for plan in ("auto", "clustered", "buffered", "shuffle", "pairs"):
        assert _rows(query.set_distances(index, find, near, plan)) == want
    assert len(want) > 50


def test_cases_of_pairs_need_no_index(spark, sf, monkeypatch):
    monkeypatch.setattr(queries, "held_index", lambda *a: 1 / 0)
    assert queries.QUERIES["hub_pair_cases"](spark, sf).count() > 0
