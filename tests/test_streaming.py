from __future__ import annotations

import datetime as dt

import pytest
from pyspark.sql import functions as F

from hubspan.operators import query
from hubspan.operators.index import build_distance_index
from hubspan.plans.engines import engine, of_kind
from hubspan.sources.graph import normalize_edges
from hubspan.sources.tables import edges_from_rows
from hubspan.streaming import live
from tests.graphs import random_graphs, true_distances


@pytest.fixture
def slices(spark, sf, tmp_path):
    """The events as five files in order of time."""
    events = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")).orderBy("ts").toPandas()
    folder = tmp_path / "in"
    folder.mkdir()
    n = len(events)
    for i in range(5):
        spark.createDataFrame(events.iloc[i * n // 5 : (i + 1) * n // 5], live.EVENTS).coalesce(1).write.parquet(str(tmp_path / f"s{i}"))
        part = next((tmp_path / f"s{i}").glob("*.parquet"))
        part.rename(folder / f"{i}.parquet")
    return str(folder), events


def drain(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    return df.sparkSession.table(name)


def test_windows_equal_the_batch(spark, slices):
    folder, events = slices
    got = drain(live.windowed_counts(live.event_stream(spark, folder)), "tumbling", "complete")
    batch = spark.createDataFrame(events, live.EVENTS).groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    assert {(r.start, r.event_type): r.n for r in got.collect()} == {(r.w.start, r.event_type): r.n for r in batch.collect()}


def test_sessions_that_have_ended_equal_the_batch(spark, slices):
    folder, events = slices
    got = {(r.user_id, r.start): r.n for r in drain(live.session_counts(live.event_stream(spark, folder)), "sessions").collect()}
    batch = spark.createDataFrame(events, live.EVENTS).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    want = {(r.user_id, r.w.start): r.n for r in batch.collect()}
    assert got and all(want[k] == n for k, n in got.items())


def test_late_rows_are_dropped(spark, tmp_path):
    day = dt.datetime(2024, 1, 1)
    folder = tmp_path / "late"
    folder.mkdir()
    for i, minutes in enumerate(((0, 5), (300, 305), (306,), (1, 307), (900,))):
        rows = [(100 * i + j, day + dt.timedelta(minutes=m), 1, "click", 1.0, None) for j, m in enumerate(minutes)]
        spark.createDataFrame(rows, live.EVENTS).coalesce(1).write.parquet(str(tmp_path / f"l{i}"))
        next((tmp_path / f"l{i}").glob("*.parquet")).rename(folder / f"{i}.parquet")
    got = drain(live.windowed_counts(live.event_stream(spark, str(folder))), "late_rows")
    assert {(r.start.hour, r.n) for r in got.collect()} == {(0, 2), (5, 4)}


def test_repeats_are_dropped(spark, tmp_path):
    day = dt.datetime(2024, 1, 1)
    rows = [(1, day, 1, "click", 1.0, None)] * 2 + [(2, day, 1, "click", 1.0, None)]
    spark.createDataFrame(rows, live.EVENTS).coalesce(1).write.parquet(str(tmp_path / "d"))
    assert drain(live.first_seen(live.event_stream(spark, str(tmp_path / "d"))), "once").count() == 2


def test_ranking_by_batch(spark, sf, slices):
    folder, events = slices
    e = engine(spark, sf, "act", 8)
    find = of_kind(e, "user")
    got: dict[int, list] = {}
    q = live.rank_batches(live.event_stream(spark, folder), e, find, lambda ranked, n: got.__setitem__(n, ranked.orderBy("rank").collect()))
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    assert len(got) == 5
    first = events.iloc[: len(events) // 5]
    errors = first[first.event_type == "error"]
    assert {r.key for r in got[0]} & {str(u) for u in errors.user_id}
    assert [r.rank for r in got[0]] == list(range(1, len(got[0]) + 1))


@pytest.mark.parametrize("with_hubs", [True, False])
def test_inserted_edges_equal_a_rebuild(spark, with_hubs, tmp_path):
    raw = random_graphs(8, 9, 11)
    early, late = raw[::3] + raw[1::3], raw[2::3]
    base = normalize_edges(edges_from_rows(spark, early))
    hubs = spark.createDataFrame([(1000 * g + i,) for g in range(8) for i in (0, 4)], "oid long") if with_hubs else None
    state = {"index": build_distance_index(base, 12, hubs), "edges": base}
    folder = tmp_path / "edges"
    folder.mkdir()
    for i in range(2):
        edges_from_rows(spark, late[i::2]).coalesce(1).write.parquet(str(tmp_path / f"e{i}"))
        next((tmp_path / f"e{i}").glob("*.parquet")).rename(folder / f"{i}.parquet")
    stream = spark.readStream.schema("u long, v long, w double").option("maxFilesPerTrigger", 1).parquet(str(folder))
    q = live.edge_batches(stream, state)
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    truth = true_distances(raw, 12)
    full = query.expand_neighbourhoods(state["index"]) if with_hubs else state["index"].dist
    assert {(r.u, r.v): r.w for r in full.collect()} == truth
    assert state["edges"].count() == normalize_edges(edges_from_rows(spark, raw)).count()
    again = live.rebuilt(state["edges"], state["index"])
    assert again.dist.count() <= state["index"].dist.count()
