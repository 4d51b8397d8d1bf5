"""Live Near sets from an event stream, ranking in each micro-batch, and edges that arrive one by one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from hubspan.functions import scores
from hubspan.operators.index import DistIndex, build_distance_index
from hubspan.operators.keywords import Engine
from hubspan.scratch import cut

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_per_trigger: int = 1, schema: str = EVENTS) -> DataFrame:
    """Slices of events that are put into a folder as Parquet files."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def windowed_counts(events: DataFrame, length: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Events by window and type; a window is final once the watermark has passed it, and later rows are dropped."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n", "total")


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Sessions of each user."""
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def first_seen(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event id once, as long as its repeat comes within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def near_now(events: DataFrame, kind: str = "error") -> DataFrame:
    """The Near objects of a slice of events: those of a type, and how sure each is, by its value's share of the largest."""
    rows = events.where(F.col("event_type") == kind)
    best = rows.agg(F.max("value").alias("best"))
    return rows.crossJoin(F.broadcast(best)).select((F.col("event_id") * 16 + 8).alias("oid"), F.when(F.col("best") > 0, F.greatest(F.lit(0.0), F.col("value") / F.col("best"))).otherwise(1.0).alias("rank"))


def rank_batches(events: DataFrame, engine: Engine, find: DataFrame, sink: Callable[[DataFrame, int], None], kind: str = "error", how: str = "additive", k_top: int = 10, checkpoint: str | None = None) -> StreamingQuery:
    """A query that ranks the Find objects by proximity to each micro-batch's Near objects and hands the ranking to `sink` with the batch's number."""

    def each(batch: DataFrame, number: int) -> None:
        near = scores.object_set(near_now(batch, kind), "rank")
        near = cut(near)
        if near.limit(1).count():
            found = scores.score(scores.bonds(engine.distances(find, near), find, near), how)
            sink(scores.rank_results(found, k_top, objects=engine.objects), number)

    writer = events.writeStream.foreachBatch(each).outputMode("append")
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()


def insert_edges(index: DistIndex, base: DataFrame, new: DataFrame) -> tuple[DistIndex, DataFrame]:
    """An index and its edges with new or shorter edges (u, v, w, both directions) added; distances only ever get shorter.

    Only paths through a new edge can be new: neighbourhoods of its ends, stopping at hubs, are joined over it. Several new edges may lie on one path, so the step repeats with
    what it has found until nothing changes; distances between hubs are closed again. Removing or lengthening edges needs a rebuild.
    """
    from hubspan.operators.hubs import hub_matrix
    from hubspan.operators.index import joined, tag_hubs, zapped

    fresh = new.where(F.col("w") <= index.k)
    edges = cut(base.select("u", "v", "w").unionByName(new.select("u", "v", "w")).groupBy("u", "v").agg(F.min("w").alias("w")))
    hubs = index.hubs
    old = tag_hubs(index.dist.select("u", "v", "w"), hubs)
    added = tag_hubs(fresh.select("u", "v", "w"), hubs)
    if hubs is not None:
        added = added.where(~F.col("hu") | F.col("hv"))
    now = cut(zapped(old, added))
    while now.where("changed").limit(1).count():
        now = cut(zapped(now, joined(now, index.k, 0.0, 1, "cap", "auto", True, hubs is not None)))
    between = hub_matrix(now.where("hu and hv").select("u", "v", "w"), hubs, index.k) if hubs is not None else None
    return DistIndex(now.select("u", "v", "w"), hubs, between, index.k, index.stats), edges


def edge_batches(stream: DataFrame, state: dict, checkpoint: str | None = None) -> StreamingQuery:
    """Keeps state["index"] and state["edges"] up to date with a stream of new edges (u, v, w)."""

    def each(batch: DataFrame, number: int) -> None:
        both = cut(batch.select("u", "v", "w").unionByName(batch.select(F.col("v").alias("u"), F.col("u").alias("v"), "w")).where("u <> v and w >= 1"))
        if both.limit(1).count():
            state["index"], state["edges"] = insert_edges(state["index"], state["edges"], both)

    writer = stream.writeStream.foreachBatch(each).outputMode("append")
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()


def rebuilt(edges: DataFrame, index: DistIndex) -> DistIndex:
    """From scratch with the same cap and hubs, for comparison and for removals."""
    return build_distance_index(edges, index.k, index.hubs)
