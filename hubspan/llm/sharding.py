"""Shards that keep equal texts together: balanced label propagation. DataFrame functions only."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hubspan.scratch import cut

SHARDS = 16
ROUNDS = 12
#: Rows that one window numbers: about CHUNK, or fewer as long as that makes no more than LEAST_CHUNKS windows.
CHUNK, LEAST_CHUNKS = 10_000, 1_000


def _chunks(total):
    """Into how many windows so many rows go; for a column of totals."""
    return F.greatest(F.floor(total / CHUNK), F.least(F.floor(total / 100), F.lit(LEAST_CHUNKS))) + 1


def _literal(spark, rows: list[dict], shape: str) -> DataFrame:
    return spark.range(1).select(F.inline(F.from_json(F.lit(json.dumps(rows)), f"array<struct<{shape}>>")))


def _upto(df: DataFrame, group: list[str], bucket, n: str) -> DataFrame:
    """`before`: the sum of n over the rows of the same group that come earlier in a fixed order, from sums by bucket first, so that no window holds a whole group."""
    df = df.withColumn("_bucket", bucket)
    sums = df.groupBy(*group, "_bucket").agg(F.sum(n).alias("_sum"))
    offsets = sums.select(*[F.col(g).alias(f"_{g}") for g in group], F.col("_bucket").alias("_b"), (F.sum("_sum").over(Window.partitionBy(*group).orderBy("_bucket")) - F.col("_sum")).alias("_start"))
    on = [F.col(g).eqNullSafe(F.col(f"_{g}")) for g in group] + [F.col("_bucket") == F.col("_b")]
    cond = on[0]
    for c in on[1:]:
        cond = cond & c
    inside = Window.partitionBy(*group, "_bucket").orderBy("_order").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return df.withColumn("_within", F.sum(n).over(inside) - F.col(n)).join(offsets, cond).withColumn("before", F.col("_start") + F.col("_within")).drop("_bucket", "_b", "_start", "_within", *[f"_{g}" for g in group])


def propagate(groups: DataFrame, caps: list[int], rounds: int = ROUNDS) -> DataFrame:
    """(g, shard, n): how many rows of each linked group a shard holds in the end.

    `groups` has (g, n), n at least 2. Rows begin dealt evenly. In each round a group's label is the shard, among those with room, that holds most of it; its rows elsewhere
    that have fewer neighbours around them want to move there, or else to the shard that holds most of it though it is full, in exchange for others. As many move as leave every shard, with its own leaving rows gone, within its room. No shard ever exceeds its quota (`caps`); a round that moves nothing ends it. Only counts by group and shard are kept: a group of any size is at most one row a shard.
    """
    spark, shards = groups.sparkSession, len(caps)
    total = groups.agg(F.count(F.lit(1)).alias("k"), F.coalesce(F.sum("n"), F.lit(0)).alias("rows")).first()
    first = _upto(groups.withColumn("one", F.lit(0)).withColumn("_order", F.xxhash64(F.lit(1), "g")), ["one"], F.pmod(F.xxhash64("g"), _chunks(F.lit(total["k"]))), "n")
    # Row i of all linked rows begins in shard i mod `shards`.
    begun = first.select("g", "n", "before", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"))
    share = F.floor((F.col("before") + F.col("n") + F.lit(shards - 1) - F.col("shard")) / shards) - F.floor((F.col("before") + F.lit(shards - 1) - F.col("shard")) / shards)
    now = cut(begun.select("g", "shard", share.cast("long").alias("n")).where("n > 0"))
    by_group = Window.partitionBy("g")
    for turn in range(rounds):
        held = {r["shard"]: r["n"] for r in now.groupBy("shard").agg(F.sum("n").alias("n")).collect()}
        room = [c - held.get(s, 0) for s, c in enumerate(caps)]
        fits = F.element_at(F.array(*[F.lit(r > 0 or max(room) <= 0) for r in room]), F.col("shard") + 1)
        rank = F.struct("n", F.xxhash64(F.lit(turn), "g", "shard").alias("tie"), "shard")
        labelled = now.withColumn("open", F.max(F.when(fits, rank)).over(by_group)).withColumn("any", F.max(rank).over(by_group))
        mine = F.struct("n", F.xxhash64(F.lit(turn), "g", "shard").alias("tie"))

        def wanted(label: str):
            best = F.col(label)
            return F.when(F.struct(best["n"].alias("n"), best["tie"].alias("tie")) > mine, best["shard"])

        asked = cut(labelled.select("g", "shard", "n", F.coalesce(wanted("open"), wanted("any")).alias("to")))
        flows = dict(sorted(((r["shard"], r["to"]), r["n"]) for r in asked.where("to is not null").groupBy("shard", "to").agg(F.sum("n").alias("n")).collect()))
        if not flows:
            break
        quota = _quotas(flows, room)
        if not any(quota.values()):
            break
        rates = _literal(spark, [{"qs": p, "qt": q, "quota": n} for (p, q), n in quota.items()], "qs int, qt int, quota long")
        movers = asked.where("to is not null").join(F.broadcast(rates), (F.col("shard") == F.col("qs")) & (F.col("to") == F.col("qt"))).drop("qs", "qt")
        movers = movers.withColumn("_order", F.xxhash64(F.lit(turn), "g"))
        # Small parts first: a group that no shard can hold does not keep the others from settling.
        part = F.floor(F.log2("n")).cast("long") * (1 << 40) + F.pmod(F.xxhash64("g"), _chunks(F.lit(total["k"])))
        movers = _upto(movers, ["shard", "to"], part, "n")
        gone = F.greatest(F.lit(0), F.least(F.col("n"), F.col("quota") - F.col("before")))
        movers = movers.withColumn("gone", gone)
        moved = movers.select("g", F.col("to").alias("shard"), F.col("gone").alias("n")).unionByName(movers.select("g", "shard", (F.col("n") - F.col("gone")).alias("n"))).unionByName(asked.where("to is null").select("g", "shard", "n"))
        now = cut(moved.where("n > 0").groupBy("g", "shard").agg(F.sum("n").alias("n")))
    return now


def _quotas(flows: dict, room: list[int]) -> dict:
    """How many rows may move from shard to shard: as many as are asked for, less what would leave a shard with more than its room after its own rows have gone. What is cut from a
    shard's arrivals keeps rows in the shards they come from, so this repeats until it holds for all."""
    out = dict(flows)
    while True:
        net = [0] * len(room)
        for (p, q), n in out.items():
            net[q] += n
            net[p] -= n
        full = [s for s, n in enumerate(net) if n > max(room[s], 0)]
        if not full:
            return out
        for s in full:
            excess, into = net[s] - max(room[s], 0), [k for k in out if k[1] == s and out[k]]
            total = sum(out[k] for k in into)
            for k in sorted(into, key=lambda k: -out[k]):
                less = min(excess, -(-out[k] * (net[s] - max(room[s], 0)) // total))
                out[k] -= less
                excess -= less


def shard(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """(id, size, text_crc32, shard, slot): every row in one of `shards` shards, counts at most one apart, equal texts together as far as that allows.

    Rows of equal texts are linked; see :func:`propagate`. Rows without a link fill up what is left. Slots are gapless from 0 in each shard. Size is the text's UTF-8 bytes (null:
    none) plus 1. Null texts equal the empty text; null ids and repeated rows are rows of their own; an empty table gives no rows; other columns are not read.
    """
    spark = docs.sparkSession
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = cut(docs.select(F.col(id_col).alias("id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), F.xxhash64(text, F.octet_length(text)).alias("g")))
    counts = cut(rows.groupBy("g").agg(F.count(F.lit(1)).alias("n")))
    n_all = counts.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    caps = [n_all // shards + (s < n_all % shards) for s in range(shards)]
    linked = counts.where("n > 1")
    dealt = propagate(linked, caps, rounds)
    held = {r["shard"]: r["n"] for r in dealt.groupBy("shard").agg(F.sum("n").alias("n")).collect()}
    free = [c - held.get(s, 0) for s, c in enumerate(caps)]

    # Stored, so that nothing but exchanges lies below the join and a group with very many rows can be split there.
    plans = cut(dealt.groupBy("g").agg(F.array_sort(F.collect_list(F.struct("shard", "n"))).alias("parts"), F.sum("n").alias("total")))
    rest = F.array(*[F.struct(F.lit(s).alias("shard"), F.lit(n).cast("long").alias("n")) for s, n in enumerate(free)])
    row = rows.join(plans.withColumnRenamed("g", "pg"), F.col("g") == F.col("pg"), "left")
    row = row.withColumn("total", F.coalesce("total", F.lit(sum(free)).cast("long"))).withColumn("one", F.lit(1).cast("long")).withColumn("_order", F.struct(F.xxhash64(F.lit(2), "id", "g"), "id", "g"))
    numbered = _upto(row, ["pg"], F.pmod(F.xxhash64(F.lit(3), "id", "g"), _chunks(F.col("total"))), "one").withColumn("parts", F.coalesce("parts", rest))
    ends = F.transform("parts", lambda p, i: F.struct(F.aggregate(F.slice("parts", 1, i + 1), F.lit(0).cast("long"), lambda a, x: a + x["n"]).alias("upto"), p["shard"].alias("shard")))
    found = F.element_at(F.filter(ends, lambda e: e["upto"] > F.col("before")), 1)["shard"]
    placed = cut(numbered.select("id", "size", "text_crc32", "g", found.alias("shard"), "one", "_order"))
    slots = _upto(placed, ["shard"], F.pmod(F.xxhash64(F.lit(4), "id", "g"), _chunks(F.lit(n_all // shards))), "one")
    return slots.select("id", "size", "text_crc32", "shard", F.col("before").alias("slot"))


def cut_links(docs: DataFrame, placed: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row: pairs of equal texts, and how many of them lie in different shards (ids taken as unique)."""
    each = docs.select(F.col(id_col).alias("id"), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("g")).join(placed.select("id", "shard"), "id").groupBy("g", "shard").agg(F.count(F.lit(1)).alias("n"))
    pairs = each.groupBy("g").agg(F.sum("n").alias("t"), F.sum(F.col("n") * (F.col("n") - 1) / 2).alias("inside"))
    return pairs.agg(F.sum(F.col("t") * (F.col("t") - 1) / 2).alias("links"), F.sum(F.col("t") * (F.col("t") - 1) / 2 - F.col("inside")).alias("cut"))


def op8_sharding(spark, sf_dir: str) -> DataFrame:
    placed = shard(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return placed.select(F.col("id").alias("doc_id"), "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def into_shards(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage, the last: the rows with their shard and slot; columns of these two names are replaced, others may have any names. `docs` is a stored table, so that row
    numbers hold."""
    kept = [c for c in docs.columns if c not in ("shard", "slot")]
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in kept]).alias("doc"), "text", F.monotonically_increasing_id().alias("row"))
    placed = shard(rows, id_col="row").select("id", "shard", "slot")
    return rows.join(placed, F.col("row") == F.col("id")).select("doc.*", "shard", "slot")
