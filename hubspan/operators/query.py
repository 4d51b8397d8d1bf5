"""Distances from an index with hubs, for pairs and for whole sets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hubspan.operators.index import DistIndex, fits, kind_of
from hubspan.scratch import cut

#: Pairs that the pair-by-pair plan makes at most.
MOST_PAIRS = 50_000_000


def _sent(df: DataFrame) -> DataFrame:
    """The table, broadcast if a count shows that it is small."""
    return F.broadcast(df) if fits(df) else df


def _zero(ids: DataFrame) -> DataFrame:
    return ids.select(F.col("oid").alias("u"), F.col("oid").alias("v"), F.lit(0.0).alias("w"))


def legs(index: DistIndex, ids: DataFrame) -> DataFrame:
    """(x, h, w): from each object to the hubs that border its neighbourhood; a hub is its own, at 0."""
    near = index.beginning(ids).where("hv").select("u", "v", "w")
    own = _zero(ids.select("oid").join(index.hubs.select("oid"), "oid", "left_semi"))
    return near.unionByName(own).groupBy("u", "v").agg(F.min("w").alias("w")).select(F.col("u").alias("x"), F.col("v").alias("h"), "w")


def neighbours_of(index: DistIndex, ids: DataFrame) -> DataFrame:
    """The stored neighbourhoods of a set of objects."""
    return index.beginning(ids).select("u", "v", "w")


def set_distances(index: DistIndex, find: DataFrame, near: DataFrame, plan: str = "auto") -> DataFrame:
    """(f, n, d) for all pairs of the two sets (oid) within k.

    A distance is the least of: 0 for an object of both sets, the stored row, and a way over hubs: leg, distance between hubs, leg. plan:

    "factorised" ("auto"): the Near side goes through the hubs first, which gives each hub one distance to a Near object; a Near object counts as a way of length 0 to itself, so the
    Find side's stored rows are read once and joined once, for direct rows and legs alike. What is small, by a count, is broadcast.
    "clustered": the same, but all stored rows of the Find objects' kinds are read without asking for each object, for Find sets that are most of a cluster.
    "pairs" probes each pair by itself, up to MOST_PAIRS; "buffered" holds the smaller side's legs in memory, and "shuffle" neither side's.
    """
    f, n = find.select("oid").distinct(), near.select("oid").distinct()
    if plan == "pairs":
        if f.count() * n.count() > MOST_PAIRS:
            raise ValueError("too many pairs to probe one by one; use another plan")
        pairs = f.select(F.col("oid").alias("u")).crossJoin(n.select(F.col("oid").alias("v")))
        return pair_distances(index, pairs).where("d < double('inf')").select(F.col("u").alias("f"), F.col("v").alias("n"), "d")
    if plan in ("auto", "factorised", "clustered"):
        return _factorised(index, f, n, plan == "clustered")
    n_ids, f_ids = n.select(F.col("oid").alias("_n")), f.select(F.col("oid").alias("_f"))
    if plan == "shuffle":
        n_ids, f_ids = n_ids.hint("merge"), f_ids.hint("merge")
    direct = index.dist.join(n_ids, F.col("v") == F.col("_n"), "left_semi").join(f_ids, F.col("u") == F.col("_f"), "left_semi").select(F.col("u").alias("f"), F.col("v").alias("n"), F.col("w").alias("d"))
    same = f.join(n, "oid", "left_semi").select(F.col("oid").alias("f"), F.col("oid").alias("n"), F.lit(0.0).alias("d"))
    found = direct.unionByName(same)
    if index.hubs is not None:
        f_legs = legs(index, f).select(F.col("x").alias("f"), F.col("h").alias("fh"), F.col("w").alias("fw"))
        n_legs = legs(index, n).select(F.col("x").alias("n"), F.col("h").alias("nh"), F.col("w").alias("nw"))
        between = index.between(f_legs.select(F.col("fh").alias("oid")), n_legs.select(F.col("nh").alias("oid"))).select(F.col("h").alias("bh"), F.col("g").alias("bg"), F.col("w").alias("bw"))
        if plan == "buffered":
            n_legs = cut(n_legs)
            if fits(n_legs):
                n_legs = F.broadcast(n_legs)
            else:
                f_legs = _sent(cut(f_legs))
        else:
            between, n_legs = between.hint("merge"), n_legs.hint("merge")
        first = f_legs.join(between, F.col("fh") == F.col("bh")).where(F.col("fw") + F.col("bw") <= index.k)
        via = first.join(n_legs, F.col("bg") == F.col("nh")).where(F.col("fw") + F.col("bw") + F.col("nw") <= index.k).select("f", "n", (F.col("fw") + F.col("bw") + F.col("nw")).alias("d"))
        found = found.unionByName(via)
    return found.groupBy("f", "n").agg(F.min("d").alias("d")).where(F.col("d") <= index.k)


def _factorised(index: DistIndex, f: DataFrame, n: DataFrame, clustered: bool) -> DataFrame:
    ways = n.select(F.col("oid").alias("h"), F.col("oid").alias("n"), F.lit(0.0).alias("tw"))
    if index.hubs is not None:
        n_legs = legs(index, n)
        entered = index.beginning(f).where("hv").select(F.col("v").alias("oid")).unionByName(f.join(index.hubs.select("oid"), "oid", "left_semi"))
        between = index.between(entered, n_legs.select(F.col("h").alias("oid"))).select(F.col("h").alias("bh"), F.col("g").alias("bg"), F.col("w").alias("bw"))
        through = n_legs.join(between, F.col("h") == F.col("bg")).where(F.col("w") + F.col("bw") <= index.k).select(F.col("bh").alias("h"), F.col("x").alias("n"), (F.col("w") + F.col("bw")).alias("tw"))
        ways = ways.unionByName(through)
    ways = _sent(cut(ways.groupBy("h", "n").agg(F.min("tw").alias("tw"))))
    if clustered:
        kinds = [r["kind"] for r in f.select(kind_of("oid")).distinct().collect()]
        rows = index.tagged().where(F.col("kind").isin(kinds))
    else:
        rows = index.beginning(f)
    rows = rows.select("u", "v", "w").unionByName(_zero(f))
    met = rows.join(ways, F.col("v") == F.col("h")).where(F.col("w") + F.col("tw") <= index.k)
    least = met.groupBy(F.col("u").alias("f"), "n").agg(F.min(F.col("w") + F.col("tw")).alias("d"))
    return least.join(f.select(F.col("oid").alias("f")), "f", "left_semi") if clustered else least


def routes(index: DistIndex, pairs: DataFrame) -> DataFrame:
    """(u, v, d, way, entry, leaving): every way to each distinct pair: "same", "direct", or by "hubs" with the hub entered and the hub left."""
    asked = pairs.select("u", "v").distinct()
    none = F.lit(None).cast("long")
    same = asked.where("u = v").select("u", "v", F.lit(0.0).alias("d"), F.lit("same").alias("way"), none.alias("entry"), none.alias("leaving"))
    stored = index.dist.select(F.col("u").alias("_u"), F.col("v").alias("_v"), "w")
    direct = asked.join(stored, (F.col("u") == F.col("_u")) & (F.col("v") == F.col("_v"))).select("u", "v", F.col("w").alias("d"), F.lit("direct").alias("way"), none.alias("entry"), none.alias("leaving"))
    out = same.unionByName(direct)
    if index.hubs is not None:
        left = legs(index, asked.select(F.col("u").alias("oid")).distinct()).select(F.col("x").alias("_u"), F.col("h").alias("entry"), F.col("w").alias("w1"))
        right = legs(index, asked.select(F.col("v").alias("oid")).distinct()).select(F.col("x").alias("_v"), F.col("h").alias("leaving"), F.col("w").alias("w2"))
        between = index.between(left.select(F.col("entry").alias("oid")), right.select(F.col("leaving").alias("oid"))).select("h", "g", F.col("w").alias("wb"))
        # Both legs first: a hub may have very many others in reach, of which a pair needs those that its second object has legs to.
        via = asked.where("u <> v").join(left, F.col("u") == F.col("_u")).join(right, F.col("v") == F.col("_v")).where(F.col("w1") + F.col("w2") <= index.k)
        via = via.join(between, (F.col("entry") == F.col("h")) & (F.col("leaving") == F.col("g"))).where(F.col("w1") + F.col("wb") + F.col("w2") <= index.k)
        out = out.unionByName(via.select("u", "v", (F.col("w1") + F.col("wb") + F.col("w2")).alias("d"), F.lit("hubs").alias("way"), "entry", "leaving"))
    return out


def pair_distances(index: DistIndex, pairs: DataFrame) -> DataFrame:
    """(u, v, d) for pairs (u, v), infinite beyond k; all cases, whichever of the two are hubs, by one formula."""
    best = routes(index, pairs).groupBy(F.col("u").alias("_u"), F.col("v").alias("_v")).agg(F.min("d").alias("d"))
    found = pairs.select("u", "v").join(best, (F.col("u") == F.col("_u")) & (F.col("v") == F.col("_v")), "left")
    return found.select("u", "v", F.coalesce("d", F.lit(float("inf"))).alias("d"))


def pair_distance(index: DistIndex, u: int, v: int) -> float:
    """One pair's distance."""
    return pair_distances(index, index.dist.sparkSession.createDataFrame([(u, v)], "u long, v long")).first()["d"]


def explain_pair(index: DistIndex, u: int, v: int) -> dict | None:
    """Which way gives a pair's distance; None beyond k."""
    pairs = index.dist.sparkSession.createDataFrame([(u, v)], "u long, v long")
    row = routes(index, pairs).agg(F.min_by(F.struct("d", "way", "entry", "leaving"), F.struct("d", "way", "entry", "leaving")).alias("r")).first()
    return row["r"].asDict() if row["r"] is not None else None


def case_of(index: DistIndex | DataFrame, pairs: DataFrame) -> DataFrame:
    """(u, v, case, probes) by an index or its hubs (oid) alone: both, left, right or neither of a pair are hubs, and how many stored neighbourhoods that needs."""
    hubs = index if isinstance(index, DataFrame) else index.hubs
    h = hubs.select(F.col("oid").alias("_hu")), hubs.select(F.col("oid").alias("_hv"))
    tagged = pairs.join(h[0], F.col("u") == F.col("_hu"), "left").join(h[1], F.col("v") == F.col("_hv"), "left")
    a, b = F.col("_hu").isNotNull(), F.col("_hv").isNotNull()
    return tagged.select("u", "v", F.when(a & b, "both").when(a, "left").when(b, "right").otherwise("neither").alias("case"), (F.lit(2) - a.cast("int") - b.cast("int")).alias("probes"))


def expand_neighbourhoods(index: DistIndex, objects: DataFrame | None = None) -> DataFrame:
    """(u, v, w): full neighbourhoods up to k of the objects (all, if none are named), as the plain index would store them."""
    dist = index.dist.select("u", "v")
    vertices = dist.select(F.col("u").alias("oid")).unionByName(dist.select(F.col("v").alias("oid"))).distinct()
    wanted = objects.select("oid") if objects is not None else vertices
    return set_distances(index, wanted, vertices).where("f <> n").select(F.col("f").alias("u"), F.col("n").alias("v"), F.col("d").alias("w"))
