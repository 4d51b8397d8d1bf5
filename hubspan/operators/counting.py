"""Pairs counted and scored without being made: vertices that are alike stand for each other.

Twins, which hang by one edge of the same weight on the same vertex, are folded into one. In an index over what is left, with a few hubs, vertices with the same ways to the same hubs are
a class: all distances over hubs are those of the classes, and what is nearer than that is among the index's own rows.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hubspan.functions import scores
from hubspan.operators.hubs import LOCAL_HUBS, _by_budget, degrees
from hubspan.operators.index import DistIndex, build_distance_index, fits, kind_of
from hubspan.scratch import clear, cut, mark, release, stored

#: Tuples that joining what is left by the hubs may make, for each edge.
TUPLES = 8
#: Members of a class in one list, pairs that a task makes of lists, and the most tasks.
BLOCK, TASK_PAIRS, MOST_TASKS = 8192, 50_000_000, 20_000


@dataclass
class Folded:
    """A graph whose twins are one vertex each: `edges` (u, v, w) among representatives; `leaves` (oid, rep, w, n) has the folded vertices, the weight of their edge, and how many twins there are."""

    edges: DataFrame
    leaves: DataFrame
    #: The distances that are asked for.
    k: float
    index: DistIndex | None = None
    _classes: tuple[DataFrame, DataFrame] | None = None
    _apart: DataFrame | None = None

    def reps(self, ids: DataFrame) -> DataFrame:
        """The columns of ids (oid, ...) with rep, and tw, the weight of a leaf's edge (null for others)."""
        of = self.leaves.select(F.col("oid").alias("_leaf"), F.col("rep").alias("_rep"), F.col("w").alias("tw"))
        return ids.join(of, F.col("oid") == F.col("_leaf"), "left").select(*ids.columns, F.coalesce("_rep", "oid").alias("rep"), "tw")

    @property
    def classes(self) -> tuple[DataFrame, DataFrame]:
        if self._classes is None:
            self._classes = classes(self.index)
        return self._classes

    @property
    def apart(self) -> DataFrame:
        if self._apart is None:
            self._apart = class_distances(self.index, self.classes[1])
        return self._apart


def few_hubs(edges: DataFrame) -> DataFrame:
    """(oid): as many of the highest degrees as needed for the rest to join to at most TUPLES times the edges, LOCAL_HUBS at most."""
    deg = cut(degrees(edges))
    total = deg.agg(F.coalesce(F.sum("degree"), F.lit(0))).first()[0]
    found = _by_budget(deg, TUPLES * total).join(deg, "oid").orderBy(F.desc("degree"), F.asc("oid")).limit(LOCAL_HUBS)
    return cut(found.select("oid"))


def fold(edges: DataFrame, k: float) -> Folded:
    """Twins of the same kind are folded into the one with the least id; edges beyond k are left out."""
    e = edges.where(F.col("w") <= k)
    ends = e.groupBy(F.col("u").alias("oid")).agg(F.count(F.lit(1)).alias("degree"), F.min("v").alias("at"), F.min("w").alias("w"))
    # The counts and the join read one shuffle, by what twins have in common.
    leaves = ends.where("degree = 1").select("oid", "at", "w", kind_of("oid")).repartition("at", "w", "kind")
    twins = leaves.groupBy("at", "w", "kind").agg(F.min("oid").alias("rep"), F.count(F.lit(1)).alias("n"))
    kept = stored(leaves.join(twins, ["at", "w", "kind"]).select("oid", "rep", "at", "w", "n"), "leaves")
    release(kept.sparkSession)
    one = kept.where("oid = rep").select("rep", "at", "w")
    hung = one.select(F.least("rep", "at").alias("u"), F.greatest("rep", "at").alias("v"), "w").distinct()
    ids = kept.select(F.col("oid").alias("_o"))
    # Each edge is looked at in one direction, and turned round at the end.
    inner = e.where("u < v").join(ids, F.col("v") == F.col("_o"), "left_anti").join(ids, F.col("u") == F.col("_o"), "left_anti").select("u", "v", "w")
    both = F.explode(F.array(F.struct("u", "v", "w"), F.struct(F.col("v").alias("u"), F.col("u").alias("v"), "w")))
    edges = stored(inner.unionByName(hung).select(both.alias("e")).select("e.*"), "folded")
    release(edges.sparkSession)
    return Folded(edges, kept.select("oid", "rep", "w", "n"), k)


def folded_index(edges: DataFrame, k: float, build: Callable[..., DistIndex] = build_distance_index, **how) -> Folded:
    """A folded graph with an index over it, made by build(edges, k, hubs)."""
    found = fold(edges, k)
    found.index = build(found.edges, k, few_hubs(found.edges), **how)
    return found


def classes(index: DistIndex) -> tuple[DataFrame, DataFrame]:
    """(oid, c) and (c, h, w): the class of each vertex with a way to a hub, named by its least member, and the ways of each class. A hub is a class of its own."""
    own = index.hubs.select(F.col("oid").alias("u"), F.col("oid").alias("v"), F.lit(0.0).alias("w"))
    legs = index.tagged().where("hv").select("u", "v", "w").join(F.broadcast(index.hubs.select(F.col("oid").alias("_h"))), F.col("u") == F.col("_h"), "left_anti").unionByName(own)
    ways = cut(legs.groupBy("u").agg(F.array_sort(F.collect_list(F.struct(F.col("v").alias("h"), "w"))).alias("ways")))
    named = cut(ways.groupBy("ways").agg(F.min("u").alias("c")))
    members = ways.join(F.broadcast(named) if fits(named) else named, "ways").select(F.col("u").alias("oid"), "c")
    return cut(members), named.select("c", F.explode("ways").alias("x")).select("c", "x.h", "x.w")


def class_distances(index: DistIndex, ways: DataFrame) -> DataFrame:
    """(a, b, d): the distances over hubs up to k between classes, those within a class included."""
    between = index.hubs_dist.select(F.col("h").alias("bh"), F.col("g").alias("bg"), F.col("w").alias("bw"))
    first = ways.join(between, F.col("h") == F.col("bh")).groupBy(F.col("c").alias("a"), F.col("bg").alias("g")).agg(F.min(F.col("w") + F.col("bw")).alias("tw")).where(F.col("tw") <= index.k)
    both = first.join(ways, F.col("g") == F.col("h")).where(F.col("tw") + F.col("w") <= index.k)
    return cut(both.groupBy("a", F.col("c").alias("b")).agg(F.min(F.col("tw") + F.col("w")).alias("d")))


def direct_rows(f: Folded) -> DataFrame:
    """(u, v, w, d): the index's rows between vertices that are no hubs and nearer than their classes are; d is the classes' distance, null beyond k."""
    members = f.classes[0]
    hubs = F.broadcast(f.index.hubs.select(F.col("oid").alias("_h")))
    rows = f.index.tagged().where("not hv").select("u", "v", "w").join(hubs, F.col("u") == F.col("_h"), "left_anti")
    a, b = members.select(F.col("oid").alias("_u"), F.col("c").alias("_a")), members.select(F.col("oid").alias("_v"), F.col("c").alias("_b"))
    tagged = rows.join(a, F.col("u") == F.col("_u"), "left").join(b, F.col("v") == F.col("_v"), "left")
    apart = f.apart.select("a", "b", "d")
    met = tagged.join(F.broadcast(apart) if fits(apart) else apart, (F.col("_a") == F.col("a")) & (F.col("_b") == F.col("b")), "left")
    return met.where(F.col("d").isNull() | (F.col("w") < F.col("d"))).select("u", "v", "w", "d")


def pair_histogram(f: Folded, among: DataFrame | None = None) -> DataFrame:
    """(kind_u, kind_v, w, n): how many pairs of different vertices of the graph, or of those in `among` (oid), lie at each distance up to k, by kind.

    Classes meet with the product of their sizes. A representative's pairs with itself are taken out and its twins' put in at twice the weight of their edge, and the pairs of the index's
    own rows move from the classes' distance to their own.
    """
    vertices = f.edges.select(F.col("u").alias("oid")).distinct()
    if among is None:
        weights = vertices.join(f.leaves.where("oid = rep").select("oid", "n", F.col("w").alias("tw")), "oid", "left").select("oid", F.coalesce("n", F.lit(1)).alias("n"), "tw")
    else:
        weights = f.reps(among.select("oid").distinct()).groupBy(F.col("rep").alias("oid")).agg(F.count(F.lit(1)).alias("n"), F.min("tw").alias("tw")).join(vertices, "oid", "left_semi")
    weights = cut(weights.select("oid", "n", "tw", F.pmod("oid", F.lit(16)).alias("kind")))
    members = f.classes[0].join(weights, "oid")
    sizes = cut(members.groupBy("c", "kind").agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("own")))
    a, b = sizes.select(F.col("c").alias("a"), F.col("kind").alias("kind_u"), F.col("n").alias("na"), "own"), sizes.select(F.col("c").alias("b"), F.col("kind").alias("kind_v"), F.col("n").alias("nb"))
    out = lambda n, u="kind_u", v="kind_v", w="d": [F.col(u).alias("kind_u"), F.col(v).alias("kind_v"), F.col(w).alias("w"), n.alias("n")]
    met = f.apart.join(a, "a").join(b, "b").select(*out(F.col("na") * F.col("nb")))
    same = f.apart.where("a = b").join(a, "a").select(*out(-F.col("own"), v="kind_u"))
    twins = weights.where((F.col("n") > 1) & (2 * F.col("tw") <= f.k)).withColumn("d", 2 * F.col("tw")).select(*out(F.col("n") * (F.col("n") - 1), "kind", "kind"))
    left, right = (weights.select(F.col("oid").alias(x), F.col("n").alias(f"n{x}"), F.col("kind").alias(f"k{x}")) for x in "uv")
    rows = direct_rows(f).join(left, "u").join(right, "v").withColumn("n", F.col("nu") * F.col("nv"))
    moved = F.array(F.struct("w", "n"), F.struct(F.col("d").alias("w"), (-F.col("n")).alias("n")))
    near = rows.select(F.col("ku").alias("kind_u"), F.col("kv").alias("kind_v"), F.explode(moved).alias("x")).select("kind_u", "kind_v", "x.w", "x.n").where("w is not null")
    every = met.unionByName(same).unionByName(twins).unionByName(near)
    return every.groupBy("kind_u", "kind_v", "w").agg(F.sum("n").alias("n")).where("n <> 0")


def pairs_among(edges: DataFrame, ids: DataFrame, k: float) -> int:
    """How many pairs of different vertices of a set (oid) lie within k of each other."""
    return int(pair_histogram(folded_index(edges, k), ids).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])


def histogram(f: Folded) -> DataFrame:
    """(w, n) over all kinds."""
    return pair_histogram(f).groupBy("w").agg(F.sum("n").alias("n"))


def scored(f: Folded, find: DataFrame, near: DataFrame, how: str | Callable = "additive", t: float = 2.0) -> DataFrame:
    """(f, score) of the objects of a set (oid, rank) near those of another, those that reach none left out.

    Objects of one class and rank have the same score, which is made once, unless one is itself near, a twin of a Near object, or has one among its own rows: these have their own.
    The named scores of both are made from how many Near objects of a rank lie at each distance (see :func:`_near_counts`); a function gets each pair's bond.
    """
    of = f.classes[0].select(F.col("oid").alias("_rep"), "c")
    tag = lambda ids: (x := f.reps(ids.select("oid", "rank"))).join(of, F.col("rep") == F.col("_rep"), "left").select(*x.columns, "c")
    fs, ns = cut(tag(find)), cut(tag(near).select(F.col("oid").alias("n"), F.col("rep").alias("nrep"), F.col("c").alias("nc"), F.col("rank").alias("rn")))
    direct = direct_rows(f).join(fs.select(F.col("rep").alias("u")).distinct(), "u", "left_semi").join(ns.select(F.col("nrep").alias("v")).distinct(), "v", "left_semi")
    direct = cut(direct.select(F.col("u").alias("_u"), F.col("v").alias("_v"), "w", F.col("d").alias("was")))
    single = cut(direct.select(F.col("_u").alias("rep")).unionByName(ns.select(F.col("nrep").alias("rep"))).distinct())
    alone, rest = fs.join(single, "rep", "left_semi"), fs.join(single, "rep", "left_anti").where("c is not null")
    heads = cut(rest.groupBy("c", "rank").agg(F.min("oid").alias("head")))
    if isinstance(how, str):
        made = cut(_near_counts(f, heads, alone, ns, direct).groupBy("f").agg(scores.COUNTED[how](scores.bond("rank", "rn", "d", t), F.col("n")).alias("score")))
    else:
        apart = f.apart.select(F.col("a").alias("c"), F.col("b").alias("nc"), "d")
        by_class = heads.select(F.col("head").alias("f"), "c").join(apart, "c").join(ns, "nc").select("f", "n", "d")
        over = alone.join(apart, "c").join(ns, "nc").where("rep <> nrep").select(F.col("oid").alias("f"), "n", "d")
        own = alone.join(direct, F.col("rep") == F.col("_u")).join(ns, F.col("_v") == F.col("nrep")).select(F.col("oid").alias("f"), "n", F.col("w").alias("d"))
        same = alone.join(ns, F.col("rep") == F.col("nrep")).select(F.col("oid").alias("f"), "n", F.when(F.col("oid") == F.col("n"), 0.0).otherwise(2 * F.col("tw")).alias("d")).where(F.col("d") <= f.k)
        pairs = by_class.unionByName(over.unionByName(own).unionByName(same).groupBy("f", "n").agg(F.min("d").alias("d")))
        made = cut(scores.score(scores.bonds(pairs, find, near, t), how))
    shared = heads.join(made, F.col("head") == F.col("f")).select("c", "rank", "score")
    return rest.join(shared, ["c", "rank"]).select(F.col("oid").alias("f"), "score").unionByName(made.join(alone.select(F.col("oid").alias("f")), "f", "left_semi").select("f", "score"))


def _near_counts(f: Folded, heads: DataFrame, alone: DataFrame, ns: DataFrame, direct: DataFrame) -> DataFrame:
    """(f, rank, rn, d, n): how many Near objects of rank rn lie at each distance from the heads of classes and from each object that stands alone, without their pairs.

    All members of a class begin with its counts. Near objects in an object's own rows move from the classes' distance to the rows', its twins to twice the weight of their edge, and
    the object itself, if it is near, to 0.
    """
    sized = cut(ns.groupBy("nrep", "nc", "rn").agg(F.count(F.lit(1)).alias("n")))
    of_class = sized.groupBy("nc", "rn").agg(F.sum("n").alias("n"))
    by_class = cut(f.apart.select(F.col("a").alias("c"), F.col("b").alias("nc"), "d").join(of_class, "nc").groupBy("c", "rn", "d").agg(F.sum("n").alias("n")))
    inside = f.apart.where("a = b").select(F.col("a").alias("c"), F.col("d").alias("was"))
    moved = lambda w, was, n=F.col("n"): F.explode(F.array(F.struct(w.alias("d"), n.alias("n")), F.struct(was.alias("d"), (-n).alias("n")))).alias("x")
    out = ["f", "rank", "rn", "x.d", "x.n"]
    one = alone.select(F.col("oid").alias("f"), "rank", "rep", "tw", "c")
    own = one.join(direct, F.col("rep") == F.col("_u")).join(sized, F.col("_v") == F.col("nrep")).select("f", "rank", "rn", moved(F.col("w"), F.col("was"))).select(*out)
    twice = F.when(2 * F.col("tw") <= f.k, 2 * F.col("tw"))
    twins = one.join(sized.select("nrep", "rn", "n"), F.col("rep") == F.col("nrep")).join(inside, "c", "left").select("f", "rank", "rn", moved(twice, F.col("was"))).select(*out)
    itself = one.join(ns.select("n", "rn"), F.col("f") == F.col("n")).select("f", "rank", "rn", moved(F.lit(0.0), twice, F.lit(1).cast("long"))).select(*out)
    changed = own.unionByName(twins).unionByName(itself).where("d is not null")
    begun = heads.select(F.col("head").alias("f"), "rank", "c").unionByName(one.select("f", "rank", "c")).join(F.broadcast(by_class) if fits(by_class) else by_class, "c").select("f", "rank", "rn", "d", "n")
    return begun.unionByName(changed).groupBy("f", "rank", "rn", "d").agg(F.sum("n").alias("n")).where("n > 0")


def _blocks(ids: DataFrame, key: str) -> DataFrame:
    """(key, ids, reps): the members (oid, rep) of each key in lists of about BLOCK, as two plain arrays."""
    size = ids.groupBy(F.col(key).alias("_k")).agg(F.count(F.lit(1)).alias("_n"))
    part = F.pmod(F.xxhash64("oid"), F.ceil(F.col("_n") / BLOCK)).alias("part")
    dealt = ids.join(size, F.col(key) == F.col("_k")).select(key, part, "oid", "rep")
    lists = dealt.groupBy(key, "part").agg(F.collect_list(F.struct("oid", "rep")).alias("x"))
    return lists.select(key, F.col("x.oid").alias("ids"), F.col("x.rep").alias("reps"))


def expanded(f: Folded) -> DataFrame:
    """(u, v, w): every pair of different vertices within k, as the plain index would store it.

    Only lists of the members of classes and of twins are stored and shuffled, two lists a row; a task turns its rows into pairs as they are read, so that the pairs themselves are
    written nowhere. A vertex with rows of its own that are nearer than its class is left out of the lists on the first side, and its least distances are made by joining. The long
    lists of classes go to a checkpoint, which is read row by row: a reader of Parquet would hold a batch of thousands of them.
    """
    left = f.leaves.select("oid", "rep", F.col("w").alias("tw"))
    single = f.edges.select(F.col("u").alias("oid")).distinct().join(left.select("oid"), "oid", "left_anti").select("oid", F.col("oid").alias("rep"), F.lit(None).cast("double").alias("tw"))
    f.apart  # made before what is deleted at the end
    since = mark()
    every = left.unionByName(stored(single, "single"))
    direct = stored(direct_rows(f), "direct")
    alone = cut(direct.where("d is not null").select(F.col("u").alias("r")).distinct())
    of = f.classes[0].select(F.col("oid").alias("r"), "c")
    members = every.join(of, F.col("rep") == F.col("r")).select("oid", "rep", "c")
    firsts = members.join(alone, F.col("rep") == F.col("r"), "left_anti")
    apart = f.apart.select("a", "b", F.col("d").alias("w"))
    a, b = (_blocks(x, "c").select(F.col("c").alias(n), F.col("ids").alias(f"{o}s"), F.col("reps").alias(f"{o}r")) for n, o, x in (("a", "u", firsts), ("b", "v", members)))
    pairs = F.size("us").cast("long") * F.size("vs")
    by_class = cut(apart.join(a, "a").join(b, "b").select("us", "ur", "vs", "vr", "w", pairs.alias("n")))
    release(by_class.sparkSession)
    over = of.join(alone, "r", "left_semi").join(apart, F.col("c") == F.col("a")).join(of.select(F.col("r").alias("s"), F.col("c").alias("_c")), F.col("b") == F.col("_c")).where("r <> s").select("r", "s", "w")
    near = direct.join(alone, F.col("u") == F.col("r"), "left_semi").select(F.col("u").alias("r"), F.col("v").alias("s"), "w")
    own = over.unionByName(near).groupBy("r", "s").agg(F.min("w").alias("w"))
    rest = direct.join(alone, F.col("u") == F.col("r"), "left_anti").select(F.col("u").alias("r"), F.col("v").alias("s"), "w")
    twins = every.where((F.col("oid") == F.col("rep")) & (2 * F.col("tw") <= f.k)).select(F.col("rep").alias("r"), F.col("rep").alias("s"), (2 * F.col("tw")).alias("w"))
    sets = stored(_blocks(every.select("oid", F.lit(None).cast("long").alias("rep"), F.col("rep").alias("r")), "r").select("r", "ids"), "sets")
    release(sets.sparkSession)
    us, vs = sets.select("r", F.col("ids").alias("us")), sets.select(F.col("r").alias("s"), F.col("ids").alias("vs"))
    by_rep = stored(rest.unionByName(own).unionByName(twins).join(us, "r").join(vs, "s").select("us", "vs", "w", pairs.alias("n")), "lists")
    release(by_rep.sparkSession)
    clear(by_rep.sparkSession, since, but_last=1)
    none = F.lit(None).cast("array<bigint>")
    lists = by_class.unionByName(by_rep.select("us", none.alias("ur"), "vs", none.alias("vr"), "w", "n"))
    total, rows = lists.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    spread = lists.repartition(max(1, min(rows, -(-total // TASK_PAIRS), MOST_TASKS)), F.xxhash64("us", "vs", "w"))
    each = spread.select(F.posexplode("us").alias("i", "u"), "ur", "vs", "vr", "w").select("u", F.get("ur", F.col("i")).alias("r"), F.posexplode("vs").alias("j", "v"), "vr", "w")
    # Twins lie at twice the weight of their edge, whatever their class's ways say.
    return each.where(F.when(F.col("r").isNotNull(), F.col("r") != F.get("vr", F.col("j"))).otherwise(F.col("u") != F.col("v"))).select("u", "v", "w")


def list_bytes(f: Folded) -> tuple[int, int]:
    """(entries, bytes): of the coded lists (see :mod:`compress`) of all distances up to k, as the plain index would have them, eight bytes for each first vertex included.

    A class has one list, which is coded once. A representative's list is that of its class with what its own rows and twins put in or bring nearer, and a vertex's list leaves the
    vertex out: each changes the gaps beside it only.
    """
    from hubspan.operators.compress import varint_bytes, weight_bytes

    left = f.leaves.select("oid", "rep", F.col("w").alias("tw"))
    rest = f.edges.select(F.col("u").alias("oid")).distinct().join(left.select("oid"), "oid", "left_anti").select("oid", F.col("oid").alias("rep"), F.lit(None).cast("double").alias("tw"))
    of = f.classes[0].select(F.col("oid").alias("_rep"), "c")
    every = cut(left.unionByName(rest).join(of, F.col("rep") == F.col("_rep"), "left").select("oid", "rep", "tw", "c"))
    lists = f.apart.select(F.col("a").alias("c"), "b", "d").join(every.select(F.col("c").alias("b"), F.col("oid").alias("x")), "b").select("c", "x", "d")
    inside = f.apart.where("a = b").select(F.col("a").alias("c"), F.col("d").alias("_own"))
    selves = every.join(inside, "c", "left")
    own = direct_rows(f).join(every.select(F.col("rep").alias("v"), F.col("oid").alias("x")), "v").select(F.col("u").alias("r"), "x", "w", F.col("d").alias("was"))
    twins = selves.where((2 * F.col("tw") <= f.k) & (F.col("_own").isNull() | (2 * F.col("tw") < F.col("_own")))).select(F.col("rep").alias("r"), F.col("oid").alias("x"), (2 * F.col("tw")).alias("w"), F.col("_own").alias("was"))
    put = own.unionByName(twins).select("r", "x", "w", "was", F.lit(True).alias("put"), F.lit(False).alias("self"), F.lit(None).cast("double").alias("_own"))
    asked = put.unionByName(selves.select(F.col("rep").alias("r"), F.col("oid").alias("x"), F.lit(None).cast("double").alias("w"), F.lit(None).cast("double").alias("was"), F.lit(False).alias("put"), F.lit(True).alias("self"), "_own"))
    asked = asked.groupBy("r", "x").agg(F.max("w").alias("w"), F.max("was").alias("was"), F.max("put").alias("put"), F.max("self").alias("self"), F.max("_own").alias("_own"))
    asked = cut(asked.join(of, F.col("r") == F.col("_rep"), "left").drop("_rep"))
    # What lies beside each id in its class's list.
    spots = lists.select("c", "x", "d").unionByName(asked.where("c is not null").select("c", "x", F.lit(None).cast("double").alias("d"))).groupBy("c", "x").agg(F.max("d").alias("d"))
    order = Window.partitionBy("c").orderBy("x")
    listed = F.when(F.col("d").isNotNull(), F.col("x"))
    before, after = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy("c").orderBy(F.desc("x")).rowsBetween(Window.unboundedPreceding, -1)
    beside = stored(spots.select("c", "x", "d", F.max(listed).over(before).alias("p"), F.min(listed).over(after).alias("q")), "beside")
    gap = lambda a, b: F.when(a.isNotNull() & b.isNotNull(), varint_bytes(b - a)).otherwise(0)
    x, p, q = F.col("x"), F.col("p"), F.col("q")
    whole = beside.where("d is not null").groupBy("c").agg(F.sum(gap(p, x) + weight_bytes(F.col("d"))).alias("b"), F.count(F.lit(1)).alias("n"), F.min("x").alias("first"))
    near = asked.join(beside.select(F.col("c").alias("_c"), F.col("x").alias("_x"), "p", "q"), (F.col("c") == F.col("_c")) & (F.col("x") == F.col("_x")), "left").drop("_c", "_x")
    new = F.col("put") & F.col("was").isNull()
    added = F.when(new, x)
    up, down = Window.partitionBy("r").orderBy("x").rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy("r").orderBy(F.desc("x")).rowsBetween(Window.unboundedPreceding, -1)
    near = near.select("*", F.max(added).over(up).alias("pi"), F.min(added).over(down).alias("qi"))
    pred, succ = F.greatest("p", "pi"), F.least("q", "qi")
    last = F.col("q").isNotNull() & (F.col("qi").isNull() | (F.col("qi") > q))
    cost = F.when(new, gap(pred, x) + weight_bytes(F.col("w")) + F.when(last, gap(x, q) - gap(p, q)).otherwise(0)).when(F.col("put"), weight_bytes(F.col("w")) - weight_bytes(F.col("was"))).otherwise(0)
    there = new | F.col("_own").isNotNull()
    gone = F.when(there, weight_bytes(F.coalesce("w", "_own")) + gap(pred, x) + gap(x, succ) - gap(pred, succ)).otherwise(0)
    near = stored(near.select("r", "c", "x", "self", cost.alias("cost"), new.alias("new"), there.alias("there"), gone.alias("gone"), succ.alias("succ")), "near")
    changes = near.groupBy("r", "c").agg(F.sum("cost").alias("cost"), F.sum(F.col("new").cast("long")).alias("more"), F.min(F.when(F.col("new"), F.col("x"))).alias("least"))
    made = changes.join(whole, "c", "left").select("r", (F.coalesce("b", F.lit(0)) + F.col("cost")).alias("b"), (F.coalesce("n", F.lit(0)) + F.col("more")).alias("n"), F.least("first", "least").alias("first"))
    each = near.where("self").select("r", "x", "there", "gone", "succ").join(made, "r").withColumn("n", F.col("n") - F.col("there").cast("long")).where("n > 0")
    lead = F.when(F.col("there") & (F.col("first") == x), F.col("succ")).otherwise(F.col("first")) - x
    zigzag = F.when(lead >= 0, lead * 2).otherwise(-lead * 2 - 1)
    total = each.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum(F.col("b") - F.col("gone") + varint_bytes(zigzag) + varint_bytes(F.col("n")) + 8), F.lit(0)).alias("b")).first()
    return int(total["n"]), int(total["b"])
