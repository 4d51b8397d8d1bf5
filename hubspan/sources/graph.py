"""From tables to a weighted undirected graph: entities, attribute values, key links and peers, by rules."""

from __future__ import annotations

import json
import random
from dataclasses import dataclass
from html.parser import HTMLParser

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hubspan.scratch import cut
from hubspan.sources.tables import table

#: Kinds of objects; an object's id is its key times 16 plus its kind.
KINDS = {"region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "lineitem": 7, "event": 8, "user": 9, "document": 10, "page": 11, "turn": 12, "vector": 13, "value": 14, "other": 15}
#: Base distances by class of edge: values are closest to their entity, keys link at four, peers are farthest.
ATTRIBUTE, LINK, PEER = 1.0, 4.0, 8.0


def oid_from_key(key: Column | str, kind: str) -> Column:
    return (F.col(key) if isinstance(key, str) else key).cast("long") * 16 + F.lit(KINDS[kind])


def oid_signature(*columns: Column | str, kind: str = "value") -> Column:
    """An id from the fields themselves, for rows without a key: 57 bits of a digest, the same in any engine. Two of 10^8 different values meet with a probability of 0.03, two of
    10^9 almost surely, which :func:`colliding` shows."""
    text = F.concat_ws("\x1f", *[(F.col(c) if isinstance(c, str) else c).cast("string") for c in columns])
    return F.shiftright(F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long"), 3) * 16 + F.lit(KINDS[kind])


#: Members of a conversation or a page that have ids of their own.
MEMBERS = 1 << 20


def member_id(whole: Column | str, member: Column | str) -> Column:
    """A number for a member (a turn, an element) of a numbered whole; a member beyond MEMBERS is refused, as it would run into the next whole."""
    w, m = (F.col(x) if isinstance(x, str) else x for x in (whole, member))
    return w.cast("long") * MEMBERS + F.when((m >= 0) & (m < MEMBERS), m).otherwise(F.raise_error(F.lit(f"members are numbered from 0 to {MEMBERS - 1}"))).cast("long")


def colliding(objects: DataFrame) -> DataFrame:
    """(oid, n): ids that stand for n > 1 different objects."""
    return objects.groupBy("oid").agg(F.count_distinct(F.struct("label", "key")).alias("n")).where("n > 1")


@dataclass(frozen=True)
class Entity:
    """Rows of a table are objects of a kind."""

    table: str
    key: str
    kind: str


@dataclass(frozen=True)
class Attribute:
    """A column's values are objects tied to their entity; equal values are one object (identity "value") or one for each row ("cell")."""

    table: str
    key: str
    kind: str
    column: str
    weight: float = ATTRIBUTE
    identity: str = "value"


@dataclass(frozen=True)
class Link:
    """Two key columns of a table name the ends of an edge."""

    table: str
    left: str
    left_kind: str
    right: str
    right_kind: str
    weight: float = LINK


@dataclass(frozen=True)
class Peers:
    """Rows of one table lie near each other: every two of them ("clique"), or all by half the weight to one vertex for the relation ("star")."""

    table: str
    key: str
    kind: str
    weight: float = PEER
    form: str = "star"


@dataclass
class Graph:
    objects: DataFrame
    edges: DataFrame


def _value_id(rule: Attribute) -> Column:
    value = F.col(rule.column).cast("string")
    if rule.identity == "value":
        return oid_signature(F.lit(rule.column), value)
    return oid_signature(F.lit(rule.table), F.col(rule.key), F.lit(rule.column), value)


def relation_vertex(rule: Peers) -> int:
    return -(KINDS[rule.kind] * 16 + KINDS["other"])


def rule_edges(rule, rows: DataFrame) -> DataFrame:
    """The edges of one rule, one direction each."""
    if isinstance(rule, Link):
        return rows.where(F.col(rule.left).isNotNull() & F.col(rule.right).isNotNull()).select(oid_from_key(rule.left, rule.left_kind).alias("u"), oid_from_key(rule.right, rule.right_kind).alias("v"), F.lit(rule.weight).alias("w"))
    if isinstance(rule, Attribute):
        return rows.where(F.col(rule.column).isNotNull()).select(oid_from_key(rule.key, rule.kind).alias("u"), _value_id(rule).alias("v"), F.lit(rule.weight).alias("w"))
    if rule.form == "star":
        if rule.weight < 2:
            raise ValueError("a star's spokes would be shorter than 1")
        return rows.select(oid_from_key(rule.key, rule.kind).alias("u"), F.lit(relation_vertex(rule)).cast("long").alias("v"), F.lit(rule.weight / 2).alias("w"))
    one = rows.select(oid_from_key(rule.key, rule.kind).alias("u"))
    return one.join(one.withColumnRenamed("u", "v"), F.col("u") < F.col("v")).select("u", "v", F.lit(rule.weight).alias("w"))


def rule_objects(rule, rows: DataFrame) -> DataFrame | None:
    if isinstance(rule, Entity):
        return rows.select(oid_from_key(rule.key, rule.kind).alias("oid"), F.lit(rule.kind).alias("label"), F.col(rule.key).cast("string").alias("key"), F.lit(None).cast("string").alias("value"))
    if isinstance(rule, Attribute):
        value = F.col(rule.column).cast("string")
        found = rows.where(F.col(rule.column).isNotNull()).select(_value_id(rule).alias("oid"), F.lit(rule.column).alias("label"), value.alias("key"), value.alias("value"))
        return found.distinct() if rule.identity == "value" else found
    return None


def normalize_edges(edges: DataFrame, k: float | None = None) -> DataFrame:
    """Both directions, one row a pair with its least weight, no loops; weights below 1 are refused, those above k left out."""
    checked = edges.select("u", "v", F.when(F.col("w") >= 1, F.col("w")).otherwise(F.raise_error(F.lit("base distances must be at least 1"))).cast("double").alias("w")).where("u <> v")
    if k is not None:
        checked = checked.where(F.col("w") <= k)
    # A pair is shuffled once, and turned round where it arrives.
    least = checked.groupBy(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).agg(F.min("w").alias("w"))
    return least.select(F.explode(F.array(F.struct("u", "v", "w"), F.struct(F.col("v").alias("u"), F.col("u").alias("v"), "w"))).alias("e")).select("e.*")


def build_graph(tables, rules: list, extra: list[DataFrame] = ()) -> Graph:
    """Objects and normalised edges by the rules; `tables` gives a DataFrame for a name and its columns, so each rule scans only what it needs."""
    edges, objects = list(extra), []
    for rule in rules:
        names = {Link: ("left", "right"), Entity: ("key",), Attribute: ("key", "column"), Peers: ("key",)}[type(rule)]
        rows = tables(rule.table, *dict.fromkeys(getattr(rule, n) for n in names))
        if not isinstance(rule, Entity):
            edges.append(rule_edges(rule, rows))
        found = rule_objects(rule, rows)
        if found is not None:
            objects.append(found)
    all_edges = edges[0]
    for e in edges[1:]:
        all_edges = all_edges.unionByName(e)
    all_objects = objects[0]
    for o in objects[1:]:
        all_objects = all_objects.unionByName(o)
    return Graph(all_objects, normalize_edges(all_edges))


ORG = [
    Entity("region", "r_regionkey", "region"),
    Entity("nation", "n_nationkey", "nation"),
    Entity("customer", "c_custkey", "customer"),
    Entity("supplier", "s_suppkey", "supplier"),
    Entity("orders", "o_orderkey", "order"),
    Link("nation", "n_nationkey", "nation", "n_regionkey", "region"),
    Link("customer", "c_custkey", "customer", "c_nationkey", "nation"),
    Link("supplier", "s_suppkey", "supplier", "s_nationkey", "nation"),
    Link("orders", "o_orderkey", "order", "o_custkey", "customer"),
]
TRADE = [
    *ORG,
    Entity("part", "p_partkey", "part"),
    Link("lineitem", "l_orderkey", "order", "l_partkey", "part"),
    Link("lineitem", "l_orderkey", "order", "l_suppkey", "supplier"),
]
SITES = [
    Entity("region", "r_regionkey", "region"),
    Entity("nation", "n_nationkey", "nation"),
    Entity("supplier", "s_suppkey", "supplier"),
    Link("nation", "n_nationkey", "nation", "n_regionkey", "region"),
    Link("supplier", "s_suppkey", "supplier", "s_nationkey", "nation"),
]
VALUES = [
    Attribute("region", "r_regionkey", "region", "r_name"),
    Attribute("nation", "n_nationkey", "nation", "n_name"),
    Attribute("customer", "c_custkey", "customer", "c_mktsegment"),
    Attribute("customer", "c_custkey", "customer", "c_name"),
    Attribute("supplier", "s_suppkey", "supplier", "s_name"),
    Attribute("orders", "o_orderkey", "order", "o_orderpriority"),
    Attribute("orders", "o_orderkey", "order", "o_orderstatus"),
]
PART_VALUES = [
    Entity("part", "p_partkey", "part"),
    Attribute("part", "p_partkey", "part", "p_name"),
    Attribute("part", "p_partkey", "part", "p_brand"),
    Attribute("part", "p_partkey", "part", "p_type"),
]


def month_values(tables) -> Graph:
    """Order months as value objects, tied to their orders."""
    rows = tables("orders", "o_orderkey", "o_orderdate").where("o_orderdate is not null").select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM").alias("o_month"))
    rule = Attribute("orders", "o_orderkey", "order", "o_month")
    return Graph(rule_objects(rule, rows), rule_edges(rule, rows))


def graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    """A named graph on the given tables."""

    def tables(n: str, *columns: str) -> DataFrame:
        return table(spark, sf_dir, n, *columns)

    if name == "org":
        return build_graph(tables, ORG)
    if name == "sites":
        return build_graph(tables, SITES)
    if name == "trade":
        return build_graph(tables, TRADE)
    if name == "attr":
        months = month_values(tables)
        g = build_graph(tables, [*ORG, *VALUES, *PART_VALUES], [months.edges])
        return Graph(g.objects.unionByName(months.objects), g.edges)
    if name == "conv":
        return conversation_graph(tables("conversations"))
    if name == "act":
        return activity_graph(tables("events"))
    if name == "doc":
        return document_graph(tables("documents", "doc_id", "text", "lang", "source"))
    if name == "web":
        return web_graph(tables("pages", "page_id", "url", "html"))
    if name == "vec":
        return vector_graph(tables("embeddings", "vec_id", "embedding", "label"))
    raise ValueError(f"unknown graph {name!r}")


def conversation_graph(turns: DataFrame) -> Graph:
    """Conversations, their turns in a chain, and roles."""
    key = member_id("conv_id", "turn")
    rows = turns.where("conv_id is not null and turn is not null").select("conv_id", "turn", "role", (key * 16 + KINDS["turn"]).alias("t"), (F.col("conv_id") * 16 + KINDS["other"]).alias("c"))
    role = oid_signature(F.lit("role"), F.col("role"))
    edges = rows.select(F.col("c").alias("u"), F.col("t").alias("v"), F.lit(LINK).alias("w"))
    edges = edges.unionByName(rows.where("turn > 0").select(F.col("t").alias("u"), (F.col("t") - 16).alias("v"), F.lit(2.0).alias("w")))
    edges = edges.unionByName(rows.where("role is not null").select(F.col("t").alias("u"), role.alias("v"), F.lit(ATTRIBUTE).alias("w")))
    objects = rows.select(F.col("t").alias("oid"), F.lit("turn").alias("label"), F.concat_ws("/", "conv_id", "turn").alias("key"), F.lit(None).cast("string").alias("value"))
    objects = objects.unionByName(rows.select(F.col("c").alias("oid"), F.lit("conversation").alias("label"), F.col("conv_id").cast("string").alias("key"), F.lit(None).cast("string").alias("value")).distinct())
    objects = objects.unionByName(rows.where("role is not null").select(role.alias("oid"), F.lit("role").alias("label"), F.col("role").alias("key"), F.col("role").alias("value")).distinct())
    return Graph(objects, normalize_edges(edges))


def activity_graph(events: DataFrame) -> Graph:
    """Users, their events, and event types."""
    rows = events.where("event_id is not null and user_id is not null").select(oid_from_key("event_id", "event").alias("e"), oid_from_key("user_id", "user").alias("u_"), "event_id", "user_id", "event_type")
    kind = oid_signature(F.lit("event_type"), F.col("event_type"))
    edges = rows.select(F.col("e").alias("u"), F.col("u_").alias("v"), F.lit(LINK).alias("w")).unionByName(rows.where("event_type is not null").select(F.col("e").alias("u"), kind.alias("v"), F.lit(ATTRIBUTE).alias("w")))
    none = F.lit(None).cast("string").alias("value")
    objects = rows.select(F.col("e").alias("oid"), F.lit("event").alias("label"), F.col("event_id").cast("string").alias("key"), none)
    objects = objects.unionByName(rows.select(F.col("u_").alias("oid"), F.lit("user").alias("label"), F.col("user_id").cast("string").alias("key"), none).distinct())
    objects = objects.unionByName(rows.where("event_type is not null").select(kind.alias("oid"), F.lit("event_type").alias("label"), F.col("event_type").alias("key"), F.col("event_type").alias("value")).distinct())
    return Graph(objects, normalize_edges(edges))


def document_tokens(documents: DataFrame) -> DataFrame:
    """(doc_id, term) of every document, each once."""
    words = F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce("text", F.lit(""))), F.lit(r"[a-z0-9\x{80}-\x{10FFFF}]+"), 0))
    return documents.select("doc_id", F.explode(words).alias("term"))


def document_graph(documents: DataFrame) -> Graph:
    """Documents, their source and language, and all their tokens, frequent ones too: those are vertices of high degree, which an index takes as hubs."""
    tokens = document_tokens(documents)
    links = [documents.select("doc_id", F.lit(c).alias("label"), F.col(c).alias("value")) for c in ("source", "lang")] + [tokens.select("doc_id", F.lit("token").alias("label"), F.col("term").alias("value"))]
    rows = links[0]
    for x in links[1:]:
        rows = rows.unionByName(x)
    rows = rows.where("value is not null")
    value = oid_signature("label", "value")
    weight = F.when(F.col("label") == "token", 2.0).otherwise(LINK)
    edges = rows.select(oid_from_key("doc_id", "document").alias("u"), value.alias("v"), weight.alias("w"))
    objects = documents.select(oid_from_key("doc_id", "document").alias("oid"), F.lit("document").alias("label"), F.col("doc_id").cast("string").alias("key"), F.lit(None).cast("string").alias("value"))
    return Graph(objects.unionByName(rows.select(value.alias("oid"), "label", F.col("value").alias("key"), "value").distinct()), normalize_edges(edges))


def web_graph(pages: DataFrame) -> Graph:
    """Pages, their hosts, the words of their anchors and their languages."""
    host = F.regexp_extract(F.coalesce("url", F.lit("")), r"^[a-z]+://([^/:]+)", 1)
    lang = F.regexp_extract(F.coalesce("html", F.lit("")), r'<html lang="([a-z]+)"', 1)
    anchors = F.array_distinct(F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit(r'<a href="/([^"]*)"'), 1))
    parts = [pages.select("page_id", F.lit("host").alias("label"), host.alias("value")), pages.select("page_id", F.lit("page_lang").alias("label"), lang.alias("value")), pages.select("page_id", F.lit("anchor").alias("label"), F.explode(anchors).alias("value"))]
    rows = parts[0].unionByName(parts[1]).unionByName(parts[2]).where("value <> ''")
    value = oid_signature("label", "value")
    weight = F.when(F.col("label") == "anchor", 2.0).otherwise(LINK)
    edges = rows.select(oid_from_key("page_id", "page").alias("u"), value.alias("v"), weight.alias("w"))
    objects = pages.select(oid_from_key("page_id", "page").alias("oid"), F.lit("page").alias("label"), F.col("page_id").cast("string").alias("key"), F.col("url").alias("value"))
    return Graph(objects.unionByName(rows.select(value.alias("oid"), "label", F.col("value").alias("key"), "value").distinct()), normalize_edges(edges))


#: Vectors of a block when all are compared, and blocks that a task compares one block with.
BLOCK = 2000
BESIDE = 8


def unit(vector: Column) -> Column:
    norm = F.sqrt(F.aggregate(vector, F.lit(0.0), lambda a, x: a + x.cast("double") * x))
    return F.transform(vector, lambda x: F.when(norm > 0, x.cast("double") / norm).otherwise(F.lit(0.0)))


def knn_edges(vectors: DataFrame, k: int = 5, planes: int = 0, tables: int = 1, seed: int = 1) -> DataFrame:
    """(vec_id, other, cosine, rank): each vector's k nearest by cosine.

    With `planes` 0 each is compared with all, exactly: vectors are dealt to blocks of about BLOCK, a task multiplies one block with BESIDE others and keeps the k best of each
    vector, so the work is quadratic, but no task's share grows. Otherwise vectors are compared that lie on the same side of all planes of one of the `tables` random sets of planes.
    """
    rows = vectors.where("vec_id is not null and embedding is not null").select("vec_id", unit(F.col("embedding")).alias("e"))
    if planes:
        rng = random.Random(seed)
        dims = rows.agg(F.max(F.size("e"))).first()[0] or 0

        def side() -> Column:
            normal = F.array(*[F.lit(rng.gauss(0, 1)) for _ in range(dims)])
            return (F.aggregate(F.zip_with("e", normal, lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x) > 0).cast("int").cast("string")

        buckets = F.array(*[F.concat(F.lit(f"{t}:"), *[side() for _ in range(planes)]) for t in range(tables)])
        rows = rows.withColumn("bucket", F.explode(buckets))
        other = rows.select(F.col("vec_id").alias("other"), F.col("e").alias("oe"), "bucket")
    else:
        near = _block_best(rows, k).withColumn("cosine", F.round("cosine", 9)).distinct()
        return _k_best(near, k)
    cosine = F.aggregate(F.zip_with("e", "oe", lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x)
    near = rows.join(other, "bucket").where("vec_id <> other").select("vec_id", "other", F.round(cosine, 9).alias("cosine"), "bucket")
    # The best of each bucket first, so that no window holds all pairs of a vector.
    best = Window.partitionBy("vec_id", "bucket").orderBy(F.desc("cosine"), "other")
    near = near.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("vec_id", "other", "cosine").distinct()
    return _k_best(near, k)


def _k_best(near: DataFrame, k: int) -> DataFrame:
    ranked = near.withColumn("rank", F.row_number().over(Window.partitionBy("vec_id").orderBy(F.desc("cosine"), "other"))).where(F.col("rank") <= k)
    return ranked.select("vec_id", "other", "cosine", "rank")


def _block_best(rows: DataFrame, k: int) -> DataFrame:
    """(vec_id, other, cosine): of unit vectors (vec_id, e), the k best of each among the BESIDE blocks of a task, for every task; cosines of vectors of different lengths are null."""
    blocks = max(1, -(-rows.count() // BLOCK))
    block = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("block")
    lists = cut(rows.select(block, F.struct("vec_id", "e").alias("x")).groupBy("block").agg(F.collect_list("x").alias("x")).select("block", "x.vec_id", "x.e"))
    left = lists.repartitionByRange(blocks, "block")
    right = lists.select(F.col("vec_id").alias("others"), F.col("e").alias("oe")).repartition(-(-blocks // BESIDE), "others")

    def run(batches):
        own, ids, best = None, None, None
        for b in batches:
            for i in range(b.num_rows):
                if b.column(0)[i].as_py() != own:
                    if own is not None:
                        yield _best_rows(ids, *best)
                    own, ids, best = b.column(0)[i].as_py(), b.column(1)[i].values.to_numpy(), None
                    a, wide = _matrix(b.column(2)[i].values)
                others = b.column(3)[i].values.to_numpy()
                o, owide = _matrix(b.column(4)[i].values)
                best = _merged(ids, a, wide, others, o, owide, best, k)
        if own is not None:
            yield _best_rows(ids, *best)

    kind = rows.schema["vec_id"].dataType.simpleString()
    return left.crossJoin(right).mapInArrow(run, f"vec_id {kind}, other {kind}, cosine double")


def _matrix(lists: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """The vectors as rows, filled up with zeros, and their lengths."""
    size = pa.compute.list_value_length(lists).to_numpy()
    flat = lists.flatten().to_numpy()
    if len(size) and size.min() == size.max():
        return flat.reshape(len(size), -1), size
    out = np.zeros((len(size), size.max(initial=0)))
    out[np.arange(out.shape[1])[None, :] < size[:, None]] = flat
    return out, size


def _merged(ids: np.ndarray, a: np.ndarray, wide: np.ndarray, others: np.ndarray, o: np.ndarray, owide: np.ndarray, best: tuple | None, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(cosines, others): the k best of each of a block's vectors among those held so far and another block's, by the rounded cosine and then by id, as the ranks go.

    Not-a-number comes first, as in Spark's order; vectors of other lengths last, at minus infinity. What is no pair has minus infinity and the id of the vector itself.
    """
    cosines, names = (np.full((len(ids), k), -np.inf), np.repeat(ids[:, None], k, axis=1)) if best is None else best
    most = max(a.shape[1], o.shape[1])
    a, o = (np.pad(x, ((0, 0), (0, most - x.shape[1]))) for x in (a, o))
    key = lambda c: np.where(np.isnan(c), np.inf, np.round(c, 9))
    for first in range(0, len(ids), 256):
        at = slice(first, first + 256)
        c = a[at] @ o.T
        c[wide[at, None] != owide[None, :]] = -np.inf
        near = key(c)
        same = ids[at, None] == others[None, :]
        near[same] = -np.inf
        if near.shape[1] > k:
            least = np.partition(near, near.shape[1] - k, axis=1)[:, near.shape[1] - k]
        else:
            least = np.full(len(near), -np.inf)
        # Only a row with ties at its last place needs the order by id of more than k.
        for r, (x, low) in enumerate(zip(near, least, strict=True)):
            some = np.flatnonzero((x >= low) & ~same[r])
            row_c, row_o = np.concatenate([cosines[first + r], c[r, some]]), np.concatenate([names[first + r], others[some]])
            order = np.lexsort((row_o, row_o == ids[first + r], -key(row_c)))[:k]
            cosines[first + r], names[first + r] = row_c[order], row_o[order]
    return cosines, names


def _best_rows(ids: np.ndarray, cosines: np.ndarray, names: np.ndarray) -> pa.RecordBatch:
    u = np.repeat(ids, cosines.shape[1])
    c, o = cosines.ravel(), names.ravel()
    real = u != o
    return pa.RecordBatch.from_arrays([pa.array(u[real]), pa.array(o[real]), pa.array(c[real], mask=np.isneginf(c[real]))], ["vec_id", "other", "cosine"])


def vector_graph(vectors: DataFrame, k: int = 5) -> Graph:
    """Vectors and their nearest neighbours, at real-valued distances."""
    near = knn_edges(vectors, k)
    weight = F.greatest(F.lit(1.0), F.round(1 + 4 * (1 - F.col("cosine")), 6))
    edges = near.select(oid_from_key("vec_id", "vector").alias("u"), oid_from_key("other", "vector").alias("v"), weight.alias("w"))
    objects = vectors.select(oid_from_key("vec_id", "vector").alias("oid"), F.lit("vector").alias("label"), F.col("vec_id").cast("string").alias("key"), F.col("label").cast("string").alias("value"))
    return Graph(objects, normalize_edges(edges))


class _Dom(HTMLParser):
    """Parent of each element in page order."""

    VOID = frozenset(("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"))

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.open: list[tuple[int, str]] = []
        self.found: list[tuple[int, int | None, str]] = []

    def handle_starttag(self, tag, attrs):
        number = len(self.found)
        self.found.append((number, self.open[-1][0] if self.open else None, tag))
        if tag not in self.VOID:
            self.open.append((number, tag))

    def handle_endtag(self, tag):
        names = [t for _, t in self.open]
        if tag in names:
            del self.open[len(names) - 1 - names[::-1].index(tag) :]


def dom_edges(pages: DataFrame, weight: float = 1.0) -> DataFrame:
    """(page_id, parent, child, tag, w): each page's elements as a tree; elements are numbered in page order, and a second root hangs below the first."""

    def run(batches):
        for b in batches:
            out = []
            for page, text in zip(b["page_id"], b["html"], strict=True):
                p = _Dom()
                p.feed(text or "")
                out += [(page, up if up is not None else 0, n, tag, weight) for n, up, tag in p.found if n]
            yield pd.DataFrame(out, columns=["page_id", "parent", "child", "tag", "w"])

    return pages.select("page_id", "html").mapInPandas(run, "page_id long, parent long, child long, tag string, w double")


def json_edges(rows: DataFrame, key: str, column: str, kind: str, weight: float = ATTRIBUTE) -> DataFrame:
    """Edges from an object to the members of its JSON column, as value objects."""
    members = F.explode(F.from_json(F.col(column), "map<string,string>"))
    return rows.select(oid_from_key(key, kind).alias("u"), members.alias("k", "x")).where("x is not null").select("u", oid_signature("k", "x").alias("v"), F.lit(weight).alias("w"))


def spec_of(text: str) -> list:
    """Rules from JSON, as an administrator would keep them: a list of objects with "rule" and its fields."""
    kinds = {"entity": Entity, "attribute": Attribute, "link": Link, "peers": Peers}
    return [kinds[r.pop("rule")](**r) for r in json.loads(text)]
