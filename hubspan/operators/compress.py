"""Adjacency lists with gaps instead of ids, in as few bytes as each gap needs."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hubspan.scratch import stored

#: A raw edge: two ids and a weight of eight bytes each.
RAW_EDGE = 24


def varint_bytes(x: Column) -> Column:
    """Bytes of a number at seven bits a byte."""
    out = F.lit(1)
    for i in range(1, 10):
        out = F.when(x >= F.lit(1 << (7 * i)) if 7 * i < 63 else F.lit(False), F.lit(i + 1)).otherwise(out)
    return out


def weight_bytes(w: Column) -> Column:
    """Bytes of a weight: whole ones as a number, others in eight bytes behind a mark."""
    return F.when((w == F.floor(w)) & (w < 1 << 40), varint_bytes(w.cast("long") * 2)).otherwise(F.lit(9))


def gaps(edges: DataFrame) -> DataFrame:
    """(u, v, w, gap): the distance to the neighbour before, in order of id; the first neighbour's is its zigzag distance from u."""
    before = F.lag("v").over(Window.partitionBy("u").orderBy("v"))
    first = F.col("v") - F.col("u")
    zigzag = F.when(first >= 0, first * 2).otherwise(-first * 2 - 1)
    return edges.select("u", "v", "w", F.coalesce(F.col("v") - before, zigzag).alias("gap"))


def delta_bytes(edges: DataFrame) -> DataFrame:
    """(u, neighbours, bytes): what each list takes when coded: its length, and for each neighbour its gap and its weight (whole weights as a number, others in eight bytes)."""
    rows = gaps(edges).select("u", (varint_bytes(F.col("gap")) + weight_bytes(F.col("w"))).alias("b"))
    return rows.groupBy("u").agg(F.count(F.lit(1)).alias("neighbours"), F.sum("b").alias("b")).select("u", "neighbours", (F.col("b") + varint_bytes(F.col("neighbours"))).alias("bytes"))


def compressed_bytes(edges: DataFrame) -> int:
    """All lists, and eight bytes for each first vertex."""
    row = delta_bytes(edges).agg(F.coalesce(F.sum("bytes"), F.lit(0)).alias("b"), F.count(F.lit(1)).alias("n")).first()
    return int(row["b"]) + 8 * int(row["n"])


def compression_report(index: DataFrame, edges: DataFrame) -> dict[str, float]:
    return report_of(index.count(), compressed_bytes(index), edges)


def report_of(entries: int, packed: int, edges: DataFrame) -> dict[str, float]:
    """The same from the index's entries and their coded bytes."""
    raw, base = RAW_EDGE * edges.count(), compressed_bytes(edges)
    return {"raw_input": raw, "raw_index": RAW_EDGE * entries, "index_to_raw_input": packed / raw, "index_to_compressed_input": packed / base, "compressed_input_to_raw": base / raw}


def _widths(x: np.ndarray) -> np.ndarray:
    """Bytes that each number takes at seven bits a byte."""
    return np.searchsorted(np.array([1 << (7 * i) for i in range(1, 9)], dtype=np.int64), x, "right") + 1


def packed(u: np.ndarray, sizes: np.ndarray, v: np.ndarray, w: np.ndarray) -> list[bytes]:
    """A blob for each vertex u, whose `sizes` neighbours v at distances w lie one list after the other, in order of id: the number of neighbours, all gaps, all weights (whole ones
    as twice their value, others as 1), and then the eight bytes of each weight that is not whole."""
    first = np.cumsum(sizes) - sizes
    gap = np.diff(v, prepend=0)
    lead = v[first] - u
    gap[first] = np.where(lead >= 0, 2 * lead, -2 * lead - 1)
    whole = (w == np.floor(w)) & (w < 1 << 40)
    code = np.where(whole, np.where(whole, w, 0).astype(np.int64) * 2, 1)
    place = np.arange(len(v)) - np.repeat(first, sizes)
    begin = np.cumsum(1 + 2 * sizes) - 1 - 2 * sizes
    numbers = np.empty(int((1 + 2 * sizes).sum()), dtype=np.int64)
    numbers[begin] = sizes
    at = np.repeat(begin, sizes) + 1 + place
    numbers[at] = gap
    numbers[at + np.repeat(sizes, sizes)] = code
    width = _widths(numbers)
    owner = np.repeat(np.arange(len(u)), 1 + 2 * sizes)
    real = np.add.reduceat(~whole, first) if len(v) else np.zeros(len(u), dtype=np.int64)
    length = np.bincount(owner, weights=width, minlength=len(u)).astype(np.int64) + 8 * real
    ends = np.cumsum(length)
    # Numbers follow each other, and behind a list's numbers lie its weights of eight bytes.
    skipped = np.cumsum(8 * real) - 8 * real
    to = np.cumsum(width) - width + skipped[owner]
    out = np.zeros(int(ends[-1]) if len(ends) else 0, dtype=np.uint8)
    for k in range(int(width.max(initial=0))):
        rows = np.flatnonzero(width > k)
        out[to[rows] + k] = (numbers[rows] >> (7 * k)) & 127 | np.where(width[rows] - 1 > k, 128, 0)
    if not whole.all():
        index = np.flatnonzero(~whole)
        own = np.repeat(np.arange(len(u)), sizes)[index]
        nth = np.arange(len(index)) - (np.cumsum(real) - real)[own]
        spot = ends[own] - 8 * real[own] + 8 * nth
        out[spot[:, None] + np.arange(8)] = w[index].astype("<f8").view(np.uint8).reshape(-1, 8)
    data = out.tobytes()
    return [data[a:b] for a, b in zip((ends - length).tolist(), ends.tolist(), strict=True)]


def unpacked(u: int, data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """A vertex's neighbours and their distances."""
    raw = np.frombuffer(data, dtype=np.uint8)
    last = np.flatnonzero(raw < 128)
    n = sum((b & 127) << (7 * i) for i, b in enumerate(data[: last[0] + 1]))
    last = last[: 1 + 2 * n]
    start = np.concatenate([[0], last[:-1] + 1])
    numbers = np.zeros(len(last), dtype=np.int64)
    for k in range(int((last - start).max()) + 1):
        rows = np.flatnonzero(last - start >= k)
        numbers[rows] |= (raw[start[rows] + k].astype(np.int64) & 127) << (7 * k)
    gap, code = numbers[1 : n + 1].copy(), numbers[n + 1 :]
    if n:
        gap[0] = u + (gap[0] >> 1 if gap[0] % 2 == 0 else -((gap[0] + 1) >> 1))
    w = code / 2
    w[code == 1] = np.frombuffer(data[last[-1] + 1 :], dtype="<f8")
    return np.cumsum(gap), w


def compress(edges: DataFrame) -> DataFrame:
    """(u, payload): one blob a vertex."""
    lists = edges.groupBy("u").agg(F.array_sort(F.collect_list(F.struct("v", "w"))).alias("near"))

    def run(batches):
        for b in batches:
            near = b.column(1)
            flat, sizes = near.flatten(), pa.compute.list_value_length(near).to_numpy().astype(np.int64)
            blobs = packed(b.column(0).to_numpy(), sizes, flat.field("v").to_numpy(), flat.field("w").to_numpy())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(blobs, pa.binary())], ["u", "payload"])

    return lists.mapInArrow(run, "u long, payload binary")


def _rows(u: list[np.ndarray], v: list[np.ndarray], w: list[np.ndarray]) -> pa.RecordBatch:
    cols = [np.concatenate(x) if x else np.empty(0, dtype=t) for x, t in ((u, np.int64), (v, np.int64), (w, np.float64))]
    return pa.RecordBatch.from_arrays([pa.array(x) for x in cols], ["u", "v", "w"])


def decompress(blobs: DataFrame) -> DataFrame:
    """(u, v, w) again."""

    def run(batches):
        for b in batches:
            found = [(u, *unpacked(u, data)) for u, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)]
            yield _rows([np.full(len(v), u) for u, v, _ in found], [v for _, v, _ in found], [w for _, _, w in found])

    return blobs.select("u", "payload").mapInArrow(run, "u long, v long, w double")


def _least(u: np.ndarray, v: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    order = np.lexsort((w, v, u))
    u, v, w = u[order], v[order], w[order]
    new = np.concatenate([[True], (np.diff(u) != 0) | (np.diff(v) != 0)])[: len(u)]
    return u[new], v[new], w[new]


def joined_from_blobs(blobs: DataFrame, k: float, flush: int = 2_000_000) -> DataFrame:
    """(u, v, w): a self-join round straight from the coded lists: each list crossed with itself, a stretch of it at a time, sums up to k, and the least of what a task holds of a pair."""

    def run(batches):
        held: list[tuple] = []
        size = 0

        def out():
            return _rows(*([x] for x in _least(*(np.concatenate(x) for x in zip(*held, strict=True)))))

        for b in batches:
            for u, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                v, w = unpacked(u, data)
                step = max(1, flush // max(len(v), 1))
                for o in range(0, len(v), step):
                    i, j = np.nonzero((w[o : o + step, None] + w[None, :] <= k) & (v[o : o + step, None] != v[None, :]))
                    i += o
                    held.append((np.concatenate([v[i], np.full(min(step, len(v) - o), u)]), np.concatenate([v[j], v[o : o + step]]), np.concatenate([w[i] + w[j], w[o : o + step]])))
                    size += len(held[-1][0])
                    if size >= flush:
                        yield out()
                        held, size = [], 0
        if held:
            yield out()

    return blobs.select("u", "payload").mapInArrow(run, "u long, v long, w double").where(F.col("w") <= k).groupBy("u", "v").agg(F.min("w").alias("w"))


def index_from_blobs(edges: DataFrame, k: float, hubs: DataFrame, turns: int | None = None):
    """An index with hubs, its rounds (all that are needed, or `turns`) joined on coded lists: the hubs' own lists are kept but not crossed."""
    from hubspan.operators.hubs import hub_matrix
    from hubspan.operators.index import DistIndex, IndexStats, laid_out, rounds, tag_hubs

    base = edges.where(F.col("w") <= k)
    if turns is None:
        turns = rounds(k, base.agg(F.coalesce(F.min("w"), F.lit(float(k)))).first()[0])
    names = F.broadcast(hubs.select(F.col("oid").alias("_h")))
    blobs = stored(compress(base), "blobs")
    for _ in range(turns):
        held = decompress(blobs.join(names, F.col("u") == F.col("_h"), "left_semi"))
        crossed = joined_from_blobs(blobs.join(names, F.col("u") == F.col("_h"), "left_anti"), k)
        blobs = stored(compress(crossed.unionByName(held).groupBy("u", "v").agg(F.min("w").alias("w"))), "blobs")
    tagged = tag_hubs(decompress(blobs), hubs).where("not hu or hv")
    rows = laid_out(tagged)
    seeds = rows.join(names, F.col("u") == F.col("_h"), "left_semi").select("u", "v", "w")
    return DistIndex(rows.select("u", "v", "w"), hubs, hub_matrix(seeds, hubs, k), k, IndexStats(), rows)


def build_from_blobs(edges: DataFrame, k: float) -> DataFrame:
    """(u, payload): the whole plain index, built round by round on coded lists, which is all that is stored in between."""
    from hubspan.operators.index import rounds

    blobs = stored(compress(edges.where(F.col("w") <= k)), "blobs")
    for _ in range(rounds(k, edges.agg(F.coalesce(F.min("w"), F.lit(float(k)))).first()[0])):
        blobs = stored(compress(joined_from_blobs(blobs, k)), "blobs")
    return blobs
