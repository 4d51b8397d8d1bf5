"""Document fingerprints from closed syncmers."""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hubspan.llm.kernels import mixed, sliding_min, words8

#: Bytes of a k-mer and of its inner substrings: an anchor for one k-mer in six.
K, S = 20, 9
#: Anchors in a fingerprint: at least so many (or all), and one of so many.
SKETCH, SHARE = 128, 32
_PART = 1 << 22
#: What stands for a null id: it comes last.
_NULL = -(2**63)


def _grams(buf: np.ndarray, n: int) -> np.ndarray:
    """A 64-bit value of each n bytes, 8 < n <= 24: words of eight bytes, folded."""
    w = words8(buf)
    last = len(buf) - n + 1
    h = mixed(w[:last] + np.uint64(n))
    at = 8
    while at < n:
        step = min(at, n - 8)
        h = mixed((h ^ w[step : step + last]) * np.uint64(0x9E3779B97F4A7C15))
        at += 8
    return h


def anchors(text: bytes, k: int = K, s: int = S) -> tuple[np.ndarray, np.ndarray]:
    """(hash, position) of the closed syncmers: k-mers whose least inner s-mer is their first or last. Whether one is chosen depends on its own bytes only.

    A text in which no k-mer is chosen, as in one of fewer than k bytes, is one anchor at 0 as a whole; an empty text has none.
    """
    if not text:
        return np.empty(0, dtype=np.uint64), np.empty(0, dtype=np.int64)
    hashes, places = [], []
    whole = np.frombuffer(text, dtype=np.uint8)
    for first in range(0, len(text) - k + 1, _PART):
        buf = whole[first : first + _PART + k - 1]
        small = _grams(buf, s)
        width = k - s + 1
        least = sliding_min(small, width)
        n = len(buf) - k + 1
        at = np.flatnonzero((small[:n] == least) | (small[width - 1 : width - 1 + n] == least))
        hashes.append(_grams(buf, k)[at])
        places.append(at + first)
    if not any(map(len, hashes)):
        return np.array([int.from_bytes(hashlib.blake2b(text, digest_size=8).digest(), "little")], dtype=np.uint64), np.zeros(1, dtype=np.int64)
    return np.concatenate(hashes), np.concatenate(places)


Anchors = tuple[np.ndarray, np.ndarray]


def sketch_of(found: Anchors, size: int = SKETCH) -> np.ndarray:
    """The least of a text's distinct anchors, 32 bits each, in the order in which the text has them first: `size` of them, or one in SHARE if that is more, so that a sketch grows with its text."""
    h, p = found
    h = (mixed(h) >> np.uint64(32)).astype(np.uint32)
    values, first = np.unique(h, return_index=True)
    most = max(size, len(values) // SHARE)
    values, first = values[:most], p[first[:most]]
    return values[np.argsort(first, kind="stable")]


def sketch(text: bytes, size: int = SKETCH) -> np.ndarray:
    return sketch_of(anchors(text), size)


def likeness(a: np.ndarray, b: np.ndarray, size: int = SKETCH) -> float:
    """Share of common anchors among the least of both: estimates the Jaccard similarity of the anchor sets, exactly so when both are complete (under `size`). Two empty texts are alike.

    As many of the least are compared as the smaller of two cut sketches has; a complete one has all that the other could ask for.
    """
    if not len(a) or not len(b):
        return 1.0 if len(a) == len(b) else 0.0
    cut = [len(x) for x in (a, b) if len(x) >= size]
    union = np.union1d(a, b)[: min(cut, default=None)]
    return float(np.isin(union, np.intersect1d(a, b, assume_unique=True), assume_unique=True).sum()) / len(union)


def matched_places(a: Anchors, b: Anchors) -> tuple[np.ndarray, np.ndarray]:
    """Positional matching: places in both texts of the anchors that each has once, in order of the first."""
    once = []
    for h, p in (a, b):
        values, at, times = np.unique(h, return_index=True, return_counts=True)
        once.append((values[times == 1], p[at[times == 1]]))
    _, x, y = np.intersect1d(once[0][0], once[1][0], assume_unique=True, return_indices=True)
    left, right = once[0][1][x], once[1][1][y]
    order = np.argsort(left, kind="stable")
    return left[order], right[order]


def matched(a: bytes, b: bytes) -> list[tuple[int, int]]:
    return list(zip(*(x.tolist() for x in matched_places(anchors(a), anchors(b))), strict=True))


def printed(a: np.ndarray) -> str:
    return a.astype(">u4").tobytes().hex()


def parsed(fingerprint: str) -> np.ndarray:
    return np.frombuffer(bytes.fromhex(fingerprint), dtype=">u4").astype(np.uint32)


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SKETCH) -> DataFrame:
    """(id, n_anchors, fingerprint) for each row. Null texts are empty, and empty texts have the fingerprint ''; ids may be null or repeat; other columns are not read."""
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        for b in batches:
            texts = [(t or "").encode() for t in b.column(1).to_pylist()]
            out = [sketch(t, size) for t in texts]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(x) for x in out], pa.int64()), pa.array([printed(x) for x in out], pa.string())], ["id", "n_anchors", "fingerprint"])

    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, n_anchors long, fingerprint string")


def in_ranges(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", parts: int | None = None) -> DataFrame | None:
    """The rows (id, text) in ranges of descending ids, each range with its next row as a guest; the last row is followed by the first. None for an empty table.

    The table is cut into id ranges, and a range's first row goes to the range before it as well, so that each task sees its rows' successors while it streams them in order:
    the texts are shuffled once. Null ids come last; rows of one id follow each other by the digest of their texts, by which an id of very many rows (null too) is cut into
    several ranges; an only row is its own next.
    """
    spark = docs.sparkSession
    parts = parts or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    order = F.struct(F.col("id").isNotNull().alias("has"), F.col("id"), F.xxhash64("text").alias("th"))
    shape = base.agg(F.percentile_approx("id", [i / parts for i in range(1, parts)] if parts > 1 else [0.5], 10 * parts).alias("q"), F.count(F.lit(1)).alias("n"), F.count_if(F.col("id").isNull()).alias("nulls")).first()
    edges = sorted([*(shape["q"] or []), *[_NULL] * round(parts * shape["nulls"] / max(shape["n"], 1))])
    # An id that is a quantile several times has so many ranges, by equal shares of digests.
    lows = [-(2**63) + k * (2**64 // m) for m in (edges.count(x) for x in sorted(set(edges))) for k in range(m)]
    cuts = spark.sparkContext.broadcast((np.array(edges, dtype=np.int64), np.array(lows, dtype=np.int64)))

    # Range 0 has the largest ids; null ids are in the last ones.
    @F.pandas_udf("int")
    def range_of(id_: pd.Series, digest: pd.Series) -> pd.Series:
        x, th, (at, low) = id_.to_numpy(), digest.to_numpy(), cuts.value
        passed = np.searchsorted(at, x, "right")
        names, times = np.unique(at, return_counts=True)
        for name in names[times > 1]:
            first, last = np.searchsorted(at, name, "left"), np.searchsorted(at, name, "right")
            own = np.flatnonzero(x == name)
            passed[own] = first + np.searchsorted(low[first:last], th[own], "right")
        return pd.Series(len(at) - passed)

    key = F.coalesce(F.col("id"), F.lit(_NULL).cast("long"))
    rows = base.withColumn("range", range_of(key, F.xxhash64("text"))).withColumn("_o", order)
    firsts = rows.groupBy("range").agg(F.max("_o").alias("first")).orderBy("range").collect()
    if not firsts:
        return None
    # A range's first row is a guest at the end of the range before it; the very first one at the very end. One row a range is sent to all tasks.
    heads = [(r["range"], firsts[i - 1]["range"], r["first"]["has"], r["first"]["id"], r["first"]["th"]) for i, r in enumerate(firsts)]
    head = F.broadcast(spark.createDataFrame(heads, "_range int, _before int, _has boolean, _id long, _th long"))
    at_head = (F.col("_o")["has"] == F.col("_has")) & F.col("id").eqNullSafe(F.col("_id")) & (F.col("_o")["th"] == F.col("_th"))
    home = F.struct(F.col("range").alias("range"), F.lit(0).alias("guest"))
    to = F.when(at_head, F.array(home, F.struct(F.col("_before").alias("range"), F.lit(1).alias("guest")))).otherwise(F.array(home))
    sent = rows.join(head, F.col("range") == F.col("_range")).select("id", "text", "_o", F.explode(to).alias("to"))
    return sent.select("id", "text", F.col("to")["range"].alias("range"), F.col("to")["guest"].alias("guest"), F.col("_o")["has"].alias("has"), F.col("_o")["th"].alias("th"))


def edited_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SKETCH) -> DataFrame:
    """The fingerprints of each text and of its edited form, whose last third is the next document's beginning (see :func:`in_ranges`), and how alike they, and the next document's, are.

    n_matched are the anchors that the text and its edited form both have once (positional matching, from all anchors), and n_in_place those of them at the same place. Null texts
    are empty; an empty table gives no rows; other columns are not read.
    """
    sent = in_ranges(docs, id_col, text_col)
    shape = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, n_anchors long, n_matched long, n_in_place long"
    if sent is None:
        return docs.sparkSession.createDataFrame([], shape)
    parts = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ordered = sent.repartitionById(parts, F.col("range")).sortWithinPartitions("range", "guest", F.desc("has"), F.desc("id"), F.desc("th"))

    def run(batches):
        held = None  # the row before: range, id, text, sketch
        for b in batches:
            out = []
            cols = [b.column(i).to_pylist() for i in (0, 1, 2, 3)]
            for id_, text, rng, guest in zip(*cols, strict=True):
                same = held is not None and held[0] == rng
                if guest and not (same and not held[4]):
                    continue
                mine = held[3] if same and held[2] == text else _printed_of(text.encode(), size)
                if same and not held[4]:
                    out.append(_row(held[1], held[2], held[3], text, mine, size))
                held = (rng, id_, text, mine, bool(guest))
            names = [x.split()[0] for x in shape.split(", ")]
            kinds = [pa.int64(), pa.int64(), *[pa.string()] * 3, pa.float64(), pa.float64(), *[pa.int64()] * 3]
            columns = list(zip(*out, strict=True)) if out else [[]] * len(names)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names)

    return ordered.select("id", "text", "range", "guest").mapInArrow(run, shape)


def _printed_of(text: bytes, size: int) -> tuple[Anchors, np.ndarray]:
    found = anchors(text)
    return found, sketch_of(found, size)


def _row(id_, text: str, mine: tuple[Anchors, np.ndarray], after: str, next_: tuple[Anchors, np.ndarray], size: int) -> tuple:
    n = len(text)
    edited = text[: n - n // 3] + after[: n // 3]
    raw = edited.encode()
    other = mine if edited == text else _printed_of(raw, size)
    left, right = matched_places(mine[0], other[0])
    return id_, n, hashlib.sha256(raw).hexdigest(), printed(mine[1]), printed(other[1]), likeness(mine[1], other[1], size), likeness(mine[1], next_[1], size), len(mine[1]), len(left), int((left == right).sum())


def op2_syncmers(spark, sf_dir: str) -> DataFrame:
    return edited_fingerprints(spark.read.parquet(f"{sf_dir}/documents.parquet"))
