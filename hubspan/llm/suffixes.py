"""Repeated passages by suffix arrays: two-stage sorting over the parts of texts that can repeat."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hubspan.llm.kernels import mixed, signed, sliding_min, texts_of, words8
from hubspan.scratch import stored

#: Bytes of a passage that counts as repeated.
LENGTH = 400
#: Bytes whose hash chooses an anchor within each window of LENGTH bytes: 8, 16, 32 or 64.
GRAM = 64
#: Different parts with one anchor that are sorted together; an anchor with more is cut by longer contexts.
CROWD = 512
#: Slices that a crowded anchor is cut into, by the place of the anchor in the strings, and again; in the end each place is a slice.
SLICES = (8, 64)
#: Bytes of parts in one suffix array, about.
ARRAY_BYTES = 1 << 19
_PART = 1 << 22
_LOW = np.uint64((1 << 24) - 1)


# ------------------------------------------------------------------ two-stage suffix sorting


def two_stage(text: bytes, piece_ends: np.ndarray, wanted: np.ndarray, depth: int = LENGTH) -> np.ndarray:
    """The wanted positions in order of their suffixes, compared up to `depth` bytes and to the end of their piece; ties in any order.

    Suffixes smaller than their successors are sorted directly. All others are induced: in ascending order of first bytes, a bucket's suffixes that precede a smaller one follow
    the order of their successors, which earlier scans have put in place; those before an equal byte follow level by level.
    `piece_ends` has, for each position, the end of its piece; `wanted` is a mask.
    """
    t = np.frombuffer(text, dtype=np.uint8)
    n = len(t)
    if not n:
        return np.empty(0, dtype=np.int64)
    index = np.arange(n, dtype=np.int32)
    final = index + 1 == piece_ends
    step = np.zeros(n, dtype=np.int16)
    step[:-1] = t[1:].astype(np.int16) - t[:-1]
    step[final] = -1
    # The next position at which the byte changes (or the piece ends) decides.
    change = np.where(step != 0, index, np.int32(n))
    change = np.minimum.accumulate(change[::-1])[::-1]
    smaller = step[change] > 0
    # Chains of induced suffixes lead up to the next directly sorted one.
    goal = np.minimum.accumulate(np.where(smaller | final, index, np.int32(n))[::-1])[::-1]
    starts = np.flatnonzero(wanted)
    reach = np.zeros(n + 1, dtype=np.int32)
    np.add.at(reach, starts, 1)
    np.subtract.at(reach, goal[starts] + 1, 1)
    needed = np.cumsum(reach[:n]) > 0

    direct = np.flatnonzero(needed & smaller).astype(np.int32)
    stop = np.minimum(direct + depth, piece_ends[direct])
    # Buckets of two bytes bound the keys that are held at once.
    pair = t[direct].astype(np.int32) * 256 + t[np.minimum(direct + 1, n - 1)]
    by_pair = np.argsort(pair, kind="stable")
    edges = np.flatnonzero(np.diff(pair[by_pair])) + 1
    ordered: list[np.ndarray] = []
    for bucket in np.split(by_pair, edges):
        if len(bucket) > 1:
            keys = [text[a:b] for a, b in zip(direct[bucket].tolist(), stop[bucket].tolist(), strict=True)]
            bucket = bucket[sorted(range(len(keys)), key=keys.__getitem__)]
        ordered.append(direct[bucket])
    direct = np.concatenate(ordered) if ordered else direct

    induced = needed & ~smaller
    queues: list[list[np.ndarray]] = [[] for _ in range(256)]
    last = np.flatnonzero(induced & final).astype(np.int32)
    for c in np.unique(t[last]).tolist():
        queues[c].append(last[t[last] == c])
    first_of = np.zeros(n, dtype=bool)
    first_of[0] = True
    first_of[1:] = final[:-1]
    direct_by = np.searchsorted(t[direct], np.arange(257))
    out: list[np.ndarray] = []
    present = np.unique(t[np.flatnonzero(needed)]).tolist() if needed.any() else []
    for c in present:
        levels = []
        level = np.concatenate(queues[c]) if queues[c] else np.empty(0, dtype=np.int32)
        while len(level):
            levels.append(level)
            back = level[~first_of[level]] - 1
            level = back[induced[back] & (t[back] == c)]
        bucket = np.concatenate([*levels, direct[direct_by[c] : direct_by[c + 1]]])
        out.append(bucket)
        back = bucket[~first_of[bucket]] - 1
        back = back[induced[back] & (t[back] > c)]
        heads = t[back]
        order = np.argsort(heads, kind="stable")
        back, heads = back[order], heads[order]
        cuts = np.flatnonzero(np.diff(heads)) + 1
        for part in np.split(back, cuts):
            if len(part):
                queues[int(t[part[0]])].append(part)
    array = np.concatenate(out) if out else np.empty(0, dtype=np.int32)
    return array[wanted[array]]


def common_prefixes(text: bytes, piece_ends: np.ndarray, array: np.ndarray, depth: int = LENGTH) -> np.ndarray:
    """Length of the prefix that each suffix of the array shares with the next, at most `depth`, by words of eight bytes."""
    if len(array) < 2:
        return np.zeros(max(len(array) - 1, 0), dtype=np.int64)
    w = words8(np.frombuffer(text + bytes(16), dtype=np.uint8))
    a, b = array[:-1], array[1:]
    most = np.minimum(np.minimum(piece_ends[a] - a, piece_ends[b] - b), depth)
    out = np.zeros(len(a), dtype=np.int64)
    live = np.arange(len(a))
    at = 0
    while len(live) and at < depth:
        differ = w[np.minimum(a[live] + at, len(w) - 1)] ^ w[np.minimum(b[live] + at, len(w) - 1)]
        ends = differ != 0
        if ends.any():
            low = differ[ends] & (~differ[ends] + np.uint64(1))
            out[live[ends]] = at + (np.log2(low.astype(np.float64)).astype(np.int64) >> 3)
            live = live[~ends]
        out[live] = at + 8
        at += 8
        live = live[out[live] < most[live]]
    return np.minimum(out, most)


def repeats_among(pieces: list[bytes], length: int = LENGTH) -> list[np.ndarray]:
    """For each piece the starts of its strings of `length` bytes that start anywhere else among the pieces too."""
    text = b"".join(pieces)
    sizes = np.array([len(p) for p in pieces], dtype=np.int64)
    ends = np.cumsum(sizes)
    piece_ends = np.repeat(ends.astype(np.int32), sizes)
    wanted = np.arange(length, len(text) + length, dtype=np.int32) <= piece_ends
    array = two_stage(text, piece_ends, wanted, length)
    same = common_prefixes(text, piece_ends, array, length) >= length
    found = np.zeros(len(text), dtype=bool)
    found[array[:-1][same]] = True
    found[array[1:][same]] = True
    begins = ends - sizes
    return [np.flatnonzero(found[a:b]) for a, b in zip(begins.tolist(), ends.tolist(), strict=True)]


# ------------------------------------------------------------------ anchors


def _grams(buf: np.ndarray, gram: int) -> np.ndarray:
    """A 64-bit value of each `gram` bytes."""
    h = mixed(words8(buf))
    step = 8
    while step < gram:
        h = mixed((h[:-step] * np.uint64(0x9E3779B97F4A7C15)) ^ h[step:])
        step *= 2
    return h


def parts_of(text: bytes, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(lo, hi, anchor, content): starts lo..hi share the anchor that every window of `length` bytes from there holds.

    A window's anchor is its gram with the least hash, the first of equals: it depends on the window's bytes only, so equal windows have equal anchors, and each start has one.
    content is a hash of the bytes from lo to hi + length.
    """
    n = len(text)
    if n < length:
        return tuple(np.empty(0, dtype=d) for d in (np.int64, np.int64, np.uint64, np.uint64))
    lows, highs, names = [], [], []
    whole = np.frombuffer(text, dtype=np.uint8)
    width = length - gram + 1
    for first in range(0, n - length + 1, _PART):
        buf = whole[first : first + _PART + length - 1]
        h = _grams(buf, gram)
        at = np.arange(len(h), dtype=np.uint64)
        least = sliding_min((h & ~_LOW) | at, width)[: min(_PART, n - length + 1 - first)] & _LOW
        change = np.flatnonzero(np.diff(least)) + 1
        lo = np.concatenate([[0], change])
        hi = np.concatenate([change, [len(least)]]) - 1
        lows.append(lo + first)
        highs.append(hi + first)
        names.append(h[least[lo].astype(np.int64)])
    lo, hi, name = np.concatenate(lows), np.concatenate(highs), np.concatenate(names)
    view = memoryview(text)
    digest = xxhash.xxh3_64_intdigest
    content = np.array([digest(view[a:b]) for a, b in zip(lo.tolist(), (hi + length).tolist(), strict=True)], dtype=np.uint64)
    return lo, hi, name, content


def sliced(part: bytes, anchor: int, slices: int, length: int = LENGTH, gram: int = GRAM) -> list[tuple[int, int, int]]:
    """(first, last, name): a part's starts by the slice of places in which the anchor lies in their strings.

    All strings of a slice hold the anchor and the same stretch of bytes around it, which names the slice; the more slices, the longer the stretch, up to the whole string. Equal
    strings have the anchor at equal places, so they are in slices of one name.
    """
    width = length - gram + 1
    step = -(-width // slices)
    top = len(part) - length
    h = _grams(np.frombuffer(part, dtype=np.uint8), gram)[top:] & ~_LOW
    at = top + int(np.argmax(h == (np.uint64(anchor & 0xFFFFFFFFFFFFFFFF) & ~_LOW)))
    out = []
    for j in range((at - top) // step, at // step + 1):
        least, most = j * step, min((j + 1) * step, width) - 1
        name = xxhash.xxh3_64(anchor.to_bytes(8, "little", signed=True) + j.to_bytes(4, "little"))
        name.update(part[at - least : at - most + length])
        out.append((max(0, at - most), min(top, at - least), name.intdigest()))
    return out


def _runs(starts: np.ndarray) -> list[int]:
    """Sorted starts as flat (first, last) pairs."""
    if not len(starts):
        return []
    gap = np.flatnonzero(np.diff(starts) > 1)
    first = starts[np.concatenate([[0], gap + 1])]
    last = starts[np.concatenate([gap, [len(starts) - 1]])]
    return np.stack([first, last], axis=1).ravel().tolist()


def repeated_parts(docs: DataFrame, id_col: str, text_col: str, length: int = LENGTH) -> tuple[DataFrame, DataFrame, DataFrame]:
    """All parts (id, key, lo, hi, anchor, content), one of each of the parts whose anchor is not unique, and the rows (id, text, key); (id, key) is equal for repeated rows.

    A start has one anchor, and equal strings have equal anchors, so only parts with the same anchor need to be compared. Equal parts are counted and one stands for all; anchors
    that only one part has are done.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    base = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumn("key", F.xxhash64("text"))

    def cut_up(batches):
        for b in batches:
            for i, t in enumerate(texts_of(b.column(2))):
                lo, hi, name, content = parts_of(t, length)
                m = len(lo)
                same = pa.array(np.zeros(m, dtype=np.int64))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, 1).take(same), b.column(1).slice(i, 1).take(same), pa.array(lo.astype(np.int32)), pa.array(hi.astype(np.int32)), pa.array(signed(name)), pa.array(signed(content))], ["id", "key", "lo", "hi", "anchor", "content"])

    shape = f"id {kind}, key long, lo int, hi int, anchor long, content long"
    parts = stored(base.select("id", "key", "text").where(F.octet_length("text") >= length).mapInArrow(_joined(cut_up), shape), "parts")

    distinct = parts.groupBy("anchor", "content").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("id", "key", "lo", "hi")).alias("one"))
    crowds = distinct.groupBy("anchor").agg(F.count(F.lit(1)).alias("m"), F.sum("n").alias("all"))
    shared = stored(distinct.join(crowds.where("all > 1"), "anchor").select("anchor", "content", "n", "m", "one.*"), "shared")
    return parts, shared, base


def _joined(each):
    """Gathers the many small batches of a function into larger ones."""

    def run(batches):
        held, rows = [], 0
        for b in each(batches):
            held.append(b)
            rows += b.num_rows
            if rows >= 20_000:
                yield _one(held)
                held, rows = [], 0
        if held:
            yield _one(held)

    return run


def _one(held):
    return pa.Table.from_batches(held).combine_chunks().to_batches(max_chunksize=1 << 30)[0] if sum(b.num_rows for b in held) else held[0]


def _fetched(base: DataFrame, wanted: DataFrame, length: int) -> DataFrame:
    """(anchor, name, same, n, m, part): the bytes of the parts asked for; rows that repeat send them once a task."""
    asked = wanted.groupBy("id", "key").agg(F.collect_list(F.struct("lo", "hi", "anchor", "content", "n", "m")).alias("asked"))
    asked = asked.withColumnsRenamed({"id": "aid", "key": "akey"})
    held = base.join(asked, F.col("id").eqNullSafe(F.col("aid")) & (F.col("key") == F.col("akey"))).select("text", "asked", "id", "key")

    def run(batches):
        seen = set()
        for b in batches:
            for i, (t, wanted) in enumerate(zip(texts_of(b.column(0)), b.column(1), strict=True)):
                row = (b.column(2)[i].as_py(), b.column(3)[i].as_py())
                if row in seen:
                    continue
                seen.add(row)
                wanted = wanted.as_py()
                yield pa.RecordBatch.from_arrays(
                    [pa.array([x[c] for x in wanted], pa.int64()) for c in ("anchor", "anchor", "content", "n", "m")] + [pa.array([t[x["lo"] : x["hi"] + length] for x in wanted], pa.binary())],
                    ["anchor", "name", "same", "n", "m", "part"],
                )

    return held.mapInArrow(_joined(run), "anchor long, name long, same long, n long, m long, part binary")


def _by_arrays(pieces: DataFrame, length: int) -> DataFrame:
    """(name, same, runs): the repeated starts among the parts (name, same, part) of each name, by suffix arrays over whole names."""

    def compare(batches):
        names, parts_, total = [], [], 0
        for b in batches:
            for name, same, part in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                if total >= ARRAY_BYTES and name != names[-1][0]:
                    yield _found(names, parts_, length)
                    names, parts_, total = [], [], 0
                if names and names[-1] == (name, same):
                    continue  # repeated rows may send a part again
                names.append((name, same))
                parts_.append(part)
                total += len(part)
        if names:
            yield _found(names, parts_, length)

    dealt = pieces.select("name", "same", "part").repartition("name").sortWithinPartitions("name", "same")
    return dealt.mapInArrow(compare, "name long, same long, runs array<long>").where(F.size("runs") > 0)


def _by_context(pieces: DataFrame, crowd: int, length: int, level: int = 0) -> DataFrame:
    """The same for crowded anchors: their parts (anchor, name, same, n, part) are cut into slices (see :func:`sliced`), equal ones counted, and slices of one name go to one array.
    Names that are still crowded are cut into more slices."""
    slices = SLICES[level] if level < len(SLICES) else length

    def cut_up(batches):
        for b in batches:
            rows = []
            for anchor, name, same, n, part in zip(*(c.to_pylist() for c in b.columns), strict=True):
                for first, last, to in sliced(part, anchor, slices, length):
                    own = part[first : last + length]
                    rows.append((name, same, first, last, n, anchor, to, xxhash.xxh3_64_intdigest(own), own))
            if rows:
                columns = list(zip(*rows, strict=True))
                kinds = [*[pa.int64()] * 6]
                yield pa.RecordBatch.from_arrays(
                    [*(pa.array(c, k) for c, k in zip(columns, kinds, strict=False)), *(pa.array(signed(np.array(c, dtype=np.uint64))) for c in columns[6:8]), pa.array(columns[8], pa.binary())],
                    ["name", "same", "first", "last", "n", "anchor", "to", "as", "part"],
                )

    columns = [F.col(c) for c in ("anchor", "name", "same", "n", "part")]
    subs = stored(pieces.select(*columns).mapInArrow(cut_up, "name long, same long, first long, last long, n long, anchor long, to long, `as` long, part binary"), "slices")
    distinct = subs.groupBy("to", "as").agg(F.sum("n").alias("n"), F.min("anchor").alias("anchor"), F.first("part").alias("part"))
    crowds = subs.select("to", "as").distinct().groupBy("to").agg(F.count(F.lit(1)).alias("m"))
    inner = stored(distinct.join(crowds, "to").withColumnsRenamed({"to": "name", "as": "same"}), "sliced")
    found = _by_arrays(inner.where(f"m > 1 and m <= {crowd}"), length)
    still = inner.where(F.col("m") > crowd)
    if not still.isEmpty():
        found = found.unionByName(_by_context(still, crowd, length, level + 1))
    known = _with_equals(inner, found).withColumnsRenamed({"name": "to", "same": "as"})
    hit = subs.select("name", "same", "first", "last", "to", "as").join(known, ["to", "as"])
    first, last = F.col("first"), F.col("last")
    whole = F.array(F.struct(first.alias("a"), last.alias("b")))
    runs = F.when(F.col("runs").isNull(), whole).otherwise(_pairs(first))
    each = hit.select("name", "same", F.explode(runs).alias("r")).groupBy("name", "same").agg(F.array_sort(F.collect_set("r")).alias("r"))
    return each.select("name", "same", F.flatten(F.transform("r", lambda r: F.array(r["a"], r["b"]))).alias("runs"))


def _pairs(offset):
    """Flat runs as pairs (a, b), moved by an offset."""
    return F.transform(F.sequence(F.lit(0), F.floor(F.size("runs") / 2).cast("int") - 1), lambda i: F.struct((offset + F.element_at("runs", i * 2 + 1)).alias("a"), (offset + F.element_at("runs", i * 2 + 2)).alias("b")))


def _with_equals(distinct: DataFrame, found: DataFrame) -> DataFrame:
    """(name, same, runs) of all parts with repeated starts; runs is null for parts that equal another, which are repeated as a whole."""
    every = distinct.where("n > 1").select("name", "same", F.lit(None).cast("array<long>").alias("runs"))
    return every.unionByName(found.join(distinct.where("n = 1").select("name", "same"), ["name", "same"], "left_semi"))


def repeated_starts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, crowd: int = CROWD) -> tuple[DataFrame, DataFrame]:
    """(id, key, spans of starts lo..hi of repeated strings), and the rows (id, text, key).

    Parts (see :func:`repeated_parts`) go to suffix arrays by anchor. An anchor with more than `crowd` different parts would make one task's array grow with the data: its parts
    are cut by longer contexts first, so that several arrays share them.
    """
    parts, shared, base = repeated_parts(docs, id_col, text_col, length)
    pieces = _fetched(base, shared.where("m > 1"), length)
    if shared.where(F.col("m") > crowd).isEmpty():
        found = _by_arrays(pieces, length)
    else:
        pieces = stored(pieces, "pieces")
        found = _by_arrays(pieces.where(F.col("m") <= crowd), length).unionByName(_by_context(pieces.where(F.col("m") > crowd), crowd, length))
    known = _with_equals(shared.withColumnsRenamed({"anchor": "name", "content": "same"}), found).withColumnsRenamed({"name": "anchor", "same": "content"})
    hits = parts.join(known, ["anchor", "content"])
    lo = F.col("lo").cast("long")
    whole = F.array(F.struct(lo.alias("a"), F.col("hi").cast("long").alias("b")))
    spans = F.when(F.col("runs").isNull(), whole).otherwise(_pairs(lo))
    return hits.select("id", "key", F.transform(spans, lambda r: F.struct(r["a"].alias("lo"), r["b"].alias("hi"))).alias("spans")), base


def _found(names, pieces, length):
    runs = [_runs(s) for s in repeats_among(pieces, length)]
    return pa.RecordBatch.from_arrays([pa.array([a for a, _ in names], pa.int64()), pa.array([c for _, c in names], pa.int64()), pa.array(runs, pa.list_(pa.int64()))], ["name", "same", "runs"])


def covered(text: bytes, spans: list[dict] | None, length: int = LENGTH) -> list[tuple[int, int]]:
    """Byte ranges of a text that the strings from these starts cover."""
    out: list[list[int]] = []
    for lo, hi in sorted((s["lo"], s["hi"] + length) for s in spans or ()):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return [(a, b) for a, b in out]


def without_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, crowd: int = CROWD) -> DataFrame:
    """(id, n_bytes, n_removed, spans, kept): each row's text without the bytes that a string of `length` bytes covers which also starts anywhere else, in the same or another text.

    Texts are their UTF-8 bytes; null is empty; strings are judged on the input, overlapping ones included, and never cross texts. `kept` is binary, as a cut may fall within a
    character. Repeated rows repeat each other and are removed alike, and their spans are gathered once. Ids may be null; an empty table gives no rows; other columns are not read.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    hits, rows = repeated_starts(docs, id_col, text_col, length, crowd)
    # Stored, so that nothing but exchanges lies below the join and a row that is there very often can be split there.
    by_text = stored(hits.groupBy("id", "key").agg(F.flatten(F.collect_set("spans")).alias("spans")).withColumnsRenamed({"id": "hid", "key": "hkey"}), "spans")
    # The same rows by the same keys as where the parts were fetched: one exchange of the texts serves both.
    both = rows.join(by_text, F.col("id").eqNullSafe(F.col("hid")) & (F.col("key") == F.col("hkey")), "left").select("id", "text", "spans")

    def run(batches):
        for b in batches:
            sizes, gone, ranges, kept = [], [], [], []
            for t, s in zip(texts_of(b.column(1)), b.column(2).to_pylist(), strict=True):
                r = covered(t, s, length)
                at, keep = 0, []
                for lo, hi in r:
                    keep.append(t[at:lo])
                    at = hi
                keep.append(t[at:])
                sizes.append(len(t))
                gone.append(sum(hi - lo for lo, hi in r))
                ranges.append([x for lo, hi in r for x in (lo, hi)])
                kept.append(b"".join(keep))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sizes, pa.int64()), pa.array(gone, pa.int64()), pa.array(ranges, pa.list_(pa.int64())), pa.array(kept, pa.binary())], ["id", "n_bytes", "n_removed", "spans", "kept"])

    return both.mapInArrow(run, f"id {kind}, n_bytes long, n_removed long, spans array<long>, kept binary")


def op1_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    out = without_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select(F.col("id").alias("doc_id"), "n_bytes", "n_removed", F.floor(F.size("spans") / 2).cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))
