"""Benchmark decontamination by suffix arrays over the training words."""

from __future__ import annotations

import bisect

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hubspan.llm.kernels import ALNUM, slices, span_hashes, texts_of, words_of

#: Words in a window.
WINDOW = 10
#: The test set goes to the executors in blocks of at most so many bytes of text.
BLOCK_BYTES = 8 << 20
#: Bytes of training texts that are searched for one block after the other, if there are several.
SHARD_BYTES = 64 << 20


def suffix_order(code: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Positions in order of the words from there to the end of their item; equal ones in order of place. By doubling the words that are compared."""
    n = len(code)
    place = np.arange(n)
    rank, width = code.astype(np.int64), 1
    while True:
        after = np.where(place + width < ends, rank[np.minimum(place + width, max(n - 1, 0))] + 1, 0) if n else rank
        order = np.lexsort((place, after, rank))
        r, a = rank[order], after[order]
        new = np.zeros(n, dtype=np.int64)
        new[order] = np.cumsum(np.concatenate([[0], ((np.diff(r) != 0) | (np.diff(a) != 0)).astype(np.int64)])[:n])
        width *= 2
        if not n or width > int((ends - place).max()) or new.max() == n - 1:
            return order
        rank = new


class TestSuffixes:
    """The words of a block of test items, coded by rank, and every suffix that starts a window. Words are their 64-bit hashes; they are not compared byte by byte."""

    def __init__(self, items: list[tuple[str, bytes]], window: int = WINDOW):
        self.window = window
        names, texts = [n for n, _ in items], [t for _, t in items]
        joined, starts, ends, at = words_of(texts, ALNUM)
        hashes = span_hashes(np.frombuffer(joined, dtype=np.uint8), starts, ends)
        self.vocabulary = np.unique(hashes)
        code = (np.searchsorted(self.vocabulary, hashes) + 1).astype(">u4")
        self.names, self.item_at = names, np.asarray(at)
        self.code = code.astype(np.int64)
        self.item_ends = np.repeat(self.item_at[1:], np.diff(self.item_at))
        self.order = suffix_order(self.code, self.item_ends)
        owners: dict[bytes, set[str]] = {}
        for name, lo, hi in zip(names, at[:-1].tolist(), at[1:].tolist(), strict=True):
            for s in range(lo, max(hi - window, lo) + 1) if hi > lo else ():
                owners.setdefault(code[s : min(s + window, hi)].tobytes(), set()).add(name)
        ordered = sorted(owners)
        self.owners = [sorted(owners[k]) for k in ordered]
        self.words = np.array([len(k) // 4 for k in ordered], dtype=np.int64)
        self.low = np.array([k.ljust(4 * window, b"\0") for k in ordered], dtype=f"S{4 * window}")
        self.high = np.array([k.ljust(4 * window, b"\xff") for k in ordered], dtype=f"S{4 * window}")
        # Prefixes of one to three words that begin a window, and those that are a whole window.
        self.begins: list[np.ndarray] = []
        self.whole: list[np.ndarray] = []
        for d in (1, 2, 3):
            packed = [self._packed([int.from_bytes(k[4 * i : 4 * i + 4], "big") for i in range(d)]) for k in ordered if len(k) >= 4 * d]
            self.begins.append(np.unique(np.array(packed, dtype=np.int64)))
            self.whole.append(np.unique(np.array([p for p, k in zip(packed, (k for k in ordered if len(k) >= 4 * d), strict=True) if len(k) == 4 * d], dtype=np.int64)))

    @staticmethod
    def _packed(codes):
        """Up to three codes in one number; codes from 2^21 on fold, which keeps some positions in vain."""
        out = 0
        for c in codes:
            out = (out << 21) | (c & 0x1FFFFF)
        return out

    def _starts(self, code: np.ndarray, ends_at: np.ndarray) -> np.ndarray:
        """Positions that may start a window."""
        n = len(ends_at)
        kept = np.flatnonzero(code[:n])
        wide = code.astype(np.int64)
        done = np.zeros(0, dtype=np.int64)
        for d in range(3):
            packed = self._packed([wide[kept + i] for i in range(d + 1)])
            done = np.concatenate([done, kept[_among(packed, self.whole[d])]])
            kept = kept[_among(packed, self.begins[d]) & (kept + d < ends_at[kept])]
        return np.union1d(kept, done)

    def longest(self, code: np.ndarray, first: int, end: int) -> tuple[int, str, int]:
        """The longest run of words from `first` on that an item holds verbatim: its number of words, the item and the place in it. Narrows the range of test suffixes word by word."""
        lo, hi, d = 0, len(self.order), 0
        while first + d < end and code[first + d]:
            key = lambda j, d=d: int(self.code[self.order[j] + d]) if self.order[j] + d < self.item_ends[self.order[j]] else 0
            x = int(code[first + d])
            left = bisect.bisect_left(range(len(self.order)), x, lo, hi, key=key)
            right = bisect.bisect_right(range(len(self.order)), x, left, hi, key=key)
            if left == right:
                break
            lo, hi, d = left, right, d + 1
        at = int(self.order[lo])
        item = int(np.searchsorted(self.item_at, at, "right")) - 1
        return d, self.names[item], at - int(self.item_at[item])

    def find(self, texts: list[bytes]) -> tuple[list[np.ndarray], list[set[int]], np.ndarray, list[list[tuple[int, int, str, int]]]]:
        """For each text: which words are hit, which windows occur, its number of words, and verbatim matches (start, words, item, place in the item), each the longest from its
        start, that together cover what is hit."""
        joined, starts, ends, at = words_of(texts, ALNUM)
        hashes = span_hashes(np.frombuffer(joined, dtype=np.uint8), starts, ends)
        n, w = len(hashes), self.window
        code = np.zeros(n + w, dtype=">u4")
        if len(self.vocabulary) and n:
            slot = np.minimum(np.searchsorted(self.vocabulary, hashes), len(self.vocabulary) - 1)
            code[:n] = np.where(self.vocabulary[slot] == hashes, slot + 1, 0)
        counts = np.diff(at)
        text_of = np.repeat(np.arange(len(texts)), counts)
        ends_at = np.repeat(at[1:], counts)
        cover = np.zeros(n + 1, dtype=np.int64)
        found: list[set[int]] = [set() for _ in texts]
        usable = self._starts(code, ends_at) if len(self.low) and n else np.empty(0, dtype=np.int64)
        matched: list[list[tuple[int, int, str, int]]] = [[] for _ in texts]
        begins = np.zeros(n, dtype=bool)
        if len(usable):
            # The suffixes that any test suffix can share a word with, each cut after a window and at its text's end, in order.
            reach = usable[:, None] + np.arange(w)
            keys = np.where(reach < ends_at[usable][:, None], code[np.minimum(reach, n)], 0).astype(">u4")
            keys = np.ascontiguousarray(keys).view(f"S{4 * w}").ravel()
            order = np.argsort(keys, kind="stable")
            suffixes, keys = usable[order], keys[order]
            lo, hi = np.searchsorted(keys, self.low, "left"), np.searchsorted(keys, self.high, "right")
            for k in np.flatnonzero(hi > lo).tolist():
                hit, m = suffixes[lo[k] : hi[k]], int(self.words[k])
                begins[hit] = True
                np.add.at(cover, hit, 1)
                np.subtract.at(cover, hit + m, 1)
                for t in np.unique(text_of[hit]).tolist():
                    found[t].add(k)
        inside = np.cumsum(cover[:n]) > 0
        marks = [inside[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
        covered = 0
        for p in np.flatnonzero(begins).tolist():
            # A window that lies within the last match adds nothing.
            reach = p
            while reach < n and inside[reach] and reach < p + w:
                reach += 1
            if p >= covered or reach > covered:
                t, (words, item, place) = int(text_of[p]), self.longest(code, p, int(ends_at[p]))
                if p + words > covered:
                    matched[t].append((p - int(at[t]), words, item, place))
                    covered = p + words
        return marks, found, counts, matched


def _among(x: np.ndarray, ordered: np.ndarray) -> np.ndarray:
    if not len(ordered):
        return np.zeros(len(x), dtype=bool)
    slot = np.minimum(np.searchsorted(ordered, x), len(ordered) - 1)
    return ordered[slot] == x


def _blocks(items: DataFrame, most: int):
    """The test items, (name, UTF-8 text), in blocks of bounded size."""
    held, total = [], 0
    for row in items.toLocalIterator():
        text = (row[1] or "").encode()
        if held and total + len(text) > most:
            yield held
            held, total = [], 0
        held.append((str(row[0]), text))
        total += len(text) + 64
    if held:
        yield held


def _runs(marks: np.ndarray) -> list[int]:
    """The runs of hit words as start and length."""
    edge = np.diff(np.concatenate([[0], marks.astype(np.int8), [0]]))
    first = np.flatnonzero(edge == 1)
    return np.stack([first, np.flatnonzero(edge == -1) - first], axis=1).ravel().tolist()


def _maximal(found: list[tuple[int, int, str, int]]) -> list[tuple[int, int, str, int]]:
    """Without what lies within another match."""
    out, reach = [], -1
    for x in sorted(found, key=lambda x: (x[0], -x[1], x[2], x[3])):
        if x[0] + x[1] > reach:
            out.append(x)
            reach = x[0] + x[1]
    return out


#: A verbatim match: where it starts in the text, its words, and an item that holds it with the place there.
MATCH = T.StructType().add("start", "long").add("words", "long").add("item", "string").add("item_start", "long")
FOUND = T.StructType().add("n_words", "long").add("runs", T.ArrayType(T.LongType())).add("items", T.ArrayType(T.StringType())).add("matches", T.ArrayType(MATCH))
_MATCH = pa.struct([("start", pa.int64()), ("words", pa.int64()), ("item", pa.string()), ("item_start", pa.int64())])


def _scan(docs: DataFrame, items: DataFrame, window: int, block_bytes: int) -> DataFrame:
    """The rows (text, and another column `row` of any type) with what is found in each. One pass over the texts, whatever the number of blocks.

    With one block, a task holds its arrays and streams the texts. With several, it holds texts of about SHARD_BYTES and goes through the blocks, one block's arrays at a time.
    """
    context = docs.sparkSession.sparkContext
    sent = [context.broadcast(block) for block in _blocks(items, block_bytes)] or [context.broadcast([])]

    def tests_of(b):
        out = TestSuffixes(b.value, window)
        vars(b).pop("_value", None)  # the worker's copy; it is read again from the executor's file when it is needed
        return out

    def run(batches):
        only = tests_of(sent[0]) if len(sent) == 1 else None
        for shard in _shards(batches, 0 if only else SHARD_BYTES):
            texts = [t for b in shard for t in texts_of(b.column(0))]
            n_words = np.zeros(len(texts), dtype=np.int64)
            marks: list = [None] * len(texts)
            names: list[set[str]] = [set() for _ in texts]
            matched: list[list] = [[] for _ in texts]
            for b in sent:
                tests = only or tests_of(b)
                for first, last in slices(texts):
                    inside, found, counts, longest = tests.find(texts[first:last])
                    n_words[first:last] = counts
                    for i, m, f, x in zip(range(first, last), inside, found, longest, strict=True):
                        if f:
                            marks[i] = m.copy() if marks[i] is None else marks[i] | m
                            names[i].update(*(tests.owners[k] for k in f))
                            matched[i] += x
            at = 0
            for b in shard:
                own = slice(at, at + b.num_rows)
                at += b.num_rows
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column(1),
                        pa.array(n_words[own]),
                        pa.array([_runs(m) if m is not None else [] for m in marks[own]], pa.list_(pa.int64())),
                        pa.array([sorted(x) for x in names[own]], pa.list_(pa.string())),
                        pa.array([[dict(zip(("start", "words", "item", "item_start"), y, strict=True)) for y in _maximal(x)] for x in matched[own]], pa.list_(_MATCH)),
                    ],
                    ["row", "n_words", "runs", "items", "matches"],
                )

    return docs.select("text", "row").mapInArrow(run, T.StructType([docs.schema["row"], *FOUND.fields]))


def _shards(batches, most: int):
    """Lists of batches of about `most` bytes."""
    held, size = [], 0
    for b in batches:
        held.append(b)
        size += b.column(0).nbytes
        if size >= most:
            yield held
            held, size = [], 0
    if held:
        yield held


def matches(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(id, n_words, runs, items, matches): for each row its number of words, the hit runs of words as start and length, the test items found in it, and the verbatim matches.

    A window is `window` consecutive words of an item; an item of fewer words, but not none, is one window. Every shard of the training texts is turned into an array of its
    suffixes in order, cut to a window and to those that begin with a word that begins a window, and each test suffix is searched in it. `matches` are (start, words, item,
    item_start): from where hits begin, the longest run of words that an item holds verbatim, and one place where it does; they cover all that is hit, and none lies within another.
    Words are compared by 64-bit hashes. Null and empty texts have no words; a null item_id counts by the name 'None'; repeated rows are rows of their own; ids may be null or
    repeat; an empty test set hits nothing; other columns are not read. A test set over `block_bytes` is searched block by block within one pass over the texts.
    """
    base = docs.select(F.col(id_col).alias("row"), F.col(text_col).alias("text"))
    return _scan(base, items.select(item_col, item_text_col), window, block_bytes).withColumnRenamed("row", "id")


def digest(found: DataFrame) -> DataFrame:
    """(id, n_words, n_hit, n_items, items_sha256, contaminated) of :func:`matches`."""
    lengths = F.filter("runs", lambda _, i: i % 2 == 1)
    return found.select(
        "id",
        "n_words",
        F.aggregate(lengths, F.lit(0).cast("long"), lambda a, x: a + x).alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        (F.size("runs") > 0).alias("contaminated"),
    )


def op7_decontamination(spark, sf_dir: str) -> DataFrame:
    found = matches(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return digest(found).withColumnRenamed("id", "doc_id")


def clean(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents with a hit word go. Columns may have any names."""
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), "text")
    return _scan(rows, items, WINDOW, BLOCK_BYTES).where(F.size("runs") == 0).select("row.*")


OP7_SQL = r"""
WITH d AS (SELECT doc_id, row_number() OVER () AS rid, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(len(w), 10) AS m, array_to_string(w[s : s + least(len(w), 10) - 1], ' ') AS win
       FROM b, unnest(range(1, greatest(len(w) - 10, 0) + 2)) AS r(s) WHERE len(w) > 0),
lens AS (SELECT DISTINCT m FROM bw),
dw AS (SELECT rid, s, m, array_to_string(w[s : s + m - 1], ' ') AS win FROM d, unnest(range(1, len(w) + 1)) AS r(s), lens WHERE s + m - 1 <= len(w)),
h AS (SELECT rid, s, dw.m, item_id FROM dw JOIN bw USING (m, win)),
cov AS (SELECT rid, count(DISTINCT p) AS n_hit FROM (SELECT rid, unnest(range(s, s + m)) AS p FROM h) GROUP BY rid),
it AS (SELECT rid, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS names FROM (SELECT DISTINCT rid, CAST(item_id AS VARCHAR) AS i FROM h) GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN cov USING (rid) LEFT JOIN it USING (rid)
"""
