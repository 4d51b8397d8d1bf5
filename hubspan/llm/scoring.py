"""Language-model scores of whole documents: corpus counts, a recurrent model trained where the data are, and a pass that scores."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hubspan.llm import gru
from hubspan.llm.kernels import NON_SPACE, signed, slices, span_hashes, texts_of, words_of
from hubspan.scratch import cut, stored

#: Words that every task knows the counts of; the others' are joined.
HEAD = 65_536
#: Tokens of a training segment, and the rounds that the segments are dealt to: each segment trains once.
SEGMENT, ROUNDS = 240, 2
#: Tokens that a copy of the model trains on, and the most copies (beyond, each has more tokens).
COPY_TOKENS, MOST_COPIES = 2_000_000, 20_000
#: Numbers in a row of parameters, and rows that are averaged together first.
CHUNK, SALTS = 16_384, 32
#: The token that ends a text.
END_TOKEN = 0
_FLUSH = 2_000_000


def tokens_of(texts: list[bytes]):
    """(first index, number of texts, token of each word, where each text's words begin) for runs of texts; a token is a 64-bit hash of the lower-cased word."""
    for first, last in slices(texts):
        joined, starts, ends, at = words_of(texts[first:last], NON_SPACE)
        h = span_hashes(np.frombuffer(joined, dtype=np.uint8), starts, ends)
        h[h == END_TOKEN] = 1
        yield first, last - first, h, at


def _merge(held: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    keys, inverse = np.unique(np.concatenate([k for k, _ in held]), return_inverse=True)
    return keys, np.bincount(inverse, weights=np.concatenate([n for _, n in held]).astype(np.float64), minlength=len(keys)).astype(np.int64)


def token_counts(texts: DataFrame) -> DataFrame:
    """(token, n) over all texts (one column): every word, and one end for each text. Counted within tasks first."""

    def run(batches):
        held: list[tuple[np.ndarray, np.ndarray]] = []
        ends = size = 0

        def out():
            k, n = _merge(held)
            return pa.RecordBatch.from_arrays([pa.array(signed(k)), pa.array(n)], ["token", "n"])

        for b in batches:
            ends += b.num_rows
            for _, _, h, _ in tokens_of(texts_of(b.column(0))):
                k, n = np.unique(h, return_counts=True)
                held.append((k, n))
                size += len(k)
                if size > _FLUSH:
                    k, n = _merge(held)
                    held, size = [(k, n)], len(k)
                    if size > _FLUSH // 2:
                        yield out()
                        held, size = [], 0
        if ends:
            held.append((np.array([END_TOKEN], dtype=np.uint64), np.array([ends])))
            yield out()

    return texts.mapInArrow(run, "token long, n long").groupBy("token").agg(F.sum("n").alias("n"))


class Vocabulary:
    """The counts of the frequent tokens, and the recurrent model's words among them."""

    def __init__(self, tokens: np.ndarray, counts: np.ndarray, total: int, kinds: int):
        order = np.lexsort((tokens, -counts))
        words = order[: gru.END]
        words = words[tokens[words] != END_TOKEN]
        rank = np.full(len(tokens), gru.OTHER, dtype=np.int32)
        rank[words] = np.arange(len(words))
        rank[tokens == END_TOKEN] = gru.END
        by = np.argsort(tokens)
        self.tokens, self.counts, self.rank = tokens[by], counts[by], rank[by]
        self.total, self.kinds = total, kinds
        self.frequency = np.zeros(gru.WORDS)
        inside = rank != gru.OTHER
        self.frequency[rank[inside]] = counts[inside]
        self.frequency[gru.OTHER] = total - counts[inside].sum()
        #: What the words without an output of their own share, smoothed, with one for all unseen.
        self.rest = (total - int(counts[inside].sum())) + (kinds - int(inside.sum())) + 1

    def look_up(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Count (-1: not among the frequent) and the model's word of each token."""
        if not len(self.tokens):
            return np.full(len(h), -1), np.full(len(h), gru.OTHER, dtype=np.int32)
        slot = np.minimum(np.searchsorted(self.tokens, h), len(self.tokens) - 1)
        hit = self.tokens[slot] == h
        return np.where(hit, self.counts[slot], -1), np.where(hit, self.rank[slot], gru.OTHER).astype(np.int32)


def frequent(counts: DataFrame, most: int = HEAD) -> Vocabulary:
    """The tokens above the least count that leaves no more than `most`; found by a histogram, so that no more than these reach the driver."""
    stats = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    level = F.floor(F.log2("n") * 64).cast("int")
    bins = sorted(((r["level"], r["k"]) for r in counts.groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("k")).collect()), reverse=True)
    total, least = 0, None
    for b, k in bins:
        if total + k > most:
            break
        total, least = total + k, b
    kept = counts.where((level >= F.lit(least if least is not None else 1 << 30)) | (F.col("token") == END_TOKEN)).select("token", "n").toArrow()
    return Vocabulary(kept["token"].to_numpy().view(np.uint64), kept["n"].to_numpy(), int(stats[0]), int(stats[1]))


def encode(docs: DataFrame, vocabulary: Vocabulary) -> DataFrame:
    """Each row (id, text, held_out) as the model's words, sums over its frequent tokens, and its other tokens."""
    sent = docs.sparkSession.sparkContext.broadcast(vars(vocabulary))
    kind = docs.schema["id"].dataType.simpleString()

    def run(batches):
        v = Vocabulary.__new__(Vocabulary)
        vars(v).update(sent.value)
        c_end = v.look_up(np.array([END_TOKEN], dtype=np.uint64))[0][0]
        task, at_row = TaskContext.get().partitionId() << 33, 0
        for b in batches:
            words, n_tokens, known, base, rest, n_rest, tails = [], [], [], [], [], [], []
            for _, n, h, at in tokens_of(texts_of(b.column(1))):
                c, rank = v.look_up(h)
                log = np.log10(np.maximum(c, 0) + 1.0)
                head, other = c >= 0, rank == gru.OTHER
                add = lambda x, at=at: np.add.reduceat(np.append(x, 0), at[:-1]) * (np.diff(at) > 0)
                n_tokens += (np.diff(at) + 1).tolist()
                known += (add((c > 0).astype(np.int64)) + int(c_end > 0)).tolist()
                base += (add(log) + math.log10(max(c_end, 0) + 1)).tolist()
                rest += add(np.where(other, log, 0.0)).tolist()
                n_rest += add(other.astype(np.int64)).tolist()
                rank = rank.astype("<u2")
                end = np.array([gru.END], dtype="<u2").tobytes()
                for lo, hi in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                    words.append(rank[lo:hi].tobytes() + end)
                    tails.append(signed(h[lo:hi][~head[lo:hi]]))
            rows = np.arange(at_row, at_row + b.num_rows) + task
            at_row += b.num_rows
            yield pa.RecordBatch.from_arrays(
                [pa.array(rows), b.column(0), b.column(2), pa.array(n_tokens, pa.int64()), pa.array(known, pa.int64()), pa.array(base, pa.float64()), pa.array(rest, pa.float64()), pa.array(n_rest, pa.int64()), pa.array(words, pa.binary()), pa.array(tails, pa.list_(pa.int64()))],
                ["row", "id", "held_out", "n_tokens", "known", "base", "rest", "n_rest", "words", "tail"],
            )

    return docs.select("id", "text", "held_out").mapInArrow(run, f"row long, id {kind}, held_out boolean, n_tokens long, known long, base double, rest double, n_rest long, words binary, tail array<long>")


def _chosen(mark: int, words: np.ndarray, turn: int):
    """(segment, word before it) of the segments of a text that train in this round."""
    for k in range(0, len(words), SEGMENT):
        drawn = (mark * 0x9E3779B97F4A7C15 + k * 0xD6E8FEB86659FD93) & 0xFFFFFFFFFFFFFFFF
        if (drawn >> 40) % ROUNDS == turn:
            yield words[k : k + SEGMENT], int(words[k - 1]) if k else gru.END


def deal(encoded: DataFrame, tokens: int) -> DataFrame:
    """(mark, words) of the training texts, in as many partitions as copies of the model train. Which texts meet, and in what order, depends on their ids and words only, not on how
    the table is stored; equal rows are counted first and told apart by a number, so very many of them are spread."""
    copies = max(1, min(MOST_COPIES, -(-tokens // COPY_TOKENS)))
    each = encoded.where(~F.col("held_out")).select(F.xxhash64("id", "words").alias("own"), "words").groupBy("own", "words").agg(F.count(F.lit(1)).alias("n"))
    one = each.select("own", "words", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n"))).alias("i")).select(F.xxhash64("own", "i").alias("mark"), "words")
    return cut(one.repartition(copies, "mark").sortWithinPartitions("mark", "words"))


def train(encoded: DataFrame, vocabulary: Vocabulary) -> dict[str, np.ndarray]:
    """The model's parameters: in each round every task trains a copy on its own texts' segments, and the copies are averaged by their numbers of tokens, in a fixed order."""
    spark = encoded.sparkSession
    params = gru.start(vocabulary.frequency)
    texts = deal(encoded, vocabulary.total)
    for turn in range(ROUNDS):
        sent = spark.sparkContext.broadcast(params)

        def run(batches, sent=sent, turn=turn):
            mine = {k: v.copy() for k, v in sent.value.items()}
            optimiser, seen, held, before = gru.Adam(mine), 0, [], []
            for b in batches:
                for mark, words in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                    for segment, last in _chosen(mark, np.frombuffer(words, dtype="<u2").astype(np.int32), turn):
                        held.append(segment)
                        before.append(last)
                    if len(held) >= 6 * gru.lanes_now(optimiser):
                        seen += gru.train(mine, held, optimiser, before)
                        held, before = [], []
            if held:
                seen += gru.train(mine, held, optimiser, before)
            if seen:
                flat = gru.packed(mine)
                parts, copy = range(0, len(flat), CHUNK), TaskContext.get().partitionId()
                same = lambda x, kind: pa.array([x] * len(parts), kind)
                yield pa.RecordBatch.from_arrays([pa.array([k // CHUNK for k in parts], pa.int32()), same(copy % SALTS, pa.int32()), same(copy, pa.int32()), same(float(seen), pa.float64()), pa.array([flat[k : k + CHUNK].astype("<f4").tobytes() for k in parts], pa.binary())], ["part", "salt", "copy", "weight", "data"])

        shape = "part int, salt int, copy int, weight double, data binary"
        copies = texts.mapInArrow(run, shape)
        once = copies.groupBy("part", "salt").applyInPandas(_mean, shape)
        final = once.withColumn("salt", F.lit(0)).groupBy("part").applyInPandas(_mean, shape).collect()
        if final:
            flat = np.concatenate([np.frombuffer(r["data"], dtype="<f4") for r in sorted(final, key=lambda r: r["part"])])
            params = gru.unpacked(flat, params)
    return params


def _mean(rows: pd.DataFrame) -> pd.DataFrame:
    rows = rows.sort_values("copy")
    total = sum(np.frombuffer(d, dtype="<f4").astype(np.float64) * w for d, w in zip(rows["data"], rows["weight"], strict=True))
    weight = float(rows["weight"].sum())
    return pd.DataFrame({"part": [int(rows["part"].iloc[0])], "salt": [int(rows["salt"].iloc[0])], "copy": [int(rows["copy"].iloc[0])], "weight": [weight], "data": [(total / weight).astype("<f4").tobytes()]})


def score(docs: DataFrame, held_out, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, held_out, n_tokens, n_known, train_tokens, base_score, score): base-10 logarithms of each whole text's probability.

    `held_out` is a boolean column of docs; rows where it is false (or null) are learned from. Tokens are lower-cased words between white space and one end for each text. The base
    is a unigram model, smoothed by one, over all training tokens. `score` is the recurrent model's: its words are the most frequent ones, each with an output of its own; any
    other word has the probability of OTHER times its smoothed share among them, so both models give every text a probability. Counts cover all training texts; the model
    trains on every segment of all training texts, once, and comes out the same however the rows are stored. Null and empty texts have the end only. Nothing to learn from gives counts of 0 and a uniform model. Repeated
    rows count as often as they are there; ids may be null or repeat; other columns are not read; an empty table gives no rows.
    """
    base = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), F.coalesce(held_out, F.lit(False)).alias("held_out"))
    counts = stored(token_counts(base.where(~F.col("held_out")).select("text")), "counts")
    vocabulary = frequent(counts)
    encoded = stored(encode(base, vocabulary), "encoded")
    params = train(encoded, vocabulary)
    sent = docs.sparkSession.sparkContext.broadcast(params)

    def run(batches):
        p = sent.value
        for b in batches:
            words = [np.frombuffer(w, dtype="<u2").astype(np.int32) for w in b.column(b.num_columns - 1).to_pylist()]
            out, first, size = [], 0, 0
            for i, w in enumerate(words):
                size += len(w)
                if size > 1_500_000:
                    out.append(gru.score(p, words[first : i + 1]))
                    first, size = i + 1, 0
            if first < len(words):
                out.append(gru.score(p, words[first:]))
            ll = np.concatenate(out) / math.log(10) if out else np.empty(0)
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(ll)], [*b.schema.names[:-1], "model"])

    names = ["row", "id", "held_out", "n_tokens", "known", "base", "rest", "n_rest"]
    shape = ", ".join(f"{n} {encoded.schema[n].dataType.simpleString()}" for n in names) + ", model double"
    scored = encoded.select(*names, "words").mapInArrow(run, shape)
    tails = encoded.select("row", F.explode("tail").alias("token")).groupBy("row", "token").agg(F.count(F.lit(1)).alias("k"))
    tails = tails.join(counts, "token").groupBy("row").agg(F.sum("k").alias("tail_known"), F.sum(F.col("k") * F.log10(F.col("n") + 1)).alias("tail_log"))
    both = scored.join(tails, "row", "left")
    n, v = vocabulary.total, vocabulary.kinds
    known, log = F.coalesce("tail_known", F.lit(0)), F.coalesce("tail_log", F.lit(0.0))
    return both.select(
        "id",
        "held_out",
        "n_tokens",
        (F.col("known") + known).cast("long").alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"),
        (F.col("base") + log - F.col("n_tokens") * math.log10(n + v + 1)).alias("base_score"),
        (F.col("model") + F.col("rest") + log - F.col("n_rest") * math.log10(vocabulary.rest)).alias("score"),
    )


def op5_recurrent_scores(spark, sf_dir: str) -> DataFrame:
    held = F.crc32(F.encode(F.col("doc_id").cast("string"), "UTF-8")) % 7 == 2
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet"), held).withColumnRenamed("id", "doc_id")
