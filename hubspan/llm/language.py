"""Language identification with blended-spectrum presence kernels: Nyström landmarks and one-versus-rest kernel ridge regression."""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hubspan.llm.kernels import LOWER, texts_of

#: Lengths of the n-grams (UTF-8 bytes, A-Z lower-cased) and the number of bits that their presence is hashed to.
LENGTHS = (1, 2, 3, 4)
BITS = 1 << 14
#: A longer text is scored piece by piece, and the pieces' scores are averaged by length.
PIECE = 4096
#: The bound of the labelled sample: documents for each language, pieces of each, spread evenly over the document.
DOCS_PER_LANG = 400
PIECES_PER_DOC = 4
LANDMARKS = 384
RIDGE = 1e-3
#: Steepness of the map from margins to scores.
STEEP = 6.0
UNKNOWN = "und"
#: A text of fewer bytes is too short for a floor of its margin. A floor lies SLACK below what all but a hundredth of labelled pieces reach, and at most at TOP: there, every
#: language's own classifier says no.
SHORTEST, SLACK, TOP = 16, 0.15, -0.03
STEP = 1e-5
#: Bytes of the stretches by which longer texts get a second hearing, about, and the margin that one of them needs.
STRETCH, YES = 256, 0.05

LETTER = re.compile(r"[^\W\d_]")
ASCII_LETTER = re.compile(rb"[A-Za-z]")


def pieces_of(text: bytes) -> list[bytes]:
    """Pieces of nearly equal lengths that overlap by an n-gram."""
    n = max(1, -(-len(text) // PIECE))
    size = -(-len(text) // n) if text else 0
    return [text[i * size : (i + 1) * size + max(LENGTHS) - 1] for i in range(n)]


def presence(piece: bytes, out: np.ndarray) -> None:
    """Sets the bits of the n-grams of all lengths that a piece holds."""
    b = np.frombuffer(piece.translate(LOWER), dtype=np.uint8).astype(np.uint32)
    code = np.zeros(len(b), dtype=np.uint32)
    for n in range(1, max(LENGTHS) + 1):
        if len(b) < n:
            return
        code = (code[: len(b) - n + 1] << np.uint32(8)) | b[n - 1 :]
        if n in LENGTHS:
            out[((code ^ np.uint32(n * 0x1000193)) * np.uint32(2654435761)) >> np.uint32(18)] = 1


def kernel(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Shared n-grams over the geometric mean of the numbers present."""
    nx, ny = np.maximum(x.sum(axis=1), 1), np.maximum(y.sum(axis=1), 1)
    return (x @ y.T) / np.sqrt(nx[:, None] * ny[None, :])


class Classifier:
    """One weight vector a language, folded through the landmarks; scores are products of presence rows with it."""

    def __init__(self, langs: list[str], weights: np.ndarray):
        self.langs, self.weights = langs, weights

    @classmethod
    def fit(cls, rows: list[bytes], labels: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> Classifier:
        """`rows` are packed presence bits. Landmarks are taken in turn from each language; its count weighs a language's rows."""
        langs = sorted(set(labels))
        if not langs:
            return cls([], np.zeros((BITS, 0), dtype=np.float32))
        by = {g: [i for i, x in enumerate(labels) if x == g] for g in langs}
        each = max(landmarks // len(langs), 4)
        chosen = [i for g in langs for i in by[g][:: max(1, len(by[g]) // each)][:each]]
        unpack = lambda some: np.unpackbits(np.frombuffer(b"".join(some), dtype=np.uint8).reshape(-1, BITS // 8), axis=1, bitorder="little").astype(np.float32)
        marks = unpack([rows[i] for i in chosen])
        kmm = kernel(marks, marks).astype(np.float64)
        values, vectors = np.linalg.eigh(kmm)
        good = values > 1e-8 * values.max()
        root = vectors[:, good] / np.sqrt(values[good])
        gram, right = np.zeros((good.sum(), good.sum())), np.zeros((good.sum(), len(langs)))
        for first in range(0, len(rows), 256):
            phi = kernel(unpack(rows[first : first + 256]), marks) @ root
            w = np.array([1.0 / len(by[x]) for x in labels[first : first + 256]])[:, None]
            y = np.array([[1.0 if x == g else -1.0 for g in langs] for x in labels[first : first + 256]])
            gram += phi.T @ (phi * w)
            right += phi.T @ (y * w)
        alpha = root @ np.linalg.solve(gram + ridge * np.eye(len(gram)), right)
        fold = marks.T @ (alpha / np.sqrt(np.maximum(marks.sum(axis=1), 1))[:, None])
        return cls(langs, fold.astype(np.float32))

    def scores(self, texts: list[bytes]) -> np.ndarray:
        """Margins of each text for each language."""
        total = np.zeros((len(texts), len(self.langs)))
        sizes = np.zeros(len(texts))
        queue: list[tuple[int, bytes]] = []

        def drain() -> None:
            x = np.zeros((len(queue), BITS), dtype=np.float32)
            for row, (_, p) in zip(x, queue, strict=True):
                presence(p, row)
            margin = (x @ self.weights) / np.sqrt(np.maximum(x.sum(axis=1), 1))[:, None]
            for m, (i, p) in zip(margin, queue, strict=True):
                total[i] += m * len(p)
                sizes[i] += len(p)
            queue.clear()

        for i, t in enumerate(texts):
            for p in pieces_of(t):
                queue.append((i, p))
                if len(queue) == 128:
                    drain()
        if queue:
            drain()
        return total / np.maximum(sizes, 1)[:, None]

    def predict(self, texts: list[bytes]) -> tuple[list[str], list[float], list[float]]:
        """Language, score and largest margin; no letter gives `und` and 0."""
        if not self.langs:
            return [UNKNOWN] * len(texts), [0.0] * len(texts), [0.0] * len(texts)
        margin = self.scores(texts)
        e = np.exp(STEEP * (margin - margin.max(axis=1, keepdims=True)))
        share = e.max(axis=1) / e.sum(axis=1)
        best = margin.argmax(axis=1)
        lettered = [bool(ASCII_LETTER.search(t) or LETTER.search(t.decode())) for t in texts]
        return [self.langs[b] if ok else UNKNOWN for b, ok in zip(best.tolist(), lettered, strict=True)], [float(s) if ok else 0.0 for s, ok in zip(share.tolist(), lettered, strict=True)], [float(m) if ok else 0.0 for m, ok in zip(margin.max(axis=1).tolist(), lettered, strict=True)]


def remainder(id_col: str, by: int) -> Column:
    return F.crc32(F.encode(F.col(id_col).cast("string"), "UTF-8")) % by


def _sample(docs: DataFrame, id_col: str, text_col: str, label_col: str, docs_per_lang: int) -> DataFrame:
    """(text, label) of at most `docs_per_lang` labelled documents of each language, chosen by a hash of their ids, which are read first, so that the texts are read once."""
    labelled = docs.where(F.col(label_col).isNotNull() & F.col(text_col).isNotNull())
    order = Window.partitionBy("label").orderBy("h", "id")
    each = labelled.select(F.col(id_col).alias("id"), F.col(label_col).alias("label")).withColumn("h", F.pmod(F.xxhash64("id"), F.lit(1 << 40)))
    # A language's share of hashes, one row a language, that holds about twice the documents wanted, and at least all of few.
    share = each.groupBy("label").agg(F.count(F.lit(1)).alias("n")).select(F.col("label").alias("l"), ((2.0 * docs_per_lang + 100) / F.col("n") * (1 << 40)).alias("below"))
    ids = each.join(F.broadcast(share), F.col("label") == F.col("l")).where(F.col("h") < F.col("below")).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= docs_per_lang)
    ids = ids.select("id", "label").distinct()
    texts = labelled.select(F.col(id_col).alias("tid"), F.col(text_col).alias("text"), F.col(label_col).alias("tl")).join(F.broadcast(ids), (F.col("tid") == F.col("id")) & (F.col("tl") == F.col("label")))
    return texts.select("text", "label")


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "lang", docs_per_lang: int = DOCS_PER_LANG) -> Classifier:
    """A classifier from at most `docs_per_lang` documents of each language and at most PIECES_PER_DOC pieces of each (equal texts count once). Rows without an id are not learned from.

    The sample's presence bits, 2 KB a piece, go to the driver.
    """

    def run(batches):
        for b in batches:
            rows, labels = [], []
            for t, label in zip(texts_of(b.column(0)), b.column(1).to_pylist(), strict=True):
                parts = pieces_of(t) if t else []
                for k in range(min(len(parts), PIECES_PER_DOC)):
                    row = np.zeros(BITS, dtype=np.uint8)
                    presence(parts[k * len(parts) // min(len(parts), PIECES_PER_DOC)], row)
                    rows.append(np.packbits(row, bitorder="little").tobytes())
                    labels.append(label)
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.binary()), pa.array(labels, pa.string())], ["bits", "label"])

    texts = _sample(docs, id_col, text_col, label_col, docs_per_lang)
    found = sorted(set(map(tuple, texts.mapInArrow(run, "bits binary, label string").collect())), key=lambda r: (r[1], bytes(r[0])))
    return Classifier.fit([bytes(r[0]) for r in found], [r[1] for r in found])


def floors(docs: DataFrame, model: Classifier, text_col: str = "text", label_col: str = "lang") -> list[float]:
    """The least margin that a text of a learned language is expected to have, for each number of bits of its length in bytes.

    Every document with a learned label is cut to each length that it has, at a place that its text gives; the floor is what all but a hundredth of the pieces reach, less SLACK, but
    no more than TOP, and does not fall with the length. Lengths under SHORTEST bytes have no floor. Margins are rounded down to steps of STEP and counted, so the driver gets a row
    for each step that occurs at a length, however many documents there are.
    """
    sent = docs.sparkSession.sparkContext.broadcast((model.langs, model.weights))
    levels = range(SHORTEST.bit_length(), PIECE.bit_length() + 1)

    def run(batches):
        m = Classifier(*sent.value)
        for b in batches:
            texts = texts_of(b.column(0))
            for first in range(0, len(texts), 1000):
                pieces, level = [], []
                for t in texts[first : first + 1000]:
                    at = zlib.crc32(t)
                    for n in levels:
                        size = 1 << (n - 1)
                        if len(t) >= size:
                            place = at % (len(t) - size + 1)
                            pieces.append(t[place : place + size])
                            level.append(n)
                margin = m.scores(pieces).max(axis=1) if pieces else np.empty(0)
                yield pa.RecordBatch.from_arrays([pa.array(level, pa.int32()), pa.array(np.floor(margin / STEP).astype(np.int64), pa.int64())], ["level", "step"])

    known = docs.where(F.col(label_col).isin(model.langs) & F.col(text_col).isNotNull())
    found = known.select(text_col).mapInArrow(run, "level int, step long").groupBy("level", "step").agg(F.count(F.lit(1)).alias("n")).toPandas()
    out, now = [-np.inf] * (PIECE.bit_length() + 1), -np.inf
    for n in levels:
        own = found[found["level"] == n].sort_values("step")
        now = max(now, min(TOP, counted_quantile(own["step"].to_numpy() * STEP, own["n"].to_numpy(), 0.01) - SLACK)) if len(own) else now
        out[n] = now
    return out


def counted_quantile(values: np.ndarray, counts: np.ndarray, q: float) -> float:
    """The quantile (as numpy's, between the two nearest) of values in order, each of which occurs a number of times."""
    ends = np.cumsum(counts)
    place = q * (int(ends[-1]) - 1)
    low, high = (values[np.searchsorted(ends, at, side="right")] for at in (int(np.floor(place)), int(np.ceil(place))))
    return float(low + (high - low) * (place - np.floor(place)))


def identify(docs: DataFrame, model: Classifier, text_col: str = "text") -> DataFrame:
    """The rows with lang_pred, score and margin: the language of every whole text, how sure it is (0 to 1), and the largest margin that a language's own classifier gives.

    Null texts and texts without a letter are `und` with score and margin 0. Columns of these names are replaced. Repeated rows stay; an empty table gives no rows.
    """
    sent = docs.sparkSession.sparkContext.broadcast((model.langs, model.weights))
    own = ("lang_pred", "score", "margin")
    keep = [f for f in docs.schema.fields if f.name not in own]
    place = [f.name for f in keep].index(text_col)

    def run(batches):
        m = Classifier(*sent.value)
        for b in batches:
            lang, score, margin = [], [], []
            texts = texts_of(b.column(place))
            for first in range(0, len(texts), 1000):
                for held, more in zip((lang, score, margin), m.predict(texts[first : first + 1000]), strict=True):
                    held += more
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(margin, pa.float64())], [*(f"k{i}" for i in range(len(keep))), *own])

    shape = T.StructType([T.StructField(f"k{i}", f.dataType) for i, f in enumerate(keep)]).add("lang_pred", "string").add("score", "double").add("margin", "double")
    out = docs.select(*[F.col(f"`{f.name}`").alias(f"k{i}") for i, f in enumerate(keep)]).mapInArrow(run, shape)
    return out.select(*[F.col(f"k{i}").alias(f.name) for i, f in enumerate(keep)], *own)


def op9_language(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = fit(docs.where(remainder("doc_id", 5) != 0))
    found = identify(docs.select("doc_id", "text"), model)
    return found.select("doc_id", F.coalesce(remainder("doc_id", 5) == 0, F.lit(False)).alias("held_out"), "lang_pred", "score")


def claimed(model: Classifier, least: list[float], texts: list[bytes]) -> list[bool]:
    """Whether a text is in one of the learned languages: it has a letter, and the margin that texts of its length have, or else a stretch of it that some language's own classifier says yes to."""
    lang, _, margin = model.predict(texts)
    out = [g != UNKNOWN and x >= least[min(len(t).bit_length(), len(least) - 1)] for g, x, t in zip(lang, margin, texts, strict=True)]
    for i, t in enumerate(texts):
        if not out[i] and lang[i] != UNKNOWN and len(t) > STRETCH:
            n = len(t) // STRETCH
            out[i] = bool(model.scores([t[len(t) * k // n : len(t) * (k + 1) // n] for k in range(n)]).max() >= YES)
    return out


def known_languages(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents go whose text has no letter, or is in none of the learned languages (see :func:`claimed`); texts that mix learned languages stay.

    The margins' floors are set on all labelled documents of the fifth that is not learned from (see :func:`floors`). If no language was learned, all rows stay. Columns may have any names; null
    ids and repeated rows are rows of their own.
    """
    model = fit(docs.where(remainder("doc_id", 5) != 0))
    if not model.langs:
        return docs
    sent = spark.sparkContext.broadcast((model.langs, model.weights, floors(docs.where(remainder("doc_id", 5) == 0), model)))

    place = docs.columns.index("text")

    def run(batches):
        *parts, least = sent.value
        m = Classifier(*parts)
        for b in batches:
            texts = texts_of(b.column(0).field(place))
            kept = [ok for first in range(0, len(texts), 1000) for ok in claimed(m, least, texts[first : first + 1000])]
            yield pa.RecordBatch.from_arrays([b.column(0).filter(pa.array(kept, pa.bool_()))], ["doc"])

    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"))
    return rows.mapInArrow(run, T.StructType([rows.schema["doc"]])).select("doc.*")
