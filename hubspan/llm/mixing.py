"""Mixing sources to target weights: a multivariate-hypergeometric splitting tree over block quotas. DataFrame functions only."""

from __future__ import annotations

import json
import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hubspan.scratch import cut

#: Weights of the sources in code point order, repeating.
WEIGHTS = (5, 2, 1)
#: A source's target is at most so many times its size.
MOST_TIMES = 3
#: Output shards of the mix.
SHARDS = 16
#: Words in a block, and the most blocks that the quotas may add up to (blocks grow beyond).
BLOCK_WORDS = 2048
MOST_BLOCKS = 500_000_000
#: Rows of a source that one window numbers, about, and the most digits of digests by which a source is cut for that.
RANGE_ROWS, MOST_DIGITS = 25_000, 5
WORD = r"[^\x20\x09-\x0D]+"


def targets(sizes: list[int], weights: tuple[int, ...] = WEIGHTS, most_times: int = MOST_TIMES) -> list[float]:
    """Shares of the whole by weight; what is above `most_times` a source's size goes to the others by weight, until none is above."""
    w = [weights[i % len(weights)] for i in range(len(sizes))]
    order = sorted(range(len(sizes)), key=lambda i: (most_times * sizes[i] / w[i], i))
    left, open_weight = sum(sizes), sum(w)
    out = [0.0] * len(sizes)
    for n, i in enumerate(order):
        if left * w[i] <= most_times * sizes[i] * open_weight:
            for j in order[n:]:
                out[j] = w[j] * left / open_weight
            return out
        out[i] = float(most_times * sizes[i])
        left -= most_times * sizes[i]
        open_weight -= w[i]
    return out


def split_quotas(quotas: list[int], shards: int, seed: int) -> np.ndarray:
    """(source, shard) block counts: each node of the tree halves its shards and draws, without replacement, which sources' blocks go left."""
    rng = np.random.Generator(np.random.PCG64(seed))
    out = np.zeros((len(quotas), shards), dtype=np.int64)

    def split(first: int, last: int, have: np.ndarray) -> None:
        if last - first == 1:
            out[:, first] = have
            return
        middle = (first + last) // 2
        total = int(have.sum())
        left = total * (middle - first) // (last - first)
        went = rng.multivariate_hypergeometric(have, left, method="marginals") if total else have
        split(first, middle, went)
        split(middle, last, have - went)

    if quotas:
        split(0, shards, np.array(quotas, dtype=np.int64))
    return out


def _step(n: int, seed: int) -> int:
    """A multiplier that permutes 0..n-1."""
    a = (n * 618_034 // 1_000_000 + seed) % n if n > 1 else 1
    while math.gcd(a, n) != 1:
        a += 1
    return a


def _ranges(rows: DataFrame, n: int) -> DataFrame:
    """The rows with `range`, in order of h: its first digits, so many that a range has about RANGE_ROWS of the n rows. A range that equal rows crowd is cut by whole digests and
    by a number of the row; as equal rows are alike, it does not matter which of them is in front."""
    digits = 3
    while digits < MOST_DIGITS and n > 16**digits * RANGE_ROWS:
        digits += 1
    rows = rows.withColumn("range", F.substring("h", 1, digits))
    crowded = cut(rows.groupBy("src", "range").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > 4 * RANGE_ROWS)) if n > 4 * RANGE_ROWS else None
    if crowded is None or crowded.isEmpty():
        return rows
    many = crowded.select(F.col("src").alias("csrc"), F.col("range").alias("crange"), F.ceil(F.col("n") / RANGE_ROWS).alias("pieces"))
    salt = F.lpad(F.pmod(F.xxhash64("number"), F.col("pieces")).cast("string"), 9, "0")
    both = rows.join(many, F.col("src").eqNullSafe(F.col("csrc")) & (F.col("range") == F.col("crange")), "left")
    return both.withColumn("range", F.when(F.col("pieces").isNull(), F.col("range")).otherwise(F.concat_ws("-", "range", "h", salt))).drop("csrc", "crange", "pieces")


def mix(docs: DataFrame, keep: list[str], source_col: str = "source", text_col: str = "text", id_col: str = "doc_id", weights: tuple[int, ...] = WEIGHTS, most_times: int = MOST_TIMES, shards: int = SHARDS, block_words: int = BLOCK_WORDS, seed: int = 7) -> DataFrame:
    """Each row with the columns `keep`, and _size, _source_size, _target, _taken and _copies.

    A row's size is its number of words between white space (null text: 0). A source's documents, in an order that the digests of id and text fix, laid end to end and repeated,
    are its stream; its first `target` words (rounded) are cut into blocks of `block_words`. The tree deals each source's exact number of blocks to the shards, and a permutation
    of the blocks says which, so shards hold disjoint blocks in exact numbers. A row is taken as often as its passes begin in blocks that a shard has drawn: _copies has, for
    each, its words, block, shard, and its place within the shard's own shuffle, and _taken their words; all copies of a row but one are whole. :func:`write_shards` writes them.

    Null sources are one source, last in order. Null ids count as ''. Repeated rows and ids are rows of their own (which of two equal rows is cut is open). Empty tables give
    no rows; sources without words have target 0. The columns of `keep` may have any names but those five. One summary row a source goes to the driver, never rows of documents.
    `docs` is read more than once and must give the same rows in the same partitions each time, as stored tables do.
    """
    spark = docs.sparkSession
    text = F.coalesce(F.col(text_col), F.lit(""))
    key = F.md5(F.concat(F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.lit(" "), text))
    rows = docs.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(keep)], F.col(source_col).cast("string").alias("src"), F.regexp_count(text, F.lit(WORD)).cast("long").alias("size"), key.alias("h"), F.monotonically_increasing_id().alias("number"))
    rows = _ranges(rows, docs.count())
    sums = cut(rows.groupBy("src", "range").agg(F.sum("size").alias("words")))
    sources = sums.groupBy("src").agg(F.sum("words").alias("words")).orderBy(F.col("src").asc_nulls_last()).collect()

    sizes = [r["words"] for r in sources]
    goal = targets(sizes, weights, most_times)
    whole = [math.floor(t + 0.5) for t in goal]
    block = max(block_words, -(-sum(whole) // MOST_BLOCKS))
    quotas = [-(-q // block) for q in whole]
    dealt = split_quotas(quotas, shards, seed)
    plan = [
        {"psrc": r["src"], "total": size, "target": t, "passes": q // size if size else 0, "rest": q % size if size else 0, "blocks": n, "step": _step(n, seed), "upto": np.cumsum(d).tolist()}
        for r, size, t, q, n, d in zip(sources, sizes, goal, whole, quotas, dealt, strict=True)
    ]
    shape = "array<struct<psrc string, total long, target double, passes long, rest long, blocks long, step long, upto array<long>>>"
    plans = spark.range(1).select(F.inline(F.from_json(F.lit(json.dumps(plan)), shape)))
    starts = sums.select(F.col("src").alias("rsrc"), F.col("range").alias("rrange"), (F.sum("words").over(Window.partitionBy("src").orderBy("range")) - F.col("words")).alias("before"))
    starts = starts.join(plans, F.col("rsrc").eqNullSafe(F.col("psrc"))).drop("psrc")

    inside = Window.partitionBy("src", "range").orderBy("h", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = rows.withColumn("upto_row", F.sum("size").over(inside)).join(starts, F.col("src").eqNullSafe(F.col("rsrc")) & (F.col("range") == F.col("rrange")))
    offset = F.col("before") + F.col("upto_row") - F.col("size")
    part = F.greatest(F.lit(0), F.least(F.col("size"), F.col("rest") - offset))
    passes = F.transform(F.sequence(F.lit(0).cast("long"), F.col("passes")), lambda n: _copy(n, part, offset, block, seed))
    out = placed.withColumn("_copies", F.filter(passes, lambda c: (c["words"] > 0) & (c["shard"] < shards)))
    taken = F.aggregate("_copies", F.lit(0).cast("long"), lambda a, c: a + c["words"])
    return out.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(keep)], F.col("size").alias("_size"), F.col("total").alias("_source_size"), F.col("target").alias("_target"), taken.alias("_taken"), "_copies")


def _copy(n: Column, part: Column, offset: Column, block: int, seed: int) -> Column:
    """The n-th pass over a document: its words, block, the shard that has drawn the block (one beyond the last: none has), and place."""
    at = F.floor((n * F.col("total") + offset) / F.lit(block)).cast("long")
    turn = F.when(F.col("blocks") > 0, (at * F.col("step") + F.lit(seed)) % F.col("blocks"))
    shard = F.size(F.filter("upto", lambda u: u <= turn))
    words = F.when(n < F.col("passes"), F.col("size")).otherwise(part)
    return F.struct(words.alias("words"), at.alias("block"), shard.alias("shard"), F.xxhash64(F.lit(seed), F.col("h"), n).alias("place"))


def op6_mixing(spark, sf_dir: str) -> DataFrame:
    mixed = mix(spark.read.parquet(f"{sf_dir}/documents.parquet"), ["doc_id"])
    return mixed.select("doc_id", F.col("_size").alias("size"), F.col("_source_size").alias("source_size"), F.col("_target").alias("target"), F.col("_taken").alias("taken"))


def in_shards(mixed: DataFrame) -> DataFrame:
    """A row for each copy, with the columns that :func:`mix` kept and shard, block, place and words; columns of these names are replaced. Each task's rows are in the order of shard and place."""
    own = ("_size", "_source_size", "_target", "_taken", "_copies")
    kept = [c for c in mixed.columns if c not in (*own, "shard", "block", "place", "words")]
    flat = mixed.select(*[F.col(f"`{c}`") for c in kept], F.explode("_copies").alias("_copies")).select(*[F.col(f"`{c}`") for c in kept], "_copies.shard", "_copies.block", "_copies.place", "_copies.words")
    return flat.sortWithinPartitions("shard", "place")


def write_shards(mixed: DataFrame, path: str, files: int = 4) -> None:
    """Writes the mix as Parquet, a folder `shard=k` for each shard with some `files`: each holds a share of the shard's places, in order, so reading on is reading a shuffled shard."""
    share = F.pmod(F.shiftright("place", 32), F.lit(files))
    in_shards(mixed).repartition(SHARDS * files, "shard", share).sortWithinPartitions("shard", "place").write.partitionBy("shard").parquet(path)


def to_weights(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: a row for each copy of a document that a shard has drawn, the one that the target cuts included whole; each task's rows in the order of shard and place. Documents that the mix does not take go."""
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_doc"))
    mixed = mix(packed, ["_doc"], "_doc.source", "_doc.text", "_doc.doc_id")
    return in_shards(mixed).select("_doc.*")


OP6_SQL = r"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size, md5(concat(coalesce(CAST(doc_id AS VARCHAR), ''), ' ', coalesce(text, ''))) AS h FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS ss FROM d GROUP BY source),
r AS (SELECT source, ss, [5, 2, 1][CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS BIGINT)] AS w FROM s),
o AS (SELECT *, row_number() OVER ord AS pos, CAST(sum(ss) OVER () AS BIGINT) - coalesce(CAST(sum(3 * ss) OVER (ord ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS BIGINT), 0) AS left_words,
      CAST(sum(w) OVER (ord ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS BIGINT) AS open_weight FROM r WINDOW ord AS (ORDER BY 3 * ss / w, source NULLS LAST)),
c AS (SELECT pos AS first_open, left_words AS lw, open_weight AS ow FROM o WHERE left_words * w <= 3 * ss * open_weight ORDER BY pos LIMIT 1),
t AS (SELECT source, ss, CASE WHEN pos < first_open THEN CAST(3 * ss AS DOUBLE) ELSE CAST(w * lw AS DOUBLE) / ow END AS target FROM o, c),
q AS (SELECT *, CAST(floor(target + 0.5) AS BIGINT) AS whole FROM t),
p AS (SELECT d.*, ss, target, whole, CAST(sum(size) OVER (PARTITION BY d.source ORDER BY h, size ROWS UNBOUNDED PRECEDING) AS BIGINT) - size AS before
      FROM d JOIN q ON d.source IS NOT DISTINCT FROM q.source)
SELECT doc_id, size, ss AS source_size, target,
       CASE WHEN ss = 0 THEN 0 ELSE whole // ss * size + greatest(0, least(size, whole % ss - before)) END AS taken
FROM p
"""
