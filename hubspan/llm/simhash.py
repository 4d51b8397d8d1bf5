"""SimHash near-duplicate groups through an embedding of segment bit counts."""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hubspan.llm.components import connected_components
from hubspan.llm.kernels import NON_SPACE, mixed, signed, slices, span_hashes, texts_of, words_of
from hubspan.scratch import cut

#: 64 bits are 32 segments of two bits, and four blocks of eight segments.
BLOCKS = 4
#: Cells with more distinct fingerprints are cut again before they are compared.
FINE = 1024
#: The pipeline's near copies: words of a shingle, and the least Jaccard similarity of their sets.
STAGE_SHINGLE, LIKENESS = 5, 0.8
#: Their candidates: bands of least hashes. Two sets of similarity 0.8 miss each other in all bands once in 17,000 times.
BANDS, BAND = 32, 6
#: Members of a band that are compared pair by pair in a join; more are compared within a task.
FEW = 12
#: Bytes of texts whose shingles are hashed at once, about.
SET_BYTES = 1 << 20
_FOLD = np.uint64(0x9E3779B97F4A7C15)


def simhash_of(texts: list[bytes], shingle: int = 3) -> np.ndarray:
    """64-bit SimHash of each text: words between white space, lower-cased, shingles with repeats, XXH64 with seed 42; no words give 0."""
    out = np.zeros(len(texts), dtype=np.uint64)
    digest = xxhash.xxh64_intdigest
    for first, last in slices(texts):
        joined, starts, ends, at = words_of(texts[first:last], NON_SPACE)
        if not len(starts):
            continue
        # One space between words; a text's words are its own run of this buffer.
        width = ends - starts
        begin = np.cumsum(width + 1) - width - 1
        single = b" ".join([joined[s:e] for s, e in zip(starts.tolist(), ends.tolist(), strict=True)])
        finish = begin + width
        counts = np.diff(at)
        at_list = at.tolist()
        for k in np.flatnonzero(counts).tolist():
            lo, hi = at_list[k], at_list[k + 1]
            ones, total = np.zeros(64, dtype=np.int64), 0
            step = 1 << 16
            tops = max(hi - lo - shingle + 1, 1)
            for o in range(lo, lo + tops, step):
                stop = min(o + step, lo + tops)
                b = begin[o:stop].tolist()
                e = finish[np.minimum(np.arange(o, stop) + shingle - 1, hi - 1)].tolist()
                h = np.array([digest(single[x:y], 42) for x, y in zip(b, e, strict=True)], dtype="<u8")
                ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
                total += len(h)
            out[first + k] = np.packbits(2 * ones > total, bitorder="little").view("<u8")[0]
    return out


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """(id, fp long): one row per input row; null and empty texts get 0."""

    def run(batches):
        for b in batches:
            fp = simhash_of(texts_of(b.column(1)), shingle)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp.view(np.int64))], ["id", "fp"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, fp long")


def segment_counts(fp: Column) -> Column:
    """The embedding: bit counts (0 to 2) of the 32 two-bit segments, each written in unary, so that the bits in which two codes differ are their Manhattan distance."""
    even = F.lit(0x5555555555555555)
    low, high = fp.bitwiseAND(even), F.shiftrightunsigned(fp, 1).bitwiseAND(even)
    return low.bitwiseOR(high).bitwiseOR(F.shiftleft(low.bitwiseAND(high), 1))


def cells(prints: DataFrame, blocks: int = BLOCKS, same: int = 2) -> DataFrame:
    """The grid: within Manhattan distance `blocks - same` of each other, two vectors agree on at least `same` blocks, so they share a cell."""
    width = 64 // blocks
    v = segment_counts(F.col("fp"))
    part = [F.shiftrightunsigned(v, width * i).bitwiseAND(F.lit((1 << width) - 1)) for i in range(blocks)]
    made = []
    for n, chosen in enumerate(combinations(range(blocks), same)):
        key = F.lit(n).cast("long")
        for i in chosen:
            key = F.shiftleft(key, width).bitwiseOR(part[i])
        made.append(key)
    return prints.select("fp", F.explode(F.array(*made)).alias("cell"))


def _counts(fp: np.ndarray) -> np.ndarray:
    even = np.uint64(0x5555555555555555)
    low, high = fp & even, (fp >> np.uint64(1)) & even
    return low | high | ((low & high) << np.uint64(1))


def _near(a: np.ndarray, b: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs within `most` bits: Manhattan distance of the bit counts first, then exactly."""
    i, j = np.nonzero(np.bitwise_count(_counts(a)[:, None] ^ _counts(b)[None, :]) <= most)
    real = np.bitwise_count(a[i] ^ b[j]) <= most
    return i[real], j[real]


def _root(parent: list[int], i: int) -> int:
    while parent[i] != i:
        parent[i] = parent[parent[i]]
        i = parent[i]
    return i


def _join(fp: np.ndarray, own: np.ndarray, parent: list[int], most: int, fine: int) -> None:
    """Unites what lies within `most` bits among fp[own]. Crowded cells are cut by the blocks' halves first, and compared in slabs."""
    n = len(own)
    if n > fine:
        v = _counts(fp[own])
        for chosen in combinations(range(8), 8 - most):
            key = v & np.uint64(sum(0xFF << (8 * i) for i in chosen))
            order = np.argsort(key, kind="stable")
            cut_at = np.flatnonzero(np.diff(key[order])) + 1
            for part in np.split(order, cut_at):
                if len(part) > 1:
                    _join(fp, own[part], parent, most, n)
        return
    rest = own
    while len(rest) > 1:
        seed, front, rest = int(rest[0]), rest[:1], rest[1:]
        while len(front) and len(rest):
            hit = np.zeros(len(rest), dtype=bool)
            for o in range(0, len(front), 256):
                hit[_near(fp[front[o : o + 256]], fp[rest], most)[1]] = True
            front, rest = rest[hit], rest[~hit]
            for i in front.tolist():
                x, y = _root(parent, seed), _root(parent, i)
                if x != y:
                    parent[max(x, y)] = min(x, y)


def linked_in_cell(fp: np.ndarray, most: int = 2, fine: int = FINE) -> tuple[np.ndarray, np.ndarray]:
    """A forest of links that joins the distinct fingerprints of a cell as all its pairs within `most` bits would: (fp, least fp it is joined to)."""
    fp = np.unique(fp)
    parent = list(range(len(fp)))
    if len(fp) > 1:
        _join(fp, np.arange(len(fp)), parent, most, fine)
    root = np.array([_root(parent, i) for i in range(len(fp))], dtype=np.int64)
    moved = np.flatnonzero(root != np.arange(len(fp)))
    return fp[moved], fp[root[moved]]


def links(prints: DataFrame, most: int = 2) -> DataFrame:
    """Edges (a, b) that connect the distinct fingerprints (fp) as all pairs within `most` bits do. A cell's rows are eight bytes each; a cell gives fewer edges than it has rows."""
    kept = cells(prints, BLOCKS, BLOCKS - most)

    def run(batches):
        held: list[np.ndarray] = []
        cell = None
        for b in batches:
            key = b.column(1).to_numpy()
            fp = b.column(0).to_numpy().view(np.uint64)
            at = [0, *(np.flatnonzero(np.diff(key)) + 1).tolist(), len(key)]
            left, right = [], []
            for s, e in zip(at[:-1], at[1:], strict=True):
                if s == e:
                    continue
                if key[s] != cell:
                    if sum(map(len, held)) > 1:
                        x, y = linked_in_cell(np.concatenate(held), most)
                        left.append(x)
                        right.append(y)
                    held, cell = [], key[s]
                held.append(fp[s:e].copy())
            yield _edges(left, right)
        if sum(map(len, held)) > 1:
            x, y = linked_in_cell(np.concatenate(held), most)
            yield _edges([x], [y])

    return kept.repartition("cell").sortWithinPartitions("cell").mapInArrow(run, "a long, b long").distinct()


def _edges(left: list[np.ndarray], right: list[np.ndarray]) -> pa.RecordBatch:
    sides = [pa.array(np.concatenate(x).view(np.int64) if x else np.empty(0, dtype=np.int64)) for x in (left, right)]
    return pa.RecordBatch.from_arrays(sides, ["a", "b"])


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", most: int = 2, shingle: int = 3) -> DataFrame:
    """(id, fp, component_id): near-duplicate groups of whole texts; component_id is the smallest id reachable over links of `most` or fewer differing bits.

    Copies share a fingerprint and are one node of the graph. Null and empty texts have fingerprint 0 and link as any other. Repeated rows keep one row each; ids that are
    null count after all others (a group of null ids only has a null component_id). Other columns are not read, so clashing names do no harm; an empty table gives no rows.
    """
    each = cut(fingerprints(docs, id_col, text_col, shingle))
    prints = cut(each.groupBy("fp").agg(F.min("id").alias("least")))
    graph = connected_components(links(prints.select("fp"), most))
    placed = prints.join(graph.withColumnRenamed("node", "fp"), "fp", "left").select("fp", F.coalesce("root", "fp").alias("root"), "least")
    named = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    # Stored, so that nothing but exchanges lies below the join and a fingerprint with very many rows can be split there.
    by_print = cut(placed.join(named, "root").select("fp", "component_id"))
    return each.join(by_print, "fp").select("id", "fp", "component_id")


def op4_simhash_groups(spark, sf_dir: str) -> DataFrame:
    found = near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def shingle_sets(texts: list[bytes], shingle: int = STAGE_SHINGLE):
    """The sorted distinct 64-bit hashes of each text's shingles of lower-cased words; a text of fewer words has one, of all of them, and one without words none."""
    for first, last in slices(texts, SET_BYTES):
        joined, starts, ends, at = words_of(texts[first:last], NON_SPACE)
        h = span_hashes(np.frombuffer(joined, dtype=np.uint8), starts, ends)
        wide = np.zeros(max(len(h) - shingle + 1, 0), dtype=np.uint64)
        for k in range(shingle):
            wide = mixed(wide * _FOLD + h[k : k + len(wide)])
        for lo, hi in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            if hi - lo >= shingle:
                yield np.unique(wide[lo : hi - shingle + 1])
            else:
                one = np.full(min(hi - lo, 1), hi - lo, dtype=np.uint64)
                for k in range(lo, hi):
                    one = mixed(one * _FOLD + h[k])
                yield one


def _permutations() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.Generator(np.random.PCG64(5))
    some = rng.integers(0, 2**64, (2, BANDS * BAND, 1), dtype=np.uint64)
    return some[0], some[1] | np.uint64(1)


def bands_of(shingles: np.ndarray, turns: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """A key for each band: of the set's least hashes under the band's permutations. None for the empty set."""
    if not len(shingles):
        return np.empty(0, dtype=np.uint64)
    least = np.full(BANDS * BAND, np.iinfo(np.uint64).max, dtype=np.uint64)
    for o in range(0, len(shingles), 512):
        least = np.minimum(least, ((shingles[o : o + 512] ^ turns[0]) * turns[1]).min(axis=1))
    key = np.arange(BANDS, dtype=np.uint64)
    for column in least.reshape(BANDS, BAND).T:
        key = mixed(key * _FOLD + column)
    return key


def print_of(shingles: np.ndarray) -> int:
    """64-bit SimHash of a set of shingles, signed; the empty set has 0."""
    ones = np.unpackbits(shingles.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(shingles), bitorder="little").view("<i8")[0])


def print_pairs(nodes: DataFrame, most: int = 2) -> DataFrame:
    """Pairs (a, b) of nodes (fp, sim): those of equal SimHash with the least of them, and the least ones of SimHashes that lie within `most` bits by the grid of segment bit counts."""
    least = cut(nodes.groupBy("sim").agg(F.min("fp").alias("least"), F.count(F.lit(1)).alias("n")))
    same = nodes.join(least.where("n > 1"), "sim").where("fp <> least").select(F.col("least").alias("a"), F.col("fp").alias("b"))
    left, right = (least.select(F.col("sim").alias(f"_{x}"), F.col("least").alias(f"_{x}_fp")) for x in "ab")
    near = links(least.select(F.col("sim").alias("fp")), most).join(left, F.col("a") == F.col("_a")).join(right, F.col("b") == F.col("_b"))
    return cut(same.unionByName(near.select(F.col("_a_fp").alias("a"), F.col("_b_fp").alias("b"))))


def _held(cell: pa.Scalar) -> np.ndarray:
    """A set where it lies in its batch, without a copy."""
    return np.frombuffer(cell.as_buffer(), dtype="<u8")


def _alike(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) whose shingle sets have the similarity LIKENESS, exactly."""
    left = pairs.join(sets.select(F.col("fp").alias("a"), F.col("shingles").alias("left")), "a")
    both = left.join(sets.select(F.col("fp").alias("b"), F.col("shingles").alias("right")), "b").select("a", "b", "left", "right")

    def run(batches):
        for batch in batches:
            good = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                u, v = _held(x), _held(y)
                shared = len(u) + len(v) - len(np.union1d(u, v)) if min(len(u), len(v)) >= LIKENESS * max(len(u), len(v)) else 0
                good.append(shared >= LIKENESS * (len(u) + len(v) - shared))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(good, pa.bool_()))

    return both.mapInArrow(run, "a long, b long")


def linked_in_band(fp: list[int], roots: list[int], sets: list[np.ndarray]) -> list[tuple[int, int]]:
    """Links of similarity LIKENESS, exactly, that join a band's members (already in groups by their roots) as all its pairs would. Shared shingles are counted by an index."""
    n, parent, slot = len(fp), list(range(len(fp))), {}
    for i, r in enumerate(roots):
        parent[i] = slot.setdefault(r, i)
    owner = np.repeat(np.arange(n), [len(x) for x in sets])
    values, inverse = np.unique(np.concatenate(sets), return_inverse=True)
    order = np.argsort(inverse, kind="stable")
    owners = owner[order]
    at = np.concatenate([[0], np.cumsum(np.bincount(inverse, minlength=len(values)))])
    size = np.bincount(owner, minlength=n)
    first = np.concatenate([[0], np.cumsum(size)])
    found, left = [], len(slot)
    for i in range(n):
        if left == 1:
            break
        shared = np.zeros(n, dtype=np.int64)
        own = inverse[first[i] : first[i + 1]]
        for o in range(0, len(own), 256):
            shared += np.bincount(np.concatenate([owners[at[v] : at[v + 1]] for v in own[o : o + 256].tolist()]), minlength=n)
        for j in np.flatnonzero(shared >= LIKENESS * (size + size[i] - shared)).tolist():
            x, y = _root(parent, i), _root(parent, j)
            if x != y:
                parent[max(x, y)] = min(x, y)
                found.append((fp[i], fp[j]))
                left -= 1
    return found


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, component_id): groups of texts connected by a similarity of LIKENESS or more of their sets of word shingles; component_id is the group's smallest id.

    Texts with equal sets are one node. Nodes whose SimHashes of the sets lie within two bits are candidates, and for the likeness that needs more bits (most pairs of similarity
    0.8 differ in 3 to 11) so are nodes that share a band: each is compared with the least of its band first, and then with those that are not yet in its
    group: pair by pair in a band of few, else within the task that holds the band, so the rows do not grow with the square of a group. Null and texts without words are one group. Ids are not null and do not repeat.
    """
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        turns = _permutations()
        for b in batches:
            fp, sims, keys = [], [], []
            for u in shingle_sets(texts_of(b.column(1))):
                fp.append(xxhash.xxh3_64_intdigest(u.astype("<u8").tobytes()))
                sims.append(print_of(u))
                keys.append(signed(bands_of(u, turns)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(signed(np.array(fp, dtype=np.uint64))), pa.array(sims, pa.int64()), pa.array(keys, pa.list_(pa.int64()))], ["id", "fp", "sim", "keys"])

    def fetch(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([u.astype("<u8").tobytes() for u in shingle_sets(texts_of(b.column(1)))], pa.binary())], ["fp", "shingles"])

    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    each = cut(texts.mapInArrow(run, f"id {kind}, fp long, sim long, keys array<long>"))
    nodes = cut(each.groupBy("fp").agg(F.min("id").alias("least"), F.first("sim").alias("sim"), F.first("keys").alias("keys")))
    first = print_pairs(nodes.select("fp", "sim"))
    banded = nodes.select("fp", F.explode("keys").alias("key"))
    shared = banded.groupBy("key").agg(F.min("fp").alias("centre"), F.count(F.lit(1)).alias("n")).where("n > 1").select("key", "centre")
    members = cut(banded.join(shared, "key"))
    asked = members.select("fp").unionByName(first.select(F.col("a").alias("fp"))).unionByName(first.select(F.col("b").alias("fp")))
    wanted = asked.distinct().join(nodes.select("fp", "least"), "fp")
    sets = cut(wanted.join(texts, F.col("least") == F.col("id")).select("fp", "text").mapInArrow(fetch, "fp long, shingles binary"))
    banded_pairs = members.where("fp <> centre").select(F.col("centre").alias("a"), F.col("fp").alias("b"))
    found = cut(_alike(first.unionByName(banded_pairs).distinct(), sets))
    roots = connected_components(found)
    now = cut(members.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("key", "centre", "fp", F.coalesce("root", "fp").alias("root")))
    # Bands whose members are in one group need no more comparisons.
    open_keys = now.groupBy("key").agg(F.min("root").alias("x"), F.max("root").alias("y"), F.count(F.lit(1)).alias("n")).where("x <> y").select("key", "n")
    rest = cut(now.where("fp <> centre").join(open_keys, "key").select("key", "fp", "root", "n"))
    few = rest.where(F.col("n") <= FEW)
    other = few.select("key", F.col("fp").alias("b"), F.col("root").alias("root_b"))
    pairs = few.select("key", F.col("fp").alias("a"), "root").join(other, "key").where((F.col("a") < F.col("b")) & (F.col("root") != F.col("root_b"))).select("a", "b").distinct()

    def within(batches):
        held: tuple[list, list, list] = ([], [], [])
        key = None

        def out():
            links = linked_in_band(*held) if len(held[0]) > 1 else []
            return pa.RecordBatch.from_arrays([pa.array([x for x, _ in links], pa.int64()), pa.array([y for _, y in links], pa.int64())], ["a", "b"])

        for batch in batches:
            for k, fp, root, shingles in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if k != key:
                    yield out()
                    held, key = ([], [], []), k
                for x, v in zip(held, (fp, root, np.frombuffer(shingles, dtype="<u8")), strict=True):
                    x.append(v)
        yield out()

    many = rest.where(F.col("n") > FEW).join(sets, "fp").select("key", "fp", "root", "shingles")
    linked = many.repartition("key").sortWithinPartitions("key").mapInArrow(within, "a long, b long").distinct()
    graph = connected_components(found.unionByName(_alike(pairs, sets)).unionByName(linked))
    placed = nodes.join(graph.withColumnRenamed("node", "fp"), "fp", "left").select("fp", F.coalesce("root", "fp").alias("root"), "least")
    named = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    by_print = cut(placed.join(named, "root").select("fp", "component_id"))
    return each.select("id", "fp").join(by_print, "fp").select("id", "component_id")


def keep_first(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each group of near copies the row with the smallest doc_id stays (a null one counts after all others; of equal ids the first row). Columns may have any
    names. `docs` is a stored table, so that row numbers hold."""
    number = F.monotonically_increasing_id().alias("row")
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), "text", F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", number).alias("place"))
    found = near_copies(rows.select("place", "text"), id_col="place")
    first = found.where(F.col("id") == F.col("component_id")).select(F.col("id")["row"].alias("kept"))
    return rows.join(first, F.col("place")["row"] == F.col("kept"), "left_semi").select("doc.*")
