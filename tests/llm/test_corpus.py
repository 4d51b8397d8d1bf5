from __future__ import annotations

import math
import random
import re
import zlib
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
import corpus_pipeline
from hubspan.llm import contamination, gru, language, mixing, scoring, sharding
from hubspan.llm.kernels import LOWER, NON_SPACE, span_hashes, words_of

SF = "/root/testdata/sf0.001"
WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def tokens(text):
    return WORD.findall((text or "").encode().translate(LOWER))


# ---------------------------------------------------------------- kernels


def test_words_and_hashes(monkeypatch):
    rng = random.Random(1)
    texts = [" ".join("".join(rng.choice("abcÀé") for _ in range(rng.randint(1, 9))) for _ in range(rng.randint(0, 50))).encode() for _ in range(40)]
    buf, starts, ends, at = words_of(texts, NON_SPACE)
    words = [buf[a:b] for a, b in zip(starts, ends, strict=True)]
    assert words == [w for t in texts for w in tokens(t.decode())]
    assert np.diff(at).tolist() == [len(tokens(t.decode())) for t in texts]
    h = span_hashes(np.frombuffer(buf, dtype=np.uint8), starts, ends)
    assert len(set(h.tolist())) == len(set(words)) == len(set(zip(h.tolist(), words, strict=True)))
    from hubspan.llm import kernels

    monkeypatch.setattr(kernels, "_SEGMENT", 64)
    assert span_hashes(np.frombuffer(buf, dtype=np.uint8), starts, ends).tolist() == h.tolist()


# ---------------------------------------------------------------- decontamination


def slow_matches(text, items, window=10):
    words = lambda t: re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").encode().translate(LOWER))
    w, hit, names = words(text), set(), set()
    for name, t in items:
        x = words(t)
        for s in range(max(len(x) - window, 0) + 1) if x else ():
            win = x[s : s + window]
            for p in range(len(w) - len(win) + 1):
                if w[p : p + len(win)] == win:
                    hit.update(range(p, p + len(win)))
                    names.add(str(name))
    return len(w), len(hit), sorted(names)


@pytest.mark.parametrize("block_bytes", [1 << 20, 300])
def test_matches_equal_brute_force(spark, block_bytes):
    rng = random.Random(4)
    some = [f"{a}{b}" for a in "abcde" for b in ("x", "é", "1")]
    say = lambda n: rng.choice((" ", ", ", "_-")).join(rng.choice(some) for _ in range(n))
    items = [(i, say(rng.randint(0, 30))) for i in range(25)] + [(25, None), (26, "..."), (None, say(12)), (0, say(11)), (30, "ax"), (31, "ax bx cx")]
    texts = [None, "", "AX"] + [say(rng.randint(0, 60)) + " " + (items[rng.randrange(25)][1] or "").upper() + " " + say(5) for _ in range(40)]
    rows = [(i, t, "k") for i, t in enumerate(texts)] + [(3, texts[3], "k"), (None, texts[4], "k")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, items string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = contamination.digest(contamination.matches(docs, bench, block_bytes=block_bytes)).collect()
    import hashlib

    want = []
    for i, t, _ in rows:
        n, hit, names = slow_matches(t, items)
        want.append((i, n, hit, len(names), hashlib.sha256(",".join(names).encode()).hexdigest(), hit > 0))
    key = lambda x: tuple(map(str, x))
    assert sorted(map(tuple, got), key=key) == sorted(want, key=key)


def test_suffix_order():
    rng = random.Random(3)
    for _ in range(40):
        sizes = [rng.randint(0, 12) for _ in range(rng.randint(1, 6))]
        code = np.array([rng.randint(1, 3) for _ in range(sum(sizes))], dtype=np.int64)
        ends = np.repeat(np.cumsum(sizes), sizes)
        assert contamination.suffix_order(code, ends).tolist() == sorted(range(len(code)), key=lambda i: (code[i : ends[i]].tolist(), i))


@pytest.mark.parametrize("block_bytes", [1 << 20, 300])
def test_longest_matches(spark, monkeypatch, block_bytes):
    """Each match is verbatim, cannot go on, and together they cover the hit words."""
    monkeypatch.setattr(contamination, "SHARD_BYTES", 2000)
    rng = random.Random(9)
    say = lambda n: " ".join(rng.choice("abc") + str(rng.randint(0, 3)) for _ in range(n))
    items = [(i, say(rng.randint(8, 40))) for i in range(30)] + [(40, "one"), (41, None)]
    texts = [say(5) + " zz " + " ".join(" ".join(items[rng.randrange(30)][1].split()[rng.randint(0, 5) :]) for _ in range(3)) + " one " + say(9) for _ in range(40)]
    docs = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, row int")
    words = {str(i): (t or "").split() for i, t in items}
    lengths = []
    for r in contamination.matches(docs, spark.createDataFrame(items, "item_id long, text string"), block_bytes=block_bytes).collect():
        own, hit = texts[r.id].split(), set()
        for s, n in zip(r.runs[::2], r.runs[1::2], strict=True):
            hit.update(range(s, s + n))
        told: set = set()
        for m in r.matches:
            other = words[m.item][m.item_start :]
            assert own[m.start : m.start + m.words] == other[: m.words]
            assert m.words == len(other) or own[m.start + m.words : m.start + m.words + 1] != other[m.words : m.words + 1]
            best = max(next((k for k, (x, y) in enumerate(zip(own[m.start :], w[p:], strict=False)) if x != y), min(len(own) - m.start, len(w) - p)) for w in words.values() for p in range(len(w)))
            assert m.words == best or block_bytes == 300
            told.update(range(m.start, m.start + m.words))
            lengths.append(m.words)
        assert hit <= told and r.matches
    assert max(lengths) > contamination.WINDOW


def test_no_test_set_hits_nothing(spark):
    docs = spark.createDataFrame([(1, "a b c")], "doc_id long, text string")
    none = spark.createDataFrame([], "item_id long, text string")
    row = contamination.digest(contamination.matches(docs, none)).first()
    assert (row.n_words, row.n_hit, row.n_items, row.contaminated) == (3, 0, 0, False)
    assert contamination.matches(docs.limit(0), none).count() == 0


# ---------------------------------------------------------------- mixing


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", ["op6_mixing", "op7_decontamination"])
def test_registered_sql(spark, duck, name):
    got = sorted(map(tuple, __spark_entry__.queries()[name](spark, SF).collect()))
    rel = duck.sql(__spark_entry__.oracle_sql()[name])
    columns = __spark_entry__.queries()[name](spark, SF).columns
    assert got == sorted(tuple(r) for r in rel.select(*[duckdb.ColumnExpression(c) for c in columns]).fetchall())


def test_targets():
    assert mixing.targets([10, 10, 10]) == [18.75, 7.5, 3.75]
    assert mixing.targets([1, 100, 100]) == [3.0, 132.0, 66.0]
    assert sum(mixing.targets([0, 5, 7, 900, 3, 1])) == pytest.approx(916)
    assert mixing.targets([]) == [] and mixing.targets([0, 0]) == [0, 0]
    for sizes in ([3, 1, 4, 1, 5, 9, 2, 6], [1000, 1, 1], [1, 1, 1000]):
        got = mixing.targets(sizes)
        assert all(t <= 3 * s for t, s in zip(got, sizes, strict=True)) and sum(got) == pytest.approx(sum(sizes))


def test_splitting_tree_is_exact():
    quotas = [100, 7, 0, 33]
    dealt = mixing.split_quotas(quotas, 8, 1)
    assert dealt.sum(axis=1).tolist() == quotas and dealt.sum(axis=0).max() - dealt.sum(axis=0).min() <= 3
    assert (dealt >= 0).all() and (dealt == mixing.split_quotas(quotas, 8, 1)).all()


def test_mix(spark):
    rng = random.Random(2)
    rows = [(i, " ".join(["w"] * rng.randint(0, 40)), rng.choice(("a", "a", "a", "b", "c", None)), i) for i in range(300)] + [(None, "x y", "b", 1), (5, None, "empty", 2), (7, "q q", "c", 3), (7, "q q", "c", 3)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, size long")
    mixed = mixing.mix(df, ["doc_id", "source", "size"], block_words=16).collect()
    assert len(mixed) == len(rows)
    by: dict = {}
    for r in mixed:
        assert r._taken <= 3 * r._size and sum(c.words for c in r._copies) == r._taken
        by.setdefault(r.source, []).append(r)
    for some in by.values():
        assert abs(sum(r._taken for r in some) - some[0]._target) <= 0.5 + 1e-9
        assert sum(r._size for r in some) == some[0]._source_size
    # Each block lies in one shard, and shards hold the numbers of blocks that the tree gave them.
    blocks = {(r.source, c.block): c.shard for r in mixed for c in r._copies}
    assert all(blocks[r.source, c.block] == c.shard for r in mixed for c in r._copies)
    assert len(set(blocks.values())) == mixing.SHARDS
    again = mixing.mix(df.repartition(5), ["doc_id", "source", "size"], block_words=16).collect()
    key = lambda r: str(r)
    assert sorted(mixed, key=key) == sorted(again, key=key)
    assert mixing.mix(df.limit(0), ["doc_id"]).count() == 0


def slow_mix(rows, shards, block, seed=7):
    """Words of each row (id, text, source) by shard: streams of words laid out one by one, blocks dealt by the tree."""
    import hashlib

    names = sorted({r[2] for r in rows}, key=lambda x: (x is None, x))
    sizes = {n: sum(len(tokens(r[1])) for r in rows if r[2] == n) for n in names}
    whole = [math.floor(t + 0.5) for t in mixing.targets([sizes[n] for n in names])]
    quotas = [-(-q // block) for q in whole]
    dealt = mixing.split_quotas(quotas, shards, seed)
    out: Counter = Counter()
    for n, q, blocks, counts in zip(names, whole, quotas, dealt, strict=True):
        own = sorted((hashlib.md5(f"{'' if r[0] is None else r[0]} {r[1] or ''}".encode()).hexdigest(), len(tokens(r[1])), str(r)) for r in rows if r[2] == n)
        shard_of = np.repeat(np.arange(shards), counts)
        at = 0
        while at < q:
            for _, size, name in own:
                if at < q and size:
                    turn = (at // block * mixing._step(blocks, seed) + seed) % blocks
                    out[name, int(shard_of[turn])] += min(size, q - at)
                    at += size
    return out


@pytest.mark.parametrize("range_rows", [25_000, 3])
def test_mix_equals_brute_force(spark, monkeypatch, range_rows):
    """Words by row and shard; equal rows, null ids and long texts among them."""
    monkeypatch.setattr(mixing, "RANGE_ROWS", range_rows)
    rng = random.Random(8)
    rows = [(i, " ".join(["w"] * rng.randint(0, 30)), rng.choice(("a", "a", "b", None))) for i in range(120)] + [(None, f"n {i}", "a") for i in range(30)] + [(500, "long " * 4000, "b"), (None, None, "c")]
    rows += [(900, "the same row", "a")] * 40
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(5)
    want = slow_mix(rows, mixing.SHARDS, 16)
    got: Counter = Counter()
    for r in mixing.in_shards(mixing.mix(df, ["doc_id", "text", "source"], block_words=16)).collect():
        got[str((r.doc_id, r.text, r.source)), r.shard] += r.words
    assert got == want


def test_the_mix_comes_from_the_tree(spark, monkeypatch):
    """Quotas by shard are exact, and blocks that the tree does not deal are not taken."""
    df = spark.createDataFrame([(i, "a b c d", "xy"[i % 2]) for i in range(200)], "doc_id long, text string, source string")
    out = mixing.in_shards(mixing.mix(df, ["source"], block_words=8)).collect()
    words = {s: n for s, n in zip("xy", mixing.targets([400, 400]), strict=True)}
    dealt = mixing.split_quotas([-(-math.floor(words[s] + 0.5) // 8) for s in "xy"], mixing.SHARDS, 7)
    for i, s in enumerate("xy"):
        assert [len({r.block for r in out if r.source == s and r.shard == k}) for k in range(mixing.SHARDS)] == dealt[i].tolist()
    total = sum(r.words for r in out)
    monkeypatch.setattr(mixing, "split_quotas", lambda q, n, seed: np.ones((len(q), n), dtype=np.int64))
    assert sum(r.words for r in mixing.in_shards(mixing.mix(df, ["source"], block_words=8)).collect()) <= 2 * mixing.SHARDS * 8 < total


def test_shards_are_written_shuffled(spark, tmp_path):
    df = spark.createDataFrame([(i, "a b c", "xyz"[i % 3], i, i) for i in range(600)], "doc_id long, text string, source string, shard long, place long")
    mixing.write_shards(mixing.mix(df, ["doc_id", "shard", "place"], block_words=4), str(tmp_path / "m"))
    back = spark.read.parquet(str(tmp_path / "m"))
    assert sum(r.words for r in back.collect()) == pytest.approx(1800, abs=3)
    import pyarrow.parquet as pq

    for f in (tmp_path / "m").glob("shard=*/*.parquet"):
        place = pq.ParquetFile(f).read(columns=["place"])["place"].to_pylist()
        assert place == sorted(place)
    assert len(list((tmp_path / "m").glob("shard=*"))) == mixing.SHARDS


def test_mixing_stage_of_odd_tables(spark):
    """Columns of any name, null ids, repeated rows, no rows."""
    rows = [(None if i % 5 == 0 else i % 7, "p q r", "s" if i % 2 else None, i, "x") for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, _copies long, shard string")
    out = mixing.to_weights(spark, df, "")
    assert out.columns == df.columns and 50 <= out.count() <= 70 and {tuple(r) for r in out.collect()} <= set(rows)
    assert mixing.to_weights(spark, df.limit(0), "").count() == 0


def test_steps_permute():
    for n in (1, 2, 7, 12, 100):
        assert sorted((i * mixing._step(n, 7) + 7) % n for i in range(n)) == list(range(n))


# ---------------------------------------------------------------- sharding


def checked_shards(docs, placed):
    rows = placed.collect()
    slots: dict[int, list[int]] = {}
    for r in rows:
        slots.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    sizes = [len(slots.get(s, [])) for s in range(16)]
    assert max(sizes) - min(sizes) <= 1 and sum(sizes) == docs.count()
    return rows


def test_shards(spark):
    texts = ["hot"] * 400 + ["warm"] * 30 + [f"pair {i // 2}" for i in range(300)] + [f"single {i}" for i in range(300)] + [None, "", ""]
    rows = [(i, t, 0) for i, t in enumerate(texts)] + [(None, "n", 0), (5, "hot", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, shard int").repartition(4)
    placed = sharding.shard(df)
    got = checked_shards(df, placed)
    assert sorted((r.size, r.text_crc32) for r in got) == sorted((len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for _, t, _ in rows)
    assert sorted((r.id for r in got), key=str) == sorted((r[0] for r in rows), key=str)
    # Only the group that no shard can hold is cut by need; few others are.
    held: dict[int, set[int]] = {}
    for r in got:
        held.setdefault(r.text_crc32, set()).add(r.shard)
    apart = [c for c, s in held.items() if len(s) > 1]
    assert zlib.crc32(b"hot") in apart and len(apart) <= 8
    assert len(held[zlib.crc32(b"hot")]) <= 12


@pytest.mark.parametrize("texts", [["same"] * 100, [str(i // 2) for i in range(64)], ["a"], [str(i) for i in range(40)], []])
def test_shards_of_extreme_tables(spark, texts):
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    checked_shards(df, sharding.shard(df))


def test_quotas_never_exceed_room():
    rng = random.Random(1)
    for _ in range(200):
        room = [rng.randint(0, 9) for _ in range(4)]
        flows = {(p, q): rng.randint(1, 12) for p in range(4) for q in range(4) if p != q and rng.random() < 0.6}
        quota = sharding._quotas(flows, room)
        assert all(0 <= quota[k] <= flows[k] for k in flows)
        for s in range(4):
            assert sum(n for k, n in quota.items() if k[1] == s) - sum(n for k, n in quota.items() if k[0] == s) <= room[s]
    assert sharding._quotas({(0, 1): 5, (1, 2): 4, (2, 0): 9}, [0, 0, 0]) == {(0, 1): 4, (1, 2): 4, (2, 0): 4}


def slow_propagation(groups, caps, rounds=sharding.ROUNDS):
    """The same rounds over plain dictionaries: {(group, shard): rows}."""
    import struct

    import xxhash

    def digest(*values):
        h = 42
        for x, kind in values:
            h = xxhash.xxh64_intdigest(struct.pack(f"<{kind}", x), seed=h)
        return h - (1 << 64) if h >= 1 << 63 else h

    k, shards = len(groups), len(caps)
    chunks = max(k // sharding.CHUNK, min(k // 100, sharding.LEAST_CHUNKS)) + 1
    now, before = {}, 0
    for g in sorted(groups, key=lambda g: (digest((g, "q")) % chunks, digest((1, "i"), (g, "q")))):
        for s in range(shards):
            n = (before + groups[g] + shards - 1 - s) // shards - (before + shards - 1 - s) // shards
            if n:
                now[g, s] = n
        before += groups[g]
    for turn in range(rounds):
        room = [c - sum(n for (_, s), n in now.items() if s == i) for i, c in enumerate(caps)]
        fits = [r > 0 or max(room) <= 0 for r in room]
        rank = {(g, s): (n, digest((turn, "i"), (g, "q"), (s, "i"))) for (g, s), n in now.items()}
        wish = {}
        for g, s in now:
            own = [x for x in now if x[0] == g]
            for some in ([x for x in own if fits[x[1]]], own):
                best = max(some, key=lambda x: (rank[x], x[1]), default=None)
                if best is not None and rank[best] > rank[g, s]:
                    wish[g, s] = best[1]
                    break
        flows: dict = {}
        for (g, s), t in sorted(wish.items()):
            flows[s, t] = flows.get((s, t), 0) + now[g, s]
        flows = dict(sorted(flows.items()))
        quota = sharding._quotas(flows, room)
        if not flows or not any(quota.values()):
            break
        after: dict = {x: n for x, n in now.items() if x not in wish}
        used: dict = {}
        for g, s in sorted(wish, key=lambda x: (int(math.log2(now[x])) * (1 << 40) + digest((x[0], "q")) % chunks, digest((turn, "i"), (x[0], "q")))):
            t, n = wish[g, s], now[g, s]
            gone = max(0, min(n, quota[s, t] - used.get((s, t), 0)))
            used[s, t] = used.get((s, t), 0) + n
            for x, m in (((g, t), gone), ((g, s), n - gone)):
                if m:
                    after[x] = after.get(x, 0) + m
        now = after
    return now


@pytest.mark.parametrize("sizes", [[2] * 150, [40, 30, 9, 9, 5, 5, 4, 3, 3, 2, 2, 2], [700, 3, 2]])
def test_propagation_equals_brute_force(spark, sizes):
    rng = random.Random(len(sizes))
    groups = {rng.randint(-(2**62), 2**62): n for n in sizes}
    rows = sum(sizes) + 50
    caps = [rows // 5 + (s < rows % 5) for s in range(5)]
    df = spark.createDataFrame([*groups.items()], "g long, n long").repartition(3)
    got = {(r.g, r.shard): r.n for r in sharding.propagate(df, caps).collect()}
    assert got == slow_propagation(groups, caps)


def test_long_texts_and_repeated_rows_in_shards(spark):
    rows = [(1, "long " * 400_000, 0)] * 3 + [(None, None, 1)] * 40 + [(i, "x", 2) for i in range(20)]
    df = spark.createDataFrame(rows, "id long, text string, slot int")
    placed = sharding.shard(df, id_col="id")
    got = checked_shards(df, placed)
    assert sorted(r.size for r in got)[-3:] == [2_000_001] * 3 and sum(r.id is None for r in got) == 40


def test_propagation_lowers_the_cut(spark):
    df = spark.createDataFrame([(i, str(i // 8)) for i in range(1600)], "doc_id long, text string")
    start, end = (sharding.cut_links(df, sharding.shard(df, rounds=r)).first() for r in (0, 12))
    assert end.cut < 0.2 * start.cut and start.links == end.links == 200 * 28


# ---------------------------------------------------------------- language


def test_languages_of_held_out_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    found = language.op9_language(spark, "/root/testdata/sf0.01").join(docs.select("doc_id", "lang"), "doc_id")
    held = found.where("held_out")
    assert held.where("lang = lang_pred").count() >= 0.97 * held.count()
    assert found.where("score < 0 or score > 1").count() == 0 and found.count() == docs.count()
    assert {r.doc_id for r in held.collect()} == {i for i in range(docs.count()) if zlib.crc32(str(i).encode()) % 5 == 0}


def test_language_of_odd_texts(spark):
    rows = [(i, t, g) for i, (t, g) in enumerate([("the cat sat on the mat", "en"), ("der hund und die katze", "de")] * 30)]
    rows += [(100, None, "en"), (101, "", None), (102, "123 !!", "de"), (103, "the mat " * 3000, None), (104, "é", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("score", F.lit("x"))
    model = language.fit(df)
    got = {r.doc_id: (r.lang_pred, r.score) for r in language.identify(df, model).collect()}
    assert got[0][0] == "en" and got[1][0] == "de" and got[103][0] == "en"
    assert [got[i] for i in (100, 101, 102)] == [("und", 0.0)] * 3 and got[104][0] != "und"
    none = language.fit(df.where("lang is null"))
    assert {r.lang_pred for r in language.identify(df, none).collect()} == {"und"}
    assert language.identify(df.limit(0), model).count() == 0


def test_stage_without_labels_keeps_all_rows(spark):
    df = spark.createDataFrame([(i, t, None) for i, t in enumerate(["the cat sat", "der hund", "12 !!", None])], "doc_id long, text string, lang string")
    assert sorted(r.doc_id for r in language.known_languages(spark, df, "").collect()) == [0, 1, 2, 3]


def test_stage_rejects_what_no_language_claims(spark):
    """Noise and languages that were not learned go; texts of the learned ones stay, short ones too, whatever the columns are called."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang").collect()
    rng = random.Random(1)
    noise = lambda n: "".join(rng.choice("@#$%^&*()_+=<>/|~0123456789 xq") for _ in range(n))
    greek = lambda n: "".join(rng.choice("αβγδεζηθικλμνξοπρστυφχψω ") for _ in range(n))
    some = [r.text.split()[k : k + 6] for k, r in enumerate(docs[:200])]
    short = [" ".join(x) for x in some if len(x) == 6]
    rows = [(r.doc_id, r.text, r.lang) for r in docs] + [(10_000 + i, t, None) for i, t in enumerate(short)]
    rows += [(15_000 + i, " ".join(" ".join(r.text.split()[:120]) for r in (docs[i], docs[i + 200], docs[i + 400], docs[i + 600])), None) for i in range(60)]
    rows += [(20_000 + i, f(n), None) for i, (f, n) in enumerate((f, n) for f in (noise, greek) for n in (900, 4000, 9000))] + [(None, docs[0].text, "en"), (30_000, "12 !!", None), (30_001, None, "en")]
    df = spark.createDataFrame([(*r, 1, 2) for r in rows], "doc_id long, text string, lang string, margin long, doc long")
    out = language.known_languages(spark, df, "")
    kept = {r.doc_id for r in out.collect()}
    assert out.columns == df.columns and None in kept
    assert not any(i and i >= 20_000 for i in kept)
    assert {r.doc_id for r in docs} <= kept and {*range(15_000, 15_060)} <= kept and len({i for i in kept if i and 10_000 <= i < 15_000}) >= 0.99 * len(short)


def test_kernel_equals_shared_grams_and_ridge_its_normal_equations():
    """The kernel by sets of n-grams, and the classifier by solving the ridge problem over the same landmarks directly."""
    rng = random.Random(4)
    texts = [" ".join(rng.choice(words) for _ in range(12)).encode() for words in (("the", "and", "of"), ("der", "und", "von")) for _ in range(15)]
    labels = ["en"] * 15 + ["de"] * 15

    def grams(t):
        return {(n, t[i : i + n]) for n in language.LENGTHS for i in range(len(t) - n + 1)}

    rows = np.zeros((len(texts), language.BITS), dtype=np.uint8)
    for row, t in zip(rows, texts, strict=True):
        language.presence(t, row)
    k = language.kernel(rows.astype(np.float32), rows.astype(np.float32))
    plain = np.array([[len(grams(a) & grams(b)) / math.sqrt(len(grams(a)) * len(grams(b))) for b in texts] for a in texts])
    assert np.abs(k - plain).max() < 0.05
    model = language.Classifier.fit([np.packbits(r, bitorder="little").tobytes() for r in rows], labels, landmarks=60, ridge=0.1)
    # With every row a landmark the ridge problem in the features is the one in the kernel: (K W K + r K) a = K W y.
    y = np.array([[1.0 if x == g else -1.0 for g in model.langs] for x in labels])
    w = np.diag([1 / 15] * 30)
    a = np.linalg.lstsq(k @ w @ k + 0.1 * k, k @ w @ y, rcond=1e-8)[0]
    assert np.abs(model.scores(texts) - k @ a).max() < 1e-2


def test_kernel_folds_through_the_landmarks():
    rng = np.random.default_rng(1)
    x = (rng.random((20, language.BITS)) < 0.01).astype(np.float32)
    bits = [np.packbits(r.astype(np.uint8), bitorder="little").tobytes() for r in x]
    labels = ["a", "b"] * 10
    model = language.Classifier.fit(bits, labels, landmarks=40, ridge=1e-9)
    margin = (x @ model.weights) / np.sqrt(x.sum(axis=1))[:, None]
    assert [("a", "b")[i] for i in margin.argmax(axis=1)] == labels and np.allclose(np.abs(margin), 1, atol=1e-2)


def test_presence():
    row = np.zeros(language.BITS, dtype=np.uint8)
    language.presence(b"abcabc", row)
    again = np.zeros(language.BITS, dtype=np.uint8)
    language.presence(b"ABCABCABC", again)
    assert row.sum() == 3 + 3 + 3 + 3 and (row == again).all()
    assert b"".join(p[: len(p) if i == 2 else -3] for i, p in enumerate(language.pieces_of(b"x" * 9000))) == b"x" * 9000


# ---------------------------------------------------------------- recurrent scores


def test_gradients_are_the_slopes():
    rng = np.random.default_rng(0)
    p = {k: v.astype(np.float64) for k, v in gru.start(rng.random(gru.WORDS) * 100).items()}
    ids, tg = rng.integers(0, gru.WORDS, (5, 3)), rng.integers(0, gru.WORDS, (5, 3))
    fresh, live = np.zeros((5, 3), dtype=bool), np.ones((5, 3), dtype=bool)
    fresh[0, 0] = fresh[2, 1] = True
    live[4, 2] = False
    h = rng.standard_normal((3, gru.HIDDEN))

    def loss():
        s, _, _ = gru.forward(p, ids, fresh, h)
        r = np.flatnonzero(live.ravel())
        return -gru.log_likelihood(p, s.reshape(-1, gru.HIDDEN)[r].astype(np.float64), tg.ravel()[r]).mean()

    g, _ = gru.gradients(p, ids, fresh, tg, live, h)
    for k in p:
        gk = g[k]
        if isinstance(gk, tuple):
            full = np.zeros_like(p[k])
            full[gk[0]] = gk[1]
            gk = full
        at = np.unravel_index(np.argmax(np.abs(gk)), gk.shape)
        old = p[k][at]
        p[k][at] = old + 1e-3
        up = loss()
        p[k][at] = old - 1e-3
        down = loss()
        p[k][at] = old
        assert gk[at] == pytest.approx((up - down) / 2e-3, rel=1e-2)


def test_probabilities_sum_to_one():
    p = gru.start(np.arange(gru.WORDS, dtype=float))
    s = np.random.default_rng(1).standard_normal((1, gru.HIDDEN)).astype(np.float32)
    all_words = np.arange(gru.WORDS)
    assert np.exp(gru.log_likelihood(p, np.repeat(s, gru.WORDS, axis=0), all_words).astype(np.float64)).sum() == pytest.approx(1, abs=1e-4)


def test_state_is_carried_and_texts_are_apart():
    """A text's score does not depend on its company, its lane or where windows end."""
    rng = np.random.default_rng(2)
    p = gru.start(rng.random(gru.WORDS))
    texts = [np.append(rng.integers(0, 4000, n), gru.END).astype(np.int32) for n in (0, 1, 19, 20, 21, 45, 200, 3)]
    alone = [gru.score(p, [t])[0] for t in texts]
    assert gru.score(p, texts) == pytest.approx(alone, rel=1e-5)
    h, total, last = np.zeros((1, gru.HIDDEN), dtype=np.float32), 0.0, gru.END
    for w in texts[6].tolist():
        s, h, _ = gru.forward(p, np.array([[last]]), np.array([[False]]), h)
        total += gru.log_likelihood(p, s.reshape(1, -1), np.array([w]))[0]
        last = w
    assert alone[6] == pytest.approx(total, rel=1e-5)


def test_training_lowers_the_loss():
    rng = np.random.default_rng(3)
    texts = [np.append(np.tile([a, a + 1, a + 2], 30), gru.END).astype(np.int32) for a in rng.integers(0, 50, 300)]
    freq = np.bincount(np.concatenate(texts), minlength=gru.WORDS).astype(float)
    p = gru.start(freq)
    before, optimiser = gru.score(p, texts[:50]).sum(), gru.Adam(p)
    for _ in range(4):
        gru.train(p, texts, optimiser)
    assert gru.score(p, texts[:50]).sum() > 0.6 * before
    assert gru.unpacked(gru.packed(p), p)["rec"].tolist() == p["rec"].tolist()


@pytest.mark.parametrize("head", [65_536, 40])
def test_scores(spark, monkeypatch, head):
    monkeypatch.setattr(scoring.frequent, "__defaults__", (head,))
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    odd = spark.createDataFrame([(9001, None), (9002, ""), (9003, "neverseen wordsatall"), (None, "the the"), (7, "the the")], "doc_id long, text string")
    both = docs.unionByName(odd).withColumn("row", F.lit("clash"))
    held = F.crc32(F.encode(F.col("doc_id").cast("string"), "UTF-8")) % 7 == 2
    got = scoring.score(both, held).collect()
    rows = both.collect()
    out = lambda i: i is not None and zlib.crc32(str(i).encode()) % 7 == 2
    c: Counter = Counter()
    for r in rows:
        if not out(r.doc_id):
            c.update([*tokens(r.text), None])
    n, v = sum(c.values()), len(c)
    want = sorted((str(r.doc_id), out(r.doc_id), len(tokens(r.text)) + 1, sum(c[t] > 0 for t in [*tokens(r.text), None]), n, round(sum(math.log10((c[t] + 1) / (n + v + 1)) for t in [*tokens(r.text), None]), 6)) for r in rows)
    assert sorted((str(r.id), r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got) == want
    assert all(r.score < 0 and math.isfinite(r.score) for r in got)
    if head > 1000:
        assert sum(r.score for r in got if r.held_out) > sum(r.base_score for r in got if r.held_out)


def test_scores_do_not_depend_on_the_layout(spark, monkeypatch):
    """The same rows in one file and in many, some of them repeated, with several copies of the model."""
    monkeypatch.setattr(scoring, "COPY_TOKENS", 20_000)
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    docs = docs.unionByName(docs.where("doc_id < 5")).unionByName(docs.where("doc_id < 5"))
    held = F.col("doc_id") % 7 == 2
    once, again = (sorted((r.id, r.n_tokens, r.score) for r in scoring.score(x, held).collect()) for x in (docs.coalesce(1), docs.repartition(7)))
    assert [x[:2] for x in once] == [x[:2] for x in again]
    assert [x[2] for x in once] == pytest.approx([x[2] for x in again], rel=1e-6)


def test_score_equals_the_recurrence_word_by_word(spark):
    """The score from the trained parameters, one word at a time in double precision, with the share of words that have no output of their own."""
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").limit(60)
    held = F.col("doc_id") % 7 == 2
    kept: dict = {}
    plain = scoring.train

    def spy(encoded, vocabulary):
        kept["v"], kept["p"] = vocabulary, plain(encoded, vocabulary)
        return kept["p"]

    scoring.train = spy
    try:
        got = {r.id: r.score for r in scoring.score(docs, held).collect()}
    finally:
        scoring.train = plain
    rows = docs.collect()
    c: Counter = Counter()
    for r in rows:
        if r.doc_id % 7 != 2:
            c.update([*tokens(r.text), None])
    p, v = {k: x.astype(np.float64) for k, x in kept["p"].items()}, kept["v"]
    sig = lambda x: 1 / (1 + np.exp(-x))
    n = gru.HIDDEN
    for r in rows[:12]:
        h, last, total = np.zeros(n), gru.END, 0.0
        for w in [*tokens(r.text), None]:
            key = np.array([scoring.END_TOKEN], dtype=np.uint64) if w is None else next(iter(scoring.tokens_of([w])))[2]
            rank = int(v.look_up(key)[1][0])
            gx, gh = p["embed"][last] @ p["in"] + p["bias"], h @ p["rec"]
            z, g = sig(gx[:n] + gh[:n]), sig(gx[n : 2 * n] + gh[n : 2 * n])
            new = np.tanh(gx[2 * n :] + g * gh[2 * n :])
            h = z * h + (1 - z) * new
            k, i = divmod(rank, gru.CLASS_SIZE)
            top, inner = h @ p["class"] + p["class_bias"], h @ p["word"][k] + p["word_bias"][k]
            total += top[k] - np.log(np.exp(top).sum()) + inner[i] - np.log(np.exp(inner).sum())
            if rank == gru.OTHER:
                total += math.log((c[w] + 1) / v.rest)
            last = rank
        assert got[r.doc_id] == pytest.approx(total / math.log(10), rel=1e-4)


def test_every_segment_trains_once():
    words = np.arange(10 * scoring.SEGMENT + 7, dtype=np.int32)
    for row in (0, 5, (3 << 33) + 1):
        chosen = [(s.tolist(), last) for turn in range(scoring.ROUNDS) for s, last in scoring._chosen(row, words, turn)]
        assert sorted(x for s, _ in chosen for x in s) == words.tolist()
        assert all(last == (s[0] - 1 if s[0] else gru.END) for s, last in chosen)


def test_large_logits_keep_their_range():
    """Probabilities and slopes are finite and sum to one where single precision needs a shift."""
    p = gru.start(np.arange(gru.WORDS, dtype=float))
    p["word_bias"][:, 0] += 300
    p["class_bias"][3] += 300
    assert not gru.is_bounded(p["word"], p["word_bias"]) and not gru.is_bounded(p["class"], p["class_bias"])
    s = np.random.default_rng(1).standard_normal((1, gru.HIDDEN)).astype(np.float32)
    ll = gru.log_likelihood(p, np.repeat(s, gru.WORDS, axis=0), np.arange(gru.WORDS))
    assert np.isfinite(ll).all() and np.exp(ll.astype(np.float64)).sum() == pytest.approx(1, abs=1e-4)
    ids = np.arange(6).reshape(3, 2)
    g, _ = gru.gradients(p, ids, ids < 2, ids + 1, ids >= 0, np.zeros((2, gru.HIDDEN), dtype=np.float32))
    assert all(np.isfinite(v[1] if isinstance(v, tuple) else v).all() for v in g.values())


def test_scores_of_empty_tables(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert scoring.score(empty, F.lit(False)).count() == 0
    alone = scoring.score(spark.createDataFrame([(1, "a b")], "doc_id long, text string"), F.lit(True)).first()
    assert (alone.train_tokens, alone.n_known, alone.base_score) == (0, 0, 0.0) and alone.score < 0


# ---------------------------------------------------------------- pipeline


def test_stages(spark, tmp_path):
    """Each stage against a plain version of itself on its own input."""
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    names = docs.columns
    for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        out.write.parquet(str(tmp_path / str(i)))
        out = spark.read.parquet(str(tmp_path / str(i)))
        before, after = docs.collect(), out.collect()
        if i < 4:
            assert out.columns == names
        left = {r.doc_id for r in after}
        if name == "language_id":
            assert left == {r.doc_id for r in before if re.search(r"[^\W\d_]", r.text or "")}
        elif name == "near_dedup":
            from tests.llm.test_fingerprints import slow_copies

            roots = slow_copies({r.doc_id: r.text for r in before})
            assert left == set(roots.values()) and len(after) == len(left)
        elif name == "decontamination":
            assert left == {r.doc_id for r in before if not slow_matches(r.text, bench)[1]}
        elif name == "mixing":
            size: dict = {}
            kept: dict = {}
            for some, total in ((before, size), (after, kept)):
                for r in some:
                    total[r.source] = total.get(r.source, 0) + len(tokens(r.text))
            want = dict(zip(sorted(size), mixing.targets([size[s] for s in sorted(size)]), strict=True))
            most = max(len(tokens(r.text)) for r in before)
            assert all(-1 <= kept.get(s, 0) - t <= most for s, t in want.items())
            assert max(Counter(r.doc_id for r in after).values()) <= 3
        else:
            assert sorted(r.doc_id for r in after) == sorted(r.doc_id for r in before)
            counts = Counter(r.shard for r in after)
            assert max(counts.values()) - min(counts.values()) <= 1
        docs = out


def test_stages_of_odd_tables(spark, tmp_path):
    """Columns of the stages' own names, null ids, texts and sources, repeated rows, and a table without rows."""
    texts = [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").limit(40).collect()]
    rows = [(i if i % 6 else None, t, "en" if i % 2 else None, f"s{i % 3}" if i % 5 else None, len(t), 1, 2, 3, "x", 5) for i, t in enumerate(texts)]
    rows += [rows[1], rows[1], rows[6], (90, None, "en", "s1", 0, 1, 2, 3, "x", 5), (91, "", None, None, 0, 1, 2, 3, "x", 5)]
    shape = "doc_id long, text string, lang string, source string, n_chars long, id long, _row long, _copies long, shard string, row long"
    spark.createDataFrame(rows, shape).repartition(3).write.parquet(str(tmp_path / "odd"))
    odd = spark.read.parquet(str(tmp_path / "odd"))
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, odd, SF)
        assert set(out.columns) == {*odd.columns, *(["slot"] if name == "sharding" else [])} and len(out.columns) == len(set(out.columns))
        got = out.collect()
        assert len(got) == len(rows) if name == "sharding" else 0 < len(got) <= len(rows) + 20
        if name == "near_dedup":
            assert len({r.text or "" for r in got}) == len(got) and [r.doc_id for r in got].count(90) + [r.doc_id for r in got].count(91) == 1
        assert stage(spark, odd.limit(0), SF).count() == 0


def test_run(spark):
    assert corpus_pipeline.run(spark, SF).count() > 0 and [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "near_dedup", "decontamination", "mixing", "sharding"]


def test_gates_are_those_of_the_plain_recursion():
    """All steps' gates are kept in one array, as a step-by-step recursion makes them; gates that saturate overflow nothing."""
    import warnings

    import numpy as np

    from hubspan.llm import gru

    rng = np.random.Generator(np.random.PCG64(3))
    p, n = gru.start(np.arange(gru.WORDS, dtype=np.float64)), gru.HIDDEN
    ids, fresh = rng.integers(0, gru.WORDS, (6, 5)), rng.random((6, 5)) < 0.2
    sigmoid = lambda x: 1 / (1 + np.exp(-np.clip(x, -80, 80)))
    for scale in (1, 400):
        p["bias"] = (rng.standard_normal(3 * n) * scale).astype(np.float32)
        h = rng.standard_normal((5, n)).astype(np.float32)
        with warnings.catch_warnings():
            warnings.simplefilter("error")
            states, last, (before, gates, ghn) = gru.forward(p, ids, fresh, h, keep=True)
        assert before.shape == ghn.shape == (6, n, 5) and gates.shape == (6, 3 * n, 5)
        for i in range(6):
            h = np.where(fresh[i][:, None], 0, h)
            assert np.allclose(before[i].T, h, atol=1e-4)
            x, y = p["embed"][ids[i]] @ p["in"] + p["bias"], h @ p["rec"]
            z, r = sigmoid(x[:, :n] + y[:, :n]), sigmoid(x[:, n : 2 * n] + y[:, n : 2 * n])
            c = np.tanh(x[:, 2 * n :] + r * y[:, 2 * n :])
            h = c + z * (h - c)
            assert np.allclose(gates[i].T, np.concatenate([z, r, c], axis=1), atol=1e-4) and np.allclose(states[i], h, atol=1e-4)
        assert np.allclose(last, h, atol=1e-4)


def test_floors_count_every_document(spark):
    """No document is left out, wherever it lies: a few of very many decide the lowest hundredth, and another layout gives the same floors."""
    model = language.Classifier(["x"], np.zeros((language.BITS, 1), dtype=np.float32))
    row = np.zeros(language.BITS, dtype=np.float32)
    language.presence(b"b" * 16, row)
    model.weights[row > 0] = -1.0
    texts = [("b" if i % 50 == 0 else "a") * 16 for i in range(3000)]
    docs = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, lang string")
    seen, margins = [], model.scores([t.encode() for t in texts]).max(axis=1)
    want = min(language.TOP, float(np.quantile(margins, 0.01)) - language.SLACK)
    for d in (docs, docs.repartition(7, "text").orderBy(F.desc("doc_id"))):
        seen.append(language.floors(d, model))
    assert seen[0] == seen[1] and seen[0][5] == pytest.approx(want, abs=2 * language.STEP) and want < -1
    counted = language.counted_quantile(np.array([1.0, 2.0, 5.0]), np.array([1, 2, 98]), 0.01)
    assert counted == pytest.approx(np.quantile([1.0] + [2.0] * 2 + [5.0] * 98, 0.01))
    read = []
    with pytest.MonkeyPatch.context() as m:
        m.setattr(language, "_sample", lambda *x: read.append(x))
        language.floors(docs, model)
    assert not read
