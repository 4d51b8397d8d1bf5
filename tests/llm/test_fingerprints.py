from __future__ import annotations

import hashlib
import random
import re

import numpy as np
import xxhash
from pyspark.sql import functions as F

from hubspan.llm import simhash, syncmers
from hubspan.llm.components import connected_components
from hubspan.llm.kernels import LOWER


def slow_simhash(text: str | None) -> int:
    words = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().translate(LOWER))
    if not words:
        return 0
    h = [xxhash.xxh64_intdigest(b" ".join(words[i : i + 3]), 42) for i in range(max(1, len(words) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def groups_of(prints: dict[int, int]) -> dict[int, int]:
    root = {i: i for i in prints}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    names = sorted(prints)
    for i in names:
        for j in names:
            if i < j and (prints[i] ^ prints[j]).bit_count() <= 2:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in names}


def test_simhash_equals_its_definition():
    rng = random.Random(1)
    texts = ["", "One", "two WORDS", "a b c", "É é x\ty\x0bz\x0c w", " lead and trail ", "x" * 5000] + [" ".join(rng.choice("ab cd ef gh".split()) for _ in range(rng.randint(1, 60))) for _ in range(50)]
    got = simhash.simhash_of([t.encode() for t in texts])
    assert got.tolist() == [slow_simhash(t) for t in texts]


def test_long_text_in_steps():
    text = " ".join(str(i) for i in range(70_000))
    assert simhash.simhash_of([text.encode()])[0] == slow_simhash(text)


def test_lower_bound_and_near():
    rng = np.random.default_rng(2)
    a = rng.integers(0, 2**64, 300, dtype=np.uint64)
    b = a ^ (np.uint64(1) << rng.integers(0, 64, 300, dtype=np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 300, dtype=np.uint64))
    bound = np.bitwise_count(simhash._counts(a) ^ simhash._counts(b))
    assert (bound <= np.bitwise_count(a ^ b)).all()
    count = lambda x: sum(abs((int(x[0]) >> 2 * i & 3).bit_count() - (int(x[1]) >> 2 * i & 3).bit_count()) for i in range(32))
    assert bound.tolist() == [count(x) for x in zip(a, b, strict=True)]
    i, j = simhash._near(a, b, 2)
    assert set(range(300)) <= {x for x, y in zip(i.tolist(), j.tolist(), strict=True) if x == y}


def test_cell_links_connect_what_all_pairs_do():
    rng = np.random.default_rng(3)
    base = rng.integers(0, 2**64, 6, dtype=np.uint64)
    fp = np.concatenate([base, *[base ^ (np.uint64(1) << rng.integers(0, 64, 6, dtype=np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 6, dtype=np.uint64)) for _ in range(60)]])
    want = groups_of(dict(enumerate(np.unique(fp).tolist())))
    for fine in (10**6, 8):
        values = np.unique(fp)
        a, b = simhash.linked_in_cell(fp, 2, fine)
        at = {v: i for i, v in enumerate(values.tolist())}
        got = {i: i for i in range(len(values))} | {at[x]: at[y] for x, y in zip(a.tolist(), b.tolist(), strict=True)}
        assert got == want


def test_near_duplicate_groups_equal_brute_force(spark):
    rng = random.Random(5)
    words = [f"w{i}" for i in range(400)]
    base = [" ".join(rng.choice(words) for _ in range(rng.randint(60, 300))) for _ in range(25)]
    texts: list[str | None] = [None, "", "  \t", "one", "one"]
    for t in base:
        texts += [t] * rng.randint(1, 3)
        for _ in range(rng.randint(0, 4)):
            w = t.split()
            w[rng.randrange(len(w))] = "changed"
            texts.append(" ".join(w))
    rng.shuffle(texts)
    rows = [(i, t, "doc", i) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, id string, fp long")
    got = {r.id: (r.fp & (2**64 - 1), r.component_id) for r in simhash.near_duplicates(df).collect()}
    prints = {i: slow_simhash(t) for i, t in enumerate(texts)}
    want = groups_of(prints)
    assert got == {i: (prints[i], want[i]) for i in prints}
    assert len(set(want.values())) < len(want)


def slow_shingles(text: str | None) -> frozenset:
    words = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().translate(LOWER))
    return frozenset(tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))) if words else frozenset()


def slow_copies(texts: dict[int, str | None]) -> dict[int, int]:
    """Groups connected by a Jaccard similarity of 0.8 or more of five-word shingles."""
    sets = {i: slow_shingles(t) for i, t in texts.items()}
    root = {i: i for i in texts}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in sorted(sets):
        for j in sorted(sets):
            if i < j and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in root}


def test_shingle_sets_equal_their_definition():
    rng = random.Random(4)
    texts = ["", "  ", "one", "One  two", "a b c d", "a b c d e", "A b\tc D e", *(" ".join(rng.choice("ab cd ef".split()) for _ in range(rng.randint(1, 40))) for _ in range(40))]
    got = [x.tolist() for x in simhash.shingle_sets([t.encode() for t in texts])]
    want = [slow_shingles(t) for t in texts]
    assert [len(x) for x in got] == [len(x) for x in want]
    assert all((set(x) == set(y)) == (a == b) for x, a in zip(got, want, strict=True) for y, b in zip(got, want, strict=True))


def test_stage_removes_edited_copies(spark):
    """Edited copies go, whatever their fingerprints' bits, and texts below the similarity stay."""
    rng = random.Random(6)
    words = [f"w{i}" for i in range(2000)]
    texts: list[str | None] = [None, "", "one", "One", "two words"]
    for _ in range(25):
        base = [rng.choice(words) for _ in range(rng.randint(60, 300))]
        for share in (0, 0.01, 0.02, 0.03, 0.05, 0.1):
            w = list(base)
            for _ in range(int(share * len(w))):
                w[rng.randrange(len(w))] = "changed"
            texts.append(" ".join(w))
    rng.shuffle(texts)
    # One text is cut down word by word: a chain whose ends are not alike.
    chain = [rng.choice(words) for _ in range(100)]
    texts += [" ".join(chain[: 100 - 8 * k]) for k in range(6)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = slow_copies(dict(enumerate(texts)))
    assert {r.id: r.component_id for r in simhash.near_copies(docs).collect()} == want
    stored_docs = simhash.cut(docs)
    left = {r.doc_id for r in simhash.keep_first(spark, stored_docs, "").collect()}
    assert left == set(want.values()) and len(left) < len(set(groups_of({i: slow_simhash(t) for i, t in enumerate(texts)}).values()))
    assert simhash.near_copies(docs.limit(0)).count() == 0


def test_large_groups_of_copies_equal_brute_force(spark):
    """Copies of one text that are like it and mostly not like each other."""
    rng = random.Random(8)
    base = [f"w{rng.randrange(2000)}" for _ in range(300)]
    texts = {}
    for i in range(150):
        w = list(base)
        for _ in range(rng.randint(0, 14)):
            w[rng.randrange(300)] = f"x{rng.randrange(2000)}"
        texts[i] = " ".join(w)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = slow_copies(texts)
    assert {r.id: r.component_id for r in simhash.near_copies(docs).collect()} == want
    sets = [np.sort(x) for x in simhash.shingle_sets([t.encode() for t in texts.values()])]
    links = simhash.linked_in_band(list(texts), list(texts), sets)
    assert len(links) == len(texts) - len(set(want.values())) and all(want[a] == want[b] for a, b in links)


def test_chains_of_links_are_one_group(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(500, 501), (7, 7), (None, 3)], "a long, b long")
    got = {r.node: r.root for r in connected_components(edges).collect()}
    assert got == {i: 0 for i in range(201)} | {500: 500, 501: 500}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_simhash_of_odd_tables(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert simhash.near_duplicates(empty).count() == 0
    same = spark.createDataFrame([(1, "a b c"), (1, "a b c"), (None, "a b c")], "doc_id long, text string")
    assert [(r.id, r.component_id) for r in simhash.near_duplicates(same).orderBy("id").collect()] == [(None, 1), (1, 1), (1, 1)]


def test_syncmers_are_context_free():
    rng = random.Random(1)
    text = bytes(rng.choice(b"abcdefgh ") for _ in range(3000))
    k, s = syncmers.K, syncmers.S
    h, p = syncmers.anchors(text)
    small = syncmers._grams(np.frombuffer(text, dtype=np.uint8), s)
    want = [i for i in range(len(text) - k + 1) if small[i : i + k - s + 1].min() in (small[i], small[i + k - s])]
    assert p.tolist() == want
    assert 0.1 < len(p) / len(text) < 0.25
    inside = {(x, y - 1000) for x, y in zip(h.tolist(), p.tolist(), strict=True) if 1000 <= y <= 2000 - k}
    assert inside <= set(zip(*(v.tolist() for v in syncmers.anchors(text[1000:2000])), strict=True))


def test_texts_without_a_syncmer_are_hashed_whole():
    """Short texts that begin alike have one anchor each, and not the same."""
    rng = random.Random(9)
    k, s = syncmers.K, syncmers.S

    def bare(text: bytes) -> bool:
        small = syncmers._grams(np.frombuffer(text, dtype=np.uint8), s)
        return not any(small[i : i + k - s + 1].min() in (small[i], small[i + k - s]) for i in range(len(text) - k + 1))

    for n in (20, 25, 30):
        begin = bytes(rng.choice(b"abcdefgh ") for _ in range(19))
        texts = [t for t in sorted({begin + bytes(rng.choice(b"abcdefgh ") for _ in range(n - 19)) for _ in range(300)}) if bare(t)]
        prints = {tuple(syncmers.sketch(t).tolist()) for t in texts}
        assert len(prints) == len(texts) and all(len(x) == 1 for x in prints)
    assert bare(b"the cat sat on the m") == (syncmers.anchors(b"the cat sat on the m")[0][0] == int.from_bytes(hashlib.blake2b(b"the cat sat on the m", digest_size=8).digest(), "little"))


def test_stretches_have_no_seam(monkeypatch):
    text = bytes(np.random.default_rng(1).integers(97, 122, 5000, dtype=np.uint8))
    whole = [x.tolist() for x in syncmers.anchors(text)]
    monkeypatch.setattr(syncmers, "_PART", 700)
    assert [x.tolist() for x in syncmers.anchors(text)] == whole


def test_likeness_follows_the_overlap():
    rng = random.Random(2)
    text = "".join(rng.choice("abcdefghijklmnop ") for _ in range(20_000)).encode()
    other = "".join(rng.choice("abcdefghijklmnop ") for _ in range(20_000)).encode()
    a = syncmers.sketch(text)
    assert syncmers.likeness(a, syncmers.sketch(text)) == 1.0
    assert syncmers.likeness(a, syncmers.sketch(other)) < 0.05
    third = text[: len(text) * 2 // 3] + other[: len(text) // 3]
    assert abs(syncmers.likeness(a, syncmers.sketch(third)) - 0.5) < 0.15
    assert syncmers.parsed(syncmers.printed(a)).tolist() == a.tolist()
    assert syncmers.likeness(syncmers.sketch(b""), syncmers.sketch(b"")) == 1.0 and syncmers.likeness(a, syncmers.sketch(b"")) == 0.0
    pairs = syncmers.matched(text, b"0123456789" + text)
    assert len(pairs) > 500 and all(y == x + 10 for x, y in pairs)


def test_edited_texts_equal_brute_force(spark):
    rng = random.Random(3)
    texts: list[str | None] = [None, "", "a", "ab", "éèà", "x" * 50] + ["".join(rng.choice("abcdé ñ\U0001f600") for _ in range(rng.randint(0, 400))) for _ in range(60)]
    texts += [texts[-1], texts[-1]]
    rows = [(3 * i, t, 1) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, range int").repartition(3)
    got = {r.doc_id: r for r in syncmers.edited_fingerprints(df).collect()}
    order = sorted(rows, reverse=True)
    assert len(got) == len(rows)
    for i, (k, t, _) in enumerate(order):
        t, after = t or "", order[(i + 1) % len(order)][1] or ""
        n = len(t)
        edited = t[: n - n // 3] + after[: n // 3]
        r = got[k]
        assert (r.n_chars, r.edited_sha256) == (n, hashlib.sha256(edited.encode()).hexdigest())
        a, b, c = (syncmers.sketch(x.encode()) for x in (t, edited, after))
        assert (r.fingerprint, r.edited_fingerprint) == (syncmers.printed(a), syncmers.printed(b))
        assert (r.near_edited, r.near_next) == (syncmers.likeness(a, b), syncmers.likeness(a, c))
        pairs = syncmers.matched(t.encode(), edited.encode())
        assert (r.n_matched, r.n_in_place) == (len(pairs), sum(x == y for x, y in pairs)) and (edited != t or r.n_matched == r.n_in_place)


def test_a_sketch_grows_with_its_text():
    """Likeness to an edited text, by sketches against all anchors: the longer the text, the closer."""
    rng = random.Random(6)
    for n, most in ((3_000, 0.12), (60_000, 0.1), (600_000, 0.04)):
        a, b = ("".join(rng.choices("abcdefghij ", k=n)) for _ in range(2))
        edited = a[: n - n // 3] + b[: n // 3]
        x, y = ({*syncmers.anchors(t.encode())[0].tolist()} for t in (a, edited))
        sketches = [syncmers.sketch(t.encode()) for t in (a, edited)]
        assert abs(syncmers.likeness(*sketches) - len(x & y) / len(x | y)) < most
        assert len(sketches[0]) == max(min(syncmers.SKETCH, len(x)), len(x) // syncmers.SHARE)
        places = syncmers.matched(a.encode(), edited.encode())
        assert sum(p == q for p, q in places) > 0.6 * len(x) and all(p < n - n // 3 for p, q in places if p == q)


def test_one_id_of_many_rows_is_cut_by_digests(spark):
    rows = [(None, f"none {i} " * 9) for i in range(200)] + [(7, f"seven {i} " * 9) for i in range(200)] + [(i, f"own {i} " * 9) for i in range(100, 200)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    ranges = syncmers.in_ranges(df, parts=20).where("guest = 0").groupBy("range").count().collect()
    assert len(ranges) >= 15 and max(r["count"] for r in ranges) <= 80
    got = syncmers.edited_fingerprints(df).collect()
    own = {r.edited_sha256 for r in got}
    order = syncmers.in_ranges(df, parts=1).where("guest = 0").orderBy(F.desc("has"), F.desc("id"), F.desc("th")).collect()
    want = set()
    for i, r in enumerate(order):
        n, after = len(r.text), order[(i + 1) % len(order)].text
        want.add(hashlib.sha256((r.text[: n - n // 3] + after[: n // 3]).encode()).hexdigest())
    assert own == want and len(got) == len(rows)


def test_fingerprints_of_odd_tables(spark):
    assert syncmers.edited_fingerprints(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    one = syncmers.edited_fingerprints(spark.createDataFrame([(5, "abc" * 40)], "doc_id long, text string")).first()
    assert (one.near_next, one.n_chars) == (1.0, 120)
    rows = [(1, "aaa bbb"), (1, "aaa bbb"), (None, "ccc"), (None, None), (1, "ddd")]
    assert syncmers.edited_fingerprints(spark.createDataFrame(rows, "doc_id long, text string")).count() == 5
    assert syncmers.fingerprints(spark.createDataFrame(rows, "doc_id long, text string")).count() == 5


def test_near_copies_are_linked_through_their_fingerprints(spark):
    """The near-copy stage's candidates by SimHash are the pairs that brute force finds within two bits, up to connection."""
    rng = random.Random(12)
    base = [[f"w{rng.randrange(3000)}" for _ in range(400)] for _ in range(40)]
    texts = []
    for words in base:
        for _ in range(4):
            w = list(words)
            w[rng.randrange(400)] = f"x{rng.randrange(50)}"
            texts.append(" ".join(w))
    sets = list(simhash.shingle_sets([t.encode() for t in texts]))
    prints = [simhash.print_of(x) for x in sets]
    for x, p in zip(sets, prints, strict=True):
        slow = sum(1 << b for b in range(64) if 2 * sum((int(v) >> b) & 1 for v in x) > len(x))
        assert p % 2**64 == slow
    found = simhash.print_pairs(spark.createDataFrame(list(enumerate(prints)), "fp long, sim long")).collect()
    n = len(prints)
    near = {(i, j) for i in range(n) for j in range(i + 1, n) if ((prints[i] ^ prints[j]) % 2**64).bit_count() <= 2}
    assert len(near) > 20

    def groups(pairs):
        root = list(range(n))
        for a, b in pairs:
            x, y = root[a], root[b]
            root = [min(x, y) if r in (x, y) else r for r in root]
        return root

    assert groups([(r.a, r.b) for r in found]) == groups(near)


def test_shingle_sets_hold_little():
    """A Python worker that makes the pipeline's shingle sets holds some MB, however long its batch is."""
    import tracemalloc

    from hubspan.llm import kernels

    text = b" ".join(b"w%d" % (i * 7919 % 100_003) for i in range(40_000))
    kernels._powers.clear()
    tracemalloc.start()
    sizes = [len(u) for u in simhash.shingle_sets([text] * 24)]
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert sizes == [39_996] * 24 and 24 * len(text) > 6_000_000
    assert peak < 60e6
