from __future__ import annotations

import hashlib
import os
import random
from collections import Counter

import numpy as np
import pytest

from hubspan.llm import suffixes


def repeated(pieces, length):
    c = Counter(p[i : i + length] for p in pieces for i in range(len(p) - length + 1))
    return [[i for i in range(len(p) - length + 1) if c[p[i : i + length]] > 1] for p in pieces]


@pytest.mark.parametrize("seed", range(4))
def test_suffix_arrays(seed):
    rng = random.Random(seed)
    for _ in range(60):
        alphabet = b"abc"[: rng.randint(1, 3)]
        pieces = [bytes(rng.choice(alphabet) for _ in range(rng.randint(1, 40))) for _ in range(rng.randint(1, 6))]
        length = rng.choice((3, 5, 8, 16))
        assert [x.tolist() for x in suffixes.repeats_among(pieces, length)] == repeated(pieces, length)
        text, sizes = b"".join(pieces), [len(p) for p in pieces]
        ends = np.repeat(np.cumsum(sizes), sizes)
        array = suffixes.two_stage(text, ends, np.ones(len(text), dtype=bool), 1000)
        keys = [text[i : ends[i]] for i in array.tolist()]
        assert keys == sorted(keys) and len(keys) == len(text)
        assert suffixes.common_prefixes(text, ends, array, 1000).tolist() == [len(os.path.commonprefix(x)) for x in zip(keys[:-1], keys[1:], strict=True)]


def test_anchors_of_equal_windows_are_equal():
    rng = random.Random(1)
    shared = bytes(rng.choice(b"ab ") for _ in range(900))
    a, b = b"x" * 50 + shared + b"left" * 30, b"other things before " * 20 + shared
    owner = []
    for t in (a, b):
        lo, hi, name, _ = suffixes.parts_of(t)
        assert lo[0] == 0 and hi[-1] == len(t) - 400 and (lo[1:] == hi[:-1] + 1).all()
        owner.append({t[s : s + 400]: n for x, y, n in zip(lo, hi, name, strict=True) for s in range(x, y + 1)})
    both = owner[0].keys() & owner[1].keys()
    assert len(both) >= 501 and all(owner[0][w] == owner[1][w] for w in both)


def brute(texts, length):
    rows = [(t or "").encode() for t in texts]
    out = []
    for t, starts in zip(rows, repeated(rows, length), strict=True):
        mark = bytearray(len(t))
        for s in starts:
            mark[s : s + length] = b"\1" * length
        kept = bytes(b for b, m in zip(t, mark, strict=True) if not m)
        spans = sum(m and not (i and mark[i - 1]) for i, m in enumerate(mark))
        out.append((len(t), sum(mark), spans, hashlib.sha256(kept).hexdigest()))
    return out


def test_equal_strings_are_in_slices_of_one_name():
    rng = random.Random(5)
    common = bytes(rng.choice(b"abcdef ") for _ in range(700))
    texts = [bytes(rng.choice(b"xyz ") for _ in range(300)) + common[rng.randint(0, 150) : 700 - rng.randint(0, 150)] + bytes(rng.choice(b"xyz ") for _ in range(300)) for _ in range(12)]
    for slices in (1, 8, 64, 400):
        owner: dict[bytes, set[int]] = {}
        arrays: dict[int, int] = {}
        for t in texts:
            lo, hi, name, _ = suffixes.parts_of(t)
            for a, b, n in zip(lo.tolist(), hi.tolist(), name.tolist(), strict=True):
                part, seen = t[a : b + 400], []
                for first, last, to in suffixes.sliced(part, int(np.uint64(n).view(np.int64)), slices):
                    seen += range(first, last + 1)
                    arrays[to] = arrays.get(to, 0) + 1
                    for i in range(first, last + 1):
                        owner.setdefault(part[i : i + 400], set()).add(to)
                assert sorted(seen) == list(range(b - a + 1))
        assert all(len(x) == 1 for x in owner.values())
    assert max(arrays.values()) <= len(texts)


def test_very_many_equal_rows(spark):
    rng = random.Random(3)
    long = " ".join(str(rng.randint(0, 10**6)) for _ in range(300))
    rows = [(7, long)] * 10_000 + [(8, long[:900] + "#" + long[900:]), (None, "b" * 500), (9, "alone")]
    got = suffixes.without_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).collect()
    want = brute([long, long, *(t for _, t in rows[10_000:])], 400)
    assert sorted(Counter((r.n_bytes, r.n_removed, len(r.spans) // 2, hashlib.sha256(r.kept).hexdigest()) for r in got).items()) == sorted([(want[0], 10_000), *((w, 1) for w in want[2:])])


@pytest.mark.parametrize("crowd", [512, 4, 1])
def test_removal_equals_brute_force(spark, crowd):
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abcdéè") for _ in range(rng.randint(2, 8)))
    passages = [" ".join(word() for _ in range(n)) for n in (120, 90, 75, 200)]
    texts: list[str | None] = [None, "", "short", "a" * 1000, "ab" * 700, "a" * 399, "a" * 400]
    for i in range(40):
        parts = [" ".join(word() for _ in range(rng.randint(5, 150))) for _ in range(3)]
        parts.insert(rng.randint(0, 3), passages[i % 4] if i % 3 else word())
        texts.append(" ".join(parts))
    texts += [texts[10], texts[10], texts[11][:600] + "!" + texts[11][600:], passages[0] + passages[0], "é" * 500]
    rows = [(i, t, "x") for i, t in enumerate(texts)] + [(10, texts[10], "again"), (None, texts[12], None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, key string")
    got = suffixes.without_repeats(df, crowd=crowd).collect()
    want = brute([r[1] for r in rows], 400)
    assert sorted((r.n_bytes, r.n_removed, len(r.spans) // 2, hashlib.sha256(r.kept).hexdigest()) for r in got) == sorted(want)
    by_id = {}
    for r, w in zip(rows, want, strict=True):
        by_id.setdefault(r[0], set()).add(w)
    assert all((r.n_bytes, r.n_removed, len(r.spans) // 2, hashlib.sha256(r.kept).hexdigest()) in by_id[r.id] for r in got)


def test_empty_table(spark):
    assert suffixes.without_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_long_text_is_cut_into_stretches_without_a_seam(monkeypatch):
    rng = np.random.default_rng(1)
    text = bytes(rng.integers(97, 100, 9000, dtype=np.uint8))
    whole = [x.tolist() for x in suffixes.parts_of(text)]
    monkeypatch.setattr(suffixes, "_PART", 1000)
    lo, hi, name, _ = (x.tolist() for x in suffixes.parts_of(text))
    assert lo[0] == 0 and hi[-1] == len(text) - 400 and all(b + 1 == a for a, b in zip(lo[1:], hi[:-1], strict=True))
    owner = lambda lo, hi, name: {s: n for a, b, n in zip(lo, hi, name, strict=True) for s in range(a, b + 1)}
    assert owner(lo, hi, name) == owner(*whole[:3])
