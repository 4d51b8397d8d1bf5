from __future__ import annotations

import base64
import hashlib
import io
import struct

import pytest
import zstandard
from pyspark.sql import functions as F

from hubspan.llm import extraction, warc

ARTICLE = "<article><h1>Title &amp; more</h1><p>First  paragraph with <b>bold</b> and <a href='/x'>a link</a>.</p><p>Second<br>line &lt;here&gt;.</p></article>"
WANT = "Title & more First paragraph with bold and a link. Second line <here>."


@pytest.mark.parametrize(
    ("page", "want"),
    [
        ("", ""),
        ("plain text", "plain text"),
        ("<p>one<p>two<ul><li>a<li>b</ul>", "one two a b"),
        (f"<html><head><title>T</title><style>p{{}}</style><script>var t='</p>';</script></head><body><nav><a href=/>Home</a></nav><div class='ad'>Buy now, a long sentence to buy things.</div>{ARTICLE}<footer>foot</footer></body></html>", WANT),
        (f"<header>Site</header><aside>Side</aside>{ARTICLE}<section id='comments'><p>A reader wrote a rather long comment about it.</p></section><form>Name <input></form>", WANT),
        (f"<div class='cookie-notice'>We use cookies on this page and hope you like them.</div><div class='page with sidebar'>{ARTICLE}</div>", WANT),
        (f"<!-- <p>hidden</p> -->{ARTICLE}<footer>truncated", WANT),
        ("<div id='menu'><a>x</a></div><div id='main'><p>Body text that goes on for a while.</p><p>And on.</p></div><div class='comments'><p>Nice!</p></div>", "Body text that goes on for a while. And on."),
        ("<article><header><h1>Head</h1></header><p>Text</p><div class='share'>Share it</div></article>", "Head Text"),
        ("<main><section><p>First part of a text.</p></section><section><p>Second part of it.</p></section></main>", "First part of a text. Second part of it."),
        ("<div class='siteHeader'>Site</div><article><div class='entry-header'><h1 class='header'>Head</h1></div><p>Text</p><div class='userComments'>Nice</div></article>", "Head Text"),
        ("<nav><a>only</a><a>menus</a></nav>", ""),
        ("<p>unclosed <b>bold <p>next</p> &eacute;&#8364;&nbsp;x</p>", "unclosed bold next é€ x"),
        ("<p>a < b and c > d</p>", "a < b and c > d"),
    ],
)
def test_main_text(page, want):
    assert extraction.main_text(page) == want


def test_deep_and_long_pages():
    deep = "<div>" * 20_000 + "<p>deep</p>"
    assert extraction.main_text(deep) == "deep"
    assert len(extraction.main_text("<article>" + "<p>words and words</p>" * 20_000 + "</article>")) == 16 * 20_000 - 1


def test_articles_of_the_given_pages(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    import html
    import re

    for r in extraction.extract(pages, keep=("html",)).collect():
        inner = r.html[r.html.index("<article>") : r.html.index("</article>")]
        plain = re.sub(r"<(?:article|/?p|/?h1|br)>", " ", inner).replace("<b>", "").replace("</b>", "")
        assert r.text == " ".join(html.unescape(plain).split())


def test_extract_keeps_rows(spark):
    rows = [(1, "u", ARTICLE, "t"), (1, "u", ARTICLE, "t"), (None, None, None, None), (2, "v", "", "x")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    assert sorted((r.page_id or 0, r.text) for r in extraction.extract(df).collect()) == [(0, ""), (1, WANT), (1, WANT), (2, "")]
    assert extraction.extract(df.limit(0)).count() == 0


def pages_of(spark):
    rows = [(i, f"http://h/{i}", f"<p>page {i % 7} {'text ' * (i % 13)}</p>") for i in range(60)] + [(100, None, None), (101, "u", ""), (None, "n", "alone"), (7, "again", "<p>page 0 </p>"), (8, "e", "é" * 5000)]
    return rows, spark.createDataFrame(rows, "page_id long, url string, html string")


def test_archives_come_back_whole(spark, tmp_path):
    rows, df = pages_of(spark)
    folder = f"file://{tmp_path}/archives"
    archives = warc.write_archives(df.repartition(3), folder)
    got = warc.read_archives(archives, folder)
    first: dict[str, int] = {}
    for i, _, text in rows:
        if i is not None:
            first[text or ""] = max(i, first.get(text or "", -1))
    want = []
    for i, _, text in rows:
        raw = (text or "").encode()
        one = first.get(text or "")
        want.append((i, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), "response" if i == one or one is None else "revisit", None if i == one or one is None else one))
    key = lambda x: tuple(str(y) for y in x)
    found = got.collect()
    assert sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in found), key=key) == sorted(want, key=key)
    assert {(r.page_id, r.html) for r in found if r.record_type == "response"} == {(i, t or "") for i, _, t in rows if i == first.get(t or "") or i is None}
    named = {r.page_id: r.url for r in found}
    assert named[100] == "about:blank" and named[8] in ("http://h/8", "e")
    assert archives.agg(F.sum("records")).first()[0] == len(rows) + archives.count()


def test_one_response_for_a_payload(spark, tmp_path):
    """Rows that agree in id and payload, a long payload and columns of the operator's own names."""
    rows = [(5, "u", "same", "a", 1)] * 3 + [(4, "v", "same", "b", 2), (9, "w", "long " * 600_000, "c", 3), (None, "x", "none", "d", 4), (None, "x", "none", "d", 4)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, sha string, row int").repartition(2)
    df.write.parquet(str(tmp_path / "pages"))
    df = spark.read.parquet(str(tmp_path / "pages"))
    folder = f"file://{tmp_path}/archives"
    got = warc.read_archives(warc.write_archives(df, folder), folder).collect()
    assert sorted((r.page_id or -1, r.record_type, r.refers_to or 0) for r in got) == sorted([(5, "response", 0), (5, "revisit", 5), (5, "revisit", 5), (4, "revisit", 5), (9, "response", 0), (-1, "response", 0), (-1, "revisit", 0)])
    assert {len(r.html) for r in got if r.page_id == 9} == {3_000_000}


def test_each_archive_is_a_task(spark, tmp_path):
    _, df = pages_of(spark)
    folder = f"file://{tmp_path}/many"
    some = [warc.write_archives(df.where(f"page_id % 3 = {i}"), folder) for i in range(3)]
    archives = some[0].unionByName(some[1]).unionByName(some[2])
    back = warc.read_archives(archives, folder)
    held = [n for n in back.rdd.glom().map(len).collect() if n]
    assert len(held) == archives.count() == 3 and sum(held) == df.where("page_id is not null").count()


def test_frames(tmp_path):
    """The dictionary is a skippable frame in front; each record is a frame of its own that this dictionary opens."""
    sink = io.BytesIO()
    out = warc.ArchiveWriter(sink, sample_bytes=40_000)
    records = [warc.record(i, f"http://h/{i}", f"<html>{'some words ' * (i % 40)} number {i}</html>".encode(), i, None, "2024-01-01T00:00:00Z") for i in range(400)]
    for r in records:
        out.add(r)
    out.close()
    data = sink.getvalue()
    magic, size = struct.unpack("<II", data[:8])
    assert magic == 0x184D2A5D
    dictionary = zstandard.ZstdCompressionDict(zstandard.ZstdDecompressor().decompress(data[8 : 8 + size]))
    at, seen = 8 + size, []
    while at < len(data):
        one = zstandard.ZstdDecompressor(dict_data=dictionary).decompressobj()
        seen.append(one.decompress(data[at:]))
        at = len(data) - len(one.unused_data)
    assert seen == records
    assert [h["WARC-Record-ID"] for h, _ in warc.read_records(io.BytesIO(data))] == [warc.record_id(i) for i in range(400)]
    plain = sum(len(zstandard.ZstdCompressor(level=warc.LEVEL).compress(r)) for r in records)
    assert len(data) < plain


def test_few_records_have_no_dictionary():
    sink = io.BytesIO()
    out = warc.ArchiveWriter(sink)
    out.add(warc.record(1, None, b"x\r\n\r\ny", 1, None, "2024-01-01T00:00:00Z"))
    out.close()
    assert sink.getvalue()[:4] == struct.pack("<I", zstandard.MAGIC_NUMBER)
    ((headers, block),) = warc.read_records(io.BytesIO(sink.getvalue()))
    assert headers["WARC-Type"] == "response" and block.endswith(b"\r\n\r\nx\r\n\r\ny")
    with pytest.raises(ValueError, match="breaks off"):
        list(warc.read_records(io.BytesIO(zstandard.ZstdCompressor().compress(warc.record(1, None, b"abc", 1, None, "d")[:-9]))))


def test_no_pages_no_archives(spark, tmp_path):
    _, df = pages_of(spark)
    folder = f"file://{tmp_path}/none"
    assert warc.read_archives(warc.write_archives(df.limit(0), folder), folder).count() == 0


def random_page(rng, depth=0):
    """Nested elements without any name, class or tag that the word lists know."""
    out = []
    for _ in range(rng.randint(1, 4)):
        kind = rng.random()
        words = " ".join("".join(rng.choice("abcde") for _ in range(rng.randint(1, 8))) for _ in range(rng.randint(1, 30)))
        if kind < 0.35 and depth < 5:
            out.append(f"<div>{random_page(rng, depth + 1)}</div>")
        elif kind < 0.6:
            out.append(f"<p>{words}</p>")
        elif kind < 0.8:
            out.append(f"<div><a href='/'>{words[:40]}</a> <a href='/'>{words[:9]}</a></div>")
        else:
            out.append(f"<p>{words} <a href='/'>{words[:5]}</a> <b>{words[:7]}</b></p>")
    return "".join(out)


def test_densities_equal_their_definition():
    """Characters for a tag, adjusted by links, sums over children, the threshold on the way to the body: by plain recursion over the same tree."""
    import math
    import random

    rng = random.Random(12)

    def kids(x):
        return [y for y in x.items if isinstance(y, extraction.Node)]

    def counted(x):
        c, t, lc, lt = sum(len(" ".join(y.split())) for y in x.items if isinstance(y, str)), 0, 0, 0
        for y in kids(x):
            a, b, d, e = counted(y)
            c, t, lc, lt = c + a, t + b + 1, lc + d, lt + e
        return (c, t, c, lt + 1) if x.name == "a" else (c, t, lc, lt)

    def density(x, body):
        c, t, lc, lt = counted(x)
        if not c:
            return 0.0
        base = math.log(c / max(c - lc, 1) * lc + body[2] / max(body[0], 1) * c + math.e)
        return c / max(t, 1) * math.log(max(c / max(lc, 1) * max(t, 1) / max(lt, 1), 1.0)) / base

    def under(x):
        return [x, *(z for y in kids(x) for z in under(y))]

    for _ in range(60):
        page = random_page(rng)
        root = extraction.parse(page)
        body = counted(root)
        extraction._measure(root)
        held = {}
        for x in under(root):
            own, total = density(x, body), sum(density(y, body) for y in kids(x))
            held[id(x)] = own, total or (own if any(isinstance(y, str) and y.strip() for y in x.items) else 0.0)
            assert (x.density, x.sum) == (pytest.approx(own), pytest.approx(held[id(x)][1]))
        top = max(s for _, s in held.values())
        chosen = next(x for n in range(10**6) for x in [z for z in under(root) if depth_of(z) == n] if held[id(x)][1] >= top - 1e-12)
        least, up = held[id(chosen)][0], chosen
        while up is not None:
            least, up = min(least, held[id(up)][0]), up.parent
        taken = {id(chosen)}
        todo = [root]
        while todo:
            x = todo.pop()
            if id(x) in taken or not counted(x)[0] or held[id(x)][0] < least:
                continue
            best = max(held[id(y)][1] for y in under(x))
            taken.add(id(next(z for n in range(10**6) for z in [y for y in under(x) if depth_of(y) == n] if held[id(z)][1] >= best - 1e-12)))
            todo += kids(x)
        words = []

        def read(x, inside):
            inside = inside or id(x) in taken
            for y in x.items:
                if isinstance(y, str):
                    if inside:
                        words.extend(y.split())
                else:
                    read(y, inside)

        read(root, False)
        assert extraction.main_text(page).split() == words


def depth_of(x):
    n = 0
    while x.parent is not None:
        x, n = x.parent, n + 1
    return n
