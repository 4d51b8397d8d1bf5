"""WARC archives of pages, their records compressed one by one with a dictionary that each archive carries in front."""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid

import pyarrow as pa
import zstandard
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hubspan.scratch import cut, noted, shared_dir

# Fixed values of the formats.
SKIPPABLE = 0x184D2A5D
ZSTD_FRAME = 0xFD2FB528
END = b"\r\n"

#: Bytes of a dictionary, of the records that it is made from, and of a record's part in them.
DICTIONARY_BYTES = 48 << 10
SAMPLE_BYTES = 3 << 20
SAMPLE_PART = 32 << 10
LEVEL = 6


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload, usedforsecurity=False).digest()).decode()


def record_id(page_id, number: int = 0) -> str:
    """The name of a page's record; rows of one page id are told apart by their numbers."""
    name = f"page {page_id} {number}" if number else f"page {page_id}"
    return f"<urn:uuid:{uuid.UUID(bytes=hashlib.md5(name.encode(), usedforsecurity=False).digest(), version=4)}>"


def record(page_id, url: str | None, payload: bytes, first_id, first_url: str | None, date: str, number: int = 0, first_number: int = 0) -> bytes:
    """A response record, or a revisit of the row `first_number` of the page `first_id` with the same payload."""
    revisit = (first_id, first_number) != (page_id, number)
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if revisit else http + payload
    lines = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {record_id(page_id, number)}", f"WARC-Target-URI: {_line(url)}", f"WARC-Date: {date}", f"WARC-Payload-Digest: sha1:{digest_of(payload)}"]
    if revisit:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(first_id, first_number)}", f"WARC-Refers-To-Target-URI: {_line(first_url)}", f"X-Refers-To-Page: {first_id}"]
    if page_id is not None:
        lines.append(f"X-Page: {page_id}")
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + END + END + block + END + END


def _line(url: str | None) -> str:
    return "".join(url.split()) if url and url.split() else "about:blank"


def dictionary_of(records: list[bytes], size: int = DICTIONARY_BYTES) -> zstandard.ZstdCompressionDict | None:
    """Made from the records' beginnings; None if they are too few or too much alike to train one."""
    parts = [r[:SAMPLE_PART] for r in records]
    try:
        return zstandard.train_dictionary(min(size, max(sum(map(len, parts)) // 4, 256)), parts, level=LEVEL, k=512, d=8, steps=1, threads=0) if len(parts) >= 8 else None
    except zstandard.ZstdError:
        return None


class ArchiveWriter:
    """Records go to `sink`. The first ones wait until the dictionary can be made, which is then the file's first frame, skippable."""

    def __init__(self, sink, sample_bytes: int = SAMPLE_BYTES, size: int = DICTIONARY_BYTES):
        self.sink, self.sample_bytes, self.size = sink, sample_bytes, size
        self.waiting: list[bytes] = []
        self.waiting_bytes = self.raw_bytes = self.written = self.records = 0
        self.compressor = None

    def add(self, data: bytes) -> None:
        self.records += 1
        self.raw_bytes += len(data)
        if self.compressor is not None:
            self._put(self.compressor.compress(data))
            return
        self.waiting.append(data)
        self.waiting_bytes += min(len(data), SAMPLE_PART)
        if self.waiting_bytes >= self.sample_bytes:
            self._start()

    def _start(self) -> None:
        made = dictionary_of(self.waiting, self.size)
        if made is not None:
            packed = zstandard.ZstdCompressor(level=19).compress(made.as_bytes())
            self._put(struct.pack("<II", SKIPPABLE, len(packed)) + packed)
        self.compressor = zstandard.ZstdCompressor(level=LEVEL, dict_data=made, write_checksum=True) if made is not None else zstandard.ZstdCompressor(level=LEVEL, write_checksum=True)
        for data in self.waiting:
            self._put(self.compressor.compress(data))
        self.waiting = []

    def _put(self, data: bytes) -> None:
        self.sink.write(data)
        self.written += len(data)

    def close(self) -> None:
        if self.compressor is None:
            self._start()


def read_records(source):
    """(headers, block) of each record of an archive, streamed."""
    head = source.read(8)
    dictionary = None
    if len(head) == 8 and struct.unpack("<I", head[:4])[0] == SKIPPABLE:
        held = source.read(struct.unpack("<I", head[4:])[0])
        if struct.unpack("<I", held[:4])[0] == ZSTD_FRAME:
            held = zstandard.ZstdDecompressor().decompress(held)
        dictionary = zstandard.ZstdCompressionDict(held)
        head = b""
    plain = zstandard.ZstdDecompressor(dict_data=dictionary) if dictionary is not None else zstandard.ZstdDecompressor()
    stream = plain.stream_reader(_Rest(head, source), read_across_frames=True, read_size=1 << 20)
    buf = b""
    while True:
        while END + END not in buf:
            more = stream.read(1 << 20)
            if not more:
                if buf:
                    raise ValueError("the archive breaks off within a record")
                return
            buf += more
        top, buf = buf.split(END + END, 1)
        lines = top.decode().split("\r\n")
        headers = dict(x.split(": ", 1) for x in lines[1:])
        n = int(headers["Content-Length"]) + 4
        parts, have = [buf], len(buf)
        while have < n:
            more = stream.read(max(1 << 20, n - have))
            if not more:
                raise ValueError("the archive breaks off within a block")
            parts.append(more)
            have += len(more)
        buf = b"".join(parts)
        yield headers, buf[: n - 4]
        buf = buf[n:]


class _Rest:
    def __init__(self, head: bytes, source):
        self.head, self.source = head, source

    def read(self, n: int = -1) -> bytes:
        if self.head:
            out, self.head = self.head, b""
            return out
        return self.source.read(n)


def _store(folder: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(folder if "://" in folder or folder.startswith("/") else folder.replace("file:", "file://", 1))


def write_archives(pages: DataFrame, folder: str, page_col: str = "page_id", url_col: str = "url", html_col: str = "html", date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """(path, records, raw_bytes, bytes) of the archives written to `folder`, which all executors reach, one for each task.

    Of the rows with equal payloads (UTF-8 of html; null: empty, the empty payload included) one with the largest page id is a response record, and all others revisit it; of
    several with that id it is the one with the last url, then the last row. Null ids are the smallest. Null urls become about:blank. Columns of other names are not read. An
    empty table gives no archives. `pages` is read twice and must give the same rows in the same partitions, as a stored table does. A file is named anew by each attempt at a
    task and counts only if its attempt's row is returned, so a lost executor leaves at worst a file that nothing names. Texts stream through a task; a record is held whole.
    """
    payload = F.coalesce(F.col(html_col), F.lit(""))
    rows = pages.select(F.col(page_col).cast("long").alias("page"), F.col(url_col).cast("string").alias("url"), payload.alias("html"), F.monotonically_increasing_id().alias("row")).withColumn("sha", F.sha1("html"))
    # Stored, so that nothing but exchanges lies below the join and a payload with very many rows can be split there.
    firsts = cut(rows.groupBy("sha").agg(F.max(F.struct("page", "url", "row")).alias("first")).withColumnRenamed("sha", "fsha"))
    sent = rows.join(firsts, F.col("sha") == F.col("fsha")).select("page", "url", "html", "row", F.col("first")["page"].alias("first"), F.col("first")["url"].alias("first_url"), F.col("first")["row"].alias("first_row"))

    def run(batches):
        out = None
        try:
            for b in batches:
                for page, url, text, row, first, first_url, first_row in zip(*(c.to_pylist() for c in b.columns), strict=True):
                    if out is None:
                        store, base = _store(folder)
                        store.create_dir(base, recursive=True)
                        name = f"{base}/pages-{uuid.uuid4().hex}.warc.zst"
                        sink = store.open_output_stream(name)
                        out = ArchiveWriter(sink)
                        out.add(_info(date))
                    out.add(record(page, url, text.encode(), first, first_url, date, row, first_row))
        finally:
            if out is not None:
                out.close()
                sink.close()
        if out is not None:
            yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([out.records], pa.int64()), pa.array([out.raw_bytes], pa.int64()), pa.array([out.written], pa.int64())], ["path", "records", "raw_bytes", "bytes"])

    return cut(sent.mapInArrow(run, "path string, records long, raw_bytes long, bytes long"))


def _info(date: str) -> bytes:
    block = b"format: WARC File Format 1.1\r\n"
    lines = ["WARC/1.1", "WARC-Type: warcinfo", f"WARC-Record-ID: {record_id('archive')}", f"WARC-Date: {date}", "Content-Type: application/warc-fields", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + END + END + block + END + END


def read_archives(archives: DataFrame, folder: str) -> DataFrame:
    """(page_id, url, payload_bytes, payload_digest, record_type, refers_to, html) of every page record; html is null for revisits. A payload that its digest does not fit raises an error.

    `archives` has the column path. Each archive is a task of its own: ranges of the paths, one for each, which Spark does not put together.
    """

    def run(batches):
        store = None
        for b in batches:
            for name in b.column(0).to_pylist():
                if store is None:
                    store = _store(folder)[0]
                with store.open_input_stream(name) as source:
                    held, size = [], 0
                    for headers, block in read_records(source):
                        if headers["WARC-Type"] == "warcinfo":
                            continue
                        top, payload = block.split(END + END, 1)
                        length = int(top.rsplit(b"Content-Length: ", 1)[1])
                        told = headers["WARC-Payload-Digest"].removeprefix("sha1:")
                        revisit = headers["WARC-Type"] == "revisit"
                        if not revisit and (digest_of(payload) != told or len(payload) != length):
                            raise ValueError(f"{headers['WARC-Record-ID']} in {name} is damaged")
                        page, first = headers.get("X-Page"), headers.get("X-Refers-To-Page")
                        held.append((int(page) if page else None, headers["WARC-Target-URI"], length, told, headers["WARC-Type"], int(first) if first and first != "None" else None, None if revisit else payload.decode()))
                        size += len(payload)
                        if len(held) >= 2000 or size > 4 << 20:
                            yield _batch(held)
                            held, size = [], 0
                    if held:
                        yield _batch(held)

    paths = archives.select("path")
    return paths.repartitionByRange(max(1, paths.count()), "path").mapInArrow(run, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, html string")


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()]
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "html"]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)


def op10_warc(spark, sf_dir: str) -> DataFrame:
    folder = noted(f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}")
    archives = write_archives(spark.read.parquet(f"{sf_dir}/pages.parquet"), folder)
    return read_archives(archives, folder).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
