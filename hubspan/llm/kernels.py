"""Vectorised byte and word kernels that several operators share (numpy, no Spark)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_ODD = np.uint64(0x9E3779B97F4A7C15)
_MIX = np.uint64(0xD6E8FEB86659FD93)
#: Bytes that prefix sums run over at once: a Python worker keeps two tables of so many powers.
_SEGMENT = 1 << 19


def byte_class(members) -> np.ndarray:
    """A 256-entry table, true for the bytes given."""
    table = np.zeros(256, dtype=bool)
    table[list(members)] = True
    return table


#: Bytes of words that end at white space: all but space and \t..\r.
NON_SPACE = byte_class(set(range(256)) - {32, *range(9, 14)})
#: Bytes of words of letters and digits: 0-9, a-z and everything beyond ASCII.
ALNUM = byte_class([*range(48, 58), *range(97, 123), *range(128, 256)])


def texts_of(column: pa.Array | pa.ChunkedArray) -> list[bytes]:
    """UTF-8 of each text; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_null(column.type):
        return [b""] * len(column)
    return [x or b"" for x in column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()]


def slices(texts: list[bytes], most: int = 4 << 20):
    """(from, to) of runs of texts of about `most` bytes; a longer text is a run of its own."""
    first, total = 0, 0
    for i, t in enumerate(texts):
        if total and total + len(t) > most:
            yield first, i
            first, total = i, 0
        total += len(t) + 1
    if first < len(texts):
        yield first, len(texts)


def spans_of(buf: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of bytes in the class."""
    inside = np.zeros(len(buf) + 2, dtype=np.int8)
    inside[1:-1] = table[buf]
    edge = np.diff(inside)
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def _inverse(odd: int) -> int:
    return pow(odd, -1, 1 << 64)


_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """b^i and b^-i modulo 2^64 for i < n."""
    if not len(_powers) or len(_powers["up"]) < n:
        size = max(n, _SEGMENT + 1)
        for name, base in (("up", int(_ODD)), ("down", _inverse(int(_ODD)))):
            p = np.full(size, base, dtype=np.uint64)
            p[0] = 1
            _powers[name] = np.multiply.accumulate(p)
    return _powers["up"], _powers["down"]


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads them."""
    h = h ^ (h >> np.uint64(32))
    h = h * _MIX
    return h ^ (h >> np.uint64(29))


def span_hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span, from prefix sums; long buffers go segment by segment, so that memory stays bounded."""
    out = np.empty(len(starts), dtype=np.uint64)
    i = 0
    while i < len(starts):
        base = int(starts[i])
        j = max(i + 1, int(np.searchsorted(ends, base + _SEGMENT, "right")))
        stop = int(ends[j - 1])
        up, down = powers(stop - base)
        sums = np.zeros(stop - base + 1, dtype=np.uint64)
        np.cumsum((buf[base:stop].astype(np.uint64) + np.uint64(1)) * up[: stop - base], out=sums[1:])
        s, e = starts[i:j] - base, ends[i:j] - base
        out[i:j] = mixed((sums[e] - sums[s]) * down[s] + (e - s).astype(np.uint64))
        i = j
    return out


def words_of(texts: list[bytes], table: np.ndarray) -> tuple[bytes, np.ndarray, np.ndarray, np.ndarray]:
    """Lower-cased buffer of the joined texts, starts and ends of their words, and where each text's words begin (one more entry than texts)."""
    joined = b"\n".join(texts).translate(LOWER)
    starts, ends = spans_of(np.frombuffer(joined, dtype=np.uint8), table)
    at = np.cumsum([0, *(len(t) + 1 for t in texts)])
    return joined, starts, ends, np.searchsorted(starts, at)


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each window of w entries, from block prefixes and suffixes; len(x) - w + 1 entries."""
    n = len(x)
    if w == 1:
        return x.copy()
    pad = -n % w
    full = np.concatenate([x, np.full(pad, np.iinfo(x.dtype).max, dtype=x.dtype)]) if pad else x
    blocks = full.reshape(-1, w)
    left = np.minimum.accumulate(blocks, axis=1).ravel()
    right = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(right[: n - w + 1], left[w - 1 : n])


def words8(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on, as one number (the buffer needs seven bytes after the last position)."""
    return np.ndarray(len(buf) - 7, dtype="<u8", buffer=buf.data, strides=(1,)) if len(buf) > 7 else np.empty(0, dtype="<u8")


def signed(h: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(h, dtype=np.uint64).view(np.int64)
