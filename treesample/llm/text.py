"""Vectorised word handling on the UTF-8 buffers of Arrow string columns.

All word classes used here are cut by ASCII bytes only, so words can be found on the raw bytes: a byte of
0x80 or more always belongs to a word. Work goes on in blocks of rows of a bounded number of bytes, so that
memory doesn't follow the size of an Arrow batch; a single longer text forms a block of its own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

BLOCK_BYTES = 1 << 19

_MULT = 0x9E3779B97F4A7C15 | 1
_MASK = (1 << 64) - 1
_state: dict = {}


def _luts() -> dict:
    """Look-up tables by byte, made once for each worker."""
    if "lower" not in _state:
        b = np.arange(256)
        low = np.arange(256, dtype=np.uint8)
        low[65:91] += 32
        space = (b == 32) | ((b >= 9) & (b <= 13))
        alnum = (b >= 128) | ((b >= 48) & (b <= 57)) | ((b >= 97) & (b <= 122))
        rnd = np.random.Generator(np.random.PCG64(20240229)).integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        _state.update(lower=low, solid=~space, alnum=alnum, rnd=rnd, lrnd=rnd[low])
    return _state


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd multiplier and of its inverse, modulo 2^64, for at least n positions."""
    if len(_state.get("pow", ())) < n:
        m = max(n, BLOCK_BYTES + 1)
        for name, base in (("pow", _MULT), ("inv", pow(_MULT, -1, 1 << 64))):
            a = np.full(m, base, dtype=np.uint64)
            a[0] = 1
            _state[name] = np.multiply.accumulate(a)
    return _state["pow"], _state["inv"]


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes and the offsets of a string or binary column; a null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if not wide and not (pa.types.is_string(column.type) or pa.types.is_binary(column.type)):
        column, wide = column.cast(pa.large_string()), True
    _, off, data = column.buffers()
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def blocks(column: pa.Array, limit: int = BLOCK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Consecutive row ranges [lo, hi) of at most ``limit`` bytes (one row at least), with bytes and offsets."""
    data, offsets = buffers(column)
    n, lo = len(offsets) - 1, 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1)
        hi = min(hi, n)
        yield lo, hi, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


class Words:
    """The words of a block of texts: byte spans, hashes, and ``ptr``, where each text's words begin."""

    __slots__ = ("starts", "ends", "ptr", "hashes")

    def __init__(self, data: np.ndarray, offsets: np.ndarray, kind: str, hashed: bool = True):
        """kind: 'solid' (cut at white space), or 'alnum' (letters, digits and all non-ASCII). A-Z count as a-z."""
        t = _luts()
        n = len(data)
        solid = t[kind][t["lower"]][data] if kind == "alnum" else t[kind][data]
        first = np.zeros(n + 1, bool)
        first[offsets[:-1]] = True
        first[n] = True
        before = np.zeros(n + 1, bool)
        before[1:] = solid
        here = np.zeros(n + 1, bool)
        here[:n] = solid
        change = before != here
        begin = here & (change | first)
        end = before & (change | first)
        self.starts = np.flatnonzero(begin)
        self.ends = np.flatnonzero(end)
        self.ptr = np.searchsorted(self.starts, offsets)
        self.hashes = hash_spans(data, self.starts, self.ends) if hashed else None

    def counts(self) -> np.ndarray:
        return np.diff(self.ptr)

    def doc_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.ptr) - 1), np.diff(self.ptr))


def hash_spans(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = True) -> np.ndarray:
    """A 64-bit hash of each byte span, independent of where it stands; A-Z as a-z when ``lower``."""
    t = _luts()
    power, inverse = _powers(len(data) + 1)
    total = np.zeros(len(data) + 1, np.uint64)
    np.multiply((t["lrnd"] if lower else t["rnd"])[data], power[: len(data)], out=total[1:])
    np.cumsum(total, out=total)
    h = total[ends] - total[starts]
    h *= inverse[starts]
    h += (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
    return mix(h)


def hash_words(words: list[str]) -> np.ndarray:
    """Hashes as in ``Words`` of single words, already lower-cased."""
    col = pa.array(words, pa.large_string())
    data, offsets = buffers(col)
    return hash_spans(data, offsets[:-1], offsets[1:])


def gram_hashes(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of the n words from each position on; the last n - 1 positions are left out."""
    m = len(h) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    out = h[:m].copy()
    for j in range(1, n):
        out *= np.uint64(0xC2B2AE3D27D4EB4F)
        out += h[j : j + m]
    return mix(out)


def rows_of(ptr: np.ndarray, width: int) -> np.ndarray:
    """For window starts over the whole block: True where the window of ``width`` words stays in one text."""
    total = int(ptr[-1])
    m = total - width + 1
    if m <= 0:
        return np.zeros(0, bool)
    ok = np.ones(m, bool)
    for back in range(1, width):  # a window from p crosses into the text that begins at q if q - width < p < q
        at = ptr[1:-1] - back
        ok[at[(at >= 0) & (at < m)]] = False
    return ok


def with_columns(batch: pa.RecordBatch, schema: pa.Schema, extra: list[pa.Array]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([*batch.columns, *extra], schema=schema)
