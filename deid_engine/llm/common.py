"""Shared helpers: bounded Arrow batches, hashing of spans and words."""

from __future__ import annotations

import ctypes
import ctypes.util
import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa


def sliced(batches: Iterator[pa.RecordBatch], column: str, max_bytes: int) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that the text column of each holds at most max_bytes, or a single row."""
    for batch in batches:
        n = batch.num_rows
        if n == 0:
            continue
        col = batch.column(batch.schema.get_field_index(column))
        sizes = np.diff(text_offsets(col)[1])
        total = np.concatenate([[0], np.cumsum(sizes)])
        at = 0
        while at < n:
            end = int(np.searchsorted(total, total[at] + max_bytes, side="right")) - 1
            end = max(at + 1, min(end, n))
            yield batch.slice(at, end - at)
            at = end
    release()


def release() -> None:
    """Give memory that a worker no longer needs back to the system: it stays alive beside the tasks that follow."""
    _POWERS.clear()
    pa.default_memory_pool().release_unused()
    if (trim := _malloc_trim()) is not None:
        trim(0)


@functools.cache
def _malloc_trim():
    libc = ctypes.util.find_library("c")
    return getattr(ctypes.CDLL(libc), "malloc_trim", None) if libc else None


def text_offsets(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string column (null: empty) and the n + 1 offsets into them."""
    if col.null_count:
        col = col.fill_null("")
    if pa.types.is_large_string(col.type):
        width = np.int64
    else:
        col, width = col.cast(pa.string()), np.int32
    _, offs, data = col.buffers()
    off = np.frombuffer(offs, dtype=width)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def mix64(x: np.ndarray) -> np.ndarray:
    """A finalising mixer of 64-bit words."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    have = _POWERS.get(base)
    if have is None or len(have[0]) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        out = []
        for b in (base, pow(base, -1, 1 << 64)):
            p = np.full(size, b, dtype=np.uint64)
            p[0] = 1
            out.append(np.multiply.accumulate(p))
        have = _POWERS[base] = (out[0], out[1])
    return have


def prefix_hash(values: np.ndarray, base: int) -> np.ndarray:
    """Prefix sums of a polynomial hash modulo 2^64; span_hash() reads substrings from them."""
    p = _powers(base, len(values) + 1)[0]
    out = np.zeros(len(values) + 1, dtype=np.uint64)
    np.cumsum(values * p[: len(values)], out=out[1:])
    return out


def span_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray, base: int) -> np.ndarray:
    """64-bit hash of each [start, end) by its content alone; values must be well mixed words."""
    inv = _powers(base, len(prefix) + 1)[1]
    return mix64((prefix[end] - prefix[start]) * inv[start])


BASE_A, BASE_B = 0x9E3779B97F4A7C15, 0xD1342543DE82EF95


def ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Concatenated aranges: starts[i] .. starts[i] + lengths[i] - 1 for every i."""
    total = int(lengths.sum())
    if total == 0:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    return np.repeat(starts - (ends - lengths), lengths) + np.arange(total, dtype=np.int64)


def word_hashes(col: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """Words between ASCII blanks (space, 0x09-0x0D): mixed 64-bit hashes, n + 1 offsets per row, the words."""
    raw, off = text_offsets(col)
    space = np.zeros(256, bool)
    space[[32, 9, 10, 11, 12, 13]] = True
    inside = ~space[raw]
    head = np.empty(len(raw), bool)
    if len(raw):
        head[0] = inside[0]
        head[1:] = inside[1:] & ~inside[:-1]
        fresh = off[:-1][(off[:-1] < len(raw)) & (off[:-1] < off[1:])]
        head[fresh] = inside[fresh]
        tail = np.empty(len(raw), bool)
        tail[-1] = inside[-1]
        tail[:-1] = inside[:-1] & ~inside[1:]
        last = off[1:][off[:-1] < off[1:]] - 1
        tail[last] = inside[last]
    else:
        tail = head
    start, end = np.flatnonzero(head), np.flatnonzero(tail) + 1
    values = mix64(raw.astype(np.uint64) + np.uint64(257))
    h = span_hash(prefix_hash(values, BASE_A), start, end, BASE_A) if len(start) else np.zeros(0, np.uint64)
    return h, np.searchsorted(start, off), (raw, start, end)
