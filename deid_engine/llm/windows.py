"""Repeated fixed-length windows over symbol sequences, found through anchors that the content alone fixes.

Every window designates one anchor position inside itself by its content, so equal windows designate equal
anchors. Successive windows with one anchor form a segment, which is one row: anchor key, hash of the whole
segment, and its place. Segments whose key occurs once hold no repeated window; equal segments settle all their
windows at once; only where one key has different segments are single windows compared.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deid_engine.session import stored

NEVER = np.uint64(0xFFFFFFFFFFFFFFFF)


def packed(order: np.ndarray, usable: np.ndarray) -> np.ndarray:
    """32 bits of hash above 32 bits of position; ties in the hash go to the left."""
    pos = np.arange(len(order), dtype=np.uint64)
    return np.where(usable, (order & np.uint64(0xFFFFFFFF00000000)) | pos, NEVER)


def sliding_min(v: np.ndarray, r: int) -> np.ndarray:
    """Minimum of every r successive values, by prefix and suffix minima of blocks."""
    n = len(v)
    if n < r:
        return np.zeros(0, v.dtype)
    size = -(-n // r) * r
    full = np.full(size, NEVER, dtype=np.uint64)
    full[:n] = v
    blocks = full.reshape(-1, r)
    before = np.minimum.accumulate(blocks, axis=1).reshape(-1)
    after = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(after[: n - r + 1], before[r - 1 : n])


def segments(v: np.ndarray, off: np.ndarray, window: int, lead: int, span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(document index, first window start, last window start, anchor) of each segment, in batch positions.

    v: packed values; a window starting at i designates the least of positions i + lead .. i + lead + span - 1.
    """
    size = np.diff(off)
    many = np.maximum(0, size - window + 1)
    total = int(many.sum())
    empty = np.zeros(0, np.int64)
    if not total:
        return empty, empty, empty, empty
    doc = np.repeat(np.arange(len(size)), many)
    start = np.arange(total) - np.repeat(np.cumsum(many) - many, many) + off[:-1][doc]
    low = sliding_min(v, span)[start + lead]
    anchor = (low & np.uint64(0xFFFFFFFF)).astype(np.int64)
    new = np.ones(total, dtype=bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(new)
    last = np.concatenate([at[1:], [total]]) - 1
    return doc[at], start[at], start[last], anchor[at]


def shared_segments(rows: DataFrame) -> DataFrame:
    """rows(doc_id, key, ctx, lo, hi) whose key occurs more than once; adds multi: the key has different segments.

    The keys are stored before the join, so that the planner may split the partition of a hot one.
    """
    keys = rows.groupBy("key").agg(F.count("*").alias("c"), F.min("ctx").alias("a"), F.max("ctx").alias("b"))
    return rows.join(stored(keys.where("c > 1").select("key", (F.col("a") != F.col("b")).alias("multi"))), "key")


def merged_marks(n: int, lo: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Boolean marks of the positions covered by the spans [lo, end), clipped to n."""
    edge = np.zeros(n + 1, dtype=np.int64)
    lo, end = np.clip(lo, 0, n), np.clip(end, 0, n)
    np.add.at(edge, lo, 1)
    np.add.at(edge, end, -1)
    return np.cumsum(edge[:-1]) > 0
