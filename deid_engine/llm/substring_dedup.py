"""Repeated word passages by recompression.

Rounds name runs of equal symbols and then pairs (left and right symbols are told apart by a bit of their hash).
Names are hashes of what they stand for, so all workers give one name to one content without a shuffle, and equal
passages get equal symbols except near their ends: a symbol boundary depends on at most RADIUS words on either
side. Runs and pairs have a bounded length, so every window has such boundaries well inside it. Symbols only place
boundaries: a boundary is named by a hash of the RADIUS words on either side, a window designates the one of least
such name, and windows are then grouped, compared and verified by hashes of their words as described in `windows`.

Words are the runs between ASCII blanks, unchanged. A word is removed where a window covering it also starts in a
document of smaller id.

Defined results: null or empty text has no words; identical repeated rows each give a row; rows that share a
doc_id are one document (passages found in any of them are removed by position); other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deid_engine.llm.common import BASE_A, BASE_B, mix64, prefix_hash, ranges, sliced, span_hash, word_hashes
from deid_engine.llm.windows import merged_marks, packed, segments, shared_segments
from deid_engine.session import ship_package, stored

#: Longest run, in words, that each round names as one symbol. Two rounds: symbols of at most 8 words.
RUN_WORDS = (2, 4)
#: Words on either side of a boundary that fix it: after a run step the last radius plus what a run and the
#: symbol behind it can hold (2; 4 + 4 + 4), after a pair step that plus one symbol (4; 16).
RADIUS, LONGEST = 16, 8


def boundaries(words: np.ndarray, off: np.ndarray) -> np.ndarray:
    """True at each word that starts a symbol of the last round."""
    n = len(words)
    start = np.arange(n, dtype=np.int64)
    sym = words.copy()
    doc = np.repeat(np.arange(len(off) - 1), np.diff(off))
    length = np.ones(n, dtype=np.int64)
    for level, most in enumerate(RUN_WORDS):
        if not len(sym):
            break
        head = np.ones(len(sym), dtype=bool)
        head[1:] = (sym[1:] != sym[:-1]) | (doc[1:] != doc[:-1])
        at = np.flatnonzero(head)
        count = np.diff(np.concatenate([at, [len(sym)]]))
        named = (count > 1) & (count * length[at] <= most)
        keep = head | ~np.repeat(named, count)
        sym[at[named]] = mix64(sym[at[named]] + count[named].astype(np.uint64) * np.uint64(0xA24BAED4963EE407) + np.uint64(level))
        length[at[named]] *= count[named]
        sym, start, doc, length = sym[keep], start[keep], doc[keep], length[keep]
        right = (mix64(sym + np.uint64(0x51ED270B + level)) & np.uint64(1)).astype(bool)
        pair = np.zeros(len(sym), dtype=bool)
        pair[:-1] = ~right[:-1] & right[1:] & (doc[1:] == doc[:-1])
        first = np.flatnonzero(pair)
        sym[first] = mix64(sym[first] * np.uint64(0x9FB21C651E98DF25) + sym[first + 1] + np.uint64(level))
        length[first] += length[first + 1]
        keep = np.ones(len(sym), dtype=bool)
        keep[first + 1] = False
        sym, start, doc, length = sym[keep], start[keep], doc[keep], length[keep]
    out = np.zeros(n, dtype=bool)
    out[start] = True
    return out


def _window_rows(col: pa.Array, window: int):
    """Segments of a batch: document index, key, segment hash, first and last window start within the document."""
    words, off, _ = word_hashes(col)
    n = len(words)
    if n < window:
        return (np.zeros(0, np.int64),) * 5
    pa_, pb = prefix_hash(words, BASE_A), prefix_hash(words, BASE_B)
    at = np.flatnonzero(boundaries(words, off))
    at = at[(at >= RADIUS) & (at + RADIUS <= n)]
    name = np.zeros(n, dtype=np.uint64)
    usable = np.zeros(n, dtype=bool)
    name[at] = span_hash(pa_, at - RADIUS, at + RADIUS, BASE_A)
    usable[at] = True
    doc, lo, hi, anchor = segments(packed(name, usable), off, window, RADIUS, window - 2 * RADIUS + 1)
    ctx = span_hash(pb, lo, hi + window, BASE_B)
    return doc, name[anchor].view(np.int64), ctx.view(np.int64), lo - off[doc], hi - off[doc]


def repeated_spans(docs: DataFrame, window: int = 50, batch_bytes: int = 1 << 20) -> DataFrame:
    """(doc_id, lo, end): word spans whose windows also start in a document of smaller id. Spans may overlap."""
    if window < 2 * RADIUS + LONGEST:
        raise ValueError(f"window must be at least {2 * RADIUS + LONGEST} words")
    ship_package(docs.sparkSession)
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))

    def anchor(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, "text", batch_bytes):
            doc, key, ctx, lo, hi = _window_rows(b.column(1), window)
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(doc)), pa.array(key), pa.array(ctx), pa.array(lo.astype(np.int32)), pa.array(hi.astype(np.int32))], names=["doc_id", "key", "ctx", "lo", "hi"])

    rows = stored(plain.mapInArrow(anchor, "doc_id long, key long, ctx long, lo int, hi int"))
    shared = stored(shared_segments(rows))
    least = stored(shared.groupBy("key", "ctx").agg(F.min("doc_id").alias("least")))
    placed = shared.join(least, ["key", "ctx"])
    settled = placed.where(F.col("doc_id") > F.col("least")).select("doc_id", "lo", (F.col("hi") + window).alias("end"))

    # where a key has different segments, the first document of each segment offers its single windows
    open_ = placed.where(F.col("multi") & (F.col("doc_id") == F.col("least"))).groupBy("doc_id").agg(F.collect_set(F.struct("lo", "hi")).alias("segs"))

    def single(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, "text", batch_bytes):
            words, off, _ = word_hashes(b.column(1))
            segs = b.column(2)
            each = np.diff(segs.offsets.to_numpy())
            flat = segs.flatten()
            lo, hi = flat.field(0).to_numpy().astype(np.int64), flat.field(1).to_numpy().astype(np.int64)
            doc = np.repeat(np.arange(b.num_rows), each)
            fits = hi + window <= np.diff(off)[doc]
            doc, lo, hi = doc[fits], lo[fits], hi[fits]
            i = ranges(lo, hi - lo + 1)
            d = np.repeat(doc, hi - lo + 1)
            at = i + off[:-1][d]
            wa = span_hash(prefix_hash(words, BASE_A), at, at + window, BASE_A).view(np.int64)
            wb = span_hash(prefix_hash(words, BASE_B), at, at + window, BASE_B).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(d)), pa.array(i.astype(np.int32)), pa.array(wa), pa.array(wb)], names=["doc_id", "i", "wa", "wb"])

    singles = stored(plain.join(open_, "doc_id").select("doc_id", "text", "segs").mapInArrow(single, "doc_id long, i int, wa long, wb long"))
    first = stored(singles.groupBy("wa", "wb").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most")).where("least < most").select("wa", "wb", "least"))
    matched = singles.join(first, ["wa", "wb"]).where(F.col("doc_id") > F.col("least")).select("doc_id", F.col("i").alias("lo"), (F.col("i") + window).alias("end"))
    return settled.unionByName(matched)


def remove_repeats(docs: DataFrame, window: int = 50, keep_text: bool = True, batch_bytes: int = 1 << 20) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and (keep_text) the kept words joined by blanks."""
    spans = repeated_spans(docs, window, batch_bytes).groupBy("doc_id").agg(F.collect_set(F.struct("lo", "end")).alias("spans"))
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, "text", batch_bytes):
            _, off, (raw, start, end) = word_hashes(b.column(1))
            spans = b.column(2)
            n, gone, digest, texts = np.diff(off), [], [], []
            for r in range(b.num_rows):
                s, e = start[off[r] : off[r + 1]], end[off[r] : off[r + 1]]
                got = spans[r].values if spans[r].is_valid else None
                if got is not None and len(got):
                    drop = merged_marks(len(s), got.field(0).to_numpy(), got.field(1).to_numpy())
                    gone.append(int(drop.sum()))
                    s, e = s[~drop], e[~drop]
                else:
                    gone.append(0)
                line = bytearray()
                if len(s):
                    # words and one blank after each, read from the text where the next byte is the separator
                    block = np.append(raw, np.uint8(32))[ranges(s, e - s + 1)]
                    block[np.cumsum(e - s + 1) - 1] = 32
                    line = block[:-1].tobytes()
                digest.append(hashlib.sha256(line).hexdigest())
                if keep_text:
                    texts.append(bytes(line).decode())
            cols = [b.column(0), pa.array(n), pa.array(gone, pa.int64()), pa.array(digest, pa.string())]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(texts, pa.string())] if keep_text else cols, names=["doc_id", "n_words", "n_removed", "kept_sha256", *["text"] * keep_text])

    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", text string" * keep_text
    return plain.join(spans, "doc_id", "left").select("doc_id", "text", "spans").mapInArrow(cut, schema)
