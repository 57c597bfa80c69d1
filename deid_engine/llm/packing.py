"""Bounded-space online best-fit packing of tokenised documents into fixed-length sequences.

Pass one (narrow) tokenises: blank-separated words are dictionary-encoded per batch, only words new to the
partition go through the tokenizer, and ids are gathered as one ragged array. Documents longer than a sequence are
cut into pieces. Pass two packs the small piece rows: each task holds a fixed number of open bins; a bitset
(one bit per amount of free space that some open bin has) gives the tightest bin that fits in a few word
operations, and where all bins are open the fullest closes first. Rows are packed in doc_id order within a
task, so a task that is run again after a lost executor gives the same sequences.

Defined results: null or empty text is one piece holding the end id alone; repeated rows are packed each; other
columns are ignored, whatever their names; an empty table gives no rows.
"""

from __future__ import annotations

import os
import unicodedata
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deid_engine.llm.common import ranges, release, sliced
from deid_engine.session import materialize, ship_package


def _stays_letter(c: str) -> bool:
    """True where normalising and lower-casing leave letters alone (a dotted capital I gains a mark, for one)."""
    return c.isalpha() and (c.isascii() or unicodedata.normalize("NFC", c).lower().isalpha())


class WordEncoder:
    """Token ids of texts whose vocabulary drops white space, by words with a bounded memory."""

    def __init__(self, path: str, cache_entries: int = 700_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.limit = Tokenizer.from_file(path), cache_entries
        self.seen: dict[str, bytes] = {}

    def ids(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Concatenated uint32 ids and the n + 1 offsets per text."""
        lists = pc.ascii_split_whitespace(texts.fill_null(""))
        off = lists.offsets.to_numpy().astype(np.int64)
        coded = lists.values.slice(off[0], off[-1] - off[0]).dictionary_encode()
        off = off - off[0]
        words = coded.dictionary.to_pylist()
        if len(self.seen) > self.limit:
            self.seen = {}
        seen = self.seen
        # a stop or comma after a letter is a token of its own, and ASCII letters are lower-cased by the vocabulary:
        # only the stems are remembered
        each = [seen.get(w) for w in words]
        odd = [k for k, v in enumerate(each) if v is None]
        stems = [(w[:-1], w[-1]) if len(w := words[k]) > 1 and w[-1] in ".," and _stays_letter(w[-2]) else (w, "") for k in odd]
        stems = [(a.lower() if a.isascii() and a.isalpha() else a, b) for a, b in stems]
        new = [w for w in dict.fromkeys([*(a for a, _ in stems), ".", ","]) if w not in seen]
        for at in range(0, len(new), 20_000):
            part = new[at : at + 20_000]
            for w, e in zip(part, self.tokenizer.encode_batch_fast(part, add_special_tokens=False), strict=True):
                seen[w] = array("I", e.ids).tobytes()
        for k, (a, b) in zip(odd, stems, strict=True):
            each[k] = seen[a] + seen[b] if b else seen[a]
        size = np.fromiter(map(len, each), dtype=np.int64, count=len(each)) >> 2
        store = np.frombuffer(b"".join(each), dtype="<u4")
        begin = np.cumsum(size) - size
        at = coded.indices.to_numpy()
        out = store[ranges(begin[at], size[at])] if len(at) else np.zeros(0, "<u4")
        total = np.concatenate([[0], np.cumsum(size[at])]) if len(at) else np.zeros(1, np.int64)
        return out, total[off]

    def forget(self) -> None:
        """Drop the remembered words: the worker stays alive beside tasks that need none of them."""
        self.seen = {}
        release()


_ENCODERS: dict[str, WordEncoder] = {}


def _encoder(vocabulary: str) -> WordEncoder:
    if vocabulary not in _ENCODERS:
        from deid_engine import _tokenizer_assets

        _ENCODERS[vocabulary] = WordEncoder(_tokenizer_assets.path(vocabulary))
    return _ENCODERS[vocabulary]


class OpenBins:
    """A fixed number of open bins, found by free space through a bitset."""

    def __init__(self, capacity: int, open_bins: int):
        self.capacity, self.most = capacity, open_bins
        self.bits, self.by_free = 0, [[] for _ in range(capacity + 1)]
        self.n_open, self.made = 0, 0

    def _take(self, free: int) -> int:
        bins = self.by_free[free]
        b = bins.pop()
        if not bins:
            self.bits &= ~(1 << free)
        self.n_open -= 1
        return b

    def place(self, length: int) -> tuple[int, int]:
        """(bin, offset) for an item of 1 .. capacity."""
        fits = self.bits >> length
        if fits:
            free = length + (fits & -fits).bit_length() - 1
            b = self._take(free)
        else:
            if self.n_open >= self.most:
                self._take((self.bits & -self.bits).bit_length() - 1)
            b, free = self.made, self.capacity
            self.made += 1
        left = free - length
        if left:
            self.by_free[left].append(b)
            self.bits |= 1 << left
            self.n_open += 1
        return b, self.capacity - free


PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def token_pieces(docs: DataFrame, vocabulary: str, capacity: int = 2048, end_id: int = 0, with_ids: bool = False, batch_bytes: int = 2 << 20) -> DataFrame:
    """Pieces of at most capacity ids for each row of docs(doc_id, text); with_ids adds the ids themselves."""

    ship_package(docs.sparkSession)

    def cut(enc: WordEncoder, b: pa.RecordBatch) -> pa.RecordBatch:
        ids, off = enc.ids(b.column(1))
        n = b.num_rows
        full = np.full(len(ids) + n, end_id, dtype="<u4")
        size = np.diff(off)
        full[np.arange(len(ids)) + np.repeat(np.arange(n), size)] = ids
        size = size + 1
        head = np.cumsum(size) - size
        pieces = -(-size // capacity)
        doc = np.repeat(np.arange(n), pieces)
        piece = ranges(np.zeros(n, np.int64), pieces)
        start = piece * capacity
        length = np.minimum(capacity, size[doc] - start)
        at = head[doc] + start
        raw = full.view(np.uint8)
        crc = np.fromiter((zlib.crc32(raw[4 * a : 4 * (a + k)]) for a, k in zip(at.tolist(), length.tolist(), strict=True)), dtype=np.int64, count=len(at))
        cols = [b.column(0).take(pa.array(doc)), pa.array(piece.astype(np.int32)), pa.array(start), pa.array(length), pa.array(crc)]
        names = ["doc_id", "piece", "start", "length", "ids_crc32"]
        if with_ids:
            ends = np.concatenate([at, [len(full)]]).astype(np.int32)
            cols.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(full.astype(np.int32))))
            names.append("ids")
        return pa.RecordBatch.from_arrays(cols, names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = _encoder(vocabulary)
        try:
            for b in sliced(batches, "text", batch_bytes):
                yield cut(enc, b)
        finally:
            enc.forget()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, PIECES + (", ids array<int>" if with_ids else ""))


def pack_pieces(pieces: DataFrame, n_pieces: int, capacity: int = 2048, open_bins: int = 2048, pieces_per_task: int = 200_000) -> DataFrame:
    """Add sequence_id and offset to pieces; each task packs about pieces_per_task rows on its own."""
    extra = [f for f in pieces.schema if f.name not in ("doc_id", "piece", "start", "length", "ids_crc32")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        base = TaskContext.get().partitionId() << 40
        bins = OpenBins(capacity, open_bins)
        for b in batches:
            got = [bins.place(k) for k in b.column(3).to_pylist()]
            seq = np.array([g[0] for g in got], dtype=np.int64) + base
            off = np.array([g[1] for g in got], dtype=np.int64)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(seq), pa.array(off)], names=[*b.schema.names, "sequence_id", "offset"])

    schema = PIECES + "".join(f", {f.name} {f.dataType.simpleString()}" for f in extra) + ", sequence_id long, offset long"
    tasks = max(1, -(-n_pieces // pieces_per_task))
    order = ["doc_id", "piece", "ids_crc32", "length"]
    return pieces.repartition(tasks, "doc_id", "piece").sortWithinPartitions(*order).mapInArrow(run, schema)


def pack_documents(docs: DataFrame, vocabulary: str, capacity: int = 2048, end_id: int = 0, with_ids: bool = False, open_bins: int = 2048) -> DataFrame:
    """Tokenise, cut and pack docs(doc_id, text); one row per piece with its place in a sequence."""
    pieces = materialize(token_pieces(docs, vocabulary, capacity, end_id, with_ids))
    return pack_pieces(pieces, pieces.count(), capacity, open_bins)


def sequences(packed: DataFrame) -> DataFrame:
    """Whole training sequences (sequence_id, length, ids) from pack_documents(..., with_ids=True)."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "ids")))
    return packed.groupBy("sequence_id").agg(F.sum("length").alias("length"), F.flatten(F.transform(parts, lambda p: p["ids"])).alias("ids"))
