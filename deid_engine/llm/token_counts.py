"""Token counts by rank-synchronous array merging.

Texts are cut into segments (a run of white space and the run of other characters after it): byte-level
pre-tokens never cross a segment, so equal segments have equal counts. Segments unseen by the worker are cut
into pre-tokens, which are held together as one ragged numpy array of symbols. In each round every sequence
finds the lowest rank among its adjacent pairs and applies that merge at all its places at once (left first
where they overlap); sequences without a mergeable pair drop out and their surviving symbols are counted. A long
sequence has its rounds to itself, with the places of each rank kept between rounds.

Defined results: null or empty text has 0 tokens; the vocabulary's special strings inside a text count as one
token each, as its library does by default; repeated rows each give a row; columns other than doc_id and text
are ignored, whatever their names.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deid_engine.llm.common import sliced, text_offsets
from deid_engine.session import ship_package

#: The code points that the pre-token pattern takes as white space.
WHITE = "\t\n\x0b\x0c\r \x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"
RE2_WHITE = r"[\t\n\v\f\r \x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]"
#: Fixed value: the published byte-level pre-token pattern.
PRETOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def _byte_symbols() -> list[str]:
    """Printable stand-ins of the 256 bytes in byte-level vocabularies."""
    keep = [*range(33, 127), *range(161, 173), *range(174, 256)]
    stand_in = {b: chr(b) for b in keep}
    for i, b in enumerate(b for b in range(256) if b not in stand_in):
        stand_in[b] = chr(256 + i)
    return [stand_in[b] for b in range(256)]


class ArrayMerger:
    """Counts the symbols left of each byte string after all merges."""

    #: Sequences of more symbols than this are merged one by one, with their places kept by rank: n log n for a huge one.
    LONG = 512

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        self.special = [t["content"] for t in spec.get("added_tokens", ()) if t.get("special")]
        self.byte_id = np.array([vocab[s] for s in _byte_symbols()], dtype=np.int64)
        self.shift = 1 << 20
        keys, merged = [], []
        for pair in spec["model"]["merges"]:
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            keys.append(vocab[a] * self.shift + vocab[b])
            merged.append(vocab[a + b])
        self.rank = {k: r for r, k in enumerate(keys)}
        self.merged = np.array(merged, dtype=np.int64)
        order = np.argsort(np.array(keys, dtype=np.int64))
        self.keys, self.ranks = np.array(keys, dtype=np.int64)[order], order.astype(np.int64)
        self.none = len(keys)

    def _pair_ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = left * self.shift + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], self.none)

    def count(self, tokens: list[bytes]) -> np.ndarray:
        out = np.array([len(t) for t in tokens], dtype=np.int64)
        for i in np.flatnonzero(out > self.LONG):
            out[i] = self._long_count(tokens[i])
        todo = np.flatnonzero((out > 1) & np.array([len(t) <= self.LONG for t in tokens], dtype=bool))
        if not len(todo):
            return out
        syms = self.byte_id[np.frombuffer(b"".join([tokens[i] for i in todo]), dtype=np.uint8)]
        lens = out[todo].copy()
        while len(todo):
            first = np.cumsum(lens) - lens
            seq = np.repeat(np.arange(len(todo)), lens)
            rank = np.full(len(syms), self.none, dtype=np.int64)
            rank[:-1] = self._pair_ranks(syms[:-1], syms[1:])
            rank[first + lens - 1] = self.none
            low = np.minimum.reduceat(rank, first)
            done = low == self.none
            hit = (rank == low[seq]) & (rank < self.none)
            # where hits touch, only every second one from the left of the run is applied
            at = np.flatnonzero(hit)
            if len(at):
                run = np.concatenate([[True], np.diff(at) != 1])
                nth = np.arange(len(at)) - np.maximum.accumulate(np.where(run, np.arange(len(at)), 0))
                at = at[nth % 2 == 0]
                syms[at] = self.merged[rank[at]]
            keep = np.ones(len(syms), dtype=bool)
            keep[at + 1] = False
            lens = lens - np.bincount(seq[at], minlength=len(todo))
            out[todo] = lens
            keep &= ~done[seq]
            syms, todo, lens = syms[keep], todo[~done], lens[~done]
            single = lens == 1
            if single.any():
                stay = ~np.repeat(single, lens)
                syms, todo, lens = syms[stay], todo[~single], lens[~single]
        return out

    def _long_count(self, token: bytes) -> int:
        """The same rounds over one long sequence, whose places are kept by rank, so that a round costs what it merges."""
        sym = self.byte_id[np.frombuffer(token, dtype=np.uint8)].copy()
        n = len(sym)
        after, before = np.arange(1, n + 1), np.arange(-1, n)  # n and -1: no neighbour
        alive = np.ones(n + 1, dtype=bool)
        alive[n] = False
        places: dict[int, list[np.ndarray]] = {}
        ranks: list[int] = []

        def offer(at: np.ndarray) -> None:
            rank = self._pair_ranks(sym[at], sym[after[at]])
            at, rank = at[rank < self.none], rank[rank < self.none]
            order = np.argsort(rank, kind="stable")
            at, rank = at[order], rank[order]
            head = np.flatnonzero(np.append(True, rank[1:] != rank[:-1])) if len(rank) else []
            for part, r in zip(np.split(at, head[1:]), rank[head].tolist(), strict=True) if len(rank) else ():
                if r not in places:
                    places[r] = []
                    heapq.heappush(ranks, r)
                places[r].append(part)

        offer(np.arange(n - 1))
        left = n
        while ranks:
            r = heapq.heappop(ranks)
            at = np.unique(np.concatenate(places.pop(r)))
            at = at[alive[at]]
            at = at[after[at] < n]
            at = at[self._pair_ranks(sym[at], sym[after[at]]) == r]
            if not len(at):
                continue
            # where places touch, only every second one from the left of the run is applied
            run = np.append(True, after[at[:-1]] != at[1:])
            nth = np.arange(len(at)) - np.maximum.accumulate(np.where(run, np.arange(len(at)), 0))
            at = at[nth % 2 == 0]
            gone = after[at]
            sym[at] = self.merged[r]
            alive[gone] = False
            after[at] = after[gone]
            before[after[at]] = at
            left -= len(at)
            near = np.concatenate([before[at], at])
            near = np.unique(near[near >= 0])
            offer(near[after[near] < n])
        return left


class SegmentCounter:
    """Per-worker counter with a bounded memory of segment counts."""

    def __init__(self, path: str, cache_entries: int = 500_000):
        self.merger, self.limit = ArrayMerger(path), cache_entries
        self.pre = regex.compile(PRETOKEN)
        self.segment = regex.compile(f"[{WHITE}]*[^{WHITE}]+|[{WHITE}]+")
        self.special = regex.compile("|".join(map(regex.escape, self.merger.special)) or "(?!)")
        self.seen: dict[str, int] = {}
        self.tokens: dict[str, int] = {}

    def counts(self, segments: list[str]) -> np.ndarray:
        if len(self.seen) > self.limit:
            self.seen = {}
        if len(self.tokens) > self.limit:
            self.tokens = {}
        fresh = [s for s in dict.fromkeys(segments) if s not in self.seen]
        if fresh:
            cut = [self.pre.findall(s) for s in fresh]
            new = [t for t in dict.fromkeys(t for ts in cut for t in ts) if t not in self.tokens]
            for at in range(0, len(new), 50_000):
                part = new[at : at + 50_000]
                self.tokens.update(zip(part, self.merger.count([t.encode() for t in part]).tolist(), strict=True))
            get = self.tokens.__getitem__
            self.seen.update((s, sum(map(get, ts))) for s, ts in zip(fresh, cut, strict=True))
        return np.fromiter(map(self.seen.__getitem__, segments), dtype=np.int64, count=len(segments))

    def whole(self, text: str) -> int:
        """A text that needs care: special strings, or white space before a blank."""
        specials = len(self.special.findall(text))
        segs = [s for part in self.special.split(text) for s in self.segment.findall(part)]
        return specials + (int(self.counts(segs).sum()) if segs else 0)

    def batch(self, texts: pa.Array) -> np.ndarray:
        texts = texts.fill_null("")
        n = len(texts)
        careful = pc.match_substring_regex(texts, RE2_WHITE + " ")
        for s in self.merger.special:
            careful = pc.or_(careful, pc.match_substring(texts, s))
        careful = careful.to_numpy(zero_copy_only=False)
        out = np.zeros(n, dtype=np.int64)
        plain = np.flatnonzero(~careful)
        if len(plain):
            # without white space before a blank, each blank starts a segment group of its own
            parts = pc.split_pattern(texts.take(pa.array(plain)), " ")
            off = parts.offsets.to_numpy().astype(np.int64)
            flat = parts.values.slice(off[0], off[-1] - off[0])
            off = off - off[0]
            head = np.zeros(len(flat), dtype=bool)
            head[off[:-1]] = True
            first = self.counts(flat.filter(pa.array(head)).to_pylist())
            coded = flat.filter(pa.array(~head)).dictionary_encode()
            each = np.zeros(len(flat), dtype=np.int64)
            each[head] = first
            if len(coded):
                per = self.counts([" " + w for w in coded.dictionary.to_pylist()])
                each[~head] = per[coded.indices.to_numpy()]
            out[plain] = np.add.reduceat(each, off[:-1])
        for i in np.flatnonzero(careful):
            out[i] = self.whole(texts[int(i)].as_py())
        return out


_COUNTERS: dict[str, SegmentCounter] = {}


def counter(path: str) -> SegmentCounter:
    if path not in _COUNTERS:
        _COUNTERS[path] = SegmentCounter(path)
    return _COUNTERS[path]


def count_tokens(docs: DataFrame, vocabulary: str, limit: int = 1024, batch_bytes: int = 8 << 20) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row of docs(doc_id, text). One narrow pass, no shuffle.

    vocabulary: file name of a byte-level vocabulary among the public tokenizers, resolved on each worker.
    """

    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from deid_engine import _tokenizer_assets

        c = counter(_tokenizer_assets.path(vocabulary))
        for b in sliced(batches, "text", batch_bytes):
            _, off = text_offsets(b.column(1))
            n = c.batch(b.column(1))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.diff(off)), pa.array(n), pa.array(n > limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


__all__ = ["ArrayMerger", "SegmentCounter", "count_tokens"]
