"""Repeated byte strings by suffix sorting in two stages.

All suffixes of a corpus are never in one place. Windows of `shared` bytes are first brought together by anchors
(the least hash of the `gram`-byte strings inside, so equal windows share one, at one distance from their start), as
described in `windows`; a segment is a run of windows with one anchor, with its bytes up to `window` from the last
start. Equal segments are one row with its number of places and the least and greatest doc_id from there on. Where one
key has different segments, these are sorted together: suffixes smaller than their successor are sorted directly, the
rest are induced from them by scanning the buckets of first bytes, and common prefixes of neighbours in the order show
which starts have `window` bytes in common with another start, and which have `shared` bytes with another document.

A key whose segments exceed `group_bytes` (a passage in very many surroundings) is split before it is sorted: each
segment is cut into pieces of fewer starts at fixed distances from the anchor, and a piece is keyed anew by the bytes
that all its windows have in common. Equal windows stay together, pieces that reach into different surroundings part,
equal pieces collapse, and what is still too large is split again, down to single starts, which are equal or not.

Defined results: null text is empty; a repeated row is another place where its strings start, so copies of a row
are removed from each other like any other copies, but are no other document; where rows that share a doc_id differ in
text, or have none, each row counts as a document; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deid_engine.llm.common import BASE_A, BASE_B, mix64, prefix_hash, ranges, sliced, span_hash, text_offsets
from deid_engine.llm.windows import merged_marks, packed, segments
from deid_engine.session import ship_package, stored

#: Bits of a place: first start in the document, then number of starts, bytes, and distance of the anchor.
BITS = (32, 10, 12, 10)
REMOVED, SHARED = 0, 1


class SortedSuffixes:
    """Suffixes of byte strings in the order of their first `depth` bytes, found in two stages."""

    def __init__(self, raw: np.ndarray, size: np.ndarray, starts: np.ndarray, depth: int):
        """raw: the strings one after another (no byte of 255); starts: of each string the first so many suffixes are wanted."""
        self.depth, pad = depth, depth + 8
        begin = np.cumsum(size) - size
        self.base = begin + np.arange(len(size)) * pad
        self.end = self.base + size
        n = int(self.end[-1]) + pad if len(size) else 0
        t = np.zeros(n + 8, dtype=np.uint8)  # 0 is the end of a string: smaller than any byte
        t[ranges(self.base, size)] = raw + np.uint8(1)
        word = np.zeros(n, dtype=np.uint64)
        for k in range(8):
            word = (word << np.uint64(8)) | t[k : k + n]
        self.text, self.word = t[:n], word
        self.part = np.repeat(np.arange(len(size)), starts)
        self.wanted = ranges(self.base, starts)
        self.order = self._order() if n else np.zeros(0, np.int64)

    def _smaller(self) -> np.ndarray:
        """Whether each suffix is smaller than its successor."""
        step = np.sign(np.diff(self.text.astype(np.int16), append=0))
        at = np.where(step != 0, np.arange(len(step)), len(step) - 1)
        nearest = np.minimum.accumulate(at[::-1])[::-1]
        return step[nearest] > 0

    def _direct(self, at: np.ndarray) -> np.ndarray:
        """Suffixes in order, by words of eight bytes; equal ones (one hash, then compared byte by byte) are sorted once."""
        pre = prefix_hash(mix64(self.text.astype(np.uint64) + np.uint64(1)), BASE_A)
        _, first, which = np.unique(span_hash(pre, at, at + self.depth, BASE_A), return_index=True, return_inverse=True)
        same = np.ones(len(at), dtype=bool)
        twin = at[first[which]]
        for k in range(0, self.depth, 8):
            same &= self.word[at + k] == self.word[twin + k]
        if not same.all():  # a clash of hashes: every suffix for itself
            first, which = np.arange(len(at)), np.arange(len(at))
        one = at[first]
        rank = np.zeros(len(one), dtype=np.int64)
        tied, k = np.arange(len(one)), 0
        while len(tied) and k < self.depth:
            w = self.word[one[tied] + k]
            o = np.lexsort((w, rank[tied]))
            tied, w = tied[o], w[o]
            head = np.ones(len(tied), dtype=bool)
            old = rank[tied]
            head[1:] = (w[1:] != w[:-1]) | (old[1:] != old[:-1])
            group = np.ones(len(tied), dtype=bool)
            group[1:] = old[1:] != old[:-1]
            i = np.arange(len(tied))
            rank[tied] = old + np.maximum.accumulate(np.where(head, i, 0)) - np.maximum.accumulate(np.where(group, i, 0))
            alone = head & np.append(head[1:], True)
            tied, k = tied[~alone], k + 8
        return at[np.argsort(rank[which], kind="stable")]

    def _order(self) -> np.ndarray:
        text, smaller = self.text, self._smaller()
        # from the wanted starts on to the next suffix that is sorted directly, or to the end of the string
        seed = smaller | (text == 0)
        nxt = np.minimum.accumulate(np.where(seed, np.arange(len(text)), len(text))[::-1])[::-1]
        need = np.bincount(self.wanted, minlength=len(text) + 1) - np.bincount(nxt[self.wanted] + 1, minlength=len(text) + 1)
        chosen = np.cumsum(need[:-1]) > 0
        direct = self._direct(np.flatnonzero(chosen & smaller & (text > 0)))
        induced_too = chosen & ~smaller & (text > 0)
        letters = np.flatnonzero(np.bincount(text[chosen], minlength=256))
        straight = np.split(direct, np.searchsorted(text[direct], letters[1:])) if len(letters) else []
        waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
        out = []
        for c, own in zip(letters.tolist(), straight, strict=True):
            if c == 0:
                bucket = np.flatnonzero(chosen & (text == 0))
            else:
                found = np.concatenate([*waiting[c], np.zeros(0, np.int64)])
                parts = []
                while len(found):  # the scan meets what it has put into its own bucket
                    parts.append(found)
                    found = found - 1
                    found = found[(text[found] == c) & induced_too[found] & (found >= 0)]
                bucket = np.concatenate([*parts, own])
                out.append(bucket)
            before = bucket[bucket > 0] - 1
            before = before[induced_too[before] & (text[before] > c)]
            before = before[np.argsort(text[before], kind="stable")]
            if len(before):
                heads = np.flatnonzero(np.append(True, text[before][1:] != text[before][:-1]))
                for part in np.split(before, heads[1:]):
                    waiting[text[part[0]]].append(part)
        order = np.concatenate([*out, np.zeros(0, np.int64)])
        where = np.full(len(text), -1, dtype=np.int64)
        where[self.wanted] = np.arange(len(self.wanted))
        at = where[order]
        return at[at >= 0]

    def common_prefixes(self) -> np.ndarray:
        """Common bytes (at most depth) of each wanted suffix and the next one, in order."""
        p = self.wanted[self.order]
        a, b = p[:-1], p[1:]
        out = np.full(len(a), self.depth, dtype=np.int64)
        on = np.arange(len(a))
        for k in range(0, self.depth, 8):
            x = self.word[a[on] + k] ^ self.word[b[on] + k]
            off = x != 0
            y, at = x[off], on[off]
            same = sum((y < (np.uint64(1) << np.uint64(s))).astype(np.int64) for s in range(56, 0, -8))
            out[at] = np.minimum(k + same, self.depth)
            on = on[~off]
        left = self.end[self.part[self.order]] - p
        return np.minimum(out, np.minimum(left[:-1], left[1:]))


def repeated_starts(raw: np.ndarray, size: np.ndarray, starts: np.ndarray, least: np.ndarray, most: np.ndarray, window: int, shared: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For the wanted starts of each string: (string, start), whether `window` bytes start elsewhere too, and whether
    `shared` bytes start in another document; a string stands in documents from least to most."""
    s = SortedSuffixes(raw, size, starts, max(window, shared))
    n = len(s.wanted)
    removed, other = np.zeros(n, dtype=bool), np.zeros(n, dtype=bool)
    if n:
        lcp = s.common_prefixes()
        twice = np.zeros(n, dtype=bool)
        twice[:-1] |= lcp >= window
        twice[1:] |= lcp >= window
        removed[s.order] = twice
        head = np.flatnonzero(np.append(True, lcp < shared))
        part = s.part[s.order]
        differ = np.minimum.reduceat(least[part], head) < np.maximum.reduceat(most[part], head)
        other[s.order] = np.repeat(differ, np.diff(np.append(head, n)))
    return s.part, s.wanted - s.base[s.part], removed, other


def _runs(part: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """String, first and last of each run of successive starts of one string."""
    new = np.ones(len(at), dtype=bool)
    new[1:] = (np.diff(at) != 1) | (part[1:] != part[:-1])
    head = np.flatnonzero(new)
    return part[head], at[head], at[np.append(head[1:], len(at)) - 1] if len(at) else at


def _pack(lo, starts, size, anchor):
    out = lo.astype(np.int64)
    for v, b in zip((starts, size, anchor), BITS[1:], strict=True):
        out = (out << b) | v.astype(np.int64)
    return out


def _unpacked(place: Column) -> dict[str, Column]:
    out, low = {}, 0
    for name, b in reversed(list(zip(("lo", "starts", "size", "anchor"), BITS, strict=True))):
        out[name] = F.shiftright(place, low).bitwiseAND(F.lit((1 << b) - 1)).cast("int")
        low += b
    return out


def _binary(raw: np.ndarray, begin: np.ndarray, size: np.ndarray) -> pa.Array:
    off = np.concatenate([[0], np.cumsum(size)]).astype(np.int32)
    return pa.BinaryArray.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(off), pa.py_buffer(np.ascontiguousarray(raw[ranges(begin, size)]))])


def _bytes_of(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    _, offs, data = col.buffers()
    off = np.frombuffer(offs, dtype=np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    return (np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8))[off[0] : off[-1]], np.diff(off)


MARK = "key long, ctx long, kind int, x int, y int"


class Repeats:
    """The spans of windows that start elsewhere too, and of passages that start in another document."""

    def __init__(self, window: int, shared: int, gram: int, group_bytes: int, batch_bytes: int):
        reach = max(window, shared)
        if not 0 < gram < shared or reach + shared >= 1 << BITS[2] or shared - gram + 1 >= 1 << BITS[1]:
            raise ValueError("gram must be shorter than shared, and window and shared at most 4 KB together, with at most 1022 starts")
        self.window, self.shared, self.gram, self.reach = window, shared, gram, reach
        self.group_bytes, self.batch_bytes = group_bytes, batch_bytes

    def segments(self, plain: DataFrame) -> DataFrame:
        """(doc_id, key, ctx, place) of every run of windows with one anchor."""
        shared, gram, reach = self.shared, self.gram, self.reach

        def anchor(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in sliced(batches, "text", self.batch_bytes):
                raw, off = text_offsets(b.column(1))
                n = len(raw)
                doc = key = ctx = place = np.zeros(0, np.int64)
                if n >= shared:
                    values = mix64(raw.astype(np.uint64) + np.uint64(257))
                    pre = prefix_hash(values, BASE_A)
                    at = np.arange(n - gram + 1)
                    name = span_hash(pre, at, at + gram, BASE_A)
                    doc, lo, hi, anchors = segments(packed(name, np.ones(len(name), bool)), off, shared, 0, shared - gram + 1)
                    key = name[anchors].view(np.int64)
                    end = np.minimum(hi + reach, off[1:][doc])
                    ctx = span_hash(prefix_hash(values, BASE_B), lo, end, BASE_B).view(np.int64)
                    # the anchor as seen from the last start: 0 or more
                    place = _pack(lo - off[doc], hi - lo + 1, end - lo, anchors - hi)
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(doc)), pa.array(key), pa.array(ctx), pa.array(place)], names=["doc_id", "key", "ctx", "place"])

        return plain.mapInArrow(anchor, "doc_id long, key long, ctx long, place long")

    def full_marks(self, facts: DataFrame) -> DataFrame:
        """Marks of strings that occur as a whole more than once, or in more than one document."""
        whole = F.when((F.col("c") > 1) & (F.col("size") >= self.window), F.struct(F.lit(REMOVED).alias("kind"), F.lit(0).alias("x"), F.col("size").alias("y")))
        other = F.when(F.col("a") < F.col("b"), F.struct(F.lit(SHARED).alias("kind"), F.lit(0).alias("x"), (F.col("starts") + (self.shared - 1)).cast("int").alias("y")))
        return facts.select("key", "ctx", F.explode(F.array_compact(F.array(whole, other))).alias("m")).select("key", "ctx", "m.*")

    def open_keys(self, facts: DataFrame) -> DataFrame:
        """Keys with different strings of which some are not settled as a whole: (key, big, one) and the key's doc_ids."""
        settled = (F.col("c") > 1) & (F.col("a") < F.col("b"))
        keys = facts.groupBy("key").agg(F.count("*").alias("n"), F.sum("size").alias("bytes"), F.max("starts").alias("widest"), F.min("a").alias("ka"), F.max("b").alias("kb"), F.sum(F.when(settled, 0).otherwise(1)).alias("left"))
        return keys.where("n > 1 AND left > 0").select("key", (F.col("bytes") > self.group_bytes).alias("big"), "widest", "ka", "kb")

    def sorted_marks(self, parts: DataFrame) -> DataFrame:
        """Marks by suffix sorting of parts(key, ctx, a, b, starts, part); many keys are sorted in one go."""
        window, shared, limit = self.window, self.shared, self.batch_bytes

        def finish(t: pa.Table) -> pa.RecordBatch:
            t = t.combine_chunks().to_batches()[0]
            key, ctx = t.column(0).to_numpy(), t.column(1).to_numpy()
            fresh = np.ones(len(key), dtype=bool)  # a repeated row brings its part again
            fresh[1:] = (key[1:] != key[:-1]) | (ctx[1:] != ctx[:-1])
            t = t.filter(pa.array(fresh))
            key, ctx = key[fresh], ctx[fresh]
            raw, size = _bytes_of(t.column(5))
            part, at, removed, other = repeated_starts(raw, size, t.column(4).to_numpy().astype(np.int64), t.column(2).to_numpy(), t.column(3).to_numpy(), window, shared)
            out = []
            for kind, hit, length in ((REMOVED, removed, window), (SHARED, other, shared)):
                p, first, last = _runs(part[hit], at[hit])
                out.append((key[p], ctx[p], np.full(len(p), kind), first, last + length))
            cols = [np.concatenate(c) for c in zip(*out, strict=True)]
            return pa.RecordBatch.from_arrays([pa.array(c.astype(k)) for c, k in zip(cols, [np.int64] * 2 + [np.int32] * 3, strict=True)], names=["key", "ctx", "kind", "x", "y"])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held, size = [], 0
            for whole in batches:
                step = max(1, whole.num_rows * limit // max(1, whole.nbytes))
                for b in (whole.slice(i, step) for i in range(0, whole.num_rows, step)):
                    held.append(b)
                    size += b.nbytes
                    if size >= limit:
                        t = pa.Table.from_batches(held)
                        key = t.column(0).to_numpy()
                        cut = int(np.flatnonzero(key == key[-1])[0])
                        if cut:
                            yield finish(t.slice(0, cut))
                            rest = t.slice(cut).combine_chunks().to_batches()
                            held, size = [pa.RecordBatch.from_arrays([c.take(pa.array(np.arange(r.num_rows))) for c in r.columns], names=r.schema.names) for r in rest], 0
            if held:
                yield finish(pa.Table.from_batches(held))

        few = parts.select("key", "ctx", "a", "b", "starts", "part")
        return few.repartition("key").sortWithinPartitions("key", "ctx").mapInArrow(run, MARK)

    def split(self, parts: DataFrame) -> DataFrame:
        """(key, ctx, s, key2, ctx2, starts2, size2, anchor2, a, b, c): pieces of the strings' starts, an eighth of them each.

        Pieces are cut at fixed distances from the anchor and keyed by the bytes that all windows at these distances share.
        """
        shared, reach = self.shared, self.reach

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for whole in batches:
                step = max(1, whole.num_rows * self.batch_bytes // (4 * max(1, whole.nbytes)))
                for b in (whole.slice(i, step) for i in range(0, whole.num_rows, step)):
                    raw, size = _bytes_of(b.column(9))
                    starts, anchor, widest = (b.column(k).to_numpy().astype(np.int64) for k in (5, 7, 8))
                    wide = np.maximum(1, -(-widest // 8))
                    last = anchor + starts - 1  # distance of the first start from the anchor; the last start's is `anchor`
                    low, high = anchor // wide, last // wide
                    many = high - low + 1
                    p = np.repeat(np.arange(len(size)), many)
                    block = ranges(low, many)
                    far, near = np.minimum(last[p], (block + 1) * wide[p] - 1), np.maximum(anchor[p], block * wide[p])
                    s, n = last[p] - far, far - near + 1
                    begin = np.cumsum(size) - size
                    end = np.minimum(s + n - 1 + reach, size[p])
                    values = mix64(raw.astype(np.uint64) + np.uint64(257))
                    base = begin[p]
                    # what the windows at all distances of the block share, whichever of them the piece has
                    from_, upto = base + last[p] - block * wide[p], base + last[p] - (block + 1) * wide[p] + 1 + shared
                    common = span_hash(prefix_hash(values, BASE_A), from_, upto, BASE_A)
                    key = mix64(b.column(0).to_numpy().view(np.uint64)[p] * np.uint64(BASE_A) + mix64(common + block.astype(np.uint64)))
                    ctx = span_hash(prefix_hash(values, BASE_B), base + s, base + end, BASE_B)
                    take = lambda k: b.column(k).take(pa.array(p))  # noqa: B023, E731
                    cols = [take(0), take(1), pa.array(s.astype(np.int32)), pa.array(key.view(np.int64)), pa.array(ctx.view(np.int64)), *(pa.array(v.astype(np.int32)) for v in (n, end - s, near)), take(2), take(3), take(4)]
                    yield pa.RecordBatch.from_arrays(cols, names=["key", "ctx", "s", "key2", "ctx2", "starts2", "size2", "anchor2", "a", "b", "c"])

        few = parts.select("key", "ctx", "a", "b", "c", "starts", "size", "anchor", "widest", "part")
        return few.mapInArrow(run, "key long, ctx long, s int, key2 long, ctx2 long, starts2 int, size2 int, anchor2 int, a long, b long, c long")

    def settle(self, facts: DataFrame, bytes_of) -> DataFrame:
        """Marks of facts(key, ctx, c, a, b, starts, size, anchor, ...); bytes_of adds `part` to some of its rows."""
        marks = self.full_marks(facts)
        keys = stored(self.open_keys(facts))
        if keys.isEmpty():
            return marks
        parts = stored(bytes_of(facts.join(keys.where("NOT big OR widest > 1"), "key")))
        marks = marks.unionByName(self.sorted_marks(parts.where("NOT big")))
        # single starts under one key share `shared` bytes; what they share beyond is in their ctx
        alone = facts.join(keys.where("big AND widest = 1 AND ka < kb"), "key")
        marks = marks.unionByName(alone.select("key", "ctx", F.lit(SHARED).alias("kind"), F.lit(0).alias("x"), F.lit(self.shared).alias("y")))
        big = parts.where("big")
        if big.isEmpty():
            return marks
        big = stored(big.dropDuplicates(["key", "ctx"]))  # a repeated row brings its part again
        link = stored(self.split(big))
        one = F.min(F.struct("key", "ctx", "s")).alias("one")
        pieces = link.groupBy(F.col("key2").alias("key"), F.col("ctx2").alias("ctx")).agg(F.sum("c").alias("c"), F.min("a").alias("a"), F.max("b").alias("b"), F.first("starts2").alias("starts"), F.first("size2").alias("size"), F.first("anchor2").alias("anchor"), one)
        pieces = stored(pieces)

        def piece_bytes(some: DataFrame) -> DataFrame:
            source = big.select(F.col("key").alias("key0"), F.col("ctx").alias("ctx0"), F.col("part").alias("whole"))
            got = some.join(source, (some["one.key"] == source["key0"]) & (some["one.ctx"] == source["ctx0"]))
            return got.withColumn("part", F.substring("whole", F.col("one.s") + 1, F.col("size"))).drop("key0", "ctx0", "whole")

        below = self.settle(pieces, piece_bytes).select(F.col("key").alias("key2"), F.col("ctx").alias("ctx2"), "kind", "x", "y")
        back = link.select("key", "ctx", "s", "key2", "ctx2").join(stored(below), ["key2", "ctx2"])
        return marks.unionByName(back.select("key", "ctx", "kind", (F.col("x") + F.col("s")).alias("x"), (F.col("y") + F.col("s")).alias("y")))

    def spans(self, plain: DataFrame) -> DataFrame:
        """(doc_id, kind, lo, end) of plain(doc_id, text). Spans may overlap."""
        rows = stored(self.segments(plain))
        # joined only after it is stored, so that the planner may split a hot key's partition
        keys = stored(rows.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select("key"))
        shared = stored(rows.join(keys, "key"))
        facts = shared.groupBy("key", "ctx").agg(F.count("*").alias("c"), F.min("doc_id").alias("a"), F.max("doc_id").alias("b"), F.min_by("place", "doc_id").alias("place"))
        at = _unpacked(F.col("place"))
        facts = stored(facts.select("key", "ctx", "c", "a", "b", *(v.alias(k) for k, v in at.items())))

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in sliced(batches, "text", self.batch_bytes):
                raw, off = text_offsets(b.column(1))
                segs = b.column(2)
                each = np.diff(segs.offsets.to_numpy())
                flat = segs.flatten()
                doc = np.repeat(np.arange(b.num_rows), each)
                begin, size = flat.field("lo").to_numpy().astype(np.int64) + off[doc], flat.field("size").to_numpy().astype(np.int64)
                names = [f.name for f in flat.type]
                for i in range(0, len(doc), 2000):
                    k = slice(i, i + 2000)
                    yield pa.RecordBatch.from_arrays([*(flat.field(n).slice(i, 2000) for n in names), _binary(raw, begin[k], size[k])], names=[*names, "part"])

        def bytes_of(some: DataFrame) -> DataFrame:
            columns = [c for c in some.columns if c != "part"]
            per_doc = some.groupBy(F.col("a").alias("from")).agg(F.collect_list(F.struct(*columns)).alias("segs"))
            kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in some.select(*columns).schema)
            return plain.join(per_doc, plain["doc_id"] == per_doc["from"]).select("doc_id", "text", "segs").mapInArrow(cut, kinds + ", part binary")

        marks = stored(self.settle(facts, bytes_of))
        lo = _unpacked(F.col("place"))["lo"]
        return shared.join(marks, ["key", "ctx"]).select("doc_id", "kind", (lo + F.col("x")).alias("lo"), (lo + F.col("y")).alias("end"))


def _by_row(docs: DataFrame, **options) -> DataFrame:
    """The removal over rows instead of ids, for tables in which a doc_id stands for different texts."""
    rows = stored(docs.select(F.monotonically_increasing_id().alias("row_id"), "doc_id", "text"))
    got = remove_repeats(rows.select(F.col("row_id").alias("doc_id"), "text"), **options).withColumnRenamed("doc_id", "row_id")
    return rows.select("row_id", "doc_id").join(got, "row_id").drop("row_id")


def remove_repeats(docs: DataFrame, window: int = 400, shared: int = 256, gram: int = 64, keep_bytes: bool = True, group_bytes: int = 1 << 20, batch_bytes: int = 1 << 18) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_shared and (keep_bytes) the remaining bytes of every row.

    Removed are the bytes under strings of `window` bytes that also start anywhere else; n_shared counts the bytes
    under strings of `shared` bytes (256 bytes hold a passage of some 50 words) that also start in another document.
    """
    ship_package(docs.sparkSession)
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    digest = F.xxhash64(F.coalesce("text", F.lit("")))
    if not plain.select("doc_id", digest.alias("h")).groupBy("doc_id").agg((F.min("h") != F.max("h")).alias("torn")).where("torn OR doc_id IS NULL").isEmpty():
        return _by_row(plain, window=window, shared=shared, gram=gram, keep_bytes=keep_bytes, group_bytes=group_bytes, batch_bytes=batch_bytes)
    found = Repeats(window, shared, gram, group_bytes, batch_bytes).spans(plain)
    spans = found.groupBy("doc_id").agg(F.collect_set(F.struct("kind", "lo", "end")).alias("spans"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, "text", batch_bytes):
            raw, off = text_offsets(b.column(1))
            spans_ = b.column(2)
            gone, pieces, digest, kept, other = [], [], [], [], []
            for r in range(b.num_rows):
                body = raw[off[r] : off[r + 1]]
                got = spans_[r].values if spans_[r].is_valid else None
                n = k = m = 0
                if got is not None and len(got):
                    kind, lo, end = (got.field(i).to_numpy() for i in range(3))
                    drop = merged_marks(len(body), lo[kind == REMOVED], end[kind == REMOVED])
                    n, k = int(drop.sum()), int(drop[0]) + int((drop[1:] & ~drop[:-1]).sum())
                    m = int(merged_marks(len(body), lo[kind == SHARED], end[kind == SHARED]).sum())
                    body = body[~drop]
                gone.append(n)
                pieces.append(k)
                other.append(m)
                left = body.tobytes()
                digest.append(hashlib.sha256(left).hexdigest())
                if keep_bytes:
                    kept.append(left)
            cols = [b.column(0), pa.array(np.diff(off)), pa.array(gone, pa.int64()), pa.array(pieces, pa.int64()), pa.array(digest, pa.string()), pa.array(other, pa.int64())]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(kept, pa.binary())] if keep_bytes else cols, names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_shared", *["kept"] * keep_bytes])

    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_shared long" + ", kept binary" * keep_bytes
    return plain.join(spans, "doc_id", "left").select("doc_id", "text", "spans").mapInArrow(cut, schema)
