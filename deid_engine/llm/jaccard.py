"""N-gram Jaccard self-join with Bayesian candidate pruning.

Documents with equal shingle sets collapse to one representative. Each bucket of a MinHash band is named by its
smallest member, its hub, and a group is what shares a bucket with one hub: the neighbours of one document, so
groups do not chain and do not grow with the corpus around them, and the many buckets of one cluster fall together.
Groups are cut into blocks of bounded weight and rows, and every pair of blocks is one task. There all pairs
compare their MinHash values a few at a time; a pair is dropped as soon as the posterior probability that its
similarity reaches the threshold (uniform prior) falls below the tolerance, and the rest is verified exactly on
the shingle sets. A pair that shares several hubs counts under the least of them. Only per-document counts and
spanning links leave a task; no pair is ever a row.

Words are the runs between ASCII blanks; a shingle is five words, or the whole text where it has fewer.
Defined results: documents without words (null, empty, blanks) have no links and are their own class; copies
count as links of each other; repeated rows each give a row; where rows share a doc_id and differ in shingles, or
have none, each row is a document of its own and its class is named by the smallest doc_id in it (null where there
is none); other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deid_engine.llm.common import BASE_B, mix64, prefix_hash, sliced, span_hash, word_hashes
from deid_engine.operators.components import connected_components
from deid_engine.session import ship_package, stored

BANDS, ROWS = 32, 5
N_HASH = BANDS * ROWS
STEP = 16
_MULT = (mix64(np.arange(1, N_HASH + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)).astype(np.uint64)


def shingle_sets(texts: pa.Array, size: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text, concatenated, and their n + 1 offsets."""
    words, off, _ = word_hashes(texts)
    n_words = np.diff(off)
    n_sh = np.where(n_words >= size, n_words - size + 1, (n_words > 0).astype(np.int64))
    doc = np.repeat(np.arange(len(n_words)), n_sh)
    start = np.arange(int(n_sh.sum())) - np.repeat(np.cumsum(n_sh) - n_sh, n_sh) + off[:-1][doc]
    end = np.minimum(start + size, off[1:][doc])
    h = span_hash(prefix_hash(words, BASE_B), start, end, BASE_B) if len(start) else np.zeros(0, np.uint64)
    bounds = np.concatenate([[0], np.cumsum(n_sh)])
    for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        h[s:e].sort()
    keep = np.ones(len(h), dtype=bool)
    keep[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    return h[keep], np.concatenate([[0], np.cumsum(np.bincount(doc[keep], minlength=len(n_words)))])


def signatures(sets: np.ndarray, off: np.ndarray) -> np.ndarray:
    """MinHash values (uint32) of the non-empty sets, one row each."""
    begin = off[:-1][np.diff(off) > 0]
    out = np.empty((len(begin), N_HASH), dtype=np.uint32)
    if len(begin):
        for k in range(N_HASH):
            out[:, k] = np.minimum.reduceat(((sets * _MULT[k]) >> np.uint64(32)).astype(np.uint32), begin)
    return out


def least_matches(threshold: Fraction, tolerance: float, n: int) -> int:
    """Fewest matches among n MinHash values that leave P(similarity >= threshold) at the tolerance or above."""
    t, total = float(threshold), 0.0
    for m in range(n + 1):
        total += comb(n + 1, m) * t**m * (1 - t) ** (n + 1 - m)
        if total >= tolerance:
            return m
    return n


class PairVerifier:
    """Links of 0.8 or more among the members of one block, or between those of two."""

    def __init__(self, threshold: Fraction, tolerance: float):
        self.threshold = threshold
        self.least = [least_matches(threshold, tolerance, n) for n in range(STEP, N_HASH + 1, STEP)]

    def candidates(self, a: np.ndarray, b: np.ndarray, same: bool) -> tuple[np.ndarray, np.ndarray]:
        left, right = [], []
        for s in range(0, len(a), 64):  # bounded comparison tables
            eq = np.zeros((len(a[s : s + 64]), len(b)), dtype=np.int16)
            for k in range(STEP):
                eq += a[s : s + 64, k, None] == b[None, :, k]
            ok = eq >= self.least[0]
            if same:
                ok &= np.arange(len(b))[None, :] > np.arange(s, s + len(eq))[:, None]
            i, j = np.nonzero(ok)
            m = eq[i, j].astype(np.int64)
            i = i + s
            for step, least in enumerate(self.least[1:], 1):
                if not len(i):
                    break
                cols = slice(step * STEP, (step + 1) * STEP)
                m = m + (a[i, cols] == b[j, cols]).sum(axis=1)
                ok1 = m >= least
                i, j, m = i[ok1], j[ok1], m[ok1]
            left.append(i)
            right.append(j)
        return np.concatenate(left), np.concatenate(right)

    def linked(self, i: np.ndarray, j: np.ndarray, a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
        num, den = self.threshold.numerator, self.threshold.denominator
        sa, sb = np.array([len(x) for x in a], dtype=np.int64), np.array([len(x) for x in b], dtype=np.int64)
        fits = (sa[i] * den >= sb[j] * num) & (sb[j] * den >= sa[i] * num)
        both = np.zeros(len(i), dtype=np.int64)
        at = np.flatnonzero(fits)
        if len(at) <= 2 * (len(a) + len(b)):
            for k in at.tolist():
                both[k] = len(np.intersect1d(a[i[k]], b[j[k]], assume_unique=True))
        else:
            both[at] = self._by_matrix(a, b)[i[at], j[at]]
        return fits & (both * (den + num) >= num * (sa[i] + sb[j]))

    @staticmethod
    def _by_matrix(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
        every = np.concatenate([*a, *b])
        _, col, count = np.unique(every, return_inverse=True, return_counts=True)
        row = np.repeat(np.arange(len(a) + len(b)), [len(x) for x in (*a, *b)])
        more = count[col] > 1
        new = np.cumsum(count > 1) - 1
        row, col = row[more], new[col[more]]
        order = np.argsort(col, kind="stable")
        row, col = row[order], col[order]
        out = np.zeros((len(a), len(b)), dtype=np.float32)
        width = max(256, min(8192, (1 << 22) // (len(a) + len(b))))  # tables of 16 MB
        top = int(col[-1]) + 1 if len(col) else 0
        for c in range(0, top, width):
            s, e = np.searchsorted(col, [c, c + width])
            m = np.zeros((len(a) + len(b), width), dtype=np.float32)
            m[row[s:e], col[s:e] - c] = 1
            out += m[: len(a)] @ m[len(a) :].T
        return out.astype(np.int64)


def _roots(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest member index linked to each of n members."""
    root = np.arange(n)
    while len(i):
        low = np.minimum(root[i], root[j])
        before = root.copy()
        np.minimum.at(root, i, low)
        np.minimum.at(root, j, low)
        root = root[root]
        if (root == before).all():
            break
    return root


def _slices(batches: Iterator[pa.RecordBatch], max_bytes: int) -> Iterator[pa.RecordBatch]:
    for b in batches:
        step = max(1, b.num_rows * max_bytes // max(1, b.nbytes))
        for at in range(0, b.num_rows, step):
            yield b.slice(at, step)


def _by_row(docs: DataFrame, **options) -> DataFrame:
    """The join over rows instead of ids, for tables in which a doc_id stands for different documents."""
    rows = stored(docs.select(F.monotonically_increasing_id().alias("row_id"), "doc_id", "text"))
    got = stored(similarity_join(rows.select(F.col("row_id").alias("doc_id"), "text"), **options))
    got = rows.select("row_id", F.col("doc_id").alias("own")).join(got.withColumnRenamed("doc_id", "row_id"), "row_id")
    least = stored(got.groupBy("class_id").agg(F.min("own").alias("least")))
    return got.join(least, "class_id").select(F.col("own").alias("doc_id"), F.col("least").alias("class_id"), "n_links")


def similarity_join(docs: DataFrame, threshold: str = "0.8", tolerance: float = 1e-9, shingle: int = 5, block_weight: int = 200_000, block_rows: int = 1024, batch_bytes: int = 1 << 20) -> DataFrame:
    """doc_id, class_id, n_links for every row of docs(doc_id, text).

    n_links: other documents whose similarity is at least the threshold, copies included; class_id: the smallest
    doc_id that can be reached over links. A block holds block_weight shingles or block_rows documents on average.
    """
    ship_package(docs.sparkSession)
    limit = Fraction(threshold)

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, "text", batch_bytes):
            sets, off = shingle_sets(b.column(1), shingle)
            n = np.diff(off)
            some = np.flatnonzero(n > 0)
            digest = np.zeros((2, b.num_rows), dtype=np.uint64)
            if len(some):
                for k in range(2):
                    digest[k, some] = np.add.reduceat(mix64(sets ^ np.uint64(0xA5A5A5A5 + (k << 40))), off[:-1][some])
            sig = signatures(sets, off)
            bands = np.zeros((b.num_rows, BANDS), dtype=np.uint64)
            for k in range(BANDS):
                h = np.full(len(some), k + 1, dtype=np.uint64)
                for c in range(k * ROWS, (k + 1) * ROWS):
                    h = mix64(h * np.uint64(0x9E3779B97F4A7C15) + sig[:, c])
                bands[some, k] = h
            flat = pa.array(bands.view(np.int64).reshape(-1))
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, (b.num_rows + 1) * BANDS, BANDS, dtype=np.int32)), flat)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(digest[0].view(np.int64)), pa.array(digest[1].view(np.int64)), pa.array(n), lists], names=["doc_id", "d1", "d2", "n", "bands"])

    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    signed = stored(plain.mapInArrow(sign, "doc_id long, d1 long, d2 long, n long, bands array<long>"))
    differ = (F.min("d1") != F.max("d1")) | (F.min("d2") != F.max("d2"))
    if not signed.groupBy("doc_id").agg(differ.alias("torn")).where("torn OR doc_id IS NULL").isEmpty():
        return _by_row(plain, threshold=threshold, tolerance=tolerance, shingle=shingle, block_weight=block_weight, block_rows=block_rows, batch_bytes=batch_bytes)
    worded = signed.where(F.col("n") > 0)
    reps = stored(worded.groupBy("d1", "d2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("n").alias("n"), F.first("bands").alias("bands")))

    # what is joined below is stored after its aggregation, so that the planner may split a hot key's partition
    keyed = reps.select("rep", "n", F.explode("bands").alias("key"))
    hubs = stored(keyed.groupBy("key").agg(F.min("rep").alias("hub"), F.count("*").alias("c")).where("c > 1").select("key", "hub"))
    members = stored(keyed.join(hubs, "key").select("rep", "n", "hub").distinct())
    blocks = stored(members.groupBy("hub").agg(F.greatest(F.ceil(F.sum("n") / F.lit(block_weight)), F.ceil(F.count("*") / F.lit(block_rows))).cast("int").alias("nb")))
    # which block a member is in comes from its id's hash, so no task has to see a whole group
    place = F.struct("hub", "nb", F.pmod(F.xxhash64("rep", "hub"), F.col("nb")).cast("int").alias("blk"))
    placed = members.join(blocks, "hub").select("rep", place.alias("place")).groupBy("rep").agg(F.array_sort(F.collect_list("place")).alias("places"))
    placed = placed.join(reps.select("rep", "copies"), "rep")

    def expand(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, "text", batch_bytes):
            sets, off = shingle_sets(b.column(1), shingle)
            sig = signatures(sets, off)
            s = [sets[x:y].tobytes() for x, y in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), b.column(3), pa.array(s, pa.binary()), pa.array([r.tobytes() for r in sig], pa.binary())], names=["rep", "copies", "places", "shingles", "sig"])

    texts = plain.join(placed, plain["doc_id"] == placed["rep"]).select("doc_id", "text", "copies", "places")
    wide = texts.mapInArrow(expand, "rep long, copies long, places array<struct<hub:long,nb:int,blk:int>>, shingles binary, sig binary")
    once = wide.select("rep", "copies", F.transform("places", lambda x: x["hub"]).alias("hubs"), F.explode("places").alias("p"), "shingles", "sig")
    pairs = once.select("rep", "copies", "hubs", F.col("p.hub").alias("hub"), F.col("p.blk").alias("blk"), F.explode(F.sequence(F.lit(0), F.col("p.nb") - 1)).alias("other"), "shingles", "sig")
    pairs = pairs.select("rep", "copies", "hub", F.least("blk", "other").alias("bi"), F.greatest("blk", "other").alias("bj"), "blk", F.filter("hubs", lambda h: h < F.col("hub")).alias("earlier"), "shingles", "sig")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        check = PairVerifier(limit, tolerance)

        def finish(rows: list[tuple]) -> pa.RecordBatch | None:
            seen: dict[int, tuple] = {}
            for r in rows:
                seen.setdefault(r[0], r)
            rows = list(seen.values())
            if len(rows) < 2:
                return None
            bi, bj = rows[0][3], rows[0][4]
            one = sorted((r for r in rows if r[5] == bi), key=lambda r: r[0])
            two = one if bi == bj else sorted((r for r in rows if r[5] == bj), key=lambda r: r[0])
            if not one or not two:
                return None
            sig = [np.stack([np.frombuffer(r[8], np.uint32) for r in side]) for side in (one, two)]
            i, j = check.candidates(sig[0], sig[1], bi == bj)
            before = [[np.array(r[6], dtype=np.int64) for r in side] for side in (one, two)]
            if len(i) and all(any(len(x) for x in side) for side in before):
                other = check._by_matrix(*before)[i, j] == 0
                i, j = i[other], j[other]
            if not len(i):
                return None
            ok = check.linked(i, j, *([np.frombuffer(r[7], np.uint64) for r in side] for side in (one, two)))
            i, j = i[ok], j[ok]
            if not len(i):
                return None
            if bi != bj:
                both, j = one + two, j + len(one)
            else:
                both = one
            ids, copies = np.array([r[0] for r in both]), np.array([r[1] for r in both])
            order = np.argsort(ids, kind="stable")
            where = np.empty(len(ids), dtype=np.int64)
            where[order] = np.arange(len(ids))
            ids, copies, i, j = ids[order], copies[order], where[i], where[j]
            links = np.bincount(i, weights=copies[j], minlength=len(ids)) + np.bincount(j, weights=copies[i], minlength=len(ids))
            root = ids[_roots(len(ids), i, j)]
            hit = links > 0
            return pa.RecordBatch.from_arrays([pa.array(ids[hit]), pa.array(root[hit]), pa.array(links[hit].astype(np.int64))], names=["rep", "root", "links"])

        key, rows = None, []
        for b in _slices(batches, batch_bytes):
            for r in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if r[2:5] != key:
                    if (got := finish(rows)) is not None:
                        yield got
                    key, rows = r[2:5], []
                rows.append(r)
        if (got := finish(rows)) is not None:
            yield got

    dealt = pairs.repartition("hub", "bi", "bj").sortWithinPartitions("hub", "bi", "bj")
    found = stored(dealt.mapInArrow(verify, "rep long, root long, links long"))
    links = found.groupBy("rep").agg(F.sum("links").alias("links"))
    classes = connected_components(found.select(F.col("root").alias("a"), F.col("rep").alias("b")))
    per_rep = reps.select("rep", "d1", "d2", "copies").join(links, "rep", "left").join(classes.select(F.col("node").alias("rep"), "label"), "rep", "left")
    per_rep = per_rep.select("d1", "d2", F.coalesce("label", "rep").alias("label"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("links"))
    out = worded.select("doc_id", "d1", "d2").join(per_rep, ["d1", "d2"]).select("doc_id", F.col("label").alias("class_id"), F.col("links").alias("n_links"))
    alone = signed.where(F.col("n") == 0).select("doc_id", F.col("doc_id").alias("class_id"), F.lit(0).cast("long").alias("n_links"))
    return out.unionByName(alone)
