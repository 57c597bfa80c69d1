"""Order MinHash fingerprints in DataFrame functions only.

A text's k-mers are its runs of k words (a sentinel at both ends), each numbered by its occurrence, so repeated
k-mers count. One hash deals the numbered k-mers into buckets; in each bucket the `keep` minimal ones are put
back into text order and the tuple is hashed. Two texts are alike in the share of buckets with equal tuples,
which falls both with changed words and with changed order.

Everything is done on sorted arrays of 64-bit codes (39 bits of hash above 25 bits of position), so the cost is
n log n in the words of a text.

Defined results: null text is taken as empty; texts without a k-mer in a bucket leave it out, and two texts are
compared over the buckets that either has; equal texts have equal fingerprints; identical repeated rows each give
a row; where rows of one doc_id differ, the one of smallest text hash is the next document of its neighbour.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deid_engine.llm.arrays import let

POS = 25


def signature(text: Column, k: int = 2, buckets_log2: int = 6, keep: int = 2) -> Column:
    """Sorted array of (bucket in the high half, tuple hash in the low half), one per bucket that is not empty."""
    shift = 64 - buckets_log2
    hash_of = lambda c: F.shiftright(c, POS)
    bucket_of = lambda c: F.shiftright(c, shift)
    pos_of = lambda c: c.bitwiseAND(F.lit((1 << POS) - 1))
    code = lambda h, pos: F.shiftleft(h, POS).bitwiseOR(pos.cast("long"))

    def kmers(w: Column) -> Column:
        gram = lambda i: F.xxhash64(*(F.get(w, i + j) for j in range(k)))
        return F.transform(F.sequence(F.lit(0), F.size(w) - k), lambda i: code(gram(i), i))

    def numbered(s: Column) -> Column:
        n = F.size(s)
        starts = F.filter(F.sequence(F.lit(0), n - 1), lambda i: (i == 0) | (hash_of(F.get(s, i)) != hash_of(F.get(s, i - 1))))

        def per_run(st: Column) -> Column:
            one = lambda at, occ: code(F.xxhash64(hash_of(F.get(s, at)), occ), pos_of(F.get(s, at)))
            return F.flatten(F.transform(st, lambda a, r: F.transform(F.sequence(a, F.coalesce(F.get(st, r + 1), n) - 1), lambda at: one(at, at - a))))

        return let(starts, per_run)

    def tuples(c: Column) -> Column:
        heads = F.filter(F.sequence(F.lit(0), F.size(c) - 1), lambda i: (i == 0) | (bucket_of(F.get(c, i)) != bucket_of(F.get(c, i - 1))))

        def one(i: Column) -> Column:
            near = F.filter(F.slice(c, i + 1, keep), lambda x: bucket_of(x) == bucket_of(F.get(c, i)))
            in_text = F.transform(F.array_sort(F.transform(near, lambda x: F.struct(pos_of(x).alias("p"), hash_of(x).alias("h")))), lambda e: e["h"])
            low = F.xxhash64(in_text).bitwiseAND(F.lit(0xFFFFFFFF))
            return F.shiftleft(bucket_of(F.get(c, i)), 32).bitwiseOR(low)

        return F.transform(heads, one)

    words = F.concat(F.array(F.lit("")), F.array_remove(F.split(text, r"[ \t\n\x0B\f\r]+"), ""), F.transform(F.sequence(F.lit(1), F.lit(k - 1)), lambda _: F.lit(""))) if k > 1 else F.array_remove(F.split(text, r"[ \t\n\x0B\f\r]+"), "")
    return let(words, lambda w: let(F.sort_array(kmers(w)), lambda s: let(F.sort_array(numbered(s)), tuples)))


def likeness(a: Column, b: Column) -> Column:
    """Share of equal tuples over the buckets that either has; 1 where neither has any."""
    bucket = lambda s: F.transform(s, lambda x: F.shiftright(x, 32))
    every = F.size(F.array_union(bucket(a), bucket(b)))
    return F.when(every == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(a, b)) / every)


def as_text(sig: Column) -> Column:
    return F.array_join(F.transform(sig, lambda x: F.hex(x)), "-")


def id_ranges(ids: DataFrame, rows_per_range: int, most_ranges: int = 1 << 17) -> list[int]:
    """Largest id of each range of ids, descending; at most most_ranges numbers (1 MB) reach the driver.

    Beyond most_ranges * rows_per_range rows (half a thousand million) the ranges hold more rows each, and nothing else
    changes: a range is one sort, which spills.
    """
    parts = max(1, min(most_ranges, -(-ids.count() // rows_per_range)))
    ranged = ids.repartitionByRange(parts, F.col("ord").desc())
    return sorted((r["m"] for r in ranged.groupBy(F.spark_partition_id().alias("p")).agg(F.max("ord").alias("m")).collect()), reverse=True)


def _numbers(values: list[int]) -> Column:
    """One constant of any length: an array of literals would be as many expressions."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")


def range_of(key: Column, tops: list[int]) -> Column:
    """Number of the range of a key among descending tops, by two short scans."""
    step = max(1, round(len(tops) ** 0.5))
    at_least = lambda part: F.size(F.filter(part, lambda b: b >= key)) - 1
    fine, coarse = _numbers(tops), _numbers(tops[::step])
    return let(at_least(coarse), lambda c: c * step + at_least(F.slice(fine, c * step + 1, step)))


def edited_fingerprints(docs: DataFrame, rows_per_range: int = 4000, **options) -> DataFrame:
    """The contract's columns for every row of docs(doc_id, text): its fingerprint, that of its text with the last
    third of code points replaced by the start of the next document, and both likenesses.

    Texts are shuffled once, by ranges of ids; the first row of each range goes to the range before as well, so
    that each row finds its next document inside its range.
    """
    least = F.lit(-(1 << 63)).cast("long")
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("doc_id").cast("long"), least).alias("ord"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    tops = id_ranges(keyed.select("ord"), rows_per_range) or [0]
    own = range_of(F.col("ord"), tops)
    guest = (own + len(tops) - 1) % len(tops)
    one = lambda b, g: F.struct(b.cast("int").alias("range"), F.lit(g).alias("guest"))
    places = F.when(F.array_contains(_numbers(tops), F.col("ord")), F.array(one(own, 0), one(guest, 1))).otherwise(F.array(one(own, 0)))
    signed = keyed.select("doc_id", "ord", "text", signature(F.col("text"), **options).alias("sig"), places.alias("places"))
    dealt = signed.select("doc_id", "ord", "text", "sig", F.explode_outer("places").alias("place")).select("doc_id", "ord", F.xxhash64("text").alias("h"), "text", "sig", "place.range", "place.guest")
    w = Window.partitionBy("range").orderBy("guest", F.col("ord").desc(), "h")
    # of rows with one id the first stands for it, and the next document is that of the next such row
    twin = (F.lag("ord").over(w) == F.col("ord")) & (F.lag("guest").over(w) == F.col("guest"))
    headed = dealt.withColumn("head", ~F.coalesce(twin, F.lit(False)))
    offered = headed.withColumn("offer", F.when(F.col("head"), F.struct("text", "sig")))
    following = F.expr("lead(offer, 1) IGNORE NULLS OVER (PARTITION BY `range` ORDER BY guest, ord DESC, h)")
    full = offered.withColumn("next", following).where("guest = 0")
    cut = F.floor(F.length("text") / 3).cast("int")
    edited = full.select("doc_id", "text", "sig", F.col("next.sig").alias("next_sig"), F.concat(F.substring("text", F.lit(1), F.length("text") - cut), F.substring(F.col("next.text"), F.lit(1), cut)).alias("edited"))
    both = edited.select("doc_id", F.length("text").cast("long").alias("n_chars"), "sig", "next_sig", F.sha2("edited", 256).alias("edited_sha256"), signature(F.col("edited"), **options).alias("edited_sig"))
    return both.select(
        "doc_id",
        "n_chars",
        "edited_sha256",
        as_text(F.col("sig")).alias("fingerprint"),
        as_text(F.col("edited_sig")).alias("edited_fingerprint"),
        likeness(F.col("sig"), F.col("edited_sig")).alias("near_edited"),
        likeness(F.col("sig"), F.col("next_sig")).alias("near_next"),
    )
