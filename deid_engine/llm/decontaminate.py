"""Benchmark decontamination by winnowing, in DataFrame functions only.

A window is `window` consecutive words of a benchmark item (a shorter item is one window of its own length).
Both sides keep the minimum k-gram hash of every run of window - k + 1 successive k-grams, so each shared window
shares a kept fingerprint. Document fingerprints are joined with the set of benchmark fingerprints, and each hit
is extended: the windows around it are compared word by word (as joined text) with those of the items.

The benchmark side is broadcast only after its words have been counted against `broadcast_rows`; beyond that
both joins shuffle, the fingerprints without the words of their documents. Its item lists are gathered per distinct window first, so copies of an item multiply nothing.

Defined results: null or empty text has no words and no hits; items without words are ignored; rows that share a
doc_id are one document (hits united, the most words counted); other columns are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deid_engine.llm.arrays import let

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Fixed value: what separates words, after lower-casing A-Z.
SEPARATOR = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
POS_BITS = 27


def fold_case(text: Column) -> Column:
    """Lower-case A-Z alone; texts of ASCII characters take the faster whole-string function."""
    return F.when(F.length(text) == F.octet_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(fold_case(F.coalesce(text.cast("string"), F.lit(""))), SEPARATOR), "")


def gram_codes(words: Column, size: int) -> Column:
    """Per position of a size-gram: its hash in the high bits, its position (from 1) in the low ones."""

    def coded(w: Column) -> Column:
        n = F.size(w) - (size - 1)
        code = lambda i: F.shiftleft(F.xxhash64(F.lit(size), F.slice(w, i, size)), POS_BITS).bitwiseOR(i.cast("long"))
        return F.when(n >= 1, F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), code)).otherwise(F.array().cast("array<bigint>"))

    return let(words, coded)


def winnowed(codes: Column, span: int) -> Column:
    """Distinct minima of every `span` successive codes (one minimum where there are fewer)."""

    def kept(c: Column) -> Column:
        at = F.sequence(F.lit(1), F.greatest(F.size(c) - (span - 1), F.lit(1)))
        return F.when(F.size(c) > 0, F.array_distinct(F.transform(at, lambda i: F.array_min(F.slice(c, i, span))))).otherwise(F.array().cast("array<bigint>"))

    return let(codes, kept)


def code_hash(code: Column) -> Column:
    return F.shiftright(code, POS_BITS)


def code_pos(code: Column) -> Column:
    return code.bitwiseAND(F.lit((1 << POS_BITS) - 1)).cast("int")


def covered_length(spans: Column) -> Column:
    """Words covered by the union of (start, end) spans, end exclusive."""
    start = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).alias("upto"))
    step = lambda acc, s: F.struct(
        (acc["n"] + F.greatest(s["end"] - F.greatest(s["start"], acc["upto"]), F.lit(0))).alias("n"),
        F.greatest(acc["upto"], s["end"]).alias("upto"),
    )
    return F.aggregate(F.array_sort(spans), start, step, lambda acc: acc["n"])


def hit_windows(docs: DataFrame, benchmark: DataFrame, window: int = 10, k: int = 6, broadcast_rows: int = 200_000) -> DataFrame:
    """One row per document and matched window: doc_id, n_words, start, end (words, from 1; end exclusive), items.

    Each document also has one row with null start, so that none is lost.
    """
    if not 1 <= k <= window:
        raise ValueError("k must be between 1 and window")
    span = window - k + 1
    items = benchmark.select(F.col("item_id").cast("string").alias("item"), words_of(F.col("text")).alias("iw")).where(F.size("iw") > 0)
    lengths = [r[0] for r in items.select(F.least(F.size("iw"), F.lit(window)).alias("len")).distinct().collect()]  # at most `window` values
    short = sorted(x for x in lengths if x < window)
    long_items = items.where(F.size("iw") >= window)
    prints = long_items.select(F.explode(winnowed(gram_codes(F.col("iw"), k), span)).alias("code")).select(code_hash(F.col("code")).alias("h"), F.lit(0).alias("exact_len"))
    for n in short:
        own = items.where(F.size("iw") == n).select(F.explode(gram_codes(F.col("iw"), n)).alias("code"))
        prints = prints.unionByName(own.select(code_hash(F.col("code")).alias("h"), F.lit(n).alias("exact_len")))
    at = F.sequence(F.lit(1), F.size("iw") - F.least(F.size("iw"), F.lit(window)) + 1)
    keys = items.select("item", F.explode(F.transform(at, lambda i: F.array_join(F.slice(F.col("iw"), i, F.least(F.size("iw"), F.lit(window))), " "))).alias("key"))
    keys = keys.groupBy("key").agg(F.array_sort(F.collect_set("item")).alias("items"))
    small = benchmark.select(F.sum(F.size(words_of(F.col("text")))).alias("n")).first()["n"] or 0

    worded = docs.select(F.col("doc_id").cast("long").alias("doc_id"), words_of(F.col("text")).alias("words"))
    codes = winnowed(gram_codes(F.col("words"), k), span) if window in lengths else F.array().cast("array<bigint>")
    for n in short:
        codes = F.concat(codes, gram_codes(F.col("words"), n))
    # the code -1 marks one row per document, so that none without hits is lost; codes are a column of their own
    # below the explode, which then runs in one generated stage with the join and copies no words for misses
    coded = worded.select("doc_id", F.size("words").alias("n_words"), "words", F.concat(codes, F.array(F.lit(-1).cast("long"))).alias("codes"))
    marked = coded.select("doc_id", "n_words", "words", F.explode_outer("codes").alias("code"))  # not empty; the outer form infers no filter that would compute codes twice
    marker = docs.sparkSession.range(1).select(code_hash(F.lit(-1).cast("long")).alias("h"), F.lit(-1).alias("exact_len"))
    known = prints.unionByName(marker).distinct()
    if small > broadcast_rows:
        return _shuffled_hits(worded.select("doc_id", "words", codes.alias("codes")), prints.distinct(), keys, window, span)
    known, keys = F.broadcast(known), F.broadcast(keys)
    hits = marked.withColumn("h", code_hash(F.col("code"))).join(known, "h")
    real = (F.col("exact_len") >= 0) & (F.col("code") != -1)
    spans = _windows_at(real, window, span)
    none = F.when(F.col("code") == -1, F.array(F.struct(F.lit(None).cast("int").alias("start"), F.lit(None).cast("int").alias("end"), F.lit(None).cast("string").alias("key"))))
    tried = hits.where(real | (F.col("code") == -1)).select("doc_id", "n_words", F.explode_outer(F.coalesce(none, spans, F.array().cast(TRIED))).alias("w")).select("doc_id", "n_words", "w.start", "w.end", "w.key")
    found = tried.join(keys, "key", "left").where(F.col("items").isNotNull() | F.col("start").isNull())
    return found.select("doc_id", "n_words", "start", "end", "items")


TRIED = "array<struct<start:int,end:int,key:string>>"


def _window_range(window: int, span: int) -> tuple[Column, Column, Column]:
    """First and last start, and length, of the windows around a hit (code, exact_len, n_words)."""
    p, exact = code_pos(F.col("code")), F.col("exact_len") > 0
    first = F.when(exact, p).otherwise(F.greatest(p - (span - 1), F.lit(1)))
    last = F.when(exact, p).otherwise(F.least(p, F.col("n_words") - (window - 1)))
    return first, last, F.when(exact, F.col("exact_len")).otherwise(F.lit(window))


def _windows_at(real: Column, window: int, span: int) -> Column:
    """The windows around a hit, with their words joined as key."""
    first, last, size = _window_range(window, span)
    some = real & (last >= first)
    at = F.sequence(F.when(some, first).otherwise(F.lit(1)), F.when(some, last).otherwise(F.lit(1)))
    return F.when(some, F.transform(at, lambda s: F.struct(s.alias("start"), (s + size).alias("end"), F.array_join(F.slice(F.col("words"), s, size), " ").alias("key"))))


def _shuffled_hits(docs: DataFrame, prints: DataFrame, keys: DataFrame, window: int, span: int) -> DataFrame:
    """hit_windows for a benchmark that is too large to broadcast: fingerprints are joined without their words, and the
    words of documents with hits are brought back for the windows around these only."""
    plain = docs.select("doc_id", F.size("words").alias("n_words"), "words")
    codes = docs.select("doc_id", F.size("words").alias("n_words"), F.explode("codes").alias("code")).withColumn("h", code_hash(F.col("code")))
    hits = codes.join(prints, "h")
    first, last, size = _window_range(window, span)
    ranges = hits.select("doc_id", F.struct(first.alias("first"), last.alias("last"), size.alias("size")).alias("r")).where("r.last >= r.first").groupBy("doc_id").agg(F.collect_set("r").alias("ranges"))
    around = plain.join(ranges, "doc_id")
    each = lambda r: F.transform(F.sequence(r["first"], r["last"]), lambda s: F.struct(s.alias("start"), (s + r["size"]).alias("end")))
    windows = around.select("doc_id", "n_words", "words", F.explode(F.array_distinct(F.flatten(F.transform("ranges", each)))).alias("w"))
    tried = windows.select("doc_id", "n_words", "w.start", "w.end", F.array_join(F.slice("words", F.col("w.start"), F.col("w.end") - F.col("w.start")), " ").alias("key"))
    found = tried.join(keys, "key").select("doc_id", "n_words", "start", "end", "items")
    none = plain.select("doc_id", "n_words", F.lit(None).cast("int").alias("start"), F.lit(None).cast("int").alias("end"), F.lit(None).cast("array<string>").alias("items"))
    return found.unionByName(none)


def contamination(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """doc_id, n_words, n_hit, spans, items, contaminated for every document."""
    found = hit_windows(docs, benchmark, **options)
    span = F.when(F.col("start").isNotNull(), F.struct("start", "end"))
    by_doc = found.groupBy("doc_id").agg(F.max("n_words").cast("long").alias("n_words"), F.collect_set(span).alias("spans"), F.collect_set("items").alias("sets"))
    out = by_doc.select("doc_id", "n_words", F.array_sort("spans").alias("spans"), F.array_sort(F.array_distinct(F.flatten("sets"))).alias("items"))
    out = out.withColumn("n_hit", covered_length(F.col("spans")))
    return out.select("doc_id", "n_words", "n_hit", "spans", "items", (F.col("n_hit") > 0).alias("contaminated"))


def contamination_digest(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The contract's columns: counts and a digest of the item ids."""
    c = contamination(docs, benchmark)
    return c.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


SQL = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (
  SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bs AS (SELECT item, w, least(len(w), 10) AS n, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS i FROM b WHERE len(w) > 0),
bw AS (SELECT DISTINCT item, n, array_to_string(w[i:i + n - 1], ' ') AS k FROM bs),
ls AS (SELECT DISTINCT n FROM bw),
ds AS (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, ls WHERE len(w) >= n),
m AS (SELECT doc_id, i, ds.n, item FROM ds JOIN bw ON ds.n = bw.n AND array_to_string(w[i:i + ds.n - 1], ' ') = k),
cov AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM (SELECT DISTINCT doc_id, i, n FROM m)) GROUP BY 1),
it AS (SELECT doc_id, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM m GROUP BY 1)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN cov USING (doc_id) LEFT JOIN it USING (doc_id)
"""
