"""Text expressions: tokens with code-point offsets, token features, HTML stripping, section splitting."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deid_engine.session import ship_package

#: A token is a run of letters, a run of digits, or one other visible character.
TOKEN = r"[\p{L}]+|[0-9]+|[^\s\p{L}0-9]"


def let(value: Column, use) -> Column:
    """use(value) with value computed once per row."""
    return F.element_at(F.transform(F.array(value), use), 1)


def tokens(text: Column) -> Column:
    """array<struct<start, stop, token>>; substr(text, start + 1, stop - start) is the token. Null text: no tokens.

    Offsets come from a fold over pieces between and at tokens, in blocks, so long texts stay linear.
    """
    text = F.coalesce(text, F.lit(""))

    def of(found: Column) -> Column:
        gaps = F.split(text, TOKEN, -1)
        return let(gaps, lambda g: let(sums_before(F.zip_with(F.slice(g, 1, F.size(found)), found, lambda a, b: F.length(a) + F.length(b))), lambda before: F.transform(found, lambda t, i: F.struct((F.get(before, i) + F.length(F.get(g, i))).alias("start"), (F.get(before, i) + F.length(F.get(g, i)) + F.length(t)).alias("stop"), t.alias("token")))))

    none = F.array().cast("array<struct<start:int,stop:int,token:string>>")
    return let(F.regexp_extract_all(text, F.lit(TOKEN), F.lit(0)), lambda found: F.when(F.size(found) > 0, of(found)).otherwise(none))


def sums_before(values: Column, block: int = 256) -> Column:
    """Sum of the elements before each one."""
    fold = lambda part, start: F.aggregate(part, F.array(start), lambda acc, x: F.concat(acc, F.array(F.element_at(acc, -1) + x)))

    def of(v: Column) -> Column:
        blocks = F.sequence(F.lit(0), F.greatest(F.floor((F.size(v) - 1) / block).cast("int"), F.lit(0)))
        cut = lambda b: F.slice(v, b * block + 1, block)
        sums = F.transform(blocks, lambda b: F.aggregate(cut(b), F.lit(0), lambda a, x: a + x))
        return let(fold(sums, F.lit(0)), lambda s: F.flatten(F.transform(blocks, lambda b: let(fold(cut(b), F.get(s, b)), lambda r: F.slice(r, 1, F.size(r) - 1)))))

    return let(values, of)


def tokenize(docs: DataFrame, key: str, text: str = "text", within: DataFrame | None = None) -> DataFrame:
    """(key, pos, start, stop, token), one row per token. within: spans (key, start, stop); then only the tokens that lie
    inside one of their own text's are rows, each once. They are cut in the workers, beside one row of spans a text."""
    if within is not None:
        return _tokens_within(docs.select(key, F.col(text).alias("text")), key, within)
    listed = docs.select(key, tokens(F.col(text)).alias("t"))
    return listed.select(key, F.posexplode("t").alias("pos", "x")).select(key, "pos", "x.start", "x.stop", "x.token")


def _tokens_within(docs: DataFrame, key: str, within: DataFrame) -> DataFrame:
    import numpy as np
    import pyarrow as pa

    from deid_engine.functions import ragged

    ship_package(docs.sparkSession)

    def run(batches):
        for b in batches:
            toks, spans = ragged.batch_tokens(b.column(1)), b.column(2).flatten()
            of = np.diff(b.column(2).offsets.to_numpy())
            lo, hi = (spans.field(k).to_numpy().astype(np.int64) for k in (0, 1))
            # a token is inside a span of its text if the farthest stop of the spans that begin by then is not before its own
            row = np.repeat(np.arange(len(of)), of)
            width = int(max(hi.max(initial=0), toks.stop.max(initial=0))) + 1
            order = np.argsort(row * width + lo, kind="stable")
            begin, reach = (row * width + lo)[order], np.maximum.accumulate((row * width + hi)[order])
            its = np.repeat(np.arange(len(of)), np.diff(toks.off))
            at = np.searchsorted(begin, its * width + toks.start, side="right") - 1
            on = np.flatnonzero((at >= 0) & (len(begin) > 0))
            on = on[reach[at[on]] >= (its * width + toks.stop)[on]]
            pos = on - toks.off[:-1][its[on]]
            cols = [b.column(0).take(pa.array(its[on])), pa.array(pos.astype(np.int32)), pa.array(toks.start[on].astype(np.int32)), pa.array(toks.stop[on].astype(np.int32)), toks.words.take(pa.array(toks.word[on]))]
            yield pa.RecordBatch.from_arrays(cols, names=[key, "pos", "start", "stop", "token"])

    of = within.where("start < stop").groupBy(F.col(key).alias("_of")).agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    both = docs.join(of, F.col(key) == F.col("_of")).select(F.col(key).cast("long").alias(key), "text", "spans")
    return both.mapInArrow(run, f"{key} long, pos int, start int, stop int, token string")


def strip_html(html: Column) -> Column:
    """Visible text: scripts, styles and comments go, tags become blanks, common entities are decoded."""
    out = F.regexp_replace(F.coalesce(html, F.lit("")), r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(out, r"(?s)<!--.*?-->", " ")
    out = F.regexp_replace(out, r"(?s)<[^>]*>", " ")
    for name, char in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        out = F.replace(out, F.lit(name), F.lit(char))
    return F.trim(F.regexp_replace(out, r"\s+", " "))


def sections(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """(key, section, text): parts between line breaks or sentence ends."""
    return docs.select(key, F.posexplode(F.split(F.col(text), r"(?<=[.!?])\s+|\n+")).alias("section", "text"))


def shape(token: Column) -> Column:
    out = F.regexp_replace(token, r"\p{Lu}", "A")
    out = F.regexp_replace(out, r"\p{Ll}", "a")
    return F.regexp_replace(out, r"[0-9]", "0")


class FeatureRegistry:
    """Named token features; each takes the token array, the token and its index. Any of them can be switched off."""

    def __init__(self):
        at = lambda ts, i: F.when(i >= 0, F.lower(F.get(ts, i)["token"]))
        self._all = {
            "word": lambda ts, t, i: F.lower(t),
            "prev_word": lambda ts, t, i: F.coalesce(at(ts, i - 1), F.lit("<s>")),
            "next_word": lambda ts, t, i: F.coalesce(at(ts, i + 1), F.lit("</s>")),
            "caps": lambda ts, t, i: F.when(t.rlike(r"^\p{Lu}+$") & (F.length(t) > 1), "all").when(t.rlike(r"^\p{Lu}"), "initial").when(t.rlike(r"\p{Lu}"), "mixed").otherwise("none"),
            "special": lambda ts, t, i: t.rlike(r"[^\p{L}\p{N}]").cast("string"),
            "is_number": lambda ts, t, i: t.rlike(r"^[0-9]+$").cast("string"),
            "shape": lambda ts, t, i: shape(t),
            "prefix2": lambda ts, t, i: F.substring(F.lower(t), 1, 2),
            "suffix2": lambda ts, t, i: F.right(F.lower(t), F.lit(2)),
            "length": lambda ts, t, i: F.least(F.length(t), F.lit(9)).cast("string"),
            "prev2": lambda ts, t, i: F.coalesce(at(ts, i - 2), F.lit("<s>")),
            "next2": lambda ts, t, i: F.coalesce(at(ts, i + 2), F.lit("</s>")),
            "pair": lambda ts, t, i: F.concat(F.coalesce(at(ts, i - 1), F.lit("<s>")), F.lit("_"), F.lower(t)),
        }
        self._on = dict.fromkeys(self._all, True)
        self.linked = False

    def enable(self, name: str) -> FeatureRegistry:
        self._on[name] = True
        return self

    def disable(self, name: str) -> FeatureRegistry:
        if name not in self._all:
            raise KeyError(name)
        self._on[name] = False
        return self

    def spec(self) -> list[str]:
        return [n for n, on in self._on.items() if on]

    def columns(self) -> list[str]:
        """What strings() and hashed() give of each token, in order."""
        return [*(["linked"] if self.linked else []), *self.spec()]

    def with_linked(self) -> FeatureRegistry:
        """Also say of each token which attribute of the text's entity it is part of, as far as linking knows it: texts
        then have a column `known`, an array of (label, value); null knows nothing."""
        self.linked = True
        return self

    def strings(self, ts: Column, known: Column | None = None) -> Column:
        """array<array<string>>: `name=value` of the enabled features of each token."""
        if known is None:
            return F.transform(ts, lambda t, i: F.array(*(F.concat(F.lit(f"{n}="), self._all[n](ts, t["token"], i)) for n in self.spec())))
        words = lambda v: F.regexp_extract_all(F.lower(F.coalesce(v, F.lit(""))), F.lit(TOKEN), F.lit(0))
        named = F.flatten(F.transform(F.coalesce(known, F.array().cast("array<struct<label:string,value:string>>")), lambda k: F.transform(words(k["value"]), lambda w: F.struct(k["label"].alias("label"), w.alias("word")))))
        of = lambda ns, t: F.coalesce(F.array_min(F.transform(F.filter(ns, lambda x: x["word"] == F.lower(t)), lambda x: x["label"])), F.lit("none"))
        return let(named, lambda ns: F.transform(ts, lambda t, i: F.array(F.concat(F.lit("linked="), of(ns, t["token"])), *(F.concat(F.lit(f"{n}="), self._all[n](ts, t["token"], i)) for n in self.spec()))))

    def hashed(self, ts: Column, bits: int, known: Column | None = None) -> Column:
        return F.transform(self.strings(ts, known), lambda fs: F.transform(fs, lambda f: F.pmod(F.xxhash64(f), F.lit(1 << bits)).cast("int")))


def union(registries: Iterable[FeatureRegistry]) -> FeatureRegistry:
    """A registry with every feature that any of them has switched on."""
    out, given = FeatureRegistry(), list(registries)
    on = {n for r in given for n in r.spec()}
    for n in out.spec():
        if n not in on:
            out.disable(n)
    return out.with_linked() if any(r.linked for r in given) else out


def explain_features(docs: DataFrame, key: str, registry: FeatureRegistry) -> DataFrame:
    """What is generated for each token of each report."""
    listed = docs.select(key, tokens(F.col("text")).alias("t")).withColumn("f", registry.strings(F.col("t")))
    return listed.select(key, F.posexplode(F.arrays_zip("t", "f")).alias("pos", "x")).select(key, "pos", "x.t.token", F.col("x.f").alias("features"))
