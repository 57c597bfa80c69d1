"""Rule-based recognisers (grammar baseline), span overlap resolution, in-line markup, and text rewriting."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deid_engine.functions.text import let, sums_before


@dataclass(frozen=True)
class Rule:
    """label, pattern (no look-around, so that any engine can run it), and which capture is the value (0: all).

    Where a capture is the value, the pattern is `(before)(value)` with the value as last group.
    """

    label: str
    pattern: str
    before: bool = False
    priority: int = 0
    valid: str = "true"


DOCUMENT_PACK = (
    Rule("Email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[a-z]+"),
    Rule("IPv4", r"[0-9]{1,3}(?:\.[0-9]{1,3}){3}"),
    Rule("Phone", r"\+1 \([0-9]{3}\) 555-[0-9]{4}"),
    Rule("Card", r"\b[0-9]{16}\b"),
    Rule("Secret", r'token = "[0-9a-f]{40}"'),
)
REPORT_PACK = (
    Rule("Name", r"(Patient |Referral of | / name |Discharge letter\. )([A-Z][a-z]+ [A-Z][a-z]+|[A-Z]+, [A-Z]+)", before=True, priority=3),
    Rule("Address", r"( of )([0-9]{1,3} [A-Z][a-z]+ [A-Z][a-z]+)", before=True, priority=3),
    Rule("RecordNo", r"MR-[0-9]{2}-[0-9]{6}", priority=5),
    Rule("AccountNo", r"AC[0-9]{7}", priority=5),
    Rule("BirthDate", r"(born |date of birth )([0-9]{4}-[0-9]{2}-[0-9]{2})", before=True, priority=4),
    Rule("Zipcode", r"(zip )([0-9]{5}(?:-[0-9]{4})?)", before=True, priority=3),
    Rule("Age", r"(NOTE\. |a (?:fe)?male of |at age | / age )(-?[0-9]{1,3})", before=True, priority=2),
    Rule("Gender", r"(year old | a | / sex )(female|male|F|M)", before=True, priority=2),
    Rule("Diagnosis", r"(known |Finding: |suggests |treated for )([A-Z]+)", before=True, priority=1),
)


def find(docs: DataFrame, key: str, rules: tuple[Rule, ...], text: str = "text") -> DataFrame:
    """(key, start, stop, label, value, priority) of every match of every rule; offsets in code points.

    A scan per rule: its filter drops most texts before offsets are computed, once for the union of all rules (one
    expression that holds all rules was slower). A null text has no matches; repeated rows repeat theirs.
    """
    listed = None
    for r in rules:
        t = F.coalesce(F.col(text), F.lit(""))
        gaps, found = F.split(t, r.pattern, -1), F.regexp_extract_all(t, F.lit(r.pattern), F.lit(0))
        values = F.regexp_extract_all(t, F.lit(r.pattern), F.lit(2)) if r.before else found
        got = docs.where(t.rlike(r.pattern)).select(key, F.lit(r.label).alias("label"), F.lit(r.priority).alias("priority"), gaps.alias("g"), found.alias("m"), values.alias("v"))
        listed = got if listed is None else listed.unionByName(got)
    before = sums_before(F.zip_with(F.slice("g", 1, F.size("m")), F.col("m"), lambda a, b: F.length(a) + F.length(b)))
    one = lambda m, i: F.struct((F.get("b", i) + F.length(F.get("g", i)) + F.length(m)).alias("stop"), F.get("v", i).alias("value"))
    each = listed.withColumn("b", before).select(key, "label", "priority", F.explode(F.transform("m", one)).alias("s"))
    return each.select(key, (F.col("s.stop") - F.length("s.value")).alias("start"), "s.stop", "label", "s.value", "priority")


def resolve_overlaps(spans: DataFrame, key: str) -> DataFrame:
    """Keep spans that no better one (priority, then length, then earlier start, then label) overlaps, greedily per text."""
    one = F.struct((-F.col("priority")).alias("p"), (F.col("start") - F.col("stop")).alias("n"), "start", "stop", "label", "value")
    step = lambda acc, s: F.when(F.exists(acc, lambda a: (a["start"] < s["stop"]) & (s["start"] < a["stop"])), acc).otherwise(F.concat(acc, F.array(s)))
    typed = "array<struct<p:int,n:int,start:int,stop:int,label:string,value:string>>"
    kept = spans.groupBy(key).agg(F.array_sort(F.collect_set(one)).cast(typed).alias("s")).select(key, F.explode(F.aggregate("s", F.array().cast(typed), step)).alias("s"))
    return kept.select(key, "s.start", "s.stop", "s.label", "s.value")


def fold_spans(text: Column, spans: Column, replacement) -> Column:
    """text with each of the sorted, disjoint spans replaced by replacement(span); the rest is unchanged."""

    def pieces(ss: Column) -> Column:
        part = lambda s, i: F.concat(F.substring(text, F.coalesce(F.get(ss, i - 1)["stop"], F.lit(0)) + 1, s["start"] - F.coalesce(F.get(ss, i - 1)["stop"], F.lit(0))), replacement(s))
        first = lambda s, i: F.when(i == 0, F.concat(F.substring(text, F.lit(1), s["start"]), replacement(s))).otherwise(part(s, F.greatest(i, F.lit(1))))
        return F.concat(F.array_join(F.transform(ss, first), ""), F.substring(text, F.coalesce(F.element_at(ss, -1)["stop"], F.lit(0)) + 1, F.length(text)))

    return let(spans, lambda ss: F.when(F.size(ss) > 0, pieces(ss)).otherwise(text))


def rewrite(docs: DataFrame, spans: DataFrame, key: str, actions: dict[str, str], values: str | None = None) -> DataFrame:
    """docs with text rewritten: per label remove, mask, tag, generalise (column `values` of spans, else tag) or keep.

    One shuffle of spans to their documents; text outside spans is byte-identical. A null text stays null, a document
    without spans stays as it is, and other columns are kept, whatever their names.
    """
    known = spans.where(F.col("label").isin([x for x, a in actions.items() if a != "keep"]))
    general = F.col(values) if values else F.lit(None).cast("string")
    what = F.lit("")
    for label, action in actions.items():
        new = {"remove": F.lit(""), "mask": F.mask("value", F.lit("*"), F.lit("*"), F.lit("*")), "tag": F.lit(f"[{label}]"), "generalise": F.coalesce(general, F.lit(f"[{label}]")), "keep": F.col("value")}[action]
        what = F.when(F.col("label") == label, new).otherwise(what)
    listed = known.select(F.col(key).alias("of"), F.struct("start", "stop", what.alias("new")).alias("s")).groupBy("of").agg(F.array_sort(F.collect_set("s")).alias("spans"))
    rows = docs.select(F.col(key).alias("key"), F.col("text").alias("text"), F.struct(F.lit(0).alias("_"), *(F.col(c).alias(c) for c in docs.columns if c not in (key, "text"))).alias("row"))
    joined = rows.join(listed, F.col("key") == F.col("of"), "left")
    new = F.when(F.col("spans").isNull(), F.col("text")).otherwise(fold_spans(F.col("text"), F.col("spans"), lambda s: s["new"]))
    return joined.select(*(new.alias(c) if c == "text" else F.col("key").alias(c) if c == key else F.col("row")[c].alias(c) for c in docs.columns))


def render_markup(docs: DataFrame, spans: DataFrame, key: str) -> DataFrame:
    """Text with <Label>value</Label> around each span; the characters & and < of the text are written as entities."""
    safe = lambda c: F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;"))
    listed = spans.groupBy(key).agg(F.array_sort(F.collect_set(F.struct("start", "stop", "label"))).alias("s"))
    none = F.array().cast("array<struct<start:int,stop:int,label:string>>")
    text = F.col("text")

    def whole(ss: Column) -> Column:
        last = lambda i: F.when(i == 0, F.lit(0)).otherwise(F.get(ss, F.greatest(i - 1, F.lit(0)))["stop"])
        parts = F.transform(ss, lambda s, i: F.concat(safe(F.substring(text, last(i) + 1, s["start"] - last(i))), F.lit("<"), s["label"], F.lit(">"), safe(F.substring(text, s["start"] + 1, s["stop"] - s["start"])), F.lit("</"), s["label"], F.lit(">")))
        end = F.coalesce(F.element_at(ss, -1)["stop"], F.lit(0))
        return F.when(F.size(ss) > 0, F.concat(F.array_join(parts, ""), safe(F.substring(text, end + 1, F.length(text))))).otherwise(safe(text))

    return docs.join(listed, key, "left").select(key, let(F.coalesce("s", none), whole).alias("marked"))


def parse_markup(marked: DataFrame, key: str) -> tuple[DataFrame, DataFrame]:
    """(texts, spans) of marked-up documents; the inverse of render_markup. Tags that do not close each other are text."""
    tag = r"<([A-Za-z]+)>([^<]*)</\1>"
    plain = lambda c: F.replace(F.replace(c, F.lit("&lt;"), F.lit("<")), F.lit("&amp;"), F.lit("&"))
    m = F.col("marked")
    texts = marked.select(key, plain(F.regexp_replace(m, tag, "$2")).alias("text"))
    found, labels, values = (F.regexp_extract_all(m, F.lit(tag), F.lit(g)) for g in (0, 1, 2))
    listed = marked.where(m.rlike(tag)).select(key, F.split(m, tag, -1).alias("g"), found.alias("m"), labels.alias("l"), F.transform(values, plain).alias("v"))
    listed = listed.withColumn("b", sums_before(F.zip_with(F.slice("g", 1, F.size("m")), F.col("v"), lambda a, b: F.length(plain(a)) + F.length(b))))
    each = listed.select(key, F.explode(F.transform("m", lambda x, i: F.struct((F.get("b", i) + F.length(plain(F.get("g", i)))).alias("start"), F.get("l", i).alias("label"), F.get("v", i).alias("value")))).alias("s"))
    return texts, each.select(key, "s.start", (F.col("s.start") + F.length("s.value")).alias("stop"), "s.label", "s.value")
