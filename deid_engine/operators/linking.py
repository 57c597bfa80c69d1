"""Linking extracted attributes to persons: report heuristic, joins, probabilistic linkage, conflict resolution.

Defined results: null values agree with nothing and link nothing; ties go to the smallest value or id; empty inputs give
empty results; repeated rows count once as values and once each as evidence; other columns are ignored or kept as said.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deid_engine.operators.components import connected_components
from deid_engine.session import stored


def link_by_report(spans: DataFrame, labels: tuple[str, ...], key: str = "report_id") -> DataFrame:
    """One entity per report: the first value (by offset) of each label, with the labels given explicitly."""
    first = spans.groupBy(key).pivot("label", list(labels)).agg(F.min_by("value", "start"))
    return first


def normalize(attr: str, c: Column) -> Column:
    """Spelling variants of one value to one form."""
    if attr == "Name":
        tidy = F.lower(F.trim(c))
        return F.when(tidy.contains(", "), F.concat_ws(" ", F.split_part(tidy, F.lit(", "), F.lit(2)), F.split_part(tidy, F.lit(", "), F.lit(1)))).otherwise(tidy)
    if attr == "Gender":
        return F.when(F.lower(c).isin("f", "female"), "Female").when(F.lower(c).isin("m", "male"), "Male")
    if attr == "Zipcode":
        return F.substring(c, 1, 5)
    if attr == "BirthDate":
        return F.coalesce(F.try_to_date(c, "yyyy-MM-dd"), F.try_to_date(c, "MM/dd/yyyy")).cast("string")
    return F.trim(c)


def attach(entities: DataFrame, persons: DataFrame, entity_key: str, person_key: str) -> DataFrame:
    """Entities with the person whose identifier they carry."""
    return entities.join(persons, entities[entity_key] == persons[person_key], "inner")


def upsert(view: DataFrame, extracted: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """Known entities completed by extracted values; unknown ones are added."""
    e = extracted.select(F.col(key), *(F.col(c).alias(f"_{c}") for c in columns))
    return view.join(e, key, "full_outer").select(key, *(F.coalesce(F.col(c), F.col(f"_{c}")).alias(c) for c in columns))


@dataclass(frozen=True)
class Comparator:
    """Agreement level of two values: 2 agree, 1 nearly, 0 not, null where either is missing."""

    name: str
    left: str
    right: str
    near: int = 0

    def level(self) -> Column:
        a, b = F.col(self.left), F.col(self.right)
        close = F.levenshtein(a, b) <= self.near if self.near else F.lit(False)
        return F.when(a.isNull() | b.isNull(), F.lit(None).cast("int")).when(a == b, 2).when(close, 1).otherwise(0).alias(self.name)


def candidate_pairs(a: DataFrame, b: DataFrame, a_id: str, b_id: str, blocks: list[tuple[Column, Column]], comparators: list[Comparator]) -> DataFrame:
    """Pairs of rows that share a block key, with their agreement levels; a pair in several blocks comes once.

    Rows are compared where their block joins them, and a block leaves out the pairs that an earlier one has, so that
    no pair is ever shuffled.
    """
    left, right = sorted({c.left for c in comparators}), sorted({c.right for c in comparators})
    a_keys, b_keys = [f"_a{i}" for i in range(len(blocks))], [f"_b{i}" for i in range(len(blocks))]
    a = a.select(a_id, *left, *(k[0].alias(n) for k, n in zip(blocks, a_keys, strict=True)))
    b = b.select(b_id, *right, *(k[1].alias(n) for k, n in zip(blocks, b_keys, strict=True)))
    out = None
    for i in range(len(blocks)):
        got = a.join(b, F.col(a_keys[i]) == F.col(b_keys[i]))
        for j in range(i):
            got = got.where(~F.coalesce(F.col(a_keys[j]) == F.col(b_keys[j]), F.lit(False)))
        got = got.select(a_id, b_id, *(c.level() for c in comparators))
        out = got if out is None else out.unionByName(got)
    return out


def pattern_counts(pairs: DataFrame, names: list[str]) -> DataFrame:
    return pairs.groupBy(*names).agg(F.count("*").alias("pairs"))


@dataclass
class LinkageModel:
    names: list[str]
    m: np.ndarray  # comparators x 3 levels: probabilities given a match
    u: np.ndarray  # given a non-match
    prior: float

    def weight(self) -> Column:
        total = F.lit(0.0)
        for j, n in enumerate(self.names):
            w = F.lit(0.0)
            for g in range(3):
                w = F.when(F.col(n) == g, F.lit(float(np.log2(self.m[j, g] / self.u[j, g])))).otherwise(w)
            total = total + w
        return total

    def decide(self, pairs: DataFrame, upper: float, lower: float) -> DataFrame:
        w = pairs.withColumn("weight", self.weight())
        return w.withColumn("decision", F.when(F.col("weight") >= upper, "match").when(F.col("weight") <= lower, "non-match").otherwise("review"))


def fit_em(counts: DataFrame, names: list[str], rounds: int = 40, smooth: float = 0.5) -> LinkageModel:
    """Expectation-maximisation over agreement patterns; at most 4^comparators rows reach the driver."""
    rows = counts.collect()
    pat = np.array([[-1 if r[n] is None else r[n] for n in names] for r in rows])
    c = np.array([r["pairs"] for r in rows], dtype=float)
    m, u, p = np.tile([0.1, 0.2, 0.7], (len(names), 1)), np.tile([0.7, 0.2, 0.1], (len(names), 1)), 0.1
    for _ in range(rounds):
        lm, lu = np.full(len(c), np.log(p)), np.full(len(c), np.log(1 - p))
        for j in range(len(names)):
            there = pat[:, j] >= 0
            lm[there] += np.log(m[j, pat[there, j]])
            lu[there] += np.log(u[j, pat[there, j]])
        r = 1 / (1 + np.exp(np.clip(lu - lm, -700, 700)))
        p = float(np.clip((r * c).sum() / c.sum(), 1e-6, 1 - 1e-6))
        for j in range(len(names)):
            for g in range(3):
                at = pat[:, j] == g
                m[j, g], u[j, g] = (r * c)[at].sum() + smooth, ((1 - r) * c)[at].sum() + smooth
            m[j] /= m[j].sum()
            u[j] /= u[j].sum()
    return LinkageModel(names, m, u, p)


def best_match(decided: DataFrame, a_id: str, b_id: str) -> DataFrame:
    """One partner for each left row: highest weight, then smallest id. The best of each task is found before any shuffle."""
    rest = [c for c in decided.columns if c not in (a_id, b_id, "weight")]
    best = F.min(F.struct((-F.col("weight")).alias("w"), F.col(b_id), F.col("weight"), *rest)).alias("row")
    ranked = decided.where(F.col("decision") == "match").groupBy(a_id).agg(best)
    return ranked.select(*(F.col(a_id) if c == a_id else F.col(f"row.{c}") for c in decided.columns))


def shared_identifier_components(spans: DataFrame, key: str) -> DataFrame:
    """(key, component): documents joined over identical identifier values; star edges, so no pairs per value."""
    values = spans.select(key, "label", "value").distinct()
    hub = values.groupBy("label", "value").agg(F.min(key).alias("a"))
    edges = values.join(hub, ["label", "value"]).select("a", F.col(key).alias("b"))
    comp = connected_components(edges)
    nodes = values.select(F.col(key).alias("node")).distinct()
    return nodes.join(comp, "node", "left").select(F.col("node").alias(key), F.coalesce("label", "node").alias("component"))


def resolve(values: DataFrame, entity: str, policy: str = "most_frequent") -> DataFrame:
    """(entity, attribute, value): one value each. values has entity, attribute, value, and for some policies
    seen (most_recent), confidence (highest_confidence) or structured (structured_wins)."""
    if policy == "keep_all":
        return values.groupBy(entity, "attribute").agg(F.array_sort(F.collect_set("value")).alias("value"))
    counted = values.groupBy(entity, "attribute", "value").agg(F.count("*").alias("n"), *( [F.max("seen").alias("seen")] if policy == "most_recent" else []), *( [F.max("confidence").alias("confidence")] if policy == "highest_confidence" else []), *( [F.max(F.col("structured").cast("int")).alias("structured")] if policy == "structured_wins" else []))
    rank = {"most_frequent": [F.col("n").desc()], "most_recent": [F.col("seen").desc()] if policy == "most_recent" else [], "highest_confidence": [F.col("confidence").desc()] if policy == "highest_confidence" else [], "longest": [F.length("value").desc()], "structured_wins": [F.col("structured").desc(), F.col("n").desc()] if policy == "structured_wins" else []}[policy]
    w = Window.partitionBy(entity, "attribute").orderBy(*rank, F.col("value"))
    return counted.withColumn("_r", F.row_number().over(w)).where("_r = 1").select(entity, "attribute", "value")


def identifier_view(resolved: DataFrame, entity: str, attributes: tuple[str, ...]) -> DataFrame:
    """One row per entity; attributes are listed, so no pass is needed to find them."""
    return resolved.groupBy(entity).pivot("attribute", list(attributes)).agg(F.first("value"))


def known_values(linked: DataFrame, value_of_entity: DataFrame, key: str) -> DataFrame:
    """(key, known): what is known of the entity that a text is linked to, as an array of (label, value).

    linked: (key, entity_id); value_of_entity: (entity_id, label, value).
    """
    return linked.join(value_of_entity, "entity_id").groupBy(key).agg(F.array_sort(F.collect_set(F.struct("label", "value"))).alias("known"))


def lookup(texts: DataFrame, key: str) -> DataFrame:
    """(key, label, value) of the known values of a text's entity that stand in it as whole words."""
    each = texts.where(F.col("known").isNotNull()).select(key, "text", F.explode("known").alias("k")).where("k.value <> ''")
    whole = F.concat(F.lit(r"(^|[^\p{L}\p{N}])\Q"), F.col("k.value"), F.lit(r"\E($|[^\p{L}\p{N}])"))
    return each.where(F.col("text").contains(F.col("k.value")) & F.regexp_like("text", whole)).select(key, "k.label", "k.value")


@dataclass
class Feedback:
    """Spans (key, label, value, and more as the extractor gives), their number by round, and whether they settled."""

    spans: DataFrame
    counts: list[int]
    settled: bool


def feedback_loop(texts: DataFrame, key: str, extract, value_of_entity: DataFrame, by: tuple[str, ...] = ("RecordNo", "AccountNo"), most_rounds: int | None = None) -> Feedback:
    """Alternate extraction and linking until a round finds the same spans as the one before.

    extract(texts) takes texts(key, text, known): known are the values of the entity that the text was linked to by the
    round before (null: none), for an extractor to look up or to make features of. It must find the spans of a text from
    that text and its known values alone: after the first round it is run on the texts whose known values have changed,
    and the others keep their spans. A text is linked to the smallest entity that has one of its values of the labels in
    `by`. An extractor that only adds spans settles by itself; for any other most_rounds ends the loop, and the result
    says so.
    """
    plain = texts.select(key, "text")
    named = value_of_entity.where(F.col("label").isin(list(by)))
    spans = stored(extract(plain.withColumn("known", F.lit(None).cast("array<struct<label:string,value:string>>"))))
    before, counts, linked = None, [], None
    while True:
        found = spans.select(key, "label", "value").distinct()
        mark = found.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64(key, "label", "value")).alias("h")).first()
        counts.append(mark["n"])
        if before == mark or len(counts) == most_rounds:
            return Feedback(spans, counts, before == mark)
        before, was = mark, linked
        of = spans.select(key, "label", "value").join(named, ["label", "value"])
        linked = stored(of.groupBy(key).agg(F.min("entity_id").alias("entity_id")))
        # known values are those of the entity, so that they change with it only
        new = linked if was is None else linked.join(was.withColumnRenamed("entity_id", "was"), key, "full_outer").where(~F.col("entity_id").eqNullSafe(F.col("was"))).select(key, "entity_id")
        changed = stored(new)
        known = changed.select(key).join(known_values(changed, value_of_entity, key), key, "left")
        spans = stored(spans.join(changed.select(key), key, "left_anti").unionByName(extract(plain.join(known, key).select(key, "text", "known"))))
