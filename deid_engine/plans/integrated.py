"""From texts and person records to released texts: extract, link, build the identifier view, anonymise, rewrite.

An extractor gives typed spans (rules, or a trained tagger). The spans of one text belong to one entity: the person
whose identifiers they carry, or else a new entity of its own. Structured values complete and overrule extracted ones.
The identifier view has one row per entity; statistical de-identification releases its quasi-identifiers under a
principle by median splits or at a full-domain node, and the released values go back into the texts.

Defined results: a text without spans is its own entity with nothing known; where identifiers of one text point to
different persons, the first of `keys` that matches decides, then the smallest person; null attributes are values of
their own in the view; an entity that the release leaves out (or one without a released value) gets the tag of the label.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deid_engine import policy
from deid_engine.operators import incognito, linking, mondrian, rules
from deid_engine.operators.hierarchy import Hierarchy
from deid_engine.session import stored

KEYS = (("RecordNo", "record_no"), ("AccountNo", "account_no"))
QUASI = ("Age", "Gender", "Zipcode")


def link_entities(found: DataFrame, persons: DataFrame, key: str, keys: tuple[tuple[str, str], ...] = KEYS) -> DataFrame:
    """(key, entity, person_id): the person that an entity's identifiers name, by the first key that matches one.

    found has one row per text. An entity is `p:` and the person, or `t:` and the text where no person is known.
    """
    out, names = found, []
    for n, (label, column) in enumerate(keys):
        of = persons.where(F.col(column).isNotNull()).groupBy(F.col(column).alias(f"value{n}")).agg(F.min("person_id").alias(f"person{n}"))
        out = out.join(of, F.col(label) == F.col(f"value{n}"), "left").drop(f"value{n}")
        names.append(f"person{n}")
    person = F.coalesce(*names)
    return out.select(key, F.coalesce(F.concat(F.lit("p:"), person.cast("string")), F.concat(F.lit("t:"), F.col(key).cast("string"))).alias("entity"), person.alias("person_id"))


def identifier_view(found: DataFrame, linked: DataFrame, persons: DataFrame, key: str) -> DataFrame:
    """entity, age, gender, zipcode, diagnosis: structured values where the entity is a person, else the extracted ones
    (the most frequent of an entity's values, then the smallest)."""
    labels = (*QUASI, "Diagnosis")
    values = found.join(linked.where("person_id IS NULL").select(F.col(key).alias("of"), "entity"), F.col(key) == F.col("of"))
    long = values.select("entity", *(linking.normalize(x, F.col(x)).alias(x) for x in labels)).unpivot("entity", list(labels), "attribute", "value")
    picked = linking.identifier_view(linking.resolve(long.where("value IS NOT NULL"), "entity"), "entity", labels)
    alone = linked.where("person_id IS NULL").select("entity").distinct().join(picked, "entity", "left")
    known = linked.where("person_id IS NOT NULL").select("entity", "person_id").distinct().join(persons.select("person_id", "age", "gender", "zipcode", "diagnosis"), "person_id")
    return known.select("entity", "age", "gender", "zipcode", "diagnosis").unionByName(alone.select("entity", F.col("Age").try_cast("int").alias("age"), F.col("Gender").alias("gender"), F.col("Zipcode").alias("zipcode"), F.col("Diagnosis").alias("diagnosis")))


def anonymise(view: DataFrame, principle: mondrian.Principle, algorithm: str = "median", hierarchies: tuple[Hierarchy, ...] = (), sensitive: str = "diagnosis") -> DataFrame:
    """(entity, Age, Gender, Zipcode): released values of the identifier view as text.

    median: intervals of observed values by median splits; full_domain: the best node of the lattice over hierarchies.
    """
    if algorithm == "median":
        coded = view.select("entity", "age", F.when(F.col("gender") == "Male", 1).when(F.col("gender") == "Female", 0).alias("gender"), F.col("zipcode").try_cast("int").alias("zipcode"), sensitive)
        qi = ["age", "gender", "zipcode"]
        needs = principle.distinct_l > 1 or principle.entropy_l > 1 or principle.recursive or principle.t is not None
        out = mondrian.publish(coded, qi, mondrian.recode(coded, qi, principle, sensitive if needs else None))
        text = lambda c: F.concat(F.col(f"{c}_lo").cast("int").cast("string"), F.lit("-"), F.col(f"{c}_hi").cast("int").cast("string"))
        gender = F.when(F.col("gender_lo") != F.col("gender_hi"), "*").when(F.col("gender_lo") == 1, "Male").when(F.col("gender_lo") == 0, "Female")
        return out.select("entity", text("age").alias("Age"), gender.alias("Gender"), text("zipcode").alias("Zipcode"))
    if algorithm == "full_domain":
        if principle.t is not None:
            raise ValueError("closeness is checked in median splits only")
        need = incognito.Requirement(principle.k, principle.distinct_l, principle.entropy_l, recursive=principle.recursive)
        out = incognito.apply_best(view, hierarchies, need, sensitive)
        out = view.limit(0) if out is None else out
        return out.select("entity", F.col("age").cast("string").alias("Age"), F.col("gender").alias("Gender"), F.col("zipcode").alias("Zipcode"))
    raise ValueError(f"unknown algorithm {algorithm}")


@dataclass
class Released:
    """Rewritten texts, the spans they were rewritten by (with entity), the identifier view, and the released values."""

    texts: DataFrame
    spans: DataFrame
    view: DataFrame
    values: DataFrame | None


def deidentify(docs: DataFrame, key: str, persons: DataFrame, extract: Callable[[DataFrame], DataFrame], option: str, principle: mondrian.Principle | None = None, algorithm: str = "median", hierarchies: tuple[Hierarchy, ...] = (), link: bool = True, actions: policy.AttributePolicy = policy.LABEL_POLICY) -> Released:
    """docs(key, text, ...) under the option full, partial or statistical, from what the extractor finds in them.

    link=False is the baseline that takes every text for an entity of its own.
    """
    spans = stored(extract(docs).select(key, "start", "stop", "label", "value"))
    labels = tuple(actions.roles)
    found = stored(docs.select(key).distinct().join(linking.link_by_report(spans, labels, key), key, "left"))
    linked = stored(link_entities(found, persons if link else persons.limit(0), key))
    view = identifier_view(found, linked, persons, key)
    of, values = linked.select(key, "entity"), None
    if option == "statistical":
        view = stored(view)
        values = stored(anonymise(view, principle or mondrian.Principle(2, 2), algorithm, hierarchies))
        of = of.join(values, "entity", "left")  # a row a text: there are several times as many spans
    marked = spans.join(of, key).select(key, *(c for c in spans.columns if c != key), *(c for c in of.columns if c != key))
    if option == "statistical":
        general: Column = F.lit(None).cast("string")
        for label in QUASI:
            general = F.when(F.col("label") == label, F.col(label)).otherwise(general)
        marked = marked.withColumn("general", general).drop(*QUASI)
    texts = rules.rewrite(docs, marked, key, actions.actions(option), "general" if option == "statistical" else None)
    return Released(texts, marked, view, values)
