"""Utility, privacy and accuracy measures of released tables and of extracted spans."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deid_engine.operators.principles import scaled


def discernibility(released: DataFrame, group: list[str], suppressed: int, total: int) -> DataFrame:
    """groups, rows, discernibility (sum of squared sizes, suppressed rows times all), average class size over k=1."""
    sizes = released.groupBy(*group).agg(F.count("*").alias("n"))
    return sizes.agg(F.count("*").alias("groups"), F.coalesce(F.sum("n"), F.lit(0)).alias("rows"), (F.coalesce(F.sum(F.col("n") * F.col("n")), F.lit(0)) + suppressed * total).alias("discernibility"))


def average_class(released: DataFrame, group: list[str], k: int) -> DataFrame:
    sizes = released.groupBy(*group).agg(F.count("*").alias("n"))
    return sizes.agg(scaled(F.sum("n") / F.count("*") / k).alias("average_class"))


def certainty_penalty(bounds: DataFrame, qi: list[str], domain: dict[str, tuple[float, float]]) -> DataFrame:
    """Mean over rows and attributes of interval width by domain width. bounds: <attr>_lo, <attr>_hi, n a group."""
    each = sum(((F.col(f"{c}_hi") - F.col(f"{c}_lo")) / F.lit(float(domain[c][1] - domain[c][0]) or 1.0) for c in qi), F.lit(0.0))
    return bounds.agg(scaled(F.sum(each * F.col("n")) / (F.sum("n") * len(qi))).alias("certainty_penalty"))


def precision_loss(levels: tuple[int, ...], heights: tuple[int, ...]) -> float:
    """1 minus the mean share of the hierarchies climbed."""
    return 1 - sum(a / h for a, h in zip(levels, heights, strict=True)) / len(levels)


def precision_kept(df: DataFrame, qi: list[str], levels: tuple[int, ...], heights: tuple[int, ...]) -> DataFrame:
    """1 minus the mean, over all values of the rows that are not null, of the share of their hierarchy climbed."""
    there = [F.when(F.col(c).isNull(), 0).otherwise(1) for c in qi]
    lost = sum((t * F.lit(a / h) for t, a, h in zip(there, levels, heights, strict=True)), F.lit(0.0))
    return df.agg(scaled(1 - F.sum(lost) / F.sum(sum(there, F.lit(0)))).alias("precision_kept"))


def prosecutor_risk(released: DataFrame, group: list[str]) -> DataFrame:
    """Highest and mean re-identification risk (millionths) and the number of unique rows."""
    sizes = released.groupBy(*group).agg(F.count("*").alias("n"))
    return sizes.agg(scaled(1 / F.min("n")).alias("highest"), scaled(F.count("*") / F.sum("n")).alias("mean"), F.count_if(F.col("n") == 1).alias("unique_rows"))


def query_error(bounds: DataFrame, persons: DataFrame, step: int = 10) -> DataFrame:
    """Per age band [b, b + step): the true count, and the count estimated from released boxes spread evenly."""
    bands = persons.select((F.floor(F.col("age") / step) * step).cast("int").alias("band")).groupBy("band").agg(F.count("*").alias("truth"))
    box = bounds.select("age_lo", "age_hi", "n", F.explode(F.sequence((F.floor(F.col("age_lo") / step) * step).cast("int"), (F.floor(F.col("age_hi") / step) * step).cast("int"), F.lit(step))).alias("band"))
    inside = F.least("age_hi", F.col("band") + step - 1) - F.greatest("age_lo", "band") + 1
    est = box.groupBy("band").agg(F.sum(F.col("n") * inside / (F.col("age_hi") - F.col("age_lo") + 1)).alias("est"))
    return bands.join(est, "band", "left").select("band", "truth", scaled(F.abs(F.coalesce("est", F.lit(0.0)) - F.col("truth")) / F.greatest("truth", F.lit(1))).alias("error"))


def span_scores(pred: DataFrame, gold: DataFrame, doc: str = "report_id") -> DataFrame:
    """Exact span scores by label, and over all labels (label `ALL`): counts and millionths."""
    one = pred.withColumn("_by", F.lit(""))
    return span_scores_each(one, gold, "_by", [""], doc).drop("_by")


def span_scores_each(pred: DataFrame, gold: DataFrame, by: str, names: list[str], doc: str = "report_id") -> DataFrame:
    """The same for each of several predictions, told apart by the values `names` of the column `by`.

    A span is one row of counts: in which predictions it is, and whether it is a known one.
    """
    key = [doc, "start", "stop", "label"]
    rows = pred.select(*key, F.col(by).alias("_by"), F.lit(0).alias("g")).unionByName(gold.select(*key, F.lit(None).cast("string").alias("_by"), F.lit(1).alias("g")))
    spans = rows.groupBy(*key).agg(F.max("g").alias("g"), *(F.max(F.when(F.col("_by") == n, 1).otherwise(0)).alias(f"p{i}") for i, n in enumerate(names)))
    flags = F.array(*(F.struct(F.lit(n).alias(by), F.col(f"p{i}").alias("p")) for i, n in enumerate(names)))
    each = spans.select("label", "g", F.explode(flags).alias("s")).select("label", "g", F.col(f"s.{by}").alias(by), "s.p").where("p + g > 0")
    count = lambda c: F.sum(c).alias
    labels = each.groupBy(by, "label").agg(count(F.col("p") * F.col("g"))("tp"), count(F.col("p") * (1 - F.col("g")))("fp"), count((1 - F.col("p")) * F.col("g"))("fn"))
    agg = labels.withColumn("label", F.explode(F.array("label", F.lit("ALL")))).groupBy(by, "label").agg(*(F.sum(c).alias(c) for c in ("tp", "fp", "fn")))
    safe = lambda a, b: F.when(b > 0, a / b).otherwise(F.lit(0.0))
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    return agg.select(by, "label", "tp", "fp", "fn", scaled(safe(tp, tp + fp)).alias("precision"), scaled(safe(tp, tp + fn)).alias("recall"), scaled(safe(2 * tp, 2 * tp + fp + fn)).alias("f1"))


def overlap_scores(pred: DataFrame, gold: DataFrame, doc: str = "report_id") -> DataFrame:
    """Relaxed recall by label: gold spans touched by a predicted span of their label."""
    p = pred.select(F.col(doc).alias("d"), F.col("start").alias("ps"), F.col("stop").alias("pe"), F.col("label").alias("pl"))
    g = gold.select(doc, "start", "stop", "label")
    hit = g.join(p, (F.col("d") == F.col(doc)) & (F.col("pl") == F.col("label")) & (F.col("ps") < F.col("stop")) & (F.col("start") < F.col("pe")), "left_semi").groupBy("label").agg(F.count("*").alias("touched"))
    return g.groupBy("label").agg(F.count("*").alias("gold")).join(hit, "label", "left").select("label", "gold", F.coalesce("touched", F.lit(0)).alias("touched"))


def correction_cost(pred: DataFrame, gold: DataFrame, doc: str = "report_id") -> DataFrame:
    """Spans that an annotator must add, remove or relabel (a wrong label on the right range counts once)."""
    p = pred.select(doc, "start", "stop", F.col("label").alias("pl")).distinct()
    g = gold.select(doc, "start", "stop", F.col("label").alias("gl")).distinct()
    j = p.join(g, [doc, "start", "stop"], "full_outer")
    return j.agg(F.count_if(F.col("pl").isNull()).alias("added"), F.count_if(F.col("gl").isNull()).alias("removed"), F.count_if(F.col("pl") != F.col("gl")).alias("relabelled"))


def leak_rate(texts: DataFrame, gold: DataFrame, labels: list[str], doc: str = "report_id") -> DataFrame:
    """By label: gold values, and those that can still be read in the rewritten text of their report."""
    j = gold.where(F.col("label").isin(labels)).join(texts.select(doc, "text"), doc)
    return j.groupBy("label").agg(F.count("*").alias("values"), F.count_if(F.col("text").contains(F.col("value"))).alias("readable"))
