"""Checks of privacy principles: one row per group, or one row in all.

Defined results: null quasi-identifiers group with their like; a null sensitive value is one more value (numeric
closeness leaves it out); an empty table has no groups; repeated rows count each; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deid_engine.operators.mondrian import NO_VALUE, Principle
from deid_engine.session import stored


def scaled(x: Column) -> Column:
    """Millionths as integers, so that results compare exactly across engines."""
    return F.round(x * 1_000_000).cast("long")


def check_k(df: DataFrame, qi: list[str], k: int, entity: str | None = None) -> DataFrame:
    """min_size, groups, violating_groups, violating_rows. entity: count distinct persons instead of rows."""
    size = F.count_distinct(F.col(entity)) if entity else F.count("*")
    groups = df.groupBy(*qi).agg(size.alias("size"), F.count("*").alias("n"))
    return groups.agg(F.coalesce(F.min("size"), F.lit(0)).alias("min_size"), F.count("*").alias("groups"), F.count_if(F.col("size") < k).alias("violating_groups"), F.coalesce(F.sum(F.when(F.col("size") < k, F.col("n"))), F.lit(0)).alias("violating_rows"))


def diversity(df: DataFrame, qi: list[str], sensitive: str, c: int = 2, level: int = 2) -> DataFrame:
    """Per group: size, distinct values, entropy (millionths), and whether the three forms of diversity hold."""
    by_value = df.groupBy(*qi, sensitive).agg(F.count("*").alias("c"))
    order = Window.partitionBy(*qi).orderBy(F.col("c").desc(), F.col(sensitive))
    ranked = by_value.withColumn("r", F.row_number().over(order))
    total = F.sum("c")
    entropy = F.log(total) - F.sum(F.col("c") * F.log("c")) / total
    groups = ranked.groupBy(*qi).agg(
        total.alias("size"), F.count("*").alias("distinct_values"), scaled(entropy).alias("entropy"),
        F.max(F.when(F.col("r") == 1, F.col("c"))).alias("top"), F.coalesce(F.sum(F.when(F.col("r") >= level, F.col("c"))), F.lit(0)).alias("tail"), entropy.alias("h"),
    )
    return groups.select(*qi, "size", "distinct_values", "entropy", (F.col("distinct_values") >= level).alias("distinct_ok"), (F.col("h") >= F.log(F.lit(float(level))) - 1e-9).alias("entropy_ok"), ((F.col("distinct_values") >= level) & (F.col("top") < c * F.col("tail"))).alias("recursive_ok"))


def running(df: DataFrame, order: list[str], **sums: Column) -> DataFrame:
    """df with, for each name, the sum of its expression over the rows up to and with this one, in a total order.

    Ranges of the order are summed in parallel; only one row a range meets the others.
    """
    dealt = stored(df.repartitionByRange(*order).withColumn("range_no", F.spark_partition_id()))
    totals = dealt.groupBy("range_no").agg(*(F.sum(e).alias(f"{n}_all") for n, e in sums.items()))  # a row a range
    before = Window.orderBy("range_no").rowsBetween(Window.unboundedPreceding, -1)
    base = totals.select("range_no", *(F.coalesce(F.sum(f"{n}_all").over(before), F.lit(0)).alias(f"{n}_base") for n in sums))
    own = Window.partitionBy("range_no").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return dealt.join(F.broadcast(base), "range_no").withColumns({n: F.col(f"{n}_base") + F.sum(e).over(own) for n, e in sums.items()}).drop("range_no", *(f"{n}_base" for n in sums))


def closeness_numeric(df: DataFrame, qi: list[str], sensitive: str) -> DataFrame:
    """Per group the ordered earth mover's distance of its values to all (millionths).

    A group's cumulative share is constant from one of its values to the next; the table's grows, so over such a
    stretch their difference changes sign once, and both sides are differences of prefix sums. Rows without a
    sensitive value are left out; a group of nothing else has distance 0.
    """
    there = df.where(F.col(sensitive).isNotNull())
    n = there.count()
    values = there.groupBy(F.col(sensitive).alias("v")).agg(F.count("*").alias("c"))
    m = values.count()
    sizes = df.groupBy(*qi).agg(F.count("*").alias("size"))
    if m <= 1:
        return sizes.withColumn("distance", F.lit(0).cast("long")).drop("size")
    ranked = running(values, ["v"], i=F.lit(1), cum=F.col("c")).select("v", "i", (F.col("cum") / F.lit(n)).alias("q"))
    q = stored(running(ranked, ["i"], sq=F.col("q")))  # sq: the sum of q up to i
    per = Window.partitionBy(*qi).orderBy("v")
    own = there.groupBy(*qi, F.col(sensitive).alias("v")).agg(F.count("*").alias("c")).join(q.select("v", "i", "q", "sq"), "v")
    own = own.withColumn("p", F.sum("c").over(per) / F.sum("c").over(Window.partitionBy(*qi))).withColumn("b", F.lead("i", 1, m).over(per)).withColumn("upto", F.lead(F.col("sq") - F.col("q")).over(per))
    first = F.row_number().over(per) == 1
    last = F.lit(q.where(F.col("i") == m - 1).first()["sq"])
    a_sum = F.col("sq") - F.col("q")
    stretch = F.struct(F.col("p"), F.col("i").alias("a"), F.col("b"), a_sum.alias("a_sum"), F.coalesce(F.col("upto"), last).alias("b_sum"))
    lead = F.struct(F.lit(0.0).alias("p"), F.lit(1).cast("long").alias("a"), F.col("i").alias("b"), F.lit(0.0).alias("a_sum"), a_sum.alias("b_sum"))
    each = own.withColumn("first", first).select(*qi, F.explode(F.when(F.col("first"), F.array(stretch, lead)).otherwise(F.array(stretch))).alias("s")).select(*qi, "s.*").where("b > a")
    # how many of the table's shares are at most p, and their sum: both lists in one order
    one = each.select(F.col("p").alias("x"), F.lit(1).alias("kind"), F.struct(*qi, "p", "a", "b", "a_sum", "b_sum").alias("s"))
    both = q.select(F.col("q").alias("x"), F.lit(0).alias("kind"), F.lit(None).cast(one.schema["s"].dataType).alias("s")).unionByName(one)
    placed = running(both, ["x", "kind"], below=F.when(F.col("kind") == 0, 1).otherwise(0), below_sum=F.when(F.col("kind") == 0, F.col("x")).otherwise(0.0)).where("kind = 1").select("s.*", "below", "below_sum")
    x = F.least(F.greatest(F.col("below") + 1, F.col("a")), F.col("b"))
    at = F.when(F.col("below") + 1 <= F.col("a"), F.col("a_sum")).when(F.col("below") + 1 >= F.col("b"), F.col("b_sum")).otherwise(F.col("below_sum"))
    part = F.col("p") * (x - F.col("a")) - (at - F.col("a_sum")) + (F.col("b_sum") - at) - F.col("p") * (F.col("b") - x)
    found = placed.groupBy(*qi).agg(scaled(F.sum(part) / F.lit(m - 1)).alias("distance"))
    same = F.lit(True)
    for c in qi:
        same = same & sizes[c].eqNullSafe(found[c])
    return sizes.join(found, same, "left").select(*(sizes[c] for c in qi), F.coalesce("distance", F.lit(0).cast("long")).alias("distance"))


def closeness_categorical(df: DataFrame, qi: list[str], sensitive: str) -> DataFrame:
    """Per group half the summed absolute differences of value shares (millionths)."""
    n = df.count()
    q = df.groupBy(F.col(sensitive).alias("v")).agg((F.count("*") / F.lit(n)).alias("q"))
    size = Window.partitionBy(*qi)
    own = df.groupBy(*qi, F.col(sensitive).alias("v")).agg(F.count("*").alias("c")).withColumn("p", F.col("c") / F.sum("c").over(size))
    held = own.join(q, own["v"].eqNullSafe(q["v"])).groupBy(*qi).agg(F.sum("c").alias("size"), F.sum(F.abs(F.col("p") - F.col("q"))).alias("own"), F.sum("q").alias("seen"))
    return held.select(*qi, "size", scaled((F.col("own") + 1 - F.col("seen")) / 2).alias("distance"))


def closeness_hierarchical(df: DataFrame, qi: list[str], sensitive: str, parent: str) -> DataFrame:
    """Per group the distance over a two-level taxonomy (value below parent below root), heights 1 and 2."""
    n = df.count()
    q = df.groupBy(F.col(sensitive).alias("v"), F.col(parent).alias("u")).agg((F.count("*") / F.lit(n)).alias("q"))
    tops = q.groupBy("u").agg(F.sum("q").alias("qu"))
    own = df.groupBy(*qi, F.col(sensitive).alias("v"), F.col(parent).alias("u")).agg(F.count("*").alias("c"))
    own = own.withColumn("size", F.sum("c").over(Window.partitionBy(*qi)))
    x = F.col("c") / F.col("size") - F.col("q")
    same = own["v"].eqNullSafe(q["v"]) & own["u"].eqNullSafe(q["u"])
    held = own.join(q, same).select(*qi, "size", own["u"], x.alias("x"), "q")
    # values that a group has not count with their whole share, known from the totals above them
    inner = held.groupBy(*qi, "size", "u").agg(F.sum(F.greatest("x", F.lit(0.0))).alias("up"), F.sum(F.greatest(-F.col("x"), F.lit(0.0))).alias("down"), F.sum("q").alias("seen"))
    inner = inner.join(tops, inner["u"].eqNullSafe(tops["u"])).withColumn("down", F.col("down") + F.col("qu") - F.col("seen")).withColumn("x", F.col("up") - F.col("down"))
    rest = 1 - F.sum("qu")
    top = inner.groupBy(*qi, "size").agg(F.sum(F.least("up", "down")).alias("low"), F.least(F.sum(F.greatest("x", F.lit(0.0))), F.sum(F.greatest(-F.col("x"), F.lit(0.0))) + rest).alias("high"))
    return top.select(*qi, "size", scaled(F.col("low") / 2 + F.col("high")).alias("distance"))


def diversity_each(df: DataFrame, qi: list[str], sensitive: list[str], level: int = 2) -> DataFrame:
    """Several sensitive attributes: per attribute, groups and those with fewer than level values of it, where the other
    sensitive attributes count as known (they join the quasi-identifiers)."""
    out = None
    for s in sensitive:
        known = [*qi, *(x for x in sensitive if x != s)]
        groups = df.groupBy(*known).agg(F.count_distinct(F.coalesce(F.col(s).cast("string"), F.lit(NO_VALUE))).alias("values"))
        one = groups.agg(F.count("*").alias("groups"), F.count_if(F.col("values") < level).alias("violating_groups")).select(F.lit(s).alias("attribute"), "groups", "violating_groups")
        out = one if out is None else out.unionByName(one)
    return out


def check_principle(df: DataFrame, qi: list[str], sensitive: str, principle: Principle) -> DataFrame:
    """A conjunction of principles: groups, those that break any of its parts, and their rows."""
    sa = F.coalesce(F.col(sensitive).cast("string"), F.lit(NO_VALUE))
    by_value = df.groupBy(*qi, sa.alias("sa")).agg(F.count("*").alias("c"))
    n = df.count()
    shares = by_value.groupBy("sa").agg((F.sum("c") / F.lit(max(n, 1))).alias("q"))
    groups = by_value.join(shares, "sa").groupBy(*qi).agg(principle.check().alias("ok"), F.sum("c").alias("n"))
    return groups.agg(F.count("*").alias("groups"), F.count_if(~F.col("ok")).alias("violating_groups"), F.coalesce(F.sum(F.when(~F.col("ok"), F.col("n"))), F.lit(0)).alias("violating_rows"))


def presence(public: DataFrame, private_ids: DataFrame, key: str, qi: list[str], low: float, high: float) -> DataFrame:
    """Per group of the public table the share that is in the private one (millionths), and whether it is in range."""
    flag = private_ids.select(key).distinct().withColumn("inside", F.lit(1))
    share = F.sum(F.coalesce("inside", F.lit(0))) / F.count("*")
    return public.join(flag, key, "left").groupBy(*qi).agg(F.count("*").alias("size"), scaled(share).alias("share"), ((share >= low) & (share <= high)).alias("ok"))


def signatures(releases: DataFrame, group: list[str], m: int) -> DataFrame:
    """(release_id, person_id, signature, unique_ok): the set of sensitive values of a person's group."""
    groups = releases.groupBy("release_id", *group).agg(F.array_join(F.array_sort(F.collect_set("sensitive")), ",").alias("signature"), (F.count("*") >= m).alias("big"), (F.count("*") == F.count_distinct("sensitive")).alias("unique"))
    return releases.join(groups, ["release_id", *group]).select("release_id", "person_id", "signature", (F.col("big") & F.col("unique")).alias("unique_ok"))


def invariance(releases: DataFrame, group: list[str], m: int) -> DataFrame:
    """Per pair of successive releases: persons in both, and those whose signature changes."""
    s = signatures(releases, group, m)
    after = s.select((F.col("release_id") - 1).alias("release_id"), "person_id", F.col("signature").alias("next"))
    return s.join(after, ["release_id", "person_id"]).groupBy("release_id").agg(F.count("*").alias("persons"), F.count_if(F.col("signature") != F.col("next")).alias("changed"))
