"""Permutation, swapping, and re-publication with stable signatures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def permute_within_groups(df: DataFrame, key: str, group: list[str], sensitive: str, seed: int = 11) -> DataFrame:
    """Sensitive values dealt anew inside each group; every group keeps its values."""
    by_id = Window.partitionBy(*group).orderBy(F.xxhash64(F.col(key), F.lit(seed)), key)
    by_value = Window.partitionBy(*group).orderBy(F.xxhash64(F.col(key), F.lit(seed + 1)), key)
    places = df.drop(sensitive).withColumn("_r", F.row_number().over(by_id))
    values = df.select(*group, sensitive, F.row_number().over(by_value).alias("_r"))
    return places.join(values, [*group, "_r"]).drop("_r")


def swap_values(df: DataFrame, key: str, block: list[str], order: str, attr: str) -> DataFrame:
    """Neighbours in the given order inside a block exchange attr; the table's values stay the same."""
    w = Window.partitionBy(*block).orderBy(order, key)
    r = df.withColumn("_r", F.row_number().over(w)).withColumn("_next", F.lead(attr).over(w)).withColumn("_prev", F.lag(attr).over(w))
    new = F.when(F.col("_r") % 2 == 1, F.coalesce("_next", attr)).otherwise(F.col("_prev"))
    return r.withColumn(attr, new).drop("_r", "_next", "_prev")


def m_invariant_release(previous: DataFrame | None, current: DataFrame, m: int, area: list[str]) -> DataFrame:
    """(person_id, sensitive, bucket, signature, counterfeit) for current(person_id, sensitive, area...).

    previous is an earlier result. Survivors stay under their signature: they are ranked inside (signature,
    value), equal ranks form a bucket, and values missing from a bucket become counterfeits. Survivors whose value
    left their signature are suppressed. Newcomers are dealt by area: sorted by value and dealt in turn over
    B = floor(n / m) buckets, which keeps values distinct where none occurs more than B times; the excess of a
    value is suppressed.
    """
    if previous is None:
        old, new = None, current
    else:
        seen = previous.where(~F.col("counterfeit")).select("person_id", "signature")
        both = current.join(seen, "person_id").where(F.array_contains(F.split("signature", ","), F.col("sensitive")))
        rank = Window.partitionBy("signature", "sensitive").orderBy("person_id")
        kept = both.select("person_id", "sensitive", "signature", F.row_number().over(rank).alias("r"))
        full = kept.select("signature", "r").distinct().select("signature", "r", F.explode(F.split("signature", ",")).alias("sensitive"))
        old = full.join(kept, ["signature", "r", "sensitive"], "left").select("person_id", "sensitive", F.concat(F.lit("s:"), "signature", F.lit(":"), F.col("r").cast("string")).alias("bucket"), "signature", F.col("person_id").isNull().alias("counterfeit"))
        new = current.join(seen.select("person_id"), "person_id", "left_anti")
    # trim to the largest b with m * b rows left among the first b of each value: if b fits, every smaller one does
    per_value = Window.partitionBy(*area, "sensitive").orderBy("person_id")
    upto = Window.partitionBy(*area).orderBy("nth").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    ranked = new.withColumn("nth", F.row_number().over(per_value)).withColumn("left", F.count("*").over(upto)).where(F.col("left") >= F.col("nth") * m).drop("left")
    order = Window.partitionBy(*area).orderBy("sensitive", "person_id")
    dealt = ranked.withColumn("b", F.floor(F.count("*").over(Window.partitionBy(*area)) / m)).withColumn("slot", (F.row_number().over(order) - 1) % F.col("b"))
    name = F.concat_ws(":", F.lit("n"), *(F.col(c).cast("string") for c in area), F.col("slot").cast("string"))
    dealt = dealt.withColumn("bucket", name)
    sig = dealt.groupBy("bucket").agg(F.array_join(F.array_sort(F.collect_set("sensitive")), ",").alias("signature"))
    fresh = dealt.join(sig, "bucket").select("person_id", "sensitive", "bucket", "signature", F.lit(False).alias("counterfeit"))
    return fresh if old is None else old.unionByName(fresh)
