"""Named tables as temporary views, so that plans may be declared in SQL as well as with the DataFrame API."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from deid_engine.session import load

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def sql(spark: SparkSession, sf_dir: str, text: str, **frames: DataFrame) -> DataFrame:
    """Run SQL over the given tables of sf_dir that it names, and over the frames given by name."""
    for name in TABLES:
        if re.search(rf"\b{name}\b", text) and name not in frames:
            load(spark, sf_dir, name).createOrReplaceTempView(name)
    for name, frame in frames.items():
        frame.createOrReplaceTempView(name)
    return spark.sql(text)
