"""A batch source of in-line tagged text files: one file per report, spans as <Label>value</Label>."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deid_engine.operators.rules import parse_markup


def read_tagged(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(texts, spans) of all files under path; the report id is the number in the file name."""
    raw = spark.read.text(path, wholetext=True).select(F.regexp_extract(F.input_file_name(), r"([0-9]+)\.[a-z]+$", 1).cast("long").alias("report_id"), F.col("value").alias("marked"))
    return parse_markup(raw, "report_id")


def jdbc_options(url: str, table: str, column: str, low: int, high: int, parts: int) -> dict[str, str]:
    """Options of a partitioned read of an institution's database."""
    if parts < 1 or high < low:
        raise ValueError("bad partition bounds")
    return {"url": url, "dbtable": table, "partitionColumn": column, "lowerBound": str(low), "upperBound": str(high), "numPartitions": str(parts)}
