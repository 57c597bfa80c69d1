"""Structured Streaming forms: stateless scrubbing, windows, a k-gate, duplicates, and a stream-static join.

Each runs the given table as a file stream until nothing is left (availableNow) into files of the shared folder, so
that the result of a stream can be compared with the batch. In production the same frames feed any other sink.

Defined results: null keys group with their like; rows without event time belong to no window; an empty stream gives
no rows. State is bounded by watermarks (`horizon`) where a stream is appended to; complete mode keeps all groups.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from deid_engine import synth
from deid_engine.session import load, own_folder, stored


def table_stream(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """A stream of the Parquet files of a table (one file or a folder of them)."""
    schema = load(spark, sf_dir, table).schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{table}.parquet").parquet(f"{sf_dir}/")


def drain(stream: DataFrame, mode: str) -> DataFrame:
    """Run a stream to its end; append mode writes files as they come, complete mode replaces the result by batch."""
    spark = stream.sparkSession
    path, last = own_folder(spark, "stream_"), []
    start = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True)
    if mode == "append":
        q = start.format("parquet").option("path", f"{path}/out").start()
    else:

        def replace(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(f"{path}/out/{number}")
            last.append(number)

        q = start.foreachBatch(replace).start()
    q.awaitTermination()
    if q.exception() is not None:
        raise RuntimeError(str(q.exception()))
    if mode != "append" and not last:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(f"{path}/out" if mode == "append" else f"{path}/out/{last[-1]}")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event time as a zoned timestamp, which watermarks need; the session zone is the reading zone."""
    return table_stream(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def seconds(c: str) -> Column:
    return F.unix_timestamp(F.col(c).cast("timestamp_ntz").cast("timestamp")).alias("start")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events(spark, sf_dir).withWatermark("ts", "1 day")
    agg = e.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return drain(agg.select(seconds("window.start"), "event_type", "n"), "complete")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    agg = events(spark, sf_dir).groupBy(F.window("ts", "1 day", "12 hours")).agg(F.count("*").alias("n"))
    return drain(agg.select(seconds("window.start"), "n"), "complete")


def k_gate(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    """Window groups of at least k distinct persons; the others are held back."""
    agg = events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"), F.size(F.collect_set("user_id")).cast("long").alias("persons"))
    return drain(agg.select(seconds("window.start"), "event_type", "n", "persons"), "complete").where(F.col("persons") >= k)


def closed_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Append mode: only windows that the watermark has closed."""
    e = events(spark, sf_dir).withWatermark("ts", "1 day")
    return drain(e.groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n")).select(seconds("window.start"), "n"), "append")


def dedup(spark: SparkSession, sf_dir: str, horizon: str = "3650 days") -> DataFrame:
    """First event of each person and type; what lies more than horizon back is forgotten."""
    e = events(spark, sf_dir).withWatermark("ts", horizon).dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return drain(e.select("user_id", "event_type"), "append")


def sessions(spark: SparkSession, sf_dir: str, gap: str = "1 hour") -> DataFrame:
    """Events of a person that follow each other within the gap."""
    agg = events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return drain(agg.select("user_id", seconds("w.start"), "n"), "complete")


def upsert_batches(stream: DataFrame, view: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """foreachBatch upsert: the view after all batches, each batch completing and adding entities."""
    from deid_engine.operators.linking import upsert

    now = [view]

    def merge(batch: DataFrame, _: int) -> None:
        latest = batch.where(F.col(key).isNotNull()).groupBy(key).agg(*(F.max(c).alias(c) for c in columns))
        now[0] = stored(upsert(now[0], latest, key, columns))

    q = stream.writeStream.foreachBatch(merge).option("checkpointLocation", own_folder(stream.sparkSession, "state_")).trigger(availableNow=True).start()
    q.awaitTermination()
    if q.exception() is not None:
        raise RuntimeError(str(q.exception()))
    return now[0]


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events joined with the generalised zip code of their person."""
    p = synth.persons(spark, sf_dir).select("person_id", F.concat(F.substring("zipcode", 1, 2), F.lit("***")).alias("zip"))
    return drain(events(spark, sf_dir).join(p, F.col("user_id") == F.col("person_id")).select("event_id", "zip"), "append")


def scrub(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stateless rule rewriting of arriving documents."""
    d = table_stream(spark, sf_dir, "documents")
    return drain(d.select("doc_id", F.md5(F.regexp_replace("text", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[a-z]+", "[Email]")).alias("h")), "append")


def hold_until_k(stream: DataFrame, key: str, person: str, k: int, horizon_ms: int | None = None) -> DataFrame:
    """Stateful buffer: a key's count is emitted only once k distinct persons have been seen for it.

    horizon_ms: a key that nobody is added to for so long (processing time) is forgotten. A stream with such a horizon
    never ends by itself, so give none to one that is run to its end.
    """
    import pandas as pd

    def step(keys, batches, state):
        if state.hasTimedOut:
            state.remove()
            return
        seen = set(state.get[0]) if state.exists else set()
        before = len(seen)
        for b in batches:
            seen |= set(b[person].tolist())
        state.update((list(seen),))
        if horizon_ms is not None:
            state.setTimeoutDuration(horizon_ms)
        if len(seen) >= k and before < k:
            yield pd.DataFrame({key: [keys[0]], "persons": [len(seen)]})

    return stream.groupBy(key).applyInPandasWithState(step, f"{key} string, persons long", "seen array<long>", "append", "NoTimeout" if horizon_ms is None else "ProcessingTimeTimeout")


def held(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    return drain(hold_until_k(events(spark, sf_dir).select("event_type", "user_id"), "event_type", "user_id", k), "append")
