"""Session helpers that work with a session as given: shipping the package, reading tables, checkpoints."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[str] = set()
ARROW_BYTES = 8 << 20


def build_session(app: str = "deid_engine", cores: int | str = "*", shuffle_partitions: int = 8) -> SparkSession:
    """A local session with the settings that the engine expects (UTC, adaptive plans, Arrow)."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .appName(app)
        .config("spark.sql.shuffle.partitions", str(shuffle_partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.execution.arrow.pyspark.enabled", "true")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )


def ship_package(spark: SparkSession) -> None:
    """Give the Python workers this package once per application, wherever they run.

    Arrow batches are held to ARROW_BYTES where the session has a greater bound: a batch is held by the JVM and by a
    worker at a time, outside the heap.
    """
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    bound = spark.conf.get(name).lower().removesuffix("b")
    if bound.isdigit() and int(bound) > ARROW_BYTES:
        spark.conf.set(name, str(ARROW_BYTES))
    root = os.path.dirname(os.path.abspath(__file__))
    path = os.path.join(tempfile.mkdtemp(prefix="deid_engine_"), "deid_engine_package.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, names in os.walk(root):
            for name in sorted(names):
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    z.write(full, os.path.relpath(full, os.path.dirname(root)))
    sc.addPyFile(os.path.abspath(path))
    _SHIPPED.add(sc.applicationId)


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names (or one that was set on the context); a temporary one on a local master.

    On a cluster a machine's own folder is not seen by the others, so there the setting must be given.
    """
    sc = spark.sparkContext
    where = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if where is None:
        if not re.fullmatch(r"local(\[[^\]]*\])?", sc.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        where = os.path.join(tempfile.gettempdir(), "deid_engine_checkpoints")
    return where.rstrip("/")


def materialize(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the shared folder."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint(eager=True)


def own_folder(spark: SparkSession, what: str = "") -> str:
    """A new path below this application's part of the shared folder."""
    return f"{shared_folder(spark)}/deid_engine/{spark.sparkContext.applicationId}/{what}{uuid.uuid4().hex}"


def stored(df: DataFrame) -> DataFrame:
    """Write a table under the shared folder and read it back: columnar, and safe from lost executors."""
    path = own_folder(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def spread(df: DataFrame, key: str) -> DataFrame:
    """Rows dealt by a key over four parts a core, for steps that compute far more than they read."""
    return df.repartition(4 * df.sparkSession.sparkContext.defaultParallelism, key)


def clear_stored(spark: SparkSession) -> None:
    """Delete all that this application has stored; results that were not written elsewhere can no longer be read."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{shared_folder(spark)}/deid_engine/{spark.sparkContext.applicationId}")
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
