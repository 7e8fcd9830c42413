"""Sources and sinks: tables in any of Spark's formats, copies that a plan keeps, and the shared folder."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def read(spark: SparkSession, directory: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{directory}/{name}.parquet")


def read_any(spark: SparkSession, fmt: str, path: str | None = None, schema: str | None = None, **options) -> DataFrame:
    """``fmt``: parquet, csv, json, orc, jdbc, table, text."""
    if fmt == "table":
        return spark.table(path)
    reader = spark.read.format(fmt).options(**options)
    reader = reader.schema(schema) if schema else reader
    return reader.load(path) if path else reader.load()


def write(df: DataFrame, path: str, mode: str = "overwrite", fmt: str = "parquet", partition_by: list[str] | None = None) -> None:
    writer = df.write.mode(mode).format(fmt)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def bucketed(df: DataFrame, table: str, buckets: int, *keys: str) -> None:
    """A table bucketed and sorted by key, so that later joins on the key don't shuffle it."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)


def run_only(df: DataFrame) -> None:
    """Runs a plan and drops its rows (timing)."""
    df.write.format("noop").mode("overwrite").save()


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; a new local folder where it is unset and the session is one process (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="featlab-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def stored(df: DataFrame, label: str) -> DataFrame:
    """Writes once to the shared folder and reads back: cuts lineage, survives lost executors, keeps columns prunable."""
    path = f"{shared_dir(df.sparkSession)}/stored/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.stored_path = path
    return out


def dropped(*copies: DataFrame) -> None:
    """Removes stored copies that nothing reads any more."""
    for df in copies:
        spark, place = df.sparkSession, df.sparkSession._jvm.org.apache.hadoop.fs.Path(df.stored_path)
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)


#: Designs kept for a session: (application, name, directory) -> stored copy.
_designs: dict[tuple, DataFrame] = {}


def kept(spark: SparkSession, name: str, directory: str, build: Callable[[], DataFrame]) -> DataFrame:
    """The design ``name`` of a directory, joined and derived once a session and read from its stored copy afterwards.

    All regressions on one table share it; each pass then scans only the columns it needs, without the joins.
    """
    key = (spark.sparkContext.applicationId, name, directory)
    if key not in _designs:
        _designs[key] = stored(build(), name)
    return _designs[key]
