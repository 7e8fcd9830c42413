"""Streaming: Grams and means per event-time window, running state per key, incremental refits."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..sources.tables import shared_dir

EVENT_SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    """Events as a stream; the time is cast to an instant (UTC), which watermarks need."""
    reader = spark.readStream.schema(EVENT_SCHEMA)
    reader = reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader
    # The stored time has no zone and means UTC, whatever the session's zone is.
    return reader.parquet(path).withColumn("ts", F.convert_timezone(F.lit("UTC"), F.current_timezone(), "ts").cast("timestamp"))


def rate(spark: SparkSession, rows_per_second: int = 100) -> DataFrame:
    """Rows at a fixed rate, for load tests: ``ts`` and a made-up ``value``."""
    stream = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return stream.select(F.col("timestamp").alias("ts"), F.col("value").alias("event_id"), (F.col("value") % 100).cast("double").alias("value"))


def products(columns: list[str]) -> list:
    """Aggregates of a Gram: sums of products and sums."""
    return [F.sum(F.col(a) * F.col(b)).alias(f"g_{a}_{b}") for i, a in enumerate(columns) for b in columns[i:]] + [F.sum(c).alias(f"s_{c}") for c in columns]


def windowed_gram(stream: DataFrame, columns: list[str], width: str = "1 day", late: str = "1 hour", slide: str | None = None, key: str | None = None) -> DataFrame:
    """Gram per tumbling or sliding window (and key); rows later than the watermark are dropped."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    keys = [window.alias("w"), *([key] if key else [])]
    grouped = stream.withWatermark("ts", late).groupBy(*keys).agg(F.count("*").alias("n"), *products(columns))
    return grouped.select(F.col("w.start").alias("start"), *([key] if key else []), "n", *[c for c in grouped.columns if c[:2] in ("g_", "s_")])


def session_means(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    grouped = stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.avg("value").alias("mean_value"))
    return grouped.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n", "mean_value")


def deduplicated(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_static(stream: DataFrame, table: DataFrame, key: str, how: str = "inner") -> DataFrame:
    return stream.join(table, key, how)


def interval_join(left: DataFrame, right: DataFrame, minutes: int, late: str = "1 hour") -> DataFrame:
    """Pairs of events of a user, the right at most ``minutes`` after the left."""
    l = left.withWatermark("ts", late).select(F.col("event_id").alias("left_id"), F.col("user_id").alias("left_user"), F.col("ts").alias("left_ts"))
    r = right.withWatermark("ts", late).select(F.col("event_id").alias("right_id"), F.col("user_id").alias("right_user"), F.col("ts").alias("right_ts"))
    return l.join(r, F.expr(f"left_user = right_user AND right_ts > left_ts AND right_ts <= left_ts + INTERVAL {minutes} MINUTES"))


def running_gram(stream: DataFrame, columns: list[str], key: str) -> DataFrame:
    """State per key that never closes: count and packed Gram so far, one row per key and trigger."""
    d = len(columns)

    def update(k, batches, state):
        n, flat = state.get if state.exists else (0, [0.0] * (d * d))
        g = np.array(flat).reshape(d, d)
        for pdf in batches:
            a = pdf[columns].to_numpy("f8")
            g, n = g + a.T @ a, n + len(a)
        state.update((n, g.ravel().tolist()))
        import pandas as pd

        yield pd.DataFrame({key: [k[0]], "n": [n], "gram": [g.ravel().tolist()]})

    kind = dict(stream.dtypes)[key]
    return stream.groupBy(key).applyInPandasWithState(update, f"`{key}` {kind}, n bigint, gram array<double>", "n bigint, gram array<double>", "update", "NoTimeout")


def incremental_refit(stream: DataFrame, features: list[str], target: str, checkpoint: str, seen: Callable[[int, np.ndarray], None]):
    """Adds each trigger's Gram to the total and refits; ``seen`` gets the number of rows and the weights.

    The total of every trigger is written beside the checkpoint under the trigger's number, so a restart goes on from the
    total before the trigger that it repeats.
    """
    columns = [*features, target]
    spark, width = stream.sparkSession, len(columns) + 1
    totals = f"{checkpoint}/totals"

    def before(number: int) -> np.ndarray:
        if number == 0:
            return np.zeros((width, width))
        row = spark.read.parquet(f"{totals}/{number - 1}").first()
        return np.array(row["gram"]).reshape(width, width)

    def each(df: DataFrame, number: int) -> None:
        total = before(number) + K.gram(df.dropna(subset=columns), columns).get(0, np.zeros((width, width)))
        spark.createDataFrame([(total.ravel().tolist(),)], "gram array<double>").coalesce(1).write.mode("overwrite").parquet(f"{totals}/{number}")
        seen(int(total[-1, -1]), K.gram_solve(total, list(range(len(features))), len(features))[0])

    return stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


_STATE = "spark.sql.streaming.stateStore.providerClass"


def _state_on_disk(spark: SparkSession, start: Callable):
    """Starts a query whose state lies in RocksDB, not on the heap of the executors; the session's own setting stays as it was."""
    before = spark.conf.get(_STATE, None)
    spark.conf.set(_STATE, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        return start()
    finally:
        spark.conf.set(_STATE, before) if before else spark.conf.unset(_STATE)


def replay(query_df: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is there now and returns its rows.

    Appended rows go to files in the shared folder, as many as there are; updates (a row per key and trigger) to a memory table.
    """
    spark = query_df.sparkSession
    writer = query_df.writeStream.outputMode(mode).queryName(name).trigger(availableNow=True)
    if mode == "append":
        place = checkpoint or f"{shared_dir(spark)}/streams/{name}-{uuid.uuid4().hex}"
        rows = f"{place}-rows"
        _state_on_disk(spark, writer.format("parquet").option("checkpointLocation", place).option("path", rows).start).awaitTermination()
        return spark.read.schema(query_df.schema).parquet(rows)
    writer = writer.format("memory")
    (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start().awaitTermination()
    return spark.table(name)
