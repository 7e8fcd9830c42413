import os
import shutil

import numpy as np
import pytest
from pyspark.sql import functions as F

from featlab.functions import losses, sql
from featlab.streaming import grams


@pytest.fixture()
def days(spark, sf, tmp_path):
    """The events as one file per day, in order of time, with a repeated row."""
    e = spark.read.parquet(f"{sf}/events.parquet")
    pdf = e.toPandas().sort_values("event_id")
    out = tmp_path / "events"
    out.mkdir()
    for i, (_, part) in enumerate(pdf.groupby(pdf.ts.dt.date)):
        spark.createDataFrame(part, grams.EVENT_SCHEMA).coalesce(1).write.parquet(str(tmp_path / f"d{i}"))
        name = next(f for f in os.listdir(tmp_path / f"d{i}") if f.endswith(".parquet"))
        shutil.move(tmp_path / f"d{i}" / name, out / f"{i:03}.parquet")
    return str(out), pdf


def test_windows_equal_the_batch(spark, days):
    path, pdf = days
    got = grams.replay(grams.windowed_gram(grams.read_events(spark, path, 1), ["value"]), "w_days").toPandas()
    want = pdf.groupby(pdf.ts.dt.floor("D")).value.agg(["size", lambda v: (v**2).sum()])
    assert len(got) == len(want) - 1  # the newest window stays open
    for r in got.itertuples():
        n, g = want.loc[r.start]
        assert r.n == n and r.g_value_value == pytest.approx(g)


def test_running_state_and_refit(spark, days, tmp_path):
    path, pdf = days
    rows = grams.replay(grams.running_gram(grams.read_events(spark, path, 10), ["value"], "event_type"), "w_state", "update").toPandas()
    last = rows.groupby("event_type").n.max()
    assert last.to_dict() == pdf.groupby("event_type").size().to_dict()
    seen = []
    stream = grams.read_events(spark, path, 10).withColumn("one", F.lit(1.0)).select("one", "value", "ts")
    q = grams.incremental_refit(stream, ["one"], "value", str(tmp_path / "ck"), lambda n, w: seen.append((n, w[0])))
    q.awaitTermination()
    assert seen[-1][0] == len(pdf) and seen[-1][1] == pytest.approx(pdf.value.mean())


def test_duplicates_and_sessions(spark, days):
    path, pdf = days
    twice = grams.read_events(spark, path).union(grams.read_events(spark, path))
    assert grams.replay(grams.deduplicated(twice), "w_dedup").count() == len(pdf)
    sessions = grams.replay(grams.session_means(grams.read_events(spark, path)), "w_sessions")
    assert 0 < sessions.count() <= len(pdf)


def test_sql_functions(spark):
    sql.register(spark)
    assert spark.sql("SELECT count(*) FROM featlab_subsets(array('a','b','c'), 1, 3)").first()[0] == 7
    assert [r[0] for r in spark.sql("SELECT dropped FROM featlab_leave_one_out(array('a','b'))").collect()] == ["a", "b"]
    z = spark.sql("SELECT featlab_prox_logistic(2.0D, -1.0D, 0.5D) AS z, featlab_sigmoid(0.0D) AS s").first()
    assert z["s"] == 0.5 and z["z"] == pytest.approx(losses.prox_logistic(np.array([2.0]), np.array([-1.0]), 0.5)[0])


def test_refit_goes_on_after_a_restart(spark, days, tmp_path):
    """The total lives beside the checkpoint: a second run over more files adds to it."""
    import shutil
    from pathlib import Path

    path, pdf = days
    files = sorted(Path(str(path).rstrip("*/")).rglob("*.parquet")) if "*" not in str(path) else sorted(Path("/").glob(str(path).lstrip("/")))
    some = tmp_path / "some"
    some.mkdir()
    for f in files[: len(files) // 2]:
        shutil.copy(f, some / (f.parent.name + f.name))
    seen = []
    for part in range(2):
        stream = grams.read_events(spark, str(some), 10).withColumn("one", F.lit(1.0)).select("one", "value", "ts")
        grams.incremental_refit(stream, ["one"], "value", str(tmp_path / "ck2"), lambda n, w: seen.append((n, w[0]))).awaitTermination()
        for f in files[len(files) // 2 :]:
            shutil.copy(f, some / (f.parent.name + f.name))
    assert seen[-1][0] == len(pdf) and seen[-1][1] == pytest.approx(pdf.value.mean())


def test_rate_stream(spark):
    import time

    q = grams.rate(spark, 50).writeStream.format("memory").queryName("rate_rows").trigger(processingTime="1 second").start()
    try:
        for _ in range(20):  # the stream never ends, so rows are waited for
            if spark.table("rate_rows").limit(1).count():
                break
            time.sleep(1)
        assert spark.table("rate_rows").columns == ["ts", "event_id", "value"] and spark.table("rate_rows").limit(1).count()
    finally:
        q.stop()


def test_appended_rows_of_a_stream_are_not_held_by_the_driver(spark, days):
    path, pdf = days
    out = grams.replay(grams.read_events(spark, path, 10).select("event_id"), "w_files")
    assert out.inputFiles() and sorted(r[0] for r in out.collect()) == sorted(pdf.event_id)
    assert "w_files" not in [t.name for t in spark.catalog.listTables()]
