"""Helpers that the training-data operators share: table access, staging in the shared folder, words."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import reachable

#: White space that separates words: blank and the five control characters from tab to carriage return.
SPACE_CHARS = " \t\n\x0b\x0c\r"
SPACE_RUN = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table; the path may live in any store that Spark's readers can open."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Where it is unset, a session in one process (tests) gets a new local folder; any other session is an error, since a
    folder of one machine is no shared folder.
    """
    reachable(spark)
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="featlab-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


#: Staged tables of this process that nobody has discarded yet.
_staged: dict[str, None] = {}


def staged(df: DataFrame, label: str) -> DataFrame:
    """Writes ``df`` once as Parquet in the shared folder and returns the table read back.

    This cuts lineage: a lost executor costs a re-read, not a recomputation, and later jobs scan only the
    columns they need.  :func:`discard` removes the table when nothing reads it any more, :func:`discard_since` what is left
    when a run has ended.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/staged/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_path = path
    _staged[path] = None
    return out


def _remove(spark: SparkSession, paths: Iterable[str]) -> None:
    for path in paths:
        place = spark._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
        _staged.pop(path, None)


def discard(*tables: DataFrame) -> None:
    """Removes staged tables.  Only for tables whose readers are themselves staged already."""
    for t in tables:
        _remove(t.sparkSession, [t.staged_path])


def standing() -> frozenset[str]:
    """Names of the staged tables of this process that stand now."""
    return frozenset(_staged)


def discard_since(spark: SparkSession, before: frozenset[str], but: Iterable[DataFrame] = ()) -> None:
    """Removes what was staged after ``before`` was taken, but for the given tables; for the end of a run whose result is written."""
    kept = before | {t.staged_path for t in but}
    _remove(spark, [p for p in list(_staged) if p not in kept])


def words(text: Column) -> Column:
    """Array of the words of a text (none for null or blank text)."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACE_RUN), "")


def n_words(text: Column) -> Column:
    return F.size(words(text)).cast("long")
