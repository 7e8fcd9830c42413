"""From raw documents to packed sequences: quality rules, near duplicates, secrets, source mix, packing.

Each stage takes ``(spark, docs, sf_dir)`` and works on all that the stage before kept; :func:`run` writes every stage's
result as Parquet in the shared folder and reads it again.  All stages but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from featlab.llm import mixing, neardup, packing, quality, secrets
from featlab.llm.common import discard_since, staged, standing, table
from featlab.llm.queries import tokenizer_path


def _recounted(docs: DataFrame, columns: list[str]) -> DataFrame:
    """``n_chars`` follows the text."""
    return docs.withColumn("n_chars", F.length("text").cast("long")).select(*columns) if "n_chars" in columns else docs


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules reject go.

    Null and blank texts go (no words); repeated rows are judged alike; documents without a source share one host; other
    columns pass through whatever their names; empty input gives empty output.
    """
    return quality.keep_documents(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies stays.

    Null texts all stay, blank ones are copies only of equal ones; ties in the id go to the smaller digest; of repeated
    rows one stays; other columns pass through; empty input gives empty output.
    """
    return neardup.keep_first(docs)


def secret_scans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets in texts are replaced by a mark; every document stays.

    Null and blank texts stay as they are, repeated rows alike; other columns pass through; empty input gives empty output.
    """
    model = secrets.train(secrets.labelled_samples(docs))
    return _recounted(secrets.redact(docs, model), docs.columns)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are repeated and cut as the mix takes their words.

    Texts without words take no part; repeated rows are documents of their own; documents without a source are one source;
    other columns pass through; empty input gives empty output.
    """
    return _recounted(mixing.mix(docs), docs.columns)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents with their place in a sequence.

    A null text is an empty one, whose piece is the end id; repeated rows are packed as often as they occur; other columns
    are left out; empty input gives empty output.
    """
    return packing.pack(docs, tokenizer_path())


STAGES = [("quality_rules", quality_rules), ("near_duplicates", near_duplicates), ("secret_scans", secret_scans), ("source_mix", source_mix), ("best_fit_packing", best_fit_packing)]

#: SQL can't express the near-duplicate and packing stages; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written and read again; what a stage staged on its way is removed once its result stands."""
    docs = table(spark, sf_dir, "documents")
    before = standing()
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), name)
        discard_since(spark, before, [docs])
    return docs
