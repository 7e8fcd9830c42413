"""Functions for SQL: losses and proximal steps as vectorized functions, subset and path tables, all registered by one call."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from . import losses


def loss_col(name: str, z: Column, b: Column) -> Column:
    return losses.LOSSES[name].column(z, b)


def gram_columns(columns: list[str]) -> list[Column]:
    return [F.sum(F.col(a) * F.col(b)).alias(f"g_{a}_{b}") for i, a in enumerate(columns) for b in columns[i:]]


def _sigmoid(x: pd.Series) -> pd.Series:
    return pd.Series(losses.sigmoid(x.to_numpy("f8")))


def _prox_logistic(q: pd.Series, b: pd.Series, rho: pd.Series) -> pd.Series:
    return pd.Series(losses.prox_logistic(q.to_numpy("f8"), b.to_numpy("f8"), rho.to_numpy("f8")))


def _gram_sum(a: pd.Series, b: pd.Series) -> float:
    return float((a.to_numpy("f8") * b.to_numpy("f8")).sum())


def gram_agg():
    """A grouped aggregate: the product sum of two columns, one vectorized call a group (for small groups; large ones go through kernels)."""
    _gram_sum.__annotations__ = {"a": pd.Series, "b": pd.Series, "return": float}
    return F.pandas_udf(_gram_sum, "double")


class SubsetTable:
    """All subsets of a size range."""

    def eval(self, names: list, low: int, high: int):
        for k in range(low, high + 1):
            for c in combinations(names, k):
                yield k, list(c)


class LeaveOneOut:
    def eval(self, names: list):
        for n in names:
            yield n, [m for m in names if m != n]


class LambdaPath:
    """Penalties from the highest down on a logarithmic grid."""

    def eval(self, top: float, ratio: float, steps: int):
        for i in range(steps):
            yield i, float(top * ratio ** (i / max(1, steps - 1)))


def register(spark: SparkSession) -> None:
    """Functions are made here, with a session at hand, so that importing the package needs none."""
    spark.udf.register("featlab_sigmoid", F.pandas_udf(_sigmoid, "double"))
    spark.udf.register("featlab_prox_logistic", F.pandas_udf(_prox_logistic, "double"))
    spark.udf.register("featlab_gram", gram_agg())
    spark.udtf.register("featlab_subsets", F.udtf(SubsetTable, returnType="size: int, members: array<string>"))
    spark.udtf.register("featlab_leave_one_out", F.udtf(LeaveOneOut, returnType="dropped: string, members: array<string>"))
    spark.udtf.register("featlab_lambda_path", F.udtf(LambdaPath, returnType="step: int, value: double"))
