"""Baselines: the direct program, the classical-view system, single strategies, the main-memory reference, pyspark.ml."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from . import cost, multiblock
from .blocks import Block, measure, split_components
from .matopt import LinearIO
from .scheduler import pooled
from .strategies import Solution, materialize, run, solve


def vanilla(blocks: list[Block], threads: int = 1) -> list[list[Solution]]:
    """Every task from its own products; nothing that is computed is shared, merged or cached."""
    return [solve(b, materialize(b, "lazy_per_task"), threads) for b in blocks]


def dbopt(blocks: list[Block], eps: float = 0.01, threads: int = 4) -> list[list[Solution]]:
    """Only what classical views offer: tasks on the table, on a projected copy, or on one copy per set of features that do not
    overlap, by price; blocks run side by side as in the full system.
    """
    def one(b: Block) -> list[Solution]:
        s = measure(b)
        strategy = cost.choose(s, eps, threads, among=("lazy_per_task", "eager"))
        split = split_components(b) if strategy == "eager" else [b]
        return run(b, "eager_split" if len(split) > 1 else strategy, eps, threads)

    return pooled([lambda b=b: one(b) for b in blocks], threads, blocks[0].data.sparkSession)


def full(blocks: list[Block], eps: float = 0.01, threads: int = 4, io: LinearIO | None = None) -> list[list[Solution]]:
    """Everything: blocks merged, strategies by price, subsets stored where they pay, blocks side by side."""
    found = multiblock.execute(multiblock.plan(blocks, eps, threads), eps, threads, io)
    return [[found[t.task_id] for t in b.tasks] for b in blocks]


def numpy_reference(df: DataFrame, features: list[str], target: str) -> tuple[np.ndarray, float]:
    """Gold standard in main memory, for tests: the whole table comes to the driver."""
    p = df.select(*features, target).dropna().toPandas()
    a, b = p[features].to_numpy("f8"), p[target].to_numpy("f8")
    x = np.linalg.lstsq(a, b, rcond=None)[0]
    return x, float(((a @ x - b) ** 2).sum())


def ml_linear(df: DataFrame, features: list[str], target: str) -> np.ndarray:
    """The library's own normal-equation solver (features must hold the intercept column themselves)."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import LinearRegression

    v = VectorAssembler(inputCols=features, outputCol="_v").transform(df)
    return np.array(LinearRegression(featuresCol="_v", labelCol=target, fitIntercept=False, solver="normal", standardization=False).fit(v).coefficients)


def ml_logistic(df: DataFrame, features: list[str], target: str, intercept: str = "one") -> np.ndarray:
    """The library's own logistic fit; it drops constant columns, so the intercept is fitted by name."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    plain = [f for f in features if f != intercept]
    v = VectorAssembler(inputCols=plain, outputCol="_v").transform(df)
    model = LogisticRegression(featuresCol="_v", labelCol=target, fitIntercept=intercept in features, tol=1e-12, maxIter=500, standardization=False).fit(v)
    weights = {**dict(zip(plain, model.coefficients, strict=True)), intercept: model.intercept}
    return np.array([weights[f] for f in features])


def ml_svm(df: DataFrame, features: list[str], target: str, intercept: str = "one") -> np.ndarray:
    """The library's own linear support vector machine (target 0/1)."""
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.feature import VectorAssembler

    plain = [f for f in features if f != intercept]
    v = VectorAssembler(inputCols=plain, outputCol="_v").transform(df)
    model = LinearSVC(featuresCol="_v", labelCol=target, fitIntercept=intercept in features, tol=1e-9, maxIter=500, standardization=False, regParam=0.0).fit(v)
    weights = {**dict(zip(plain, model.coefficients, strict=True)), intercept: model.intercept}
    return np.array([weights[f] for f in features])


def lesion(blocks: list[Block], eps: float = 0.01, threads: int = 1) -> list[tuple[str, float]]:
    """Slowdown by price of the whole plan when one strategy is taken away."""
    def total(gone: frozenset[str]) -> float:
        return sum(cost.price(cost.choose(measure(b), eps, threads, disabled=gone), measure(b), eps, threads) for b in blocks)

    base = total(frozenset())
    return [(gone, total(frozenset([gone])) / base) for gone in cost.CHOOSABLE]
