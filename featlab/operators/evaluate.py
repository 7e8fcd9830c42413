"""Evaluation operators: moments, covariance, correlation, AIC, cross-validation, and batches of them in one scan."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..functions.losses import Loss, squared
from ..plans import solvers
from ..plans.blocks import Block, Task, folds
from ..plans.strategies import Solution, run


def _long(df: DataFrame, names: list[str], prefix: str) -> DataFrame:
    return df.select(F.explode(F.array(*[F.struct(F.lit(n).alias("feature"), F.col(f"{prefix}{n}").cast("double").alias("value")) for n in names])).alias("s")).select("s.*")


def mean(df: DataFrame, features: list[str]) -> DataFrame:
    return _long(df.agg(*[F.avg(f).alias(f"m_{f}") for f in features]), features, "m_")


def variance(df: DataFrame, features: list[str], ddof: int = 1) -> DataFrame:
    f = F.var_samp if ddof else F.var_pop
    return _long(df.agg(*[f(c).alias(f"v_{c}") for c in features]), features, "v_")


def moments(g: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Means, population covariance and count from a Gram with its row-count corner."""
    n = max(g[-1, -1], 1.0)
    m = g[:-1, -1] / n
    return m, g[:-1, :-1] / n - np.outer(m, m), n


def _pairs(df: DataFrame, features: list[str], value: np.ndarray) -> DataFrame:
    rows = [(a, b, float(value[i, j])) for i, a in enumerate(features) for j, b in enumerate(features) if i <= j]
    return df.sparkSession.createDataFrame(rows, "feature_i string, feature_j string, value double")


def covariance(df: DataFrame, features: list[str], ddof: int = 1) -> DataFrame:
    _, c, n = moments(K.gram(df.dropna(subset=features), features)[0])
    return _pairs(df, features, c * n / (n - ddof))


def correlation(df: DataFrame, features: list[str]) -> DataFrame:
    _, c, _ = moments(K.gram(df.dropna(subset=features), features)[0])
    s = np.sqrt(np.maximum(np.diag(c), 1e-300))
    return _pairs(df, features, c / np.outer(s, s))


def aic_ls(rss: float, n: float, p: int) -> float:
    return n * math.log(max(rss, 1e-300) / n) + 2 * p


def aic_logistic(nll: float, p: int) -> float:
    return 2 * nll + 2 * p


def batch(df: DataFrame, **aggregates) -> DataFrame:
    """Any number of evaluations as one aggregate: one scan."""
    return df.agg(*[c.alias(n) for n, c in aggregates.items()])


def cross_validate(df: DataFrame, features: tuple[str, ...], target: str, k: int = 5, loss: Loss = squared, fold: str = "fold", strategy: str = "gram_shared", eps: float = 0.01, threads: int = 4) -> DataFrame:
    """``fold, n, train_loss, held_out_loss`` (means).  Squared loss is one block of k tasks, run by ``strategy`` (``auto``: by
    price); its held-out losses come from the folds' own factors, so there is no second scan.
    """
    spark, schema = df.sparkSession, "fold int, n bigint, train_loss double, held_out_loss double"
    if loss.name == "squared":
        return spark.createDataFrame(cv_rows(df, [features], target, k, fold, strategy, eps, threads)[0], schema)
    if loss.name == "logistic":
        return spark.createDataFrame(solvers.logistic_cv(df, features, target, k, fold), schema)
    rows = []
    for i in range(k):
        train, test = df.where(F.col(fold) != i), df.where(F.col(fold) == i)
        fit = solvers.admm(train, [features], target, loss)[0]
        z = sum((F.col(f) * float(w) for f, w in zip(features, fit.weights, strict=True)), F.lit(0.0))
        score = lambda part: part.agg(F.count("*").alias("n"), F.avg(loss.column(z, F.col(target))).alias("l")).first()  # noqa: E731, B023
        a, b = score(train), score(test)
        rows.append((i, b["n"], a["l"], b["l"]))
    return spark.createDataFrame(rows, schema)


def cv_block(df: DataFrame, sets: list[tuple[str, ...]], target: str, k: int, fold: str = "fold", eps: float | None = 0.01) -> Block:
    """Every set on every training part, as one block."""
    return Block(df, target, [Task(s, r, eps=eps, name=f"{j}@{r.label}") for j, s in enumerate(sets) for r in folds(k)], fold, k)


def cv_rows(df: DataFrame, sets: list[tuple[str, ...]], target: str, k: int, fold: str = "fold", strategy: str = "gram_shared", eps: float | None = 0.01, threads: int = 4) -> list[list[tuple]]:
    """Per feature set the rows of :func:`cross_validate`, all from one block."""
    return cv_table(run(cv_block(df, sets, target, k, fold, eps), strategy, eps, threads), len(sets), k, df, target, fold)


def cv_table(found: list[Solution], n_sets: int, k: int, df: DataFrame, target: str, fold: str = "fold") -> list[list[tuple]]:
    """Rows of :func:`cross_validate` from the solutions of a :func:`cv_block`; strategies that share nothing are scored by one scan."""
    if any(math.isnan(s.held_loss) for s in found):
        _score_held(found, df, target, fold)
    return [[(i, int(round(s.held_n)), float(s.rss / max(s.n, 1)), float(s.held_loss / max(s.held_n, 1))) for i, s in enumerate(found[j * k : j * k + k])] for j in range(n_sets)]


def _score_held(found: list[Solution], df: DataFrame, target: str, fold: str) -> None:
    union = list(dict.fromkeys(f for s in found for f in s.task.features))
    g = K.gram(df.dropna(subset=[*union, target]), [*union, target], None, fold)
    place, t = {c: i for i, c in enumerate(union)}, len(union)
    for s in found:
        part, at = g.get(s.task.rows.held_out, np.zeros((t + 2, t + 2))), [place[f] for f in s.task.features]
        s.held_loss = max(0.0, float(part[t, t] - 2 * s.weights @ part[at, t] + s.weights @ part[np.ix_(at, at)] @ s.weights))
        s.held_n = float(part[-1, -1])


def score_sets(df: DataFrame, sets: list[tuple[str, ...]], target: str, score: str = "cv", loss: Loss = squared, k: int = 5, strategy: str = "auto", eps: float | None = None, threads: int = 4,
               start: list[np.ndarray] | None = None) -> list[float]:
    """One number per feature set (smaller is better): loss, cv or aic, from one block that the planner serves (exactly, unless a
    tolerance ``eps`` is stated).  Iterative fits
    start from ``start`` (a model per set, such as the parent's) where it is given.
    """
    if loss.name == "squared" and score == "cv":
        return [sum(r[1] * r[3] for r in rows) / max(1, sum(r[1] for r in rows)) for rows in cv_rows(df, sets, target, k, strategy=strategy, eps=eps, threads=threads)]
    if loss.name == "squared":
        block = Block(df, target, [Task(s, eps=eps, name=str(i)) for i, s in enumerate(sets)])
        n = float(df.dropna(subset=[*block.union, target]).count())
        found = run(block, strategy, eps, threads)
        return [s.rss / max(n, 1) if score == "loss" else aic_ls(s.rss, n, len(s.task.features)) for s in found]
    if score == "cv":
        return [_mean_cv(cross_validate(df, s, target, k, loss)) for s in sets]
    fits = solvers.irls(df, sets, target, ridge=1e-6, start=start)
    nll = [min(t["loss_before"] for t in f.trace) for f in fits]
    return [x if score == "loss" else aic_logistic(x, len(s)) for x, s in zip(nll, sets, strict=True)]


def _mean_cv(rows: DataFrame) -> float:
    r = rows.agg(F.sum(F.col("n") * F.col("held_out_loss")).alias("s"), F.sum("n").alias("n")).first()
    return r["s"] / r["n"]


__all__ = ["mean", "variance", "covariance", "correlation", "aic_ls", "aic_logistic", "batch", "cross_validate", "score_sets", "folds"]
