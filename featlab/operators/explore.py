"""Explore operators: one step of adding or dropping a feature, repeated selection, exhaustive scoring of sizes."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..functions import kernels as K
from ..functions.losses import Loss, squared
from ..plans import cost
from ..plans.blocks import Block, Task, measure
from ..plans.strategies import materialize
from .evaluate import aic_ls, score_sets


@dataclass(frozen=True)
class Step:
    features: tuple[str, ...]
    candidates: tuple[tuple[str, float, bool], ...]  # feature, score, chosen

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame(list(self.candidates), "candidate string, score double, chosen boolean")


def _best(names: list[str], scores: list[float]) -> int:
    return min(range(len(names)), key=lambda i: (round(scores[i], 12), names[i]))


def step_add(df: DataFrame, features: tuple[str, ...], pool: list[str], target: str, score: str = "cv", loss: Loss = squared, **options) -> Step:
    names = [f for f in pool if f not in features]
    if not names:
        return Step(features, ())
    scores = score_sets(df, [(*features, f) for f in names], target, score, loss, **options)
    i = _best(names, scores)
    return Step((*features, names[i]), tuple((f, s, j == i) for j, (f, s) in enumerate(zip(names, scores, strict=True))))


def step_drop(df: DataFrame, features: tuple[str, ...], target: str, score: str = "cv", loss: Loss = squared, keep: tuple[str, ...] = ("one",), **options) -> Step:
    names = [f for f in features if f not in keep]
    if not names:
        return Step(features, ())
    sets = [tuple(g for g in features if g != f) for f in names]
    scores = score_sets(df, sets, target, score, loss, **options)
    i = _best(names, scores)
    return Step(sets[i], tuple((f, s, j == i) for j, (f, s) in enumerate(zip(names, scores, strict=True))))


def forward_select(df: DataFrame, start: tuple[str, ...], pool: list[str], target: str, most: int | None = None, score: str = "cv", loss: Loss = squared, **options) -> list[Step]:
    """Adds the best feature until the score stops falling or ``most`` features are in."""
    steps: list[Step] = []
    features, best = start, score_sets(df, [start], target, score, loss, **options)[0] if start else float("inf")
    while most is None or len(features) < most:
        step = step_add(df, features, pool, target, score, loss, **options)
        if not step.candidates:
            break
        low = min(s for _, s, _ in step.candidates)
        if low >= best:
            break
        steps.append(step)
        features, best = step.features, low
    return steps


def backward_select(df: DataFrame, start: tuple[str, ...], target: str, fewest: int = 1, score: str = "cv", loss: Loss = squared, **options) -> list[Step]:
    steps: list[Step] = []
    features, best = start, score_sets(df, [start], target, score, loss, **options)[0]
    while len(features) > fewest:
        step = step_drop(df, features, target, score, loss, **options)
        if not step.candidates:
            break
        low = min(s for _, s, _ in step.candidates)
        if low >= best:
            break
        steps.append(step)
        features, best = step.features, low
    return steps


def subsets(features: list[str], min_size: int, max_size: int | None = None) -> list[tuple[str, ...]]:
    return [c for k in range(min_size, (max_size or len(features)) + 1) for c in combinations(features, k)]


def set_counts(d: int, min_size: int, max_size: int) -> list[int]:
    return [math.comb(d, k) for k in range(min_size, max_size + 1)]


def nth_set(rank: int, d: int, k: int) -> list[int]:
    """The combination of ``k`` out of ``d`` with this rank in lexicographic order."""
    out, at = [], 0
    for left in range(k, 0, -1):
        while (c := math.comb(d - at - 1, left - 1)) <= rank:
            rank -= c
            at += 1
        out.append(at)
        at += 1
    return out


def exhaustive(df: DataFrame, features: list[str], target: str, min_size: int, intercept: str | None = "one", max_size: int | None = None, strategy: str = "auto", eps: float | None = None, chunk: int = 4096) -> DataFrame:
    """AIC of every set of at least ``min_size`` features from one factor of the block that the planner chooses: of all rows,
    or, where a tolerance ``eps`` is stated, of a sample that keeps to it.

    Sets are never listed on the driver: a row of the plan names a range of ranks, and the executors make its sets and solve
    them, batched by size.  What is sent along is the factor, whose size depends on the number of features only.
    """
    fixed = [intercept] if intercept else []
    columns, most = [*fixed, *features, target], max_size or len(features)
    whole = Block(df, target, [Task(tuple([*fixed, *features]), eps=eps, name="all")])
    if strategy == "auto":
        counts = set_counts(len(features), min_size, most)
        s = measure(whole)
        size = sum(c * k for c, k in zip(counts, range(min_size, most + 1), strict=True)) / sum(counts) + len(fixed)
        stats = replace(s, f=sum(counts), d=size, k_f=(len(features) + len(fixed)) / size)
        strategy = cost.choose(stats, eps, among=("qr", "coreset_qr", "coreset"))
    made = materialize(whole, strategy, eps)
    factor = next(iter(made.factors.values())) if made.factors else None
    if factor is None:
        made.kind = "gram"
        factor = K.gram(made.frame, made.columns, made.weight)[0]
    order = [made.columns.index(c) for c in columns]
    g = factor[:, order].T @ factor[:, order] if made.kind == "qr" else factor[np.ix_(order, order)]
    made.free()
    n = float(measure(whole).n)
    t, off, d = len(columns) - 1, len(fixed), len(features)
    spark = df.sparkSession
    rows = [(k, lo, min(lo + chunk, c)) for k, c in zip(range(min_size, most + 1), set_counts(d, min_size, most), strict=True) for lo in range(0, c, chunk)]

    def solve(batches):
        for batch in batches:
            for k, lo, hi in zip(*[batch.column(i).to_pylist() for i in range(3)], strict=True):
                combo, combos = nth_set(lo, d, k), []
                for _ in range(hi - lo):
                    combos.append([*range(off), *[off + i for i in combo]])
                    i = k - 1
                    while i >= 0 and combo[i] == d - k + i:
                        i -= 1
                    if i < 0:
                        break
                    combo[i] += 1
                    for j in range(i + 1, k):
                        combo[j] = combo[j - 1] + 1
                part = np.array(combos)
                a, c = g[part[:, :, None], part[:, None, :]], g[part, t]
                scale = np.sqrt(np.maximum(a[:, np.arange(a.shape[1]), np.arange(a.shape[1])], 1e-300))
                x = np.linalg.solve(a / scale[:, :, None] / scale[:, None, :] + 1e-13 * np.eye(a.shape[1]), (c / scale)[:, :, None])[:, :, 0] / scale
                rss = np.maximum(g[t, t] - 2 * (x * c).sum(1) + np.einsum("bi,bij,bj->b", x, a, x), 0.0)
                names = [",".join(columns[i] for i in p[off:]) for p in part]
                yield pa.RecordBatch.from_arrays([pa.array(names), pa.array([k] * len(part), pa.int32()), pa.array([aic_ls(float(r), n, part.shape[1]) for r in rss])], ["features", "size", "aic"])

    ranges = spark.createDataFrame(rows, "size int, low bigint, high bigint").repartition(max(1, min(len(rows), spark.sparkContext.defaultParallelism)))
    return ranges.mapInArrow(solve, "features string, size int, aic double")
