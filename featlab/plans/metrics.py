"""Cost and accuracy measures, one tidy row each."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels as K
from .blocks import Block, measure, overlap_components
from .strategies import Solution, materialize, solve


def wall(fn: Callable[[], object]) -> tuple[float, object]:
    t = time.perf_counter()
    out = fn()
    return time.perf_counter() - t, out


def phases(block: Block, strategy: str, **options) -> dict[str, float]:
    made_s, made = wall(lambda: materialize(block, strategy, **options))
    run_s, _ = wall(lambda: solve(block, made))
    return {"materialize": made_s, "execute": run_s}


def ratio(value: float, base: float) -> float:
    return value / base if base else float("inf")


def ls_loss(g: np.ndarray, chosen: list[int], target: int, x: np.ndarray) -> float:
    """Full-data loss of weights from a Gram, without a scan."""
    return float(g[target, target] - 2 * x @ g[chosen, target] + x @ g[np.ix_(chosen, chosen)] @ x)


def accuracy(block: Block, found: list[Solution], known: dict | None = None) -> list[dict[str, float]]:
    """Per task the loss gap and the relative excess over the optimum of its own rows; one Gram a row subset serves all tasks.

    ``known`` keeps the Grams for further plans on the same data: what they are held against doesn't depend on the plan.
    """
    columns = [*block.union, block.target]
    place, t = {c: i for i, c in enumerate(columns)}, len(columns) - 1
    grams: dict = {} if known is None else known
    out = []
    for s in found:
        key = (s.task.rows, *columns)
        if key not in grams:
            grams[key] = K.gram(K.complete(s.task.rows.apply(block.data, block.fold), columns), columns)[0]
        g, chosen = grams[key], [place[f] for f in s.task.features]
        best = K.gram_solve(g, chosen, t)[1]
        loss = ls_loss(g, chosen, t, s.weights)
        out.append({"loss": loss, "gap": loss - best, "relative_excess": (loss - best) / max(best, 1e-300)})
    return out


def distortion(full: np.ndarray, sample: np.ndarray, chosen: list[int], target: int, points: list[np.ndarray]) -> float:
    """Largest relative difference of the sampled (weighted) loss to the full one over the given weights."""
    return max(abs(ls_loss(sample, chosen, target, x) / ls_loss(full, chosen, target, x) - 1) for x in points)


def distortion_trials(df: DataFrame, columns: list[str], target: str, eps: float, trials: int = 10, points: int = 20, rule: str = "theory") -> list[float]:
    """Distortion of independent coresets of the size that the tolerance asks for, over random models and the optimum."""
    from . import cost

    names = [*columns, target]
    chosen, t = list(range(len(columns))), len(columns)
    inverse, rank = K.inverse_triangle(K.tsqr(df, columns)[0])
    scored = K.leverage(K.with_draw(df), columns, inverse)
    whole = K.gram(df, names)[0]
    rng = np.random.default_rng(0)
    models = [K.gram_solve(whole, chosen, t)[0], *rng.normal(size=(points, len(columns)))]
    m = cost.coreset_rows(len(columns), eps, rule)
    return [distortion(whole, K.gram(K.sample_rows(scored, F.col("leverage"), m, rank, trial=i + 1), names, "w")[0], chosen, t, models) for i in range(trials)]


def time_to(trace: list[dict], best: float, within: float, seconds: float) -> float | None:
    """Seconds until the loss is within a share of the best, a run's time being spread evenly over its iterations."""
    hit = iterations_to(trace, best, within)
    return None if hit is None else seconds * hit / max(1, len(trace))


def iterations_to(trace: list[dict], best: float, within: float) -> int | None:
    """Iterations until the loss is within a share of the best; the deterministic proxy of time."""
    for t in trace:
        if t["loss_before"] <= best * (1 + within):
            return t["iteration"]
    return None


def program_stats(blocks: list[Block], text: str = "") -> dict[str, float]:
    """Size of a program: blocks, tasks, features, rows, and the lines of the text that states it."""
    return {"blocks": len(blocks), "tasks": sum(len(b.tasks) for b in blocks), "features": max(len(b.union) for b in blocks), "rows": max(measure(b).N for b in blocks),
            "lines": sum(1 for line in text.splitlines() if line.strip() and not line.strip().startswith("#"))}


class Work:
    """Jobs, stages and tasks that Spark runs inside a ``with`` block, by its status tracker, and kernel passes by name."""

    def __init__(self, spark):
        self.spark, self.group = spark, f"work-{id(self)}"
        self.jobs = self.stages = self.tasks = 0

    def __enter__(self) -> "Work":
        self.spark.sparkContext.setJobGroup(self.group, "measured")
        return self

    def __exit__(self, *_) -> None:
        tracker = self.spark.sparkContext.statusTracker()
        jobs = tracker.getJobIdsForGroup(self.group)
        stages = {i for j in jobs if (info := tracker.getJobInfo(j)) for i in info.stageIds}
        self.jobs, self.stages = len(jobs), len(stages)
        self.tasks = sum(info.numCompletedTasks for i in stages if (info := tracker.getStageInfo(i)))
        self.spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


def bytes_read(df: DataFrame) -> int:
    """Bytes that a scan of the plan reads by the optimizer's estimate, after pruning of columns."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def reuse(block: Block) -> int:
    return len(overlap_components([set(t.features) for t in block.tasks])[0])


def rank_correlation(a: list[float], b: list[float]) -> float:
    """Spearman's correlation of predicted and measured costs."""
    ra, rb = (np.argsort(np.argsort(x)).astype(float) for x in (a, b))
    return float(np.corrcoef(ra, rb)[0, 1])


def frame(spark, rows: list[tuple[str, str, str, float, str]]) -> DataFrame:
    return spark.createDataFrame(rows, "workload string, plan string, metric string, value double, config string")
