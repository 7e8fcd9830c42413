"""Materialization strategies of a linear block: what is precomputed, and how every task is solved from it."""

from __future__ import annotations

import math
import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..functions.losses import squared
from ..sources.tables import dropped, stored
from . import cost
from .blocks import Block, RowSubset, Task, measure, split_components


@dataclass
class Solution:
    """Weights and (sampled or exact) residual sum of one task."""

    task: Task
    weights: np.ndarray
    rss: float
    n: float
    held_loss: float = float("nan")  # squared loss on the held-out fold, and its rows
    held_n: float = 0.0
    strategy: str = ""

    def row(self) -> tuple:
        return (self.task.task_id, self.task.rows.label, self.rss, self.n)


@dataclass
class Materialized:
    """Small factors per row subset (kind gram or qr), or a frame to scan when tasks run (kind scan)."""

    kind: str
    columns: list[str]
    factors: dict[RowSubset, np.ndarray] = field(default_factory=dict)
    frame: DataFrame | None = None
    weight: str | None = None
    rows: float = 0.0
    seconds: float = 0.0
    samples: dict[RowSubset, DataFrame] = field(default_factory=dict)  # a sample of its own per row subset
    folds: dict[int, np.ndarray] = field(default_factory=dict)  # factor of each fold, of which unions are made
    counts: dict[int, float] = field(default_factory=dict)
    copies: list[DataFrame] = field(default_factory=list)

    def free(self) -> None:
        """Removes the stored copies when no task needs them any more."""
        dropped(*self.copies)
        self.copies = []


def _only(found: dict[int, np.ndarray], d: int) -> np.ndarray:
    return found.get(0, np.zeros((d + 1, d + 1)))


def _fill_grams(block: Block, made: Materialized, df: DataFrame) -> None:
    """One Gram per row subset: one fold-keyed pass where subsets are unions of folds (sums of other folds), else a pass each."""
    columns, weight = made.columns, made.weight
    if made.samples:
        made.factors = {s: _only(K.gram(sample, columns, weight), len(columns)) for s, sample in made.samples.items()}
    elif not block.by_folds:
        made.factors = {s: _only(K.gram(s.apply(df, block.fold), columns, weight), len(columns)) for s in block.subsets}
    elif all(s.held_out is None for s in block.subsets):
        g = _only(K.gram(df, columns, weight), len(columns))
        made.factors = dict.fromkeys(block.subsets, g)
    else:
        made.folds = K.gram(df, columns, weight, block.fold)
        zero = np.zeros((len(columns) + 1,) * 2)
        made.factors = {s: sum((g for k, g in sorted(made.folds.items()) if k != s.held_out), zero) for s in block.subsets}
        made.counts = {k: float(g[-1, -1]) for k, g in made.folds.items()}


def _fill_triangles(block: Block, made: Materialized, df: DataFrame) -> None:
    columns, weight = made.columns, made.weight
    zero = np.zeros((len(columns),) * 2)
    if made.samples:
        made.factors = {s: K.tsqr(sample, columns, weight).get(0, zero) for s, sample in made.samples.items()}
    elif not block.by_folds:
        made.factors = {s: K.tsqr(s.apply(df, block.fold), columns, weight).get(0, zero) for s in block.subsets}
    elif all(s.held_out is None for s in block.subsets):
        made.factors = dict.fromkeys(block.subsets, K.tsqr(df, columns, weight).get(0, zero))
    else:
        made.folds = K.tsqr(df, columns, weight, block.fold)
        made.factors = {s: K.union_triangles([r for k, r in sorted(made.folds.items()) if k != s.held_out] or [zero]) for s in block.subsets}
        n = F.sum(weight) if weight else F.count("*")
        made.counts = {r["k"]: float(r["n"]) for r in df.groupBy(F.col(block.fold).cast("int").alias("k")).agg(n.alias("n")).collect()}


def _stored_plain(df: DataFrame, label: str) -> DataFrame:
    """A stored copy without the columns that follow from others; they are made anew when it is read."""
    rules = K.made(df, df.columns)
    copy = stored(df.drop(*rules), label)
    if not rules:
        return copy
    out = K.derive(copy, rules)
    out.stored_path = copy.stored_path
    return out


def _draw(df: DataFrame, union: list[str], target: str, m: float, draw: str, weighting: str, rows: float, boost: float | None) -> DataFrame:
    """A stored importance sample: leverage of every row from one triangle, then rows by it.

    ``boost`` is the chance of failure that is put up with: log2 of its inverse independent samples are drawn, a model of all
    features is fitted to each, and the sample whose model has the least loss on a uniform sample of the rows stays.
    """
    inverse, rank = K.inverse_triangle(K.tsqr(df, union).get(0, np.zeros((len(union),) * 2)))
    trials = 1 if boost is None else max(1, math.ceil(math.log2(1 / boost)))
    if trials == 1 and draw == "poisson":
        drawn = K.drawn_by_leverage(K.with_draw(df), union, inverse, m, rank)
        return _stored_plain(drawn.withColumn("w", F.lit(rows / m)) if weighting == "uniform" else drawn, "coreset")
    scored = K.leverage(K.with_draw(df), union, inverse)
    samples = []
    for t in range(trials):
        drawn = K.sample_rows(scored, F.col("leverage"), m, rank, draw, trial=t)
        drawn = drawn.withColumn("w", F.lit(rows / m)) if weighting == "uniform" else drawn
        samples.append(_stored_plain(drawn.drop("leverage"), "coreset"))
    if trials == 1:
        return samples[0]
    columns = [*union, target]
    zero = np.zeros((len(columns),) * 2)
    x = np.column_stack([K.subset_solve(K.tsqr(s, columns, "w").get(0, zero), list(range(len(union))))[0] for s in samples])
    from .solvers import total_loss

    unit = F.conv(F.substring(F.md5(F.concat_ws("|", F.col("draw").cast("string"), F.lit("holdout"))), 1, 8), 16, 10).cast("bigint") / 4294967296.0
    loss = total_loss(scored.where(unit < min(1.0, 10_000 / max(rows, 1.0))), union, target, squared, x)
    best = int(np.argmin(loss))
    dropped(*[s for i, s in enumerate(samples) if i != best])
    return samples[best]


def _narrow(block: Block, columns: list[str]) -> DataFrame:
    """Only the columns that the block needs, so that the scan reads no others; listwise complete rows."""
    extra = [c for c in (block.fold, "draw") if c in block.data.columns]
    need = list(dict.fromkeys([*columns, block.target, *extra, *K.carried(block.data, columns)]))
    predicates = any(s.predicate for s in block.subsets)
    df = block.data if predicates else block.data.select(*need)
    return K.complete(df, [*columns, block.target])


def materialize(block: Block, strategy: str, eps: float | None = None, rho: float = 0.1, rule: str = "practical", weighting: str = "importance", draw: str = "poisson", boost: float | None = None) -> Materialized:
    began = time.perf_counter()
    union, target = block.union, block.target
    columns = [*union, target]
    df = _narrow(block, union)
    eps = block.tasks[0].eps if eps is None else eps
    if strategy in ("lazy", "lazy_per_task"):
        out = Materialized("scan" if strategy == "lazy" else "per_task", columns, frame=df)
    elif strategy == "eager":
        kept = df if any(s.predicate for s in block.subsets) else df.select(*dict.fromkeys([*columns, *([block.fold] if block.fold in df.columns else [])]))
        copy = stored(kept, "eager")
        out = Materialized("scan", columns, frame=copy, copies=[copy])
    elif strategy == "naive":
        copy = stored(K.with_draw(df).where(F.col("draw") < rho), "sample")
        out = Materialized("scan", columns, frame=copy, copies=[copy])
    elif strategy in ("coreset", "coreset_qr"):
        m = cost.coreset_rows(len(union), eps, rule)
        stats = measure(block)
        if m >= stats.n:
            raise ValueError(f"a coreset of {m:.0f} rows is no smaller than the data ({stats.n:.0f})")
        out = Materialized("qr" if strategy == "coreset_qr" else "scan", columns, weight="w", rows=m)
        if any(s.predicate for s in block.subsets):  # subsets may overlap or leave rows out: each has a sample of its own
            for s in block.subsets:
                own = s.apply(df, block.fold)
                out.samples[s] = _draw(own, union, target, m, draw, weighting, stats.n, boost)
            out.copies = list(out.samples.values())
        else:
            out.frame = _draw(df, union, target, m, draw, weighting, stats.N, boost)
            out.copies = [out.frame]
        if strategy == "coreset_qr":
            _fill_triangles(block, out, out.frame)
    elif strategy == "qr":
        out = Materialized("qr", columns)
        _fill_triangles(block, out, df)
    elif strategy == "gram_shared":
        out = Materialized("gram", columns)
        _fill_grams(block, out, df)
    else:
        raise ValueError(strategy)
    out.seconds = time.perf_counter() - began
    return out


def _alone(block: Block, df: DataFrame) -> dict[str, np.ndarray]:
    """A Gram per task, each from its own columns and rows: one pass reads, but nothing that is computed is shared."""
    names = list(dict.fromkeys([*block.union, block.target]))
    place = {c: i for i, c in enumerate(names)}
    subsets = block.subsets
    flags = [f"_s{i}" for i in range(len(subsets))]
    cond = lambda s: F.expr(s.predicate) if s.predicate else F.col(block.fold) != s.held_out if s.held_out is not None else F.lit(True)
    rules = K.made(df, names)
    plain = [c for c in K.carried(df, names) if c not in rules]
    df = df.select(*[F.col(c).cast("double").alias(c) for c in plain], *rules, *[F.coalesce(cond(s), F.lit(False)).cast("double").alias(f) for s, f in zip(subsets, flags, strict=True)])
    work = [([place[c] for c in (*t.features, block.target)], len(names) + subsets.index(t.rows)) for t in block.tasks]
    every = [s.predicate is None and s.held_out is None for s in subsets]

    sizes = [(len(own) + 1) ** 2 for own, _ in work]
    ends = np.cumsum([0, *sizes])

    def step(acc, m):
        acc = np.zeros((1, ends[-1])) if acc is None else acc
        for a in K.strips(np.hstack([m, np.ones((len(m), 1))])):
            for k, (own, flag) in enumerate(work):
                mine = a[[*own, -1]]
                mine = mine if every[flag - len(names)] else mine[:, a[flag] == 1.0]
                K.add_products(acc[0, ends[k] : ends[k + 1]], mine)
        return acc

    flat = K.fold(df, [*names, *flags], step, lambda ms: sum(ms[1:], ms[0].copy())).get(0, np.zeros((1, ends[-1])))[0]
    parts = np.split(flat, ends[1:-1])
    return {t.task_id: g.reshape(int(math.isqrt(len(g))), -1) for t, g in zip(block.tasks, parts, strict=True)}


#: Elements of all tasks' matrices up to which the passes that run side by side carry them; beyond it tasks go in several passes.
#: A matrix of these passes through a Python worker, the heap and a shuffle at once for every partition.
ALONE_LIMIT = 8_000_000


def solve(block: Block, made: Materialized, threads: int = 4) -> list[Solution]:
    """Every task of the block from what was materialized; scans happen here only for the strategies that postpone them."""
    place = {c: i for i, c in enumerate(made.columns)}
    target = place[block.target]
    if made.kind == "per_task":
        groups, own = [[]], max(ALONE_LIMIT // max(threads, 1), max((len(t.features) + 2) ** 2 for t in block.tasks))
        room = own
        for t in block.tasks:
            room -= (len(t.features) + 2) ** 2
            if room < 0 and groups[-1]:
                groups.append([])
                room = own - (len(t.features) + 2) ** 2
            groups[-1].append(t)

        def served(ts: list[Task]) -> list[Solution]:
            """Products and weights of a few tasks; the matrices are gone when it returns."""
            found, out = _alone(block.with_tasks(ts), made.frame), []
            for t in ts:
                g = found.pop(t.task_id)
                out.append(Solution(t, *K.gram_solve(g, list(range(len(t.features))), len(t.features)), g[-1, -1]))
            return out

        with ThreadPoolExecutor(threads) as pool:
            return [s for part in pool.map(served, groups) for s in part]
    if made.kind == "scan":
        _fill_grams(block, made, made.frame)
    qr = made.kind == "qr"
    total = sum(made.counts.values())
    out = []
    for t in block.tasks:
        chosen = [place[f] for f in t.features]
        factor = made.factors[t.rows]
        x, rss = K.subset_solve(factor, chosen) if qr else K.gram_solve(factor, chosen, target)
        n = total - made.counts.get(t.rows.held_out, 0.0) if made.counts else float("nan") if qr else factor[-1, -1]
        s = Solution(t, x, rss, n)
        if t.rows.held_out is not None and made.counts:
            part = made.folds.get(t.rows.held_out)
            if part is not None:
                miss = float(((part[:, chosen] @ x - part[:, target]) ** 2).sum()) if qr else float(part[target, target] - 2 * x @ part[chosen, target] + x @ part[np.ix_(chosen, chosen)] @ x)
                s.held_loss, s.held_n = max(miss, 0.0), made.counts.get(t.rows.held_out, 0.0)
        out.append(s)
    return out


def run(block: Block, strategy: str = "auto", eps: float | None = None, threads: int = 4, disabled: frozenset[str] = frozenset(), **options) -> list[Solution]:
    """Chooses (where asked), materializes and solves; copies made on the way are removed."""
    if strategy == "auto":
        strategy = cost.choose(measure(block), block.tasks[0].eps if eps is None else eps, threads, disabled=disabled)
    parts = split_components(block) if strategy == "eager_split" else [block]
    out = []
    for part in parts:
        made = materialize(part, "eager" if strategy == "eager_split" else strategy, eps, **options)
        out += solve(part, made, threads)
        made.free()
    for s in out:
        s.strategy = strategy
    place = {t.task_id: i for i, t in enumerate(block.tasks)}
    return sorted(out, key=lambda s: place[s.task.task_id])


def weights_frame(spark, solutions: list[Solution], digits: int = 6) -> DataFrame:
    rows = [(s.task.task_id, s.task.rows.label, f, round(float(x), digits) + 0.0) for s in solutions for f, x in zip(s.task.features, s.weights, strict=True)]
    return spark.createDataFrame(rows, "task_id string, rows string, feature string, weight double")
