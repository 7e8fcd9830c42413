"""The analyst's session: data sets, feature sets and operators, run one by one or planned as a whole program."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..functions.losses import Loss, squared
from ..functions.losses import logistic as logistic_loss
from ..plans import compile as compiler
from ..plans import cost, multiblock, scheduler, solvers
from ..plans.blocks import ALL, Block, Task, measure
from ..plans.cache import ModelCache, hashed_sample, warm_from_parent, warm_from_sample, warm_nearby
from ..plans.compile import Op
from ..plans.matopt import LinearIO
from ..plans.multiblock import Physical
from ..plans.strategies import run
from . import evaluate, explore


@dataclass(frozen=True)
class FeatureSet:
    names: tuple[str, ...]

    def remove(self, *names: str) -> "FeatureSet":
        return FeatureSet(tuple(n for n in self.names if n not in names))

    def union(self, other: "FeatureSet") -> "FeatureSet":
        return FeatureSet(tuple(dict.fromkeys((*self.names, *other.names))))

    def intersect(self, other: "FeatureSet") -> "FeatureSet":
        return FeatureSet(tuple(n for n in self.names if n in other.names))

    def minus(self, other: "FeatureSet") -> "FeatureSet":
        return self.remove(*other.names)


def features(*names: str) -> FeatureSet:
    return FeatureSet(tuple(names))


@dataclass(frozen=True)
class DataSet:
    frame: DataFrame
    target: str
    pool: tuple[str, ...]

    def where(self, predicate) -> "DataSet":
        return DataSet(self.frame.where(predicate), self.target, self.pool)

    def retarget(self, target: str) -> "DataSet":
        return DataSet(self.frame, target, self.pool)


class Session:
    """``interactive``: an operator runs when it is called, planned by itself.  ``batch``: operators are logged; :meth:`final`
    compiles them into a graph, and wave by wave merges the blocks on one data set, chooses their strategies, stores the
    feature subsets that pay (``io``) and runs the blocks side by side.  Fits use all rows until :meth:`tolerance` allows samples.
    """

    def __init__(self, spark: SparkSession, mode: str = "interactive", threads: int = 4, disabled: frozenset[str] = frozenset(), io: LinearIO | None = None):
        if mode not in ("interactive", "batch"):
            raise ValueError(mode)
        self.spark, self.mode, self.threads, self.disabled, self.io = spark, mode, threads, disabled, io
        self.eps, self.metric, self.cache, self.log, self.results, self.report = None, "relative", ModelCache(), [], {}, []

    def tolerance(self, eps: float, metric: str = "relative") -> None:
        if eps <= 0:
            raise ValueError("the tolerance must be positive")
        self.eps, self.metric = eps, metric

    def dataset(self, source: str | DataFrame, target: str, exclude: tuple[str, ...] = ()) -> DataSet:
        df = self.spark.table(source) if isinstance(source, str) else source
        numeric = tuple(n for n, t in df.dtypes if t in ("double", "float", "int", "bigint", "smallint") and n not in (target, "u", "draw", "fold", *exclude))
        return DataSet(df, target, numeric)

    # -- immediate operators
    def correlation(self, fs: FeatureSet, ds: DataSet) -> DataFrame:
        return evaluate.correlation(ds.frame, list(fs.names))

    def _choice(self, block: Block) -> str:
        return cost.choose(measure(block), self.eps, self.threads, disabled=self.disabled)

    def cross_validate(self, loss: Loss, fs: FeatureSet, ds: DataSet, k: int = 5) -> DataFrame:
        strategy = self._choice(evaluate.cv_block(ds.frame, [fs.names], ds.target, k, eps=self.eps)) if loss.name == "squared" else "auto"
        return evaluate.cross_validate(ds.frame, fs.names, ds.target, k, loss, strategy=strategy, eps=self.eps, threads=self.threads)

    def _step(self, fs: FeatureSet, ds: DataSet, loss: Loss, score: str, sets: list[tuple[str, ...]]) -> dict:
        """Options of a step: the strategy that fits its block, and for iterative fits the parent's model as their start."""
        if not sets:
            return {}
        options = {"eps": self.eps, "threads": self.threads}
        if loss.name == "squared":
            block = evaluate.cv_block(ds.frame, sets, ds.target, 5, eps=self.eps) if score == "cv" else Block(ds.frame, ds.target, [Task(s, eps=self.eps, name=str(i)) for i, s in enumerate(sets)])
            return options | {"strategy": self._choice(block)}
        parent = self.cache.get("+".join(fs.names))
        return options | ({"start": [warm_from_parent(parent, s) for s in sets]} if parent and score != "cv" else {})

    def step_add(self, loss: Loss, fs: FeatureSet, ds: DataSet, score: str = "cv") -> FeatureSet:
        sets = [(*fs.names, f) for f in ds.pool if f not in fs.names]
        return FeatureSet(explore.step_add(ds.frame, fs.names, list(ds.pool), ds.target, score, loss, **self._step(fs, ds, loss, score, sets)).features)

    def step_drop(self, loss: Loss, fs: FeatureSet, ds: DataSet, score: str = "cv") -> FeatureSet:
        sets = [tuple(g for g in fs.names if g != f) for f in fs.names if f != "one"]
        return FeatureSet(explore.step_drop(ds.frame, fs.names, ds.target, score, loss, **self._step(fs, ds, loss, score, sets)).features)

    def least_squares(self, fs: FeatureSet, ds: DataSet, strategy: str = "auto"):
        block = Block(ds.frame, ds.target, [Task(fs.names, eps=self.eps)])
        return run(block, self._choice(block) if strategy == "auto" else strategy, self.eps, self.threads)

    def logistic(self, fs: FeatureSet, ds: DataSet, solver: str = "admm", stop: solvers.Stop | None = None, warm: str = "lowest_loss", iterations: int = 10):
        """Solvers: admm (targets -1 and 1), irls (targets 0 and 1), sgd.  ``warm``: where the start comes from: ``lowest_loss`` (of
        all cached models on a sample), ``nearby`` (the cached set that shares most), ``sample`` (a fit on a sample), ``none``.
        """
        start = None
        if warm == "sample" and solver == "irls":
            start = warm_from_sample(ds.frame, fs.names, ds.target)
        elif warm == "nearby":
            start = warm_nearby(self.cache, fs.names)
        elif warm == "lowest_loss" and self.cache.models:
            start = self.cache.best(fs.names, hashed_sample(ds.frame), ds.target, logistic_loss if solver != "irls" else logistic_01)[1]
        if solver == "irls":
            fit = solvers.irls(ds.frame, [fs.names], ds.target, stop or solvers.Stop(25, 1e-10), ridge=1e-8, start=[start] if start is not None else None)[0]
        elif solver == "admm":
            block = Block(ds.frame, ds.target, [Task(fs.names, eps=self.eps)])
            strategy = cost.choose(measure(block), self.eps, self.threads, disabled=self.disabled, among=("lazy_per_task", "qr"), executions=iterations)
            fit = solvers.admm(ds.frame, [fs.names], ds.target, stop=stop or solvers.Stop(iterations), start=[start] if start is not None else None, strategy="qr" if strategy == "qr" else "lazy")[0]
        else:
            fit = solvers.sgd(ds.frame, fs.names, ds.target, start=start)
        self.cache.put("+".join(fs.names), fs.names, fit.weights, float(len(fit.trace)))
        return fit

    def lasso(self, fs: FeatureSet, ds: DataSet, lam: float, alpha: float = 1.0, solver: str = "descent") -> dict[str, float]:
        columns = [*fs.names, ds.target]
        g = K.gram(ds.frame.dropna(subset=columns), columns)[0]
        free = frozenset(i for i, n in enumerate(fs.names) if n == "one")
        solve = solvers.coordinate_descent if solver == "descent" else solvers.admm_elastic_net
        return dict(zip(fs.names, solve(g, list(range(len(fs.names))), len(fs.names), lam, alpha, free=free).tolist(), strict=True))

    # -- programs
    def add(self, op: Op) -> str:
        """Logs an operator; in interactive mode it runs at once, as a program of one wave."""
        compiler.build_graph([*self.log, op])
        self.log.append(op)
        if self.mode == "interactive":
            self._wave([op.name])
        return op.name

    def add_block(self, name: str, ds: DataSet, tasks: list[Task], needs: tuple[str, ...] = ()) -> str:
        return self.add(Op(name, "regress", ds.frame, ds.target, eps=self.eps, tasks=tuple(tasks), after=needs))

    def add_cross_validation(self, name: str, ds: DataSet, fs: FeatureSet | str, k: int = 5, needs: tuple[str, ...] = ()) -> str:
        return self.add(Op(name, "cv", ds.frame, ds.target, getattr(fs, "names", fs), eps=self.eps, k=k, after=needs))

    def add_step(self, name: str, kind: str, ds: DataSet, fs: FeatureSet | str, pool: tuple[str, ...] = (), score: str = "aic", needs: tuple[str, ...] = ()) -> str:
        """``step_add`` or ``step_drop``; ``fs`` may name an earlier step, whose outcome it takes."""
        return self.add(Op(name, kind, ds.frame, ds.target, getattr(fs, "names", fs), eps=self.eps, score=score, pool=pool, after=needs))

    def call(self, name: str, fn: Callable[[dict], object], needs: tuple[str, ...] = ()) -> str:
        """An opaque host function: a black box that gets the results of what it needs."""
        return self.add(Op(name, "host", fn=fn, after=needs))

    def _sets(self) -> dict[str, tuple[str, ...]]:
        return {n: r.features for n, r in self.results.items() if isinstance(r, explore.Step)}

    def _planned(self, names: list[str]) -> list[Physical]:
        ops = {o.name: o for o in self.log}
        blocks = [b for n in names if ops[n].kind != "host" and compiler.features_of(ops[n], self._sets()) is not None and (b := compiler.block_of(ops[n], self._sets()))]
        return multiblock.plan(blocks, self.eps, self.threads, self.disabled, merging=self.mode == "batch") if blocks else []

    def _wave(self, names: list[str]) -> None:
        ops, done = {o.name: o for o in self.log}, dict(self.results)
        planned = self._planned(names)
        self.report += [(sorted({t.name.split("/")[0] for t in p.block.tasks}), p.strategy, p.price, multiblock.scans(p.strategy, p.block)) for p in planned]
        found = multiblock.execute(planned, self.eps, self.threads, self.io) if planned else {}
        hosts = [n for n in names if ops[n].kind == "host"]
        for n in names:
            if n not in hosts:
                rows = next((measure(p.block).n for p in planned if any(t.name.startswith(n + "/") for t in p.block.tasks)), 0.0)
                self.results[n] = compiler.outcome(ops[n], found, self._sets(), rows)
        self.results.update(zip(hosts, scheduler.pooled([lambda n=n: ops[n].fn(done) for n in hosts], self.threads, self.spark), strict=True))

    def plan(self) -> list[tuple[list[str], str, float]]:
        """What :meth:`final` will run, as far as feature sets are known without running: names, strategy, price per merged block."""
        graph = compiler.build_graph(self.log)
        out = []
        for wave in scheduler.greedy_batches(graph.edges):
            out += [(sorted({t.name.split("/")[0] for t in p.block.tasks}), p.strategy, p.price) for p in self._planned(wave)]
        return out

    def final(self, fs: FeatureSet | None = None) -> dict[str, object]:
        """Ends the program; in batch mode this is when it is planned and run, wave by wave."""
        if self.mode == "batch":
            self.results, self.report = {}, []
            for wave in scheduler.greedy_batches(compiler.build_graph(self.log).edges):
                self._wave(wave)
        return dict(self.results)


#: The logistic loss for targets 0 and 1, for scoring models that IRLS will start from.
logistic_01 = Loss("logistic_01", lambda z, b: np.logaddexp(0, z) - b * z, lambda z, b: F.log1p(F.exp(z)) - b * z, logistic_loss.prox)

__all__ = ["Session", "FeatureSet", "DataSet", "features", "ALL", "squared"]
