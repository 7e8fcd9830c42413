"""Iterative solvers: ADMM on shared factors, IRLS, SGD, coordinate descent on a Gram; all with a start and a stop rule."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..functions.losses import Loss, logistic, sigmoid
from ..sources.tables import dropped, stored


@dataclass
class Stop:
    """Ends on a number of iterations, on a small change or residual, or on the user's own test of the trace."""

    iterations: int = 20
    tolerance: float = 0.0
    custom: Callable[[list[dict]], bool] | None = None

    def __call__(self, trace: list[dict]) -> bool:
        if len(trace) >= self.iterations:
            return True
        if self.custom and self.custom(trace):
            return True
        return bool(trace) and self.tolerance > 0 and trace[-1]["residual"] <= self.tolerance


@dataclass
class Fit:
    features: tuple[str, ...]
    weights: np.ndarray
    trace: list[dict] = field(default_factory=list)
    separable: bool = False

    def as_dict(self) -> dict[str, float]:
        return dict(zip(self.features, self.weights.tolist(), strict=True))


def random_start(features: tuple[str, ...], seed: int = 0, scale: float = 1.0) -> np.ndarray:
    return np.random.default_rng(seed).normal(0, scale, len(features))


def total_loss(df: DataFrame, features: list[str], target: str, loss: Loss, weights: np.ndarray, weight: str | None = None) -> np.ndarray:
    """Loss of many models (columns of ``weights``) in one pass."""
    w = weights.reshape(len(features), -1)

    def step(acc, m):
        a, b = m[:, : len(features)], m[:, len(features)]
        each = loss.value(a @ w, b[:, None])
        each = each * m[:, -1:] if weight else each
        s = each.sum(axis=0, keepdims=True)
        return s if acc is None else acc + s

    out = K.fold(df, [*features, target, *([weight] if weight else [])], step, lambda ms: sum(ms[1:], ms[0].copy()))
    return out.get(0, np.zeros((1, w.shape[1])))[0]


def _flat_lists(q: np.ndarray) -> pa.Array:
    """Rows of a matrix as lists, on one flat buffer."""
    return pa.ListArray.from_arrays(pa.array(np.arange(0, q.size + 1, q.shape[1]), pa.int32()), pa.array(np.ascontiguousarray(q).ravel()))


#: Elements that a worker's temporary matrices of a proximal step hold at a time.
SLICE = 250_000


def _slices(m: np.ndarray, width: int) -> Iterator[np.ndarray]:
    """Rows of a batch in slices whose matrices of ``width`` columns stay small, however many tasks there are."""
    step = max(64, SLICE // max(width, 1))
    return (m[i : i + step] for i in range(0, len(m), step))


def _start_noise(seed: int, draw: np.ndarray, t: int) -> np.ndarray:
    """A start of u per row and task from the row's own draw: uniform in [-1, 1), alike under retries and repartitioning."""
    k = np.arange(1, t + 1)[None, :] * 0.6180339887498949 + seed * 0.7548776662466927
    return 2.0 * np.mod(draw * 7919.0 + k, 1.0) - 1.0


def admm(df: DataFrame, sets: list[tuple[str, ...]], target: str, loss: Loss = logistic, rho: float | list[float] = 0.5, stop: Stop = Stop(10), start: list[np.ndarray] | None = None,
         weight: str | None = None, checkpoint_every: int = 5, with_loss: bool = False, strategy: str = "qr", state: str = "auto", seed: int | None = None) -> list[Fit]:
    """Splits every task into a linear block and independent scalar problems; all tasks share every pass.

    With q = A x + u, z = prox(q) and u = q - z, the next step needs A'(z - u) only.  ``strategy`` says how the linear block
    is served: ``qr`` factors once for all tasks and iterations, ``lazy`` forms each task's Gram again in each pass,
    ``eager`` does so on a stored copy of the needed columns, ``coreset_qr`` works on a weighted sample that the caller has
    drawn (``weight``).

    ``state`` says where q lives.  ``replay`` stores nothing per row: q follows from the weights of the steps so far, which
    a pass replays from the row itself, so the table is only ever read (work per row grows with the steps).  ``kept``
    carries q, one number per row and task, and writes it to the shared folder every ``checkpoint_every`` passes.  ``auto``
    replays up to 12 iterations.  ``seed`` starts u at random instead of zero (by the row's ``draw``).  ``seconds`` of a trace
    count from the call, so that an iteration's are what a run that stops there takes.
    """
    if strategy not in ("qr", "lazy", "eager", "coreset_qr"):
        raise ValueError(strategy)
    began = time.perf_counter()
    union = list(dict.fromkeys(f for s in sets for f in s))
    rhos = np.asarray(rho if isinstance(rho, list) else [rho] * len(sets), "f8")
    d, t = len(union), len(sets)
    chosen = [[union.index(f) for f in s] for s in sets]
    extra = [*([weight] if weight else []), *(["draw"] if seed is not None else [])]
    replay = state == "replay" or (state == "auto" and stop.iterations <= 12)
    names = [*union, target, *extra]
    rules = K.made(df, names) if replay and strategy != "eager" else {}  # only a pass that makes them itself is spared them
    plain = [n for n in K.carried(df, names) if n not in rules] if rules else names
    df = K.derive(df.select(*[F.col(n).cast("double").alias(n) for n in plain]).dropna(), rules)
    copy = stored(df, "admm") if strategy == "eager" else None
    df = copy if copy is not None else df
    factors = None
    if strategy in ("qr", "coreset_qr"):
        r = K.tsqr(df, union, weight).get(0, np.zeros((d, d)))
        factors = [K.triangle(r[:d][:, c])[: len(c)] for c in chosen]
    x = np.zeros((d, t))
    for k, c in enumerate(chosen):
        if start is not None:
            x[c, k] = start[k]
    ends = np.cumsum([0, d * t, t, *([] if factors is not None else [len(c) ** 2 for c in chosen])])
    begin = lambda m: _start_noise(seed, m[:, -1:], t) if seed is not None else 0.0

    def sums(acc: np.ndarray | None, m: np.ndarray, q: np.ndarray, x: np.ndarray) -> np.ndarray:
        acc = np.zeros((1, ends[-1])) if acc is None else acc
        a, b = m[:, :d], m[:, d : d + 1]
        z = loss.prox(q, b, rhos)
        v = 2 * z - q
        w = m[:, d + 1 : d + 2] if weight else 1.0
        acc[0, : ends[1]] += (a.T @ (v * w)).ravel()
        acc[0, ends[1] : ends[2]] += (loss.value(a @ x, b) * w).sum(axis=0)
        if factors is None:  # each task's own products, again in every pass
            for part in K.strips(np.hstack([a, np.sqrt(w)]) if weight else a):
                for k, c in enumerate(chosen):
                    K.add_products(acc[0, ends[k + 2] : ends[k + 3]], part[c] * part[d] if weight else part[c])
        return acc

    def solved(k: int, totals: np.ndarray) -> np.ndarray:
        c = chosen[k]
        right = totals[: ends[1]].reshape(d, t)[c, k]
        if factors is not None:
            return K.back_substitute(factors[k], _forward(factors[k], right))
        g = np.zeros((len(c) + 1, len(c) + 1))
        g[:-1, :-1], g[:-1, -1], g[-1, :-1] = totals[ends[k + 2] : ends[k + 3]].reshape(len(c), len(c)), right, right
        return K.gram_solve(g, list(range(len(c))), len(c))[0]

    add = lambda ms: sum(ms[1:], ms[0].copy())
    history: list[np.ndarray] = []

    def replayed(acc, m, steps: tuple[np.ndarray, ...]):
        for part in _slices(m, d + t):
            a, b = part[:, :d], part[:, d : d + 1]
            q = a @ steps[0] + begin(part)
            for now in steps[1:]:
                q = a @ now + q - loss.prox(q, b, rhos)
            acc = sums(acc, part, q, steps[-1])
        return acc

    def advance(x: np.ndarray, first: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                m = K.matrix(batch, names)
                q = m[:, :d] @ x
                if first:
                    q = q + begin(m)
                else:
                    old = K.matrix(batch, ["q"])
                    for mine, was, b in zip(_slices(q, d + t), _slices(old, d + t), _slices(m[:, d : d + 1], d + t), strict=True):
                        mine += was - loss.prox(was, b, rhos)
                yield pa.RecordBatch.from_arrays([*[batch.column(batch.schema.get_field_index(n)) for n in names], _flat_lists(q)], [*names, "q"])

        return run

    def held_step(acc, m, x: np.ndarray):
        for part in _slices(m, d + t):
            acc = sums(acc, part[:, :-t], part[:, -t:], x)
        return acc

    kinds = ", ".join(f"`{n}` double" for n in names) + ", q array<double>"
    traces: list[list[dict]] = [[] for _ in sets]
    table = None if replay else df.mapInArrow(advance(x, True), kinds)
    held: DataFrame | None = None
    files: DataFrame | None = None
    for i in range(1, stop.iterations + 1):
        if replay:
            history.append(x)
            totals = K.fold(df, names, lambda acc, m, steps=tuple(history): replayed(acc, m, steps), add)
        else:
            was = files
            if i % checkpoint_every == 0:
                table = files = stored(table, "admm")
            else:
                table = table.persist()
            totals = K.fold(table, [*names, "q"], lambda acc, m, x=x: held_step(acc, m, x), add)
            if held is not None:
                held.unpersist()
            if was is not files and was is not None:
                dropped(was)
            held = table
        totals = totals.get(0, np.zeros((1, ends[-1])))[0]
        new = np.zeros_like(x)
        for k, c in enumerate(chosen):
            new[c, k] = solved(k, totals)
            traces[k].append({"iteration": i, "loss_before": float(totals[ends[1] + k]), "residual": float(np.abs(new[:, k] - x[:, k]).max(initial=0.0)), "seconds": time.perf_counter() - began})
        x = new
        if all(stop(tr) for tr in traces):
            break
        table = None if replay else table.mapInArrow(advance(x, False), kinds)
    if with_loss:
        final = total_loss(df, union, target, loss, x, weight)
        for k in range(t):
            traces[k].append({"iteration": len(traces[k]) + 1, "loss_before": float(final[k]), "residual": 0.0})
    if held is not None:
        held.unpersist()
    dropped(*[f for f in (files, copy) if f is not None])
    return [Fit(s, x[c, k], traces[k]) for k, (s, c) in enumerate(zip(sets, chosen, strict=True))]


def admm_elastic_net(g: np.ndarray, chosen: list[int], target: int, lam: float, alpha: float = 1.0, rho: float = 1.0, free: frozenset[int] = frozenset(), iterations: int = 2000, tolerance: float = 1e-12) -> np.ndarray:
    """The same objective as :func:`coordinate_descent`, split into a ridge solve (factored once) and a soft threshold."""
    n = max(g[-1, -1], 1.0)
    a, c = g[np.ix_(chosen, chosen)] / n, g[chosen, target] / n
    penalty = np.array([0.0 if j in free else lam for j in chosen])
    low = np.linalg.cholesky(a + rho * np.eye(len(chosen)))
    z, u = np.zeros(len(chosen)), np.zeros(len(chosen))
    for _ in range(iterations):
        x = np.linalg.solve(low.T, np.linalg.solve(low, c + rho * (z - u)))
        old, q = z, x + u
        z = np.sign(q) * np.maximum(np.abs(q) - penalty * alpha / rho, 0.0) / (1 + penalty * (1 - alpha) / rho)
        u = q - z
        if max(np.abs(z - old).max(initial=0.0), np.abs(x - z).max(initial=0.0)) < tolerance:
            break
    return z


def _forward(r: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Solves R' y = c."""
    y = np.zeros(len(c))
    top = np.abs(np.diag(r)).max(initial=0.0)
    for i in range(len(c)):
        y[i] = 0.0 if abs(r[i, i]) <= K.RANK_TOLERANCE * top else (c[i] - r[:i, i] @ y[:i]) / r[i, i]
    return y


def tune_rho(df: DataFrame, features: tuple[str, ...], target: str, loss: Loss = logistic, grid: tuple[float, ...] = (0.1, 0.25, 0.5, 1.0, 1.9), stop: Stop = Stop(8)) -> list[tuple[float, Fit]]:
    """All penalties of the grid at once: they share the factor and every pass."""
    fits = admm(df, [features] * len(grid), target, loss, list(grid), stop, with_loss=True)
    return sorted(zip(grid, fits, strict=True), key=lambda p: p[1].trace[-1]["loss_before"])


def irls(df: DataFrame, sets: list[tuple[str, ...]], target: str, stop: Stop = Stop(25, 1e-10), start: list[np.ndarray] | None = None, ridge: float = 0.0, weight: str | None = None,
         held_out: list[int] | None = None, fold: str = "fold") -> list[Fit]:
    """Logistic regression (target 0/1) by reweighted least squares: one pass per iteration serves all tasks.

    With ``held_out`` task k leaves out the rows of that fold, so all fits of a cross-validation share every pass.
    """
    union = list(dict.fromkeys(f for s in sets for f in s))
    d, t = len(union), len(sets)
    chosen = [[union.index(f) for f in s] for s in sets]
    x = np.zeros((d, t))
    for k, c in enumerate(chosen):
        x[c, k] = start[k] if start is not None else 0.0
    extra = [*([weight] if weight else []), *([fold] if held_out else [])]
    names = [*union, target, *extra]
    df = K.complete(df.select(*dict.fromkeys([*names, *K.carried(df, names)])), names)
    fits = [Fit(s, x[c, k]) for k, (s, c) in enumerate(zip(sets, chosen, strict=True))]
    last, previous = np.full(t, np.inf), x.copy()
    widths, whole, done = [len(c) for c in chosen], [c == list(range(d)) for c in chosen], [False] * t
    ends = np.cumsum([t, *[n * n + n for n in widths]])
    while True:
        now = x

        def step(acc, m, done=tuple(done)):
            acc = np.zeros((1, ends[-1])) if acc is None else acc
            for part in (m[i : i + K.STRIP] for i in range(0, len(m), K.STRIP)):
                a, y = part[:, :d], part[:, d : d + 1]
                z = a @ now
                p = sigmoid(z)
                w = np.maximum(p * (1 - p), 1e-10)
                outer = np.ones((len(part), t)) * (part[:, d + 1 : d + 2] if weight else 1.0)
                if held_out:
                    outer = outer * (part[:, -1:] != np.asarray(held_out)[None, :])
                acc[0, :t] += ((np.logaddexp(0, z) - y * z) * outer).sum(axis=0)
                roots, miss, turned = (np.ascontiguousarray(v.T) for v in (np.sqrt(w * outer), (y - p) * outer, a))
                for k, c in enumerate(chosen):
                    if done[k]:
                        continue
                    own, n = turned if whole[k] else turned[c], widths[k]
                    acc[0, ends[k] + n * n : ends[k + 1]] += own @ miss[k]
                    K.add_products(acc[0, ends[k] : ends[k] + n * n], own * roots[k])
            return acc

        total = K.fold(df, names, step, lambda ms: sum(ms[1:], ms[0].copy())).get(0, np.zeros((1, ends[-1])))[0]
        new = x.copy()
        for k, c in enumerate(chosen):
            n, at = widths[k], ends[k]
            hessian, gradient = total[at : at + n * n].reshape(n, n), total[at + n * n : at + n * n + n]
            if done[k]:
                continue
            loss = float(total[k]) + 0.5 * ridge * float(x[c, k] @ x[c, k])
            if loss > last[k] + 1e-9 * abs(last[k]):  # the step was too long: halve it
                new[c, k] = 0.5 * (x[c, k] + previous[c, k])
                fits[k].trace.append({"iteration": len(fits[k].trace) + 1, "loss_before": loss, "residual": float(np.abs(new[c, k] - x[c, k]).max(initial=0.0))})
                continue
            last[k] = loss
            h, g = hessian + ridge * np.eye(n), gradient - ridge * x[c, k]
            move, _ = K.gram_solve(np.block([[h, g[:, None]], [g[None, :], np.zeros((1, 1))]]), list(range(n)), n)
            previous[c, k] = x[c, k]
            new[c, k] = x[c, k] + move
            fits[k].trace.append({"iteration": len(fits[k].trace) + 1, "loss_before": loss, "residual": float(np.abs(move).max(initial=0.0))})
            done[k] = stop(fits[k].trace)
        x = new
        if all(done[k] or stop(f.trace) for k, f in enumerate(fits)):
            break
    for k, c in enumerate(chosen):
        fits[k].weights = x[c, k]
        fits[k].separable = bool(np.abs(x[c, k]).max(initial=0.0) > 1e4)
    return fits


def logistic_cv(df: DataFrame, features: tuple[str, ...], target: str, k: int = 5, fold: str = "fold", ridge: float = 1e-6) -> list[tuple[int, int, float, float]]:
    """(fold, rows, mean training loss, mean held-out loss): shared passes for the k fits and one more for the scores."""
    fits = irls(df, [features] * k, target, held_out=list(range(k)), fold=fold, ridge=ridge)
    w = np.column_stack([f.weights for f in fits])
    d = len(features)

    def step(acc, m):
        z = m[:, :d] @ w
        s = np.vstack([(np.logaddexp(0, z) - m[:, d : d + 1] * z).sum(axis=0, keepdims=True), np.full((1, k), float(len(m)))])
        return s if acc is None else acc + s

    parts = K.fold(df.select(*features, target, fold).dropna(), [*features, target], step, lambda ms: sum(ms[1:], ms[0].copy()), fold)
    zero = np.zeros((2, k))
    out = []
    for i in range(k):
        own = parts.get(i, zero)
        rest = sum((p for j, p in sorted(parts.items()) if j != i), zero)
        out.append((i, int(own[1, i]), float(rest[0, i] / max(rest[1, i], 1)), float(own[0, i] / max(own[1, i], 1))))
    return out


def gradient_descent(df: DataFrame, features: tuple[str, ...], target: str, steps: int = 10, rate: float = 0.1, start: np.ndarray | None = None) -> Fit:
    """Fixed steps of full-batch descent on the mean squared loss, from one Gram: no pass per step."""
    columns = [*features, target]
    g = K.gram(df.dropna(subset=columns), columns).get(0, np.zeros((len(columns) + 1,) * 2))
    n, d = max(g[-1, -1], 1.0), len(features)
    x = np.zeros(d) if start is None else np.asarray(start, "f8").copy()
    trace = []
    for i in range(steps):
        slope = 2 * (g[:d, :d] @ x - g[:d, d]) / n
        trace.append({"iteration": i + 1, "loss_before": float(g[d, d] - 2 * x @ g[:d, d] + x @ g[:d, :d] @ x), "residual": float(np.abs(rate * slope).max(initial=0.0))})
        x = x - rate * slope
    return Fit(features, x, trace)


def sgd(df: DataFrame, features: tuple[str, ...], target: str, loss: Loss = logistic, epochs: int = 5, step: float = 0.1, start: np.ndarray | None = None, parallel: bool = True, batch: int = 32, u: str = "draw") -> Fit:
    return sgd_all(df, [features], target, loss, epochs, step, None if start is None else [start], parallel, batch, u)[0]


def sgd_all(df: DataFrame, sets: list[tuple[str, ...]], target: str, loss: Loss = logistic, epochs: int = 5, step: float = 0.1, start: list[np.ndarray] | None = None, parallel: bool = True, batch: int = 32, u: str = "draw") -> list[Fit]:
    """Mini-batch descent: each epoch shuffles by hash of row and epoch, partitions run on their own and their weights are averaged by rows.

    All models share every pass.  ``parallel=False`` runs one partition, the sequential reference.
    """
    union = list(dict.fromkeys(f for s in sets for f in s))
    d, t = len(union), len(sets)
    chosen = [[union.index(f) for f in s] for s in sets]
    mask, x = np.zeros((d, t)), np.zeros((d, t))
    for k, c in enumerate(chosen):
        mask[c, k] = 1.0
        x[c, k] = 0.0 if start is None else start[k]
    base = K.with_draw(df, u).select(*union, target, u).dropna()
    traces: list[list[dict]] = [[] for _ in sets]
    seen = 0
    schema = pa.schema([("key", pa.int32()), ("part", pa.int32()), ("n_rows", pa.int32()), ("data", pa.binary())])
    for epoch in range(epochs):
        order = F.xxhash64(F.col(u), F.lit(epoch))
        shuffled = base.withColumn("_o", order)
        shuffled = shuffled.repartition("_o") if parallel else shuffled.coalesce(1)
        shuffled = shuffled.sortWithinPartitions("_o").drop("_o", u)
        now, offset = x.copy(), seen

        def run(batches: Iterator[pa.RecordBatch], now=now, offset=offset) -> Iterator[pa.RecordBatch]:
            w, n, total = now.copy(), 0, np.zeros(t)
            for b in batches:
                m = K.matrix(b, [*union, target])
                for i in range(0, len(m), batch):
                    a, y = m[i : i + batch, :d], m[i : i + batch, d : d + 1]
                    z = a @ w
                    total += loss.value(z, y).sum(axis=0)
                    slope = -y * sigmoid(-y * z) if loss.name == "logistic" else np.where(y * z < 1, -y, 0.0) if loss.name == "hinge" else 2 * (z - y)
                    n += len(a)
                    w -= step / np.sqrt(1 + (offset + n) / batch) * (a.T @ slope) / len(a) * mask
            sums = np.vstack([w * n, total[None, :], np.full((1, t), float(n))])
            yield pa.RecordBatch.from_pylist([K._packed(0, TaskContext.get().partitionId(), sums)] if n else [], schema)

        met = K.meet_in_tree(shuffled.mapInArrow(run, K._SCHEMA), lambda ms: sum(ms[1:], ms[0].copy()), float(shuffled.sparkSession.conf.get("spark.sql.shuffle.partitions")))
        sums = met.get(0, np.zeros((d + 2, t)))
        n = float(sums[-1, 0])
        new = sums[:d] / n if n else x
        for k in range(t):
            traces[k].append({"iteration": epoch + 1, "loss_before": float(sums[d, k]), "residual": float(np.abs(new[:, k] - x[:, k]).max(initial=0.0))})
        x, seen = new, seen + int(n)
    return [Fit(s, x[c, k], traces[k]) for k, (s, c) in enumerate(zip(sets, chosen, strict=True))]


def sparse_logistic(df: DataFrame, width: int, target: str, nonzero: str = "nonzero", steps: int = 30, ridge: float = 1e-3, start: np.ndarray | None = None) -> Fit:
    """Logistic regression (target 0/1) on sparse rows by accelerated gradient passes; work follows the non-zeros.

    The last weight is the intercept.  The step is the inverse of the curvature bound mean |row|^2 / 4 + ridge, halved
    whenever the loss rises.
    """
    base = stored(df.select(nonzero, F.col(target).cast("double").alias("_y")).dropna(), "sparse")  # every step reads it again
    norm = base.agg(F.max(F.aggregate(nonzero, F.lit(1.0), lambda a, e: a + e["value"] * e["value"])).alias("m")).first()["m"] or 1.0
    rate = 1.0 / (0.25 * norm + ridge)
    x = np.zeros(width + 1) if start is None else np.asarray(start, "f8").copy()
    look, momentum, trace, last = x.copy(), 1.0, [], np.inf

    def one_pass(w: np.ndarray) -> tuple[np.ndarray, float, float]:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g, loss, n = np.zeros(width + 1), 0.0, 0
            for b in batches:
                column, y = b.column(0), b.column(1).to_numpy(zero_copy_only=False)
                flat = column.flatten()
                at, value = np.asarray(flat.field("index"), "i8"), np.asarray(flat.field("value"), "f8")
                rows = np.repeat(np.arange(len(y)), np.asarray(pa.compute.list_value_length(column)))
                z = np.bincount(rows, value * w[at], len(y)) + w[-1]
                miss = sigmoid(z) - y
                g[:width] += np.bincount(at, value * miss[rows], width)
                g[-1] += miss.sum()
                loss += float((np.logaddexp(0, z) - y * z).sum())
                n += len(y)
            yield pa.RecordBatch.from_pylist([K._packed(0, TaskContext.get().partitionId(), np.concatenate([g, [loss, n]])[None, :])], pa.schema([("key", pa.int32()), ("part", pa.int32()), ("n_rows", pa.int32()), ("data", pa.binary())]))

        parts = sorted(base.mapInArrow(run, K._SCHEMA).collect(), key=lambda r: r["part"])
        total = np.sum([np.frombuffer(r["data"], "f8") for r in parts], axis=0)
        n = max(total[-1], 1.0)
        return total[:-2] / n + ridge * np.append(w[:-1], 0.0), total[-2] / n + 0.5 * ridge * float(w[:-1] @ w[:-1]), n

    for i in range(steps):
        slope, loss, n = one_pass(look)
        if loss > last + 1e-12:
            look, momentum, rate = x.copy(), 1.0, rate * 0.5
            slope, loss, n = one_pass(look)
        new = look - rate * slope
        after = 0.5 * (1 + np.sqrt(1 + 4 * momentum**2))
        look = new + (momentum - 1) / after * (new - x)
        trace.append({"iteration": i + 1, "loss_before": loss * n, "residual": float(np.abs(new - x).max(initial=0.0))})
        x, momentum, last = new, after, loss
    dropped(base)
    return Fit((*[f"t_{i}" for i in range(width)], "one"), x, trace)


def coordinate_descent(g: np.ndarray, chosen: list[int], target: int, lam: float, alpha: float = 1.0, start: np.ndarray | None = None, free: frozenset[int] = frozenset(), sweeps: int = 2000, tolerance: float = 1e-12) -> np.ndarray:
    """Elastic net on a Gram: half the residual sum / n + lam (alpha |x|_1 + (1 - alpha)/2 |x|^2); ``free`` columns are not penalized."""
    n = max(g[-1, -1], 1.0)
    a, c = g[np.ix_(chosen, chosen)] / n, g[chosen, target] / n
    x = np.zeros(len(chosen)) if start is None else np.asarray(start, "f8").copy()
    grad = c - a @ x
    for _ in range(sweeps):
        biggest = 0.0
        for j in range(len(chosen)):
            if a[j, j] <= 0:
                continue
            penalty = 0.0 if chosen[j] in free else lam
            raw = grad[j] + a[j, j] * x[j]
            new = np.sign(raw) * max(0.0, abs(raw) - penalty * alpha) / (a[j, j] + penalty * (1 - alpha))
            move = new - x[j]
            if move:
                grad -= a[:, j] * move
                x[j] = new
                biggest = max(biggest, abs(move) * np.sqrt(a[j, j]))
        if biggest < tolerance:
            break
    return x


def lambda_max(g: np.ndarray, chosen: list[int], target: int, alpha: float = 1.0) -> float:
    """The smallest penalty at which every weight is zero."""
    return float(np.abs(g[chosen, target]).max(initial=0.0) / max(g[-1, -1], 1.0) / alpha)


def lasso_path(g: np.ndarray, chosen: list[int], target: int, lambdas: list[float], alpha: float = 1.0, free: frozenset[int] = frozenset()) -> list[tuple[float, np.ndarray]]:
    """Descending penalties, each started from the one before: the path adds no scan to its Gram."""
    out, x = [], None
    for lam in sorted(lambdas, reverse=True):
        x = coordinate_descent(g, chosen, target, lam, alpha, x, free)
        out.append((lam, x.copy()))
    return out
