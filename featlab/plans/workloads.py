"""Experiment workloads on the given tables: five programs, measured sweeps, size grid, lesions, warm starts, plans."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from ..functions import kernels as K
from ..functions.losses import logistic
from ..operators.evaluate import aic_logistic, aic_ls
from ..operators.explore import exhaustive, subsets
from ..sources import designs as D
from ..sources.tables import dropped, kept, read, stored
from . import baselines, cost, matopt, metrics, multiblock, scheduler, solvers, strategies
from .blocks import Block, BlockStats, Task, folds, measure
from .cache import ModelCache, scenarios

#: Rows and features of the five public data sets that the programs stand for (fixed values).
PUBLISHED = {"kdd": (191_000, 481), "census": (109_000, 161), "music": (515_000, 91), "fund": (74_000_000, 16), "house": (2_000_000, 10)}


def drop_tasks(names: list[str], keep: tuple[str, ...] = ("one",), limit: int | None = None, eps: float = 0.01) -> list[Task]:
    """One task per dropped feature."""
    sets = [tuple(g for g in (*keep, *names) if g != f) for f in names]
    return [Task(s, eps=eps, name=f"drop_{f}") for f, s in zip(names[:limit], sets, strict=False)]


# ---- the five programs

#: Bytes of doubles up to which a design is stored: beyond the heap, features that a pass makes itself cost less than reading them.
WIDE_LIMIT = 1 << 30
_derived: dict[tuple, tuple[DataFrame, list[str]]] = {}


#: Bytes of doubles up to which a design lies in Spark's cache as well: a heap may be small, and stored columns are read as they are.
CACHE_LIMIT = 1 << 30


def fits(df: DataFrame, width: int | None = None, limit: int | None = None) -> bool:
    return 8.0 * df.count() * (width or len(df.columns)) <= min(WIDE_LIMIT, limit or WIDE_LIMIT)


def cached(df: DataFrame) -> DataFrame:
    """The design in Spark's cache where it is small enough to lie there."""
    return df.persist() if fits(df, limit=CACHE_LIMIT) else df


def wide(spark: SparkSession, sf_dir: str, width: int) -> tuple[DataFrame, list[str]]:
    """The first ``width`` features of the 161-feature design.

    It is derived once a session and stored while it stays below ``WIDE_LIMIT``.  Of a larger one only the columns that the others
    follow from are stored, which takes a fraction of the space; they come along, so that a pass in Python is sent them and makes
    the features itself.
    """
    first = ("one", "y", "y01", "ypm", "draw", "fold")
    key = (spark.sparkContext.applicationId, sf_dir)
    if fits(D.joined_lines(spark, sf_dir, wide=True), 167):
        df = kept(spark, "wide", sf_dir, lambda: (lambda df, names: df.select(*first, *names))(*D.line_wide(spark, sf_dir, 161)))
        names = df.columns[6 : 6 + width]
        return df.select(*first, *names), names
    if key not in _derived:
        df, names = D.line_wide(spark, sf_dir, 161)
        narrow = kept(spark, "wide_narrow", sf_dir, lambda: df.select(*dict.fromkeys([*first, *K.carried(df, names)])))
        _derived[key] = K.derive(narrow, K.made(df, names)), names
    df, names = _derived[key][0], _derived[key][1][:width]
    return df.select(*dict.fromkeys([*first, *names, *K.carried(df, names)])), names


def document_groups(spark: SparkSession, sf_dir: str, groups: int = 6, buckets: int = 474) -> tuple[DataFrame, list[list[str]]]:
    """Labelled documents with 7 ratios and hashed tokens (481 features), standardized, in groups that don't overlap."""
    df = D.documents(spark, sf_dir, buckets)
    names = ["letter_ratio", "digit_ratio", "punct_ratio", "upper_ratio", "newline_ratio", "log_chars", "distinct_ratio", *[f"t_{i}" for i in range(buckets)]]
    df = D.standardized(df, names).withColumn("fold10", (D.F.col("draw") * 10).cast("int"))
    return df.select("one", "y01", "ypm", "draw", "fold10", *["z_" + n for n in names]), [["z_" + n for n in names[g::groups]] for g in range(groups)]


def program_blocks(spark: SparkSession, sf_dir: str) -> dict[str, list[Block]]:
    """Blocks of the five programs whose feature sets are known before they run (the first step of the chained ones)."""
    docs, groups = document_groups(spark, sf_dir)
    line, names = wide(spark, sf_dir, 161)
    small, ev = D.line(spark, sf_dir), D.events(spark, sf_dir)
    chain = lambda k: [Block(line, "y", [Task(t.features, name=f"{i}_{t.task_id}") for t in drop_tasks(names[i:k])]) for i in range(4)]
    return {
        "kdd": [Block(docs, "y01", [Task(("one", *g), r, logistic, name=f"{i}@{r.label}") for r in folds(10)], "fold10", 10) for i, g in enumerate(groups)],
        "census": chain(161), "music": chain(91),
        "fund": [Block(small, "y", [Task(("one", *s)) for s in subsets(D.LINE16, 12)])],
        "house": [Block(ev, "y", [Task(("one", *s)) for s in subsets(D.EVENT10, 3)])],
    }


def _linear(block: Block, plan: str, eps: float, threads: int) -> list[strategies.Solution]:
    if plan == "vanilla":
        return baselines.vanilla([block], threads)[0]
    return (baselines.dbopt if plan == "dbopt" else baselines.full)([block], eps, threads)[0]


def _logistic(df: DataFrame, sets: list[tuple[str, ...]], plan: str, parent: np.ndarray | None, names: tuple[str, ...]) -> list[solvers.Fit]:
    """Logistic fits of all sets: every task on its own products again in each pass, or all on one factor from a warm start."""
    if plan == "full":
        at = {n: i for i, n in enumerate(names)}
        start = None if parent is None else [parent[[at[f] for f in s]] for s in sets]
        return solvers.admm(df, sets, "ypm", logistic, 0.1, solvers.Stop(10, 1e-3), start=start, state="replay", with_loss=True)
    return solvers.irls(df, sets, "y01", solvers.Stop(6, 1e-3), ridge=1e-6)


def chain_program(df: DataFrame, names: list[str], losses: tuple[str, ...], plan: str, eps: float = 0.01, threads: int = 4, accurate: bool = True, known: dict | None = None) -> dict:
    """Drops in sequence, each on the set that the one before returned, by AIC; ``accurate``: their losses are held against the
    least, which takes ``checking`` seconds (``known``: see :func:`metrics.accuracy`).
    """
    features, out = ("one", *names), {"tasks": 0, "excess": 0.0, "dropped": [], "strategies": [], "checking": 0.0}
    n = float(df.count())
    for loss in losses:
        order = [f for f in features if f != "one"]
        sets = [tuple(g for g in features if g != f) for f in order]
        if loss == "squared":
            block = Block(df, "y", [Task(s, eps=eps, name=f"drop_{f}") for f, s in zip(order, sets, strict=True)])
            found = _linear(block, plan, eps, threads)
            if accurate:
                seconds, each = metrics.wall(lambda block=block, found=found: metrics.accuracy(block, found, known))  # all tasks
                out["excess"] = max(out["excess"], *[a["relative_excess"] for a in each])
                out["checking"] += seconds
            out["strategies"].append(found[0].strategy or "lazy_per_task")
            scores = [aic_ls(s.rss, n, len(s.task.features)) for s in found]
        else:
            parent = solvers.irls(df, [features], "y01", solvers.Stop(8, 1e-3), ridge=1e-6)[0].weights if plan == "full" else None
            fits = _logistic(df, sets, plan, parent, features)
            out["strategies"].append("admm_qr" if plan == "full" else "irls")
            scores = [aic_logistic(f.trace[-1]["loss_before"], len(f.features)) for f in fits]
            if accurate and plan == "full":  # the chosen set's loss against its optimum
                began = time.perf_counter()
                f = fits[min(range(len(order)), key=lambda i: scores[i])]
                optimum = solvers.irls(df, [f.features], "y01", solvers.Stop(12, 1e-6), ridge=1e-6, start=[f.weights])[0].weights
                got, least = solvers.total_loss(df, list(f.features), "ypm", logistic, np.column_stack([f.weights, optimum]))
                out["excess"] = max(out["excess"], float(got / least - 1))
                out["checking"] += time.perf_counter() - began
        best = min(range(len(order)), key=lambda i: (round(scores[i], 9), order[i]))
        features = sets[best]
        out["tasks"] += len(order)
        out["dropped"].append(order[best])
    return out


def cv_program(df: DataFrame, groups: list[list[str]], plan: str, k: int = 10, fold: str = "fold10") -> dict:
    """Cross-validations of logistic fits on groups that don't overlap: one block a group, or all merged into one pass an iteration."""
    parts = [list(range(len(groups)))] if plan == "full" else [[g] for g in range(len(groups))]
    losses = []
    for part in parts:
        sets = [("one", *groups[g]) for g in part for _ in range(k)]
        held = [i for _ in part for i in range(k)]
        fits = solvers.irls(df, sets, "y01", solvers.Stop(8, 1e-3), held_out=held, fold=fold, ridge=1.0)
        for g, lo in zip(part, range(0, len(fits), k), strict=True):
            names = ["one", *groups[g]]
            z = np.column_stack([f.weights for f in fits[lo : lo + k]])

            def step(acc, m, d=len(names), z=z):
                s = (np.logaddexp(0, m[:, :d] @ z) - m[:, d : d + 1] * (m[:, :d] @ z)).sum(axis=0)
                s = np.vstack([s, np.full(k, float(len(m)))])
                return s if acc is None else acc + s

            by = K.fold(df.select(*names, "y01", fold), [*names, "y01"], step, lambda ms: sum(ms[1:], ms[0].copy()), fold)
            losses.append((g, sum(by[i][0, i] for i in by if i < k) / sum(by[i][1, i] for i in by if i < k)))
    return {"tasks": k * len(groups), "excess": 0.0, "held_out": [float(x) for _, x in sorted(losses)], "strategies": ["irls"]}


def sets_program(df: DataFrame, names: list[str], least: int, plan: str, eps: float, threads: int, known: dict | None = None) -> dict:
    """All sets of at least ``least`` features in one block, by AIC."""
    block = Block(df, "y", [Task(("one", *s), eps=eps) for s in subsets(names, least)])
    found = _linear(block, plan, eps, threads)
    n = measure(block).n
    best = min(found, key=lambda s: aic_ls(s.rss, n, len(s.task.features)))
    checking, each = metrics.wall(lambda: metrics.accuracy(block, found, known))
    return {"tasks": len(found), "excess": max(a["relative_excess"] for a in each), "checking": checking, "best": ",".join(best.task.features[1:]), "strategies": [found[0].strategy or "lazy_per_task"]}


def run_program(spark: SparkSession, sf_dir: str, name: str, plan: str, eps: float = 0.01, threads: int = 4, known: dict | None = None) -> dict:
    """One of the five programs under one plan, at its full list of tasks (``known``: see :func:`metrics.accuracy`)."""
    if name == "kdd":
        df, groups = document_groups(spark, sf_dir)
        return cv_program(stored(df, "kdd") if plan != "vanilla" else df, groups, plan)
    if name == "census":
        df, names = wide(spark, sf_dir, 161)
        return chain_program(cached(df), names, ("squared", "squared", "squared", "logistic"), plan, eps, threads, known=known)
    if name == "music":
        df, names = wide(spark, sf_dir, 91)
        first = chain_program(cached(df), names, ("squared", "squared"), plan, eps, threads, known=known)
        emb = D.standardized(D.embeddings(spark, sf_dir), [f"e_{i}" for i in range(64)]).withColumn("fold10", (D.F.col("draw") * 10).cast("int")).persist()
        rest = [cv_program(emb, [[f"z_e_{i}" for i in range(g, 64, 10)] for g in range(10)], plan), cv_program(emb, [[f"z_e_{(i * 7 + g) % 64}" for i in range(6)] for g in range(10)], plan)]
        return {"tasks": first["tasks"] + sum(r["tasks"] for r in rest), "excess": first["excess"], "checking": first["checking"], "dropped": first["dropped"], "strategies": first["strategies"] + [r["strategies"][0] for r in rest]}
    df, names = (D.line(spark, sf_dir), D.LINE16) if name.startswith("fund") else (D.events(spark, sf_dir), D.EVENT10)
    least = {"fund": 12, "fund_137": 14, "house": 3, "house_386": 6}[name]
    return sets_program(cached(D.standardized(df, names).select("one", "y", "draw", "fold", *["z_" + n for n in names])), ["z_" + n for n in names], least, plan, eps, threads, known)


def end_to_end(spark: SparkSession, sf_dir: str, name: str, eps: float = 0.01, threads: int = 4) -> DataFrame:
    """Seconds of the direct program, the classical-view system and the full system on one program at its full list of tasks,
    their ratios, the largest loss excess over all linear tasks, and whether all three reach the same answer.  The seconds are those
    of the program; what its losses are held against is no part of it, and is formed once for all three.
    """
    rows, answers, known = [], {}, {}
    for plan in ("vanilla", "dbopt", "full"):
        seconds, got = metrics.wall(lambda plan=plan: run_program(spark, sf_dir, name, plan, eps, threads, known))
        seconds, answers[plan] = seconds - got.get("checking", 0.0), got
        rows += [(name, plan, "seconds", seconds, ",".join(dict.fromkeys(got["strategies"]))), (name, plan, "tasks", float(got["tasks"]), ""), (name, plan, "relative_excess", got["excess"], "")]
        spark.catalog.clearCache()
    base = next(r[3] for r in rows if r[1] == "full" and r[2] == "seconds")
    rows += [(name, p, "slowdown_over_full", metrics.ratio(next(r[3] for r in rows if r[1] == p and r[2] == "seconds"), base), "") for p in ("vanilla", "dbopt")]
    same = [all(answers[p].get(k) == answers["vanilla"].get(k) for k in ("dropped", "best")) for p in ("dbopt", "full")]
    rows += [(name, p, "same_answer", float(s), "") for p, s in zip(("dbopt", "full"), same, strict=True)]
    return metrics.frame(spark, rows)


def two_backends(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The classical-view system against the direct program on a row store (CSV, every column of every row is read) and on a
    columnar one: a projected copy pays on the first only.
    """
    df, names = wide(spark, sf_dir, 161)
    some = names[:6]
    own = cached(df.select("one", "y", "draw", "fold", *names))
    own.count()
    out = []
    for layout, fmt in (("row", "csv"), ("column", "parquet")):
        path = stored(spark.range(1), "backend").stored_path + "-" + fmt
        own.write.format(fmt).option("header", "true").save(path)
        reader = spark.read.format(fmt).schema(own.schema)
        table = (reader.option("header", "true") if fmt == "csv" else reader).load(path)
        blocks = [Block(table, "y", [t]) for t in drop_tasks(some)]  # no operator knows of the others
        one = Block(table, "y", drop_tasks(some))
        direct, _ = metrics.wall(lambda b=blocks: [strategies.run(x, "lazy_per_task") for x in b])
        copied, _ = metrics.wall(lambda b=one: _on_copy(b))
        out += [("backends", layout, "direct_seconds", direct, ""), ("backends", layout, "eager_seconds", copied, ""), ("backends", layout, "speedup", metrics.ratio(direct, copied), "")]
    own.unpersist()
    return metrics.frame(spark, out)


def _on_copy(block: Block) -> None:
    copy = stored(block.data.select(*block.union, block.target, "draw", "fold"), "eager")
    for t in block.tasks:
        strategies.run(Block(copy, block.target, [t]), "lazy_per_task")
    dropped(copy)


def task_counts(spark: SparkSession) -> DataFrame:
    """Blocks and tasks of the five programs, from their definitions."""
    chain = lambda d, k: sum(d - i for i in range(k))
    rows = [("kdd", 6, 60), ("census", 4, chain(161, 4)), ("music", 4, chain(91, 2) + 200), ("fund_137", 1, len(subsets(D.LINE16, 14))), ("fund", 1, len(subsets(D.LINE16, 12))),
            ("house_386", 1, len(subsets(D.EVENT10, 6))), ("house", 1, len(subsets(D.EVENT10, 3)))]
    return spark.createDataFrame(rows, "program string, blocks int, tasks int")


# ---- sweeps

def published_stats(name: str, rows: int | None = None) -> BlockStats:
    """Block statistics at a published size (or ``rows`` rows): all drops of one feature, or all large subsets of the two tall sets."""
    n, d = PUBLISHED[name]
    n = n if rows is None else rows
    size, sets = {"fund": (12.5, 2517), "house": (5.0, 968)}.get(name, (d - 1.0, min(d, 200)))
    return BlockStats(n, d, n, size, sets, 1, d / size, 1.0)


def error_sweep(spark: SparkSession, sf_dir: str, eps: tuple[float, ...] = (0.001, 0.01, 0.1, 0.5)) -> DataFrame:
    """Coreset rows over data rows at the published widths and the rows of the given tables, and what the planner chooses."""
    labels, lines, events = (read(spark, sf_dir, t).agg(D.F.count(c)).first()[0] for t, c in (("labels", "quality"), ("lineitem", "l_extendedprice"), ("events", "value")))
    sizes = {"kdd": labels, "census": lines, "music": lines, "fund": lines, "house": events}
    rows = [(name, x, round(cost.coreset_rows(d, x) / sizes[name], 6), cost.choose(published_stats(name, sizes[name]), x)) for name, (_, d) in PUBLISHED.items() for x in eps]
    return spark.createDataFrame(rows, "program string, eps double, coreset_share double, choice string")


def overlap_sets(names: list[str], size: int, sets: int, component: int, seed: int = 0) -> list[tuple[str, ...]]:
    """Random sets of ``size`` features whose largest overlap component has about ``component`` features."""
    rng = np.random.default_rng(seed)
    groups = [names[i : i + component] for i in range(0, len(names) - component + 1, component)] or [names]
    return [tuple(sorted(rng.choice(groups[k % len(groups)], min(size, component), replace=False).tolist())) for k in range(sets)]


SWEEPS: dict[str, tuple] = {"eps": (0.01, 0.05, 0.1, 0.5), "d": (10, 100, 161), "f": (1, 10, 20, 50), "overlap": (10, 20, 40, 160), "threads": (1, 2, 4)}
COMPARED = ("lazy_per_task", "qr", "coreset", "coreset_qr")


def timed(strategy: str, work: Callable[[], object], done: dict[str, float]) -> float:
    """Seconds of a strategy at one of several tolerances on the same tasks: only samples depend on the tolerance, so the others,
    whose work is the same to the last product, run once and their seconds are kept in ``done``.
    """
    if strategy in ("coreset", "coreset_qr"):
        return metrics.wall(work)[0]
    if strategy not in done:
        done[strategy] = metrics.wall(work)[0]
    return done[strategy]


def sweep_blocks(df: DataFrame, names: list[str], axis: str) -> list[tuple[float, Block, float]]:
    """(value, block, eps) per point of an axis; the other parameters stay at a middle setting."""
    out = []
    for v in SWEEPS[axis]:
        eps = v if axis == "eps" else 0.1
        if axis == "d":
            tasks = drop_tasks(names[:v], limit=10, eps=eps)
        elif axis == "f":
            tasks = drop_tasks(names[:50], limit=v, eps=eps)
        elif axis == "overlap":
            tasks = [Task(("one", *s), eps=eps, name=str(i)) for i, s in enumerate(overlap_sets(names[:160], 10, 16, v))]
        else:
            tasks = drop_tasks(names[:20], limit=20, eps=eps)
        out.append((float(v), Block(df, "y", tasks), eps))
    return out


def measured_sweep(spark: SparkSession, sf_dir: str, axis: str) -> DataFrame:
    """Seconds of each feasible strategy along one axis beside its price, on the 161-feature design, and per point the rank
    correlation of prices and seconds.
    """
    df, names = wide(spark, sf_dir, 161)
    df = cached(df)
    df.count()
    strategies.run(Block(df, "y", drop_tasks(names[:5])), "qr")  # workers are up
    rows, done = [], {}
    for value, block, eps in sweep_blocks(df, names, axis):
        s = measure(block)
        threads = int(value) if axis == "threads" else 1
        point = []
        for strategy in COMPARED:
            if not cost.feasible(strategy, s, eps):
                continue
            if axis == "threads" and strategy == "lazy_per_task":  # tasks as requests of their own, so many at a time
                work = lambda: scheduler.pooled([lambda t=t: strategies.run(Block(df, "y", [t]), "lazy_per_task") for t in block.tasks], threads, spark)  # noqa: E731, B023
            else:
                work = lambda strategy=strategy: strategies.run(block, strategy, eps)  # noqa: E731, B023
            seconds = timed(strategy, work, done) if axis == "eps" else metrics.wall(work)[0]
            point.append((strategy, seconds, cost.price(strategy, s, eps, threads)))
        best = min(point, key=lambda p: p[1])[0]
        rank = metrics.rank_correlation([p[1] for p in point], [p[2] for p in point]) if len(point) > 2 else float("nan")
        rows += [(axis, value, name, seconds, price, name == best, float(s.component), rank) for name, seconds, price in point]
    df.unpersist()
    return spark.createDataFrame(rows, "axis string, value double, strategy string, seconds double, price double, fastest boolean, component double, rank_correlation double")


def iterations_sweep(spark: SparkSession, sf_dir: str, iterations: tuple[int, ...] = (1, 2, 5, 10), width: int = 160, tasks: int = 16) -> DataFrame:
    """Nonlinear tasks: seconds of lazy linear blocks (each task's Gram in each pass) against one factor for all iterations.

    A run of few iterations does what a longer one does first, so each strategy runs once, to the most iterations asked for.
    """
    df, names = wide(spark, sf_dir, 161)
    df = cached(df.select(*dict.fromkeys(["one", "ypm", *names[:width], *K.carried(df, names[:width])])))
    df.count()
    sets = [("one", *[n for j, n in enumerate(names[:width]) if j != k]) for k in range(tasks)]
    rows = []
    solvers.admm(df, sets[:1], "ypm", logistic, 0.5, solvers.Stop(1))  # workers are up
    traces = {s: solvers.admm(df, sets, "ypm", logistic, 0.5, solvers.Stop(max(iterations)), strategy=s, state="replay")[0].trace for s in ("qr", "lazy")}
    for k in iterations:
        rows += [("iterations", float(k), s, float(tr[k - 1]["seconds"]), float(tr[k - 1]["loss_before"])) for s, tr in traces.items()]
    df.unpersist()
    return spark.createDataFrame(rows, "axis string, value double, strategy string, seconds double, loss double")


def lesion_study(spark: SparkSession, sf_dir: str, axes: tuple[str, ...] = ("eps", "f", "overlap")) -> DataFrame:
    """Largest measured slowdown over the sweeps when a strategy (sampling as a family) is taken away, and the priced one beside it."""
    points: dict[tuple, dict[str, tuple[float, float]]] = {}
    for axis in axes:
        for r in measured_sweep(spark, sf_dir, axis).collect():
            points.setdefault((axis, r["value"]), {})[r["strategy"]] = (r["seconds"], r["price"])
    families = {"lazy": ["lazy_per_task"], "qr": ["qr"], "coreset": ["coreset", "coreset_qr"]}
    rows = []
    for family, gone in families.items():
        worst = [1.0, 1.0]
        for at in points.values():
            rest = [v for k, v in at.items() if k not in gone]
            for i in (0, 1):
                worst[i] = max(worst[i], min(v[i] for v in rest) / min(v[i] for v in at.values()))
        rows.append((family, float(worst[0]), float(worst[1])))
    return spark.createDataFrame(rows, "removed string, measured_slowdown double, priced_slowdown double")


def robustness(spark: SparkSession, sf_dir: str, eps: tuple[float, ...] = (0.01, 0.1, 0.5)) -> DataFrame:
    """The fastest strategy per design and tolerance (Q: factor, C: factor of a sample, L: task by task), measured and by price,
    and the one at the published sizes.
    """
    line, names = wide(spark, sf_dir, 161)
    designs = {"kdd": (D.embeddings(spark, sf_dir), [f"e_{i}" for i in range(64)]), "census": (line, names), "music": (line, names[:91]), "fund": (D.line(spark, sf_dir), D.LINE16), "house": (D.events(spark, sf_dir), D.EVENT10)}
    letter = {"qr": "Q", "coreset_qr": "C", "coreset": "C", "lazy_per_task": "L", "eager": "L"}
    rows = []
    for name, (df, features) in designs.items():
        df = cached(df.select("one", "y", "draw", "fold", *features))
        df.count()
        done: dict[str, float] = {}
        for x in eps:
            block = Block(df, "y", drop_tasks(features, eps=x))
            s = measure(block)
            took = {k: timed(k, lambda k=k, b=block, x=x: strategies.run(b, k, x), done) for k in ("lazy_per_task", "qr", "coreset_qr") if cost.feasible(k, s, x)}
            rows.append((name, x, letter[min(took, key=took.get)], letter[cost.choose(s, x)], letter[cost.choose(published_stats(name), x)], len(block.tasks)))
        df.unpersist()
    return spark.createDataFrame(rows, "design string, eps double, fastest string, chosen string, chosen_at_published_size string, tasks int")


def size_grid(spark: SparkSession, sf_dir: str, rows: tuple[int, ...] = (1_000, 10_000, 100_000), widths: tuple[int, ...] = (100, 200, 400, 800, 1000, 2000, 4000), tasks: int = 100, most: float = 1e11) -> DataFrame:
    """Seconds of QR and of task-by-task lazy for the first 100 drop tasks on generated tables with more rows than features.

    Points whose task-by-task work is beyond ``most`` flops are priced only (``measured`` is false): the ratio stands alone.
    """
    out = []
    for n in rows:
        for d in widths:
            if d >= n:
                continue
            s = BlockStats(n, d + 1, n, float(d), min(tasks, d), 1, (d + 1) / d, 1.0)
            ratio = cost.price("lazy_per_task", s) / cost.price("qr", s)
            if min(tasks, d) * float(n) * d * d > most:
                out.append((n, d, min(tasks, d), False, None, None, None, ratio))
                continue
            df, names = D.scale_grid(spark, sf_dir, n, d)
            copy = stored(df.select("one", "y", *names), "grid")
            block = Block(copy, "y", drop_tasks(names, limit=tasks))
            qr, _ = metrics.wall(lambda b=block: strategies.run(b, "qr"))
            lazy, _ = metrics.wall(lambda b=block: strategies.run(b, "lazy_per_task"))
            dropped(copy)
            out.append((n, d, min(tasks, d), True, qr, lazy, lazy / qr, ratio))
    return spark.createDataFrame(out, "n_rows int, features int, tasks int, measured boolean, qr_seconds double, lazy_seconds double, speedup double, priced_speedup double")


# ---- warm starts

def warm_starts(spark: SparkSession, sf_dir: str, solver: str = "admm", repeats: int = 10, width: int = 24, iterations: int = 12) -> DataFrame:
    """Iterations and seconds to 1%, 10% and twice the optimum by start, as means over ten random feature sets of the 64 dimensions.

    Starts: random, lowest sampled loss, the fastest cached one but for the same set, a random cached one, and each scenario.
    """
    df = D.embeddings(spark, sf_dir).select("one", "y01", "ypm", "draw", *[f"e_{i}" for i in range(64)]).persist()
    everything = ("one", *[f"e_{i}" for i in range(64)])
    sample = df.where("draw < 0.5")
    targets, jobs, made = [], [], []
    for rep in range(repeats):
        rng = np.random.default_rng(rep)
        targets.append(("one", *[f"e_{i}" for i in sorted(rng.choice(64, width, replace=False))]))
        made += [(rep, name, s) for name, s in scenarios(targets[rep], everything, rep).items() if s]
    fits = solvers.irls(df, [s for _, _, s in made], "y01", solvers.Stop(12, 1e-8), ridge=1e-6)
    best = {rep: f.weights for (rep, name, _), f in zip(made, fits, strict=True) if name == "same"}
    optimum = {rep: float(solvers.total_loss(df, list(targets[rep]), "ypm", logistic, best[rep])[0]) for rep in range(repeats)}
    for rep in range(repeats):
        cache = ModelCache()
        for (r, name, s), f in zip(made, fits, strict=True):
            if r == rep:
                cache.put(name, s, f.weights)
        jobs += [(rep, "random", cache.pick("random", targets[rep], seed=rep)), (rep, "lowest_loss", cache.pick("lowest_loss", targets[rep], sample, "ypm", logistic)),
                 (rep, "random_cached", cache.pick("random_cached", targets[rep], seed=rep)), *[(rep, f"cached_{n}", m.on(targets[rep])) for n, m in cache.models.items()]]
    sets, starts = [targets[rep] for rep, _, _ in jobs], [w for _, _, w in jobs]
    if solver == "admm":
        run: Callable = lambda: solvers.admm(df, sets, "ypm", logistic, 0.5, solvers.Stop(iterations), start=starts, with_loss=True, state="kept")
    elif solver == "irls":
        run = lambda: solvers.irls(df, sets, "y01", solvers.Stop(iterations, 1e-9), start=starts, ridge=1e-6)
    else:
        run = lambda: solvers.sgd_all(df, sets, "ypm", logistic, iterations, start=starts)
    seconds, done = metrics.wall(run)
    per = seconds / len(jobs)
    rows = []
    for label, within in (("1%", 0.01), ("10%", 0.1), ("2x", 1.0)):
        took: dict[str, list[float]] = {}
        for rep in range(repeats):
            mine = {name: metrics.iterations_to(f.trace, optimum[rep], within) or len(f.trace) + 1 for (r, name, _), f in zip(jobs, done, strict=True) if r == rep}
            mine["opt"] = min(v for k, v in mine.items() if k.startswith("cached_") and k != "cached_same")
            mine["worst_cached"] = max(v for k, v in mine.items() if k.startswith("cached_"))
            for name, v in mine.items():
                took.setdefault(name, []).append(float(v))
        mean = {name: float(np.mean(v)) for name, v in took.items()}
        rows += [(f"warm_{solver}", name, f"iterations_to_{label}", v, f"{repeats} sets") for name, v in mean.items()]
        rows += [(f"warm_{solver}", name, f"seconds_to_{label}", per * v / max(1, iterations), "spread evenly over iterations") for name, v in mean.items()]
        rows += [(f"warm_{solver}", "lowest_loss", f"speedup_over_{other}_to_{label}", mean[other] / mean["lowest_loss"], "") for other in ("random", "opt", "worst_cached")]
    df.unpersist()
    return metrics.frame(spark, rows)


# ---- plans

def plan_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Greedy merging against the best grouping, per program at its full list of tasks, by price."""
    out = []
    for name, blocks in program_blocks(spark, sf_dir).items():
        greedy = multiblock.plan_price(multiblock.merge(blocks))
        best, _ = multiblock.brute(blocks)
        out.append(("plan_quality", name, "greedy_over_best", greedy / best, f"{len(blocks)} blocks, {sum(len(b.tasks) for b in blocks)} tasks"))
    return metrics.frame(spark, out)


def schedule_quality(spark: SparkSession, sf_dir: str, graphs: int = 20, size: int = 6) -> DataFrame:
    """Greedy waves against the best schedule on graphs from the events: a graph's operators are the first events of a class of ids.

    An event's number k says which of four inputs it reads and, with that of an earlier one, whether it waits for it; an input
    weighs what its events do in all.
    """
    e = read(spark, sf_dir, "events").select("event_id", "value", D.F.get_json_object("props", "$.k").cast("int").alias("k"), (D.F.col("event_id") % graphs).cast("int").alias("g"))
    weight = dict.fromkeys("abcd", 0.0) | {"abcd"[r["i"]]: r["s"] for r in e.groupBy((D.F.col("k") % 4).alias("i")).agg(D.F.sum("value").alias("s")).collect()}
    place = D.F.row_number().over(D.W.partitionBy("g").orderBy("event_id"))
    first: dict[int, list[int]] = {}
    for r in e.select("g", "k", place.alias("place")).where(D.F.col("place") <= size).orderBy("g", "place").collect():
        first.setdefault(r["g"], []).append(r["k"])
    out = []
    for i, ks in first.items():
        names = [f"o{j}" for j in range(len(ks))]
        graph = {n: {m for m, k in zip(names[:j], ks, strict=False) if (k + ks[j]) % 10 < 3} for j, n in enumerate(names)}
        reads = {n: frozenset({"abcd"[k % 4], "abcd"[k // 4 % 4]}) for n, k in zip(names, ks, strict=True)}
        greedy = scheduler.total_cost(scheduler.greedy_batches(graph), reads, weight)
        best, _ = scheduler.brute(graph, reads, weight)
        out.append(("schedule", f"graph_{i}", "greedy_over_best", greedy / best, ""))
    return metrics.frame(spark, out)


def materialization_quality(spark: SparkSession, sf_dir: str, repeats: int = 10) -> DataFrame:
    """Exact solvers and greedy against brute force, on chains from the lines and on a cover gadget.

    A class of order keys gives a chain: its twelve features are the months of shipping by number of lines, the first six of
    them say where it is cut, line numbers how often a set is read, and the mean tax what storing costs.
    """
    line = read(spark, sf_dir, "lineitem").select((D.F.col("l_orderkey") % repeats).alias("i"), D.F.month("l_shipdate").alias("m"), "l_linenumber", "l_tax")
    found = line.groupBy("i").agg(*[D.F.count_if(D.F.col("m") == m).alias(f"m{m}") for m in range(1, 13)], *[D.F.count_if(D.F.col("l_linenumber") == k).alias(f"r{k}") for k in range(1, 7)],
                                  D.F.avg("l_tax").alias("tax"), D.F.count("m").alias("n")).orderBy("i").collect()
    out = []
    for i, r in enumerate(found):
        full = frozenset(range(12))
        order = sorted(range(12), key=lambda m, r=r: (-r[f"m{m + 1}"], m))
        cuts = sorted([m for m in order if m > 0][:6], reverse=True)
        chain = [frozenset(order[:c]) for c in cuts]
        reps = [max(1, round(24 * r[f"r{k}"] / r["n"])) for k in range(1, 7)]
        io = matopt.LinearIO(1.0, 0.5 + 25 * float(r["tax"]))
        best = matopt.solve_brute(chain, reps, full, io).total
        out += [("matopt", "chain", "dp_over_best", matopt.solve_chain(chain, reps, full, io).total / best, str(i)), ("matopt", "chain", "greedy_over_best", matopt.solve_greedy(chain, reps, full, io).total / best, str(i))]
    family = [frozenset(c) for c in ((0, 1, 2), (2, 3, 4), (4, 5, 0), (1, 3, 5))]
    sets, reps, full, io = matopt.from_set_cover(frozenset(range(6)), family)
    best = matopt.solve_brute(sets, reps, full, io)
    out.append(("matopt", "gadget", "stored_family_sets", float(sum(1 for c in best.chosen if c < len(family))), f"cover={matopt.smallest_cover(full, tuple(family))}"))
    return metrics.frame(spark, out)


def rare_feature(spark: SparkSession, sf_dir: str, m: int = 100) -> DataFrame:
    """Chance that the one row with a rare feature is drawn: uniform against importance sampling."""
    df = D.standardized(D.document_stats(spark, sf_dir), ["n_chars", "lines", "digits"])
    cols = ["one", "z_n_chars", "z_lines", "z_digits", "rare"]
    inverse, rank = K.inverse_triangle(K.tsqr(df, cols)[0])
    s = K.leverage(df, cols, inverse)
    n = s.count()
    row = s.where("rare = 1").select("leverage").first()
    return metrics.frame(spark, [("rare_feature", "naive", "probability", min(1.0, m / n), f"m={m}"), ("rare_feature", "coreset", "probability", min(1.0, m * row["leverage"] / rank), f"m={m}")])


def kdd_program(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six logistic blocks on disjoint groups of the 481 document features, each cross-validated ten times."""
    df, groups = document_groups(spark, sf_dir)
    seconds, got = metrics.wall(lambda: cv_program(df, groups, "full"))
    return metrics.frame(spark, [("kdd", f"block_{i}", "held_out_loss", x, f"{len(g)} features") for i, (x, g) in enumerate(zip(got["held_out"], groups, strict=True))] + [("kdd", "all", "seconds", seconds, "60 tasks")])


def step_program(spark: SparkSession, sf_dir: str, width: int, losses: tuple[str, ...]) -> DataFrame:
    """Drops in sequence on the wide design, each on the set that the one before returned."""
    df, names = wide(spark, sf_dir, width)
    got = chain_program(cached(df), names, losses, "full", accurate=False)  # no result of this query tells an excess
    df.unpersist()
    rows = [(i + 1, loss, f, s, width - i) for i, (loss, f, s) in enumerate(zip(losses, got["dropped"], got["strategies"], strict=True))]
    return spark.createDataFrame(rows, "block int, loss string, dropped string, strategy string, tasks int")


def exhaustive_program(spark: SparkSession, sf_dir: str, which: str, min_size: int) -> DataFrame:
    """All sets of at least ``min_size`` features scored by AIC from the factor that the planner chooses: number of tasks and the best set."""
    df, names = (D.standardized(D.line(spark, sf_dir), D.LINE16), D.LINE16) if which == "fund" else (D.standardized(D.events(spark, sf_dir), D.EVENT10), D.EVENT10)
    found = exhaustive(df, ["z_" + c for c in names], "y", min_size)
    return found.groupBy().agg(D.F.count("*").alias("tasks"), D.F.min_by("features", "aic").alias("best"), D.F.round(D.F.min("aic"), 2).alias("aic"))
