"""From a program to blocks: operators become a graph, their feature names are read off without data, and each operator that
fits models yields fully specified tasks.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ..functions.losses import Loss, squared
from .blocks import ALL, Block, RowSubset, Task, folds
from .strategies import Solution

KINDS = ("regress", "cv", "step_add", "step_drop", "host")


@dataclass(frozen=True)
class Op:
    """One operator of a program.  ``features`` is a tuple of names, or the name of the operator whose set it takes."""

    name: str
    kind: str
    data: DataFrame | None = None
    target: str = ""
    features: tuple[str, ...] | str = ()
    loss: Loss = squared
    eps: float | None = 0.01
    k: int = 5
    score: str = "aic"
    pool: tuple[str, ...] = ()
    keep: tuple[str, ...] = ("one",)
    rows: RowSubset = ALL
    tasks: tuple[Task, ...] = ()
    fn: Callable[[dict], object] | None = None
    after: tuple[str, ...] = ()

    @property
    def needs(self) -> set[str]:
        return {*self.after, *([self.features] if isinstance(self.features, str) else [])}


@dataclass
class ProgramGraph:
    """Operators and what each waits for."""

    ops: dict[str, Op] = field(default_factory=dict)

    @property
    def edges(self) -> dict[str, set[str]]:
        return {n: o.needs for n, o in self.ops.items()}


def build_graph(log: list[Op]) -> ProgramGraph:
    """The program's graph; an operator may only wait for one that the program names."""
    graph = ProgramGraph()
    for op in log:
        if op.kind not in KINDS:
            raise ValueError(op.kind)
        if op.name in graph.ops:
            raise ValueError(f"{op.name} is named twice")
        if missing := op.needs - set(graph.ops):
            raise ValueError(f"{op.name} needs {sorted(missing)}, which come later or never")
        graph.ops[op.name] = op
    return graph


def features_of(op: Op, sets: dict[str, tuple[str, ...]] | None = None) -> tuple[str, ...] | None:
    """The features that an operator reads, from the program alone; None where they are the outcome of one that has not run."""
    if op.tasks:
        return tuple(dict.fromkeys(f for t in op.tasks for f in t.features))
    if isinstance(op.features, str):
        base = (sets or {}).get(op.features)
        if base is None:
            return None
    else:
        base = op.features
    extra = op.pool if op.kind == "step_add" else ()
    return tuple(dict.fromkeys((*base, *extra)))


def candidates_of(op: Op, base: tuple[str, ...]) -> list[tuple[str, tuple[str, ...]]]:
    """Feature and resulting set of every candidate of a step."""
    if op.kind == "step_add":
        return [(f, (*base, f)) for f in op.pool if f not in base]
    return [(f, tuple(g for g in base if g != f)) for f in base if f not in op.keep]


def tasks_of(op: Op, sets: dict[str, tuple[str, ...]] | None = None) -> list[Task]:
    """The regressions of an operator, named after it."""
    if op.kind == "host":
        return []
    if op.tasks:
        return [Task(t.features, t.rows, t.loss, op.eps, f"{op.name}/{t.task_id}", t.stop, t.penalty) for t in op.tasks]
    base = sets[op.features] if isinstance(op.features, str) else op.features
    if op.kind == "regress":
        return [Task(base, op.rows, op.loss, op.eps, f"{op.name}/fit")]
    if op.kind == "cv":
        return [Task(base, r, op.loss, op.eps, f"{op.name}/{r.label}") for r in folds(op.k)]
    parts = folds(op.k) if op.score == "cv" else [op.rows]
    return [Task(s, r, op.loss, op.eps, f"{op.name}/{f}@{r.label}") for f, s in candidates_of(op, base) for r in parts]


def block_of(op: Op, sets: dict[str, tuple[str, ...]] | None = None) -> Block | None:
    tasks = tasks_of(op, sets)
    return Block(op.data, op.target, tasks, n_folds=op.k) if tasks else None


def outcome(op: Op, found: dict[str, Solution], sets: dict[str, tuple[str, ...]], rows: float) -> object:
    """An operator's result from the solutions of its tasks: the fits, or the chosen set with its candidates' scores."""
    tasks = tasks_of(op, sets)
    mine = [found[t.task_id] for t in tasks]
    if op.kind in ("regress", "cv"):
        return mine
    from ..operators.evaluate import aic_ls
    from ..operators.explore import Step

    base = sets[op.features] if isinstance(op.features, str) else op.features
    options = candidates_of(op, base)
    per = len(mine) // max(1, len(options))
    scores = []
    for i in range(len(options)):
        part = mine[i * per : i * per + per]
        if op.score == "cv":
            scores.append(sum(s.held_loss for s in part) / max(1.0, sum(s.held_n for s in part)))
        else:
            scores.append(part[0].rss / max(rows, 1) if op.score == "loss" else aic_ls(part[0].rss, rows, len(part[0].task.features)))
    if not options:
        return Step(base, ())
    best = min(range(len(options)), key=lambda i: (round(scores[i], 12), options[i][0]))
    return Step(options[best][1], tuple((f, s, i == best) for i, ((f, _), s) in enumerate(zip(options, scores, strict=True))))
