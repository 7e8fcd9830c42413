"""Tasks, blocks of tasks on one data set, their statistics and the overlap of their feature sets."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.losses import Loss, squared


@dataclass(frozen=True)
class RowSubset:
    """Rows a task trains on: a predicate in SQL (None: all rows), or everything but one fold of the ``fold`` column."""

    label: str = "all"
    predicate: str | None = None
    held_out: int | None = None

    def apply(self, df: DataFrame, fold: str = "fold") -> DataFrame:
        if self.held_out is not None:
            df = df.where(F.col(fold) != self.held_out)
        return df.where(self.predicate) if self.predicate else df


ALL = RowSubset()


def folds(k: int) -> list[RowSubset]:
    return [RowSubset(f"not_{i}", None, i) for i in range(k)]


@dataclass(frozen=True)
class Penalty:
    """lam (alpha |x|_1 + (1 - alpha) / 2 |x|^2) a row; the intercept ``one`` goes free."""

    lam: float = 0.0
    alpha: float = 1.0


@dataclass(frozen=True)
class Task:
    """One regression: loss over the rows of ``rows``, of the features ``features``, to within ``eps`` of the least loss (None:
    exactly), by a solver that ends on ``stop`` iterations, with an optional penalty.
    """

    features: tuple[str, ...]
    rows: RowSubset = ALL
    loss: Loss = squared
    eps: float | None = 0.01
    name: str = ""
    stop: int = 25
    penalty: Penalty | None = None

    @property
    def task_id(self) -> str:
        return self.name or "+".join(self.features) + "@" + self.rows.label


def within_tolerance(loss: float, best: float, task: Task, metric: str = "relative") -> bool:
    """The goal test: whether a model's loss is near enough to the least one, as a share of it or as a difference."""
    gap = abs(loss - best)
    eps = task.eps or 1e-9
    return gap <= eps * max(abs(best), 1e-300) if metric == "relative" else gap <= eps


@dataclass
class Block:
    """Tasks that share one data set and target."""

    data: DataFrame
    target: str
    tasks: list[Task]
    fold: str = "fold"
    n_folds: int = 5
    stats: "BlockStats | None" = field(default=None, repr=False)

    def __post_init__(self):
        if not self.tasks:
            raise ValueError("a block needs a task")
        if len({t.task_id for t in self.tasks}) != len(self.tasks):
            raise ValueError("task names repeat")

    @property
    def union(self) -> list[str]:
        """All features, those of most sets first: frequent sets become prefixes, which solve fastest."""
        count: dict[str, int] = {}
        for t in self.tasks:
            for f in t.features:
                count[f] = count.get(f, 0) + 1
        first = {f: i for i, f in enumerate(dict.fromkeys(f for t in self.tasks for f in t.features))}
        return sorted(count, key=lambda f: (-count[f], first[f]))

    @property
    def subsets(self) -> list[RowSubset]:
        return list(dict.fromkeys(t.rows for t in self.tasks))

    @property
    def by_folds(self) -> bool:
        """Whether every row subset is a union of folds, so one keyed pass serves all."""
        return all(r.predicate is None for r in self.subsets)

    def with_tasks(self, tasks: list[Task]) -> "Block":
        return replace(self, tasks=tasks, stats=None)


@dataclass(frozen=True)
class BlockStats:
    """Sizes in the cost model: N x D data, n rows and d features per task, f feature sets, r row subsets, overlaps.

    ``passes``: how many row subsets need a pass of their own to be factored (0: all); folds share one keyed pass.
    """

    N: int
    D: int
    n: float
    d: float
    f: int
    r: int
    k_f: float
    k_r: float
    component: int = 0
    passes: int = 0
    tasks: int = 0  # 0: every set on every row subset


def measure(block: Block) -> BlockStats:
    """One aggregate for all row counts; the rest is set algebra on names."""
    if block.stats:
        return block.stats
    subsets = block.subsets
    condition = lambda s: F.expr(s.predicate) if s.predicate else F.col(block.fold) != s.held_out if s.held_out is not None else F.lit(True)
    any_row = None
    for s in subsets:
        any_row = condition(s) if any_row is None else any_row | condition(s)
    row = block.data.agg(F.count("*").alias("N"), F.count_if(any_row).alias("u"), *[F.count_if(condition(s)).alias(f"r{i}") for i, s in enumerate(subsets)]).first()
    counts = [row[f"r{i}"] for i in range(len(subsets))]
    sets = list(dict.fromkeys(t.features for t in block.tasks))
    n, d = sum(counts) / len(counts), sum(map(len, sets)) / len(sets)
    block.stats = BlockStats(row["N"], len(block.data.columns), n, d, len(sets), len(subsets), len(block.union) / max(d, 1e-9), row["u"] / max(n, 1e-9), max(map(len, overlap_components([set(s) for s in sets]))), 1 if block.by_folds else 0, len(block.tasks))
    return block.stats


def overlap_components(sets: list[set[str]]) -> list[set[str]]:
    """Components of the graph that joins features occurring in one set; the largest is the reuse proxy."""
    root: dict[str, str] = {}

    def find(x: str) -> str:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for s in sets:
        names = sorted(s)
        for x in names:
            root.setdefault(x, x)
            root[find(x)] = find(names[0])
    out: dict[str, set[str]] = {}
    for x in root:
        out.setdefault(find(x), set()).add(x)
    return sorted(out.values(), key=lambda c: (-len(c), min(c))) or [set()]


def split_components(block: Block) -> list[Block]:
    """Blocks whose feature sets don't overlap each other: the sum of squared widths shrinks."""
    parts = overlap_components([set(t.features) for t in block.tasks])
    return [block.with_tasks(ts) for p in parts if (ts := [t for t in block.tasks if set(t.features) <= p])]
