"""Numerical kernels: one-pass Gram and QR over partitions, subset solves on small factors, leverage, row draws.

A pass over rows is always the same shape: partitions fold Arrow batches into one small matrix, matrices meet in a tree
of bounded fan-in (so neither a task nor the driver receives one per partition of a large table), and only the final
matrix, whose size depends on the number of features, reaches the driver.  Rows are never shuffled.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Up to this many columns a Gram matrix is a plain aggregate of products; beyond it, generated code grows too large.
SQL_GRAM_LIMIT = 16
RANK_TOLERANCE = 1e-10


def matrix(batch: pa.RecordBatch, names: list[str]) -> np.ndarray:
    """Columns of a batch as a float matrix; array columns contribute all their elements."""
    parts = []
    for name in names:
        column = batch.column(batch.schema.get_field_index(name))
        if pa.types.is_list(column.type):
            parts.append(np.asarray(column.flatten(), "f8").reshape(batch.num_rows, -1))
        else:
            parts.append(column.cast(pa.float64()).to_numpy(zero_copy_only=False).reshape(-1, 1))
    return np.hstack(parts) if parts else np.zeros((batch.num_rows, 0))


def _packed(key: int, part: int, a: np.ndarray) -> dict:
    a = np.ascontiguousarray(a, "f8")
    return {"key": key, "part": part, "n_rows": a.shape[0], "data": a.tobytes()}


def _unpacked(rows: int, data: bytes) -> np.ndarray:
    a = np.frombuffer(data, "f8")
    return a.reshape(rows, -1) if rows else a.reshape(0, 0)


def made(df: DataFrame, names: Iterable[str]) -> dict[str, dict]:
    """Which of the columns follow from others that ``df`` carries too, and how, by their metadata (see :func:`derive`)."""
    have, wanted = set(df.columns), set(names)
    rules = {f.name: f.metadata["made"] for f in df.schema.fields if f.name in wanted and "made" in f.metadata}
    return {n: r for n, r in rules.items() if have.issuperset(r["of"])}


def derive(df: DataFrame, rules: dict[str, dict]) -> DataFrame:
    """Adds columns that follow from others: ``level``, 1 where a code is that level and 0 elsewhere, or the product of two.

    The rule goes along as metadata.  A pass that reads such a column in Python is sent what it is made of, where the frame still
    carries that, so that a row of hundreds of features crosses over as the few numbers that it comes from.
    """
    def column(r: dict) -> Column:
        of = [F.col(c) for c in r["of"]]
        return of[0] * of[1] if "level" not in r else (of[0] == r["level"]).cast("double")

    return df.select("*", *[column(r).alias(n, metadata={"made": r}) for n, r in rules.items()])


def carried(df: DataFrame, names: list[str]) -> list[str]:
    """The columns of which a pass over ``names`` makes all of them."""
    rules = made(df, names)
    return list(dict.fromkeys(c for n in names for c in (rules[n]["of"] if n in rules else [n])))


def complete(df: DataFrame, names: list[str]) -> DataFrame:
    """Rows without a null in any of the columns; a column that is made of others is null where one of them is."""
    return df.dropna(subset=carried(df, names))


def assembled(m: np.ndarray, has: list[str], names: list[str], rules: dict[str, dict]) -> np.ndarray:
    """The columns ``names`` of rows of which ``m`` holds the columns ``has``: those with a rule are made here."""
    read = {c: np.ascontiguousarray(m[:, i]) for i, c in enumerate(has)}
    out = np.empty((len(names), len(m)))
    for row, n in zip(out, names, strict=True):
        if n not in rules:
            row[:] = read[n]
            continue
        of = [read[c] for c in rules[n]["of"]]
        if "level" not in rules[n]:
            np.multiply(of[0], of[1], out=row)
        else:
            np.equal(of[0], rules[n]["level"], out=row, casting="unsafe")
            row[np.isnan(of[0])] = np.nan
    return out.T


#: Beyond this many columns a row goes to Python as one array: it arrives as the matrix that it is, without a vector per column.
PACKED = 32
#: Rows of which products are formed at a time, so that their columns stay in the processor's cache.
STRIP = 1024


def strips(m: np.ndarray, rows: int = STRIP) -> Iterator[np.ndarray]:
    """A batch a few rows at a time, turned round: a column is a run of numbers there, and a set of columns is copied by runs."""
    return (np.ascontiguousarray(m[i : i + rows].T) for i in range(0, len(m), rows))


def add_products(total: np.ndarray, a: np.ndarray) -> None:
    """Adds the products of all pairs of rows of ``a`` to a flat matrix; BLAS forms one triangle only."""
    total += (a @ a.T).ravel()


_SCHEMA = "key int, part int, n_rows int, data binary"


def fold(df: DataFrame, names: list[str], step: Callable[[np.ndarray | None, np.ndarray], np.ndarray], combine: Callable[[list[np.ndarray]], np.ndarray], key: str | None = None, fan: int = 64) -> dict[int, np.ndarray]:
    """Folds every partition with ``step`` and meets the results with ``combine``; one matrix per value of ``key``.

    ``combine`` gets matrices in the order of their partitions, so the outcome does not depend on which task ends first.
    """
    rules = made(df, names)
    sent = carried(df, names)
    columns = [*([key] if key else []), *sent]
    kinds = dict(df.dtypes)
    packed = len(sent) > PACKED and not any(kinds[n].startswith("array") for n in sent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, held = TaskContext.get().partitionId(), {}
        for batch in batches:
            m = np.asarray(batch.column(batch.num_columns - 1).flatten(), "f8").reshape(batch.num_rows, len(sent)) if packed else matrix(batch, sent)
            m = assembled(m, sent, names, rules) if rules else m
            if key is None:
                held[0] = step(held.get(0), m)
            else:
                keys = batch.column(0).cast(pa.int32()).to_numpy(zero_copy_only=False)
                for k in np.unique(keys):
                    held[int(k)] = step(held.get(int(k)), m[keys == k])
        rows = [_packed(k, part, a) for k, a in held.items()]
        yield pa.RecordBatch.from_pylist(rows, pa.schema([("key", pa.int32()), ("part", pa.int32()), ("n_rows", pa.int32()), ("data", pa.binary())]))

    narrow = df.select(*columns)
    if packed:
        narrow = df.select(*([key] if key else []), F.array(*[F.col(n).cast("double") for n in sent]).alias("_row"))
    return meet_in_tree(narrow.mapInArrow(run, _SCHEMA), combine, leaves_of(narrow), fan)


def estimated_bytes(df: DataFrame) -> float:
    """The optimizer's own estimate of a plan's size; no job runs."""
    return float(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def leaves_of(df: DataFrame) -> float:
    """Partitions that a scan of ``df`` may have, from the optimizer's own size estimate; no job runs."""
    spark, size = df.sparkSession, estimated_bytes(df)
    split = float(spark._jsparkSession.sessionState().conf().filesMaxPartitionBytes())
    return 4 * size / split + int(spark.conf.get("spark.sql.shuffle.partitions"))


def meet_in_tree(partials: DataFrame, combine: Callable[[list[np.ndarray]], np.ndarray], leaves: float, fan: int = 64) -> dict[int, np.ndarray]:
    """Meets the matrices of neighbouring partitions, ``fan`` at a time, level by level until at most ``fan`` per key are left for
    the driver.  No task holds more than ``fan`` matrices (a little more where ``leaves`` was estimated too low).
    """

    def meet(t: pa.Table) -> pa.Table:
        t = t.sort_by("part")
        a = combine([_unpacked(r, d) for r, d in zip(t["n_rows"].to_pylist(), t["data"].to_pylist(), strict=True)])
        return pa.Table.from_pylist([_packed(t["key"][0].as_py(), t["part"][0].as_py() // fan, a)], pa.schema([("key", pa.int32()), ("part", pa.int32()), ("n_rows", pa.int32()), ("data", pa.binary())]))

    levels = max(1, math.ceil(math.log(max(leaves, 2.0), fan)) - 1)
    for _ in range(min(levels, 4)):
        partials = partials.groupBy("key", F.floor(F.col("part") / fan)).applyInArrow(meet, _SCHEMA)
    out: dict[int, list] = {}
    for r in sorted(partials.collect(), key=lambda r: (r["key"], r["part"])):
        out.setdefault(r["key"], []).append(_unpacked(r["n_rows"], r["data"]))
    return {k: combine(v) for k, v in out.items()}


def _sum(matrices: list[np.ndarray]) -> np.ndarray:
    total = matrices[0].copy()
    for m in matrices[1:]:
        total += m
    return total


def gram(df: DataFrame, columns: list[str], weight: str | None = None, key: str | None = None) -> dict[int, np.ndarray]:
    """Per key the Gram matrix of [columns | 1-row count]: shape (d + 1, d + 1), last corner the (weighted) row count.

    With a target among the columns this holds A'A, A'b and b'b at once.
    """
    d = len(columns)
    if d <= SQL_GRAM_LIMIT:
        w = F.col(weight) if weight else F.lit(1.0)
        cast = [F.col(c).cast("double") for c in columns]
        sums = [F.sum(w * cast[i] * cast[j]).alias(f"g_{i}_{j}") for i in range(d) for j in range(i, d)]
        sums += [F.sum(w * cast[i]).alias(f"g_{i}_{d}") for i in range(d)] + [F.sum(w).alias(f"g_{d}_{d}")]
        grouped = df.groupBy(F.col(key).cast("int").alias("key")) if key else df.groupBy(F.lit(0).alias("key"))
        out = {}
        for r in grouped.agg(*sums).collect():
            g = np.zeros((d + 1, d + 1))
            for i in range(d + 1):
                for j in range(i, d + 1):
                    g[i, j] = g[j, i] = r[f"g_{i}_{j}"] or 0.0
            out[r["key"]] = g
        return out

    names = [*columns, *([weight] if weight else [])]

    def step(acc: np.ndarray | None, m: np.ndarray) -> np.ndarray:
        a = np.hstack([m[:, :d], np.ones((len(m), 1))])
        g = (a * m[:, d:]).T @ a if weight else a.T @ a
        return g if acc is None else acc + g

    return fold(df, names, step, _sum, key)


def triangle(stacked: np.ndarray) -> np.ndarray:
    """R of a QR factorisation with a non-negative diagonal; short stacks pass through padded with zero rows."""
    d = stacked.shape[1]
    r = np.linalg.qr(stacked, mode="r") if len(stacked) else np.zeros((0, d))
    if len(r) < d:
        r = np.vstack([r, np.zeros((d - len(r), d))])
    sign = np.where(np.diag(r) < 0, -1.0, 1.0)
    return r * sign[:, None]


def tsqr(df: DataFrame, columns: list[str], weight: str | None = None, key: str | None = None) -> dict[int, np.ndarray]:
    """Per key the triangle R of QR([columns]); with the target last, its last column is Q'b and the residual norm.

    Rows may be weighted (each is scaled by the root of its weight).  Leaves are partitions; triangles meet in a tree.
    """
    d = len(columns)
    rows = max(STRIP, 4 * d)  # a batch is factored a part at a time, each of which stays in the processor's cache

    def step(acc: np.ndarray | None, m: np.ndarray) -> np.ndarray:
        a = m[:, :d] * np.sqrt(m[:, d:]) if weight else m
        parts = [triangle(a[i : i + rows]) for i in range(0, len(a), rows)] if len(a) > rows else [a]
        return triangle(np.vstack(parts if acc is None else [acc, *parts]))

    return fold(df, [*columns, *([weight] if weight else [])], step, lambda ms: triangle(np.vstack(ms)), key)


def union_triangles(parts: list[np.ndarray]) -> np.ndarray:
    """The triangle of the union of disjoint row sets, from their triangles alone."""
    return triangle(np.vstack(parts))


def back_substitute(r: np.ndarray, z: np.ndarray) -> np.ndarray:
    x = np.zeros(len(z))
    top = np.abs(np.diag(r)).max(initial=0.0)
    for i in range(len(z) - 1, -1, -1):
        x[i] = 0.0 if abs(r[i, i]) <= RANK_TOLERANCE * top else (z[i] - r[i, i + 1 :] @ x[i + 1 :]) / r[i, i]
    return x


def _without_one(r: np.ndarray, z: np.ndarray, c: int) -> tuple[np.ndarray, np.ndarray]:
    """Triangle and right side after column ``c`` is removed: Givens rotations chase the one sub-diagonal away."""
    s, z = np.delete(r, c, axis=1), z.copy()
    for j in range(c, s.shape[1]):
        a, b = s[j, j], s[j + 1, j]
        h = math.hypot(a, b)
        if h:
            g = np.array([[a, b], [-b, a]]) / h
            s[j : j + 2, j:] = g @ s[j : j + 2, j:]
            z[j : j + 2] = g @ z[j : j + 2]
    return s, z


def subset_solve(r: np.ndarray, chosen: list[int]) -> tuple[np.ndarray, float]:
    """Weights and residual sum of squares of the least-squares problem on columns ``chosen`` of a factored [A | b].

    The chosen columns of a triangle are triangular only when they are a prefix.  Prefix: back-substitution.  All but
    one: a Givens sweep.  Else a small QR of d x |chosen|.  Rows of the data are never touched.
    """
    d = r.shape[1] - 1
    a, z, tail = r[:d, :d], r[:d, d], float(r[d, d]) ** 2 if len(r) > d else 0.0
    k = len(chosen)
    if chosen == list(range(k)):
        s, zz = a[:, :k], z
    elif k == d - 1 and chosen == sorted(chosen):
        s, zz = _without_one(a, z, next(i for i in range(d) if i not in set(chosen)))
    else:
        q, s = np.linalg.qr(a[:, chosen], mode="complete")
        zz = q.T @ z
    diagonal = np.abs(np.diag(s[:k, :k])) if k else np.zeros(0)
    if k and diagonal.min() <= RANK_TOLERANCE * max(diagonal.max(), 1e-300):
        x = pivoted(a[:, chosen], z)
        return x, float(((a[:, chosen] @ x - z) ** 2).sum()) + tail
    x = back_substitute(s[:k, :k], zz[:k])
    return x, float((zz[k:] ** 2).sum()) + tail


def pivoted(a: np.ndarray, z: np.ndarray) -> np.ndarray:
    """Least squares for dependent columns: columns enter in order, dependent ones get weight 0."""
    kept: list[int] = []
    scale = max(float(np.abs(a).max(initial=0.0)), 1e-300)
    basis = np.zeros((a.shape[0], 0))
    for j in range(a.shape[1]):
        v = a[:, j] - basis @ (basis.T @ a[:, j])
        v = v - basis @ (basis.T @ v)
        norm = float(np.linalg.norm(v))
        if norm > 1e-9 * scale * math.sqrt(max(1, a.shape[0])):
            kept.append(j)
            basis = np.column_stack([basis, v / norm])
    x = np.zeros(a.shape[1])
    if kept:
        x[kept] = np.linalg.lstsq(a[:, kept], z, rcond=None)[0]
    return x


def gram_solve(g: np.ndarray, chosen: list[int], target: int) -> tuple[np.ndarray, float]:
    """Weights and residual sum of squares from a Gram matrix: Cholesky, or pivoting where columns depend on others."""
    a, c, bb = g[np.ix_(chosen, chosen)], g[chosen, target], g[target, target]
    if not chosen:
        return np.zeros(0), float(bb)
    scale = np.sqrt(np.maximum(np.diag(a), 1e-300))
    n = a / np.outer(scale, scale)
    try:
        low = np.linalg.cholesky(n)
        if np.diag(low).min() < 1e-7:
            raise np.linalg.LinAlgError
        x = np.linalg.solve(n, c / scale) / scale
    except np.linalg.LinAlgError:
        x = pivoted(n, c / scale) / scale
    return x, max(0.0, float(bb - 2 * x @ c + x @ a @ x))


def inverse_triangle(r: np.ndarray) -> tuple[np.ndarray, int]:
    """Inverse of R with the columns of dependent features zeroed, and the rank."""
    d = r.shape[1]
    good = np.abs(np.diag(r[:d])) > RANK_TOLERANCE * max(np.abs(np.diag(r[:d])).max(initial=0.0), 1e-300)
    keep = np.flatnonzero(good)
    out = np.zeros((d, len(keep)))
    sub = triangle(r[:d][:, keep])[: len(keep)]
    out[keep] = np.linalg.inv(sub) if len(keep) else 0.0
    return out, len(keep)


def leverage(df: DataFrame, columns: list[str], inverse: np.ndarray, out: str = "leverage") -> DataFrame:
    """Adds the leverage of every row, the squared norm of a R^-1; narrow, no shuffle.  Scores do not depend on the target."""
    if len(columns) <= SQL_GRAM_LIMIT:
        parts: list[Column] = []
        for j in range(inverse.shape[1]):
            dot = sum((F.col(c).cast("double") * float(inverse[i, j]) for i, c in enumerate(columns)), F.lit(0.0))
            parts.append(dot * dot)
        return df.withColumn(out, sum(parts, F.lit(0.0)))
    return _scored(df, columns, inverse, out, lambda batch, s: (batch, s))


def _scored(df: DataFrame, columns: list[str], inverse: np.ndarray, out: str, then: Callable[[pa.RecordBatch, np.ndarray], tuple[pa.RecordBatch, np.ndarray]]) -> DataFrame:
    """Rows as ``then`` leaves them of a batch and its leverages, with the numbers that it returns as column ``out``."""
    rules = made(df, df.columns)
    plain, sent = df.drop(*rules), carried(df, columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            m = matrix(batch, sent)
            rows, numbers = then(batch, (((assembled(m, sent, columns, rules) if rules else m) @ inverse) ** 2).sum(axis=1))
            yield rows.append_column(out, pa.array(numbers))

    scored = plain.mapInArrow(run, ", ".join(f"`{n}` {t}" for n, t in plain.dtypes) + f", `{out}` double")
    return derive(scored, rules).select(*df.columns, out) if rules else scored


def drawn_by_leverage(df: DataFrame, columns: list[str], inverse: np.ndarray, m: float, total: float, u: str = "draw", weight: str = "w") -> DataFrame:
    """The rows and weights of :func:`sample_rows` by :func:`leverage` with draw ``poisson``.  A row that Python scores is drawn
    there too, so that only the sample comes back.
    """
    if len(columns) <= SQL_GRAM_LIMIT:
        return sample_rows(leverage(df, columns, inverse), F.col("leverage"), m, total, u=u, weight=weight).drop("leverage")
    share = m / max(total, 1e-300)

    def draw(batch: pa.RecordBatch, s: np.ndarray) -> tuple[pa.RecordBatch, np.ndarray]:
        p = np.minimum(1.0, s * share)
        taken = matrix(batch, [u])[:, 0] < p
        return batch.filter(pa.array(taken)), 1.0 / p[taken]

    return _scored(df, columns, inverse, weight, draw)


def with_draw(df: DataFrame, u: str = "draw") -> DataFrame:
    """A uniform draw per row: the table's own column ``u``, or the hash of all its columns where it has none."""
    if u in df.columns:
        return df
    h = F.conv(F.substring(F.md5(F.concat_ws("|", *[F.coalesce(F.col(f"`{c}`").cast("string"), F.lit("~")) for c in df.columns])), 1, 8), 16, 10)
    return df.withColumn(u, h.cast("bigint") / 4294967296.0)


def sample_rows(df: DataFrame, score: Column, m: float, total: float, draw: str = "poisson", u: str = "draw", weight: str = "w", trial: int = 0) -> DataFrame:
    """Rows drawn with probability proportional to ``score`` (which sums to ``total``), with the inverse probability as weight.

    poisson: keep where u < min(1, m score / total), one narrow pass; exact_m: the m smallest -ln(1 - u) / score;
    with_replacement: each row as often as a Poisson count of mean m score / total says (what m draws give in the limit),
    weighed by that count over its mean.  Draws hang on the row's own hash ``u``, so retries and repartitioning draw the
    same rows; ``trial`` gives independent draws.
    """
    df = with_draw(df, u)
    unit = F.col(u) if not trial else F.conv(F.substring(F.md5(F.concat_ws("|", F.col(u).cast("string"), F.lit(trial))), 1, 8), 16, 10).cast("bigint") / 4294967296.0
    expected = score * (m / max(total, 1e-300))
    p = F.least(F.lit(1.0), expected)
    if draw == "poisson":
        return df.withColumn("_p", p).withColumn("_u", unit).where("_u < _p").withColumn(weight, 1.0 / F.col("_p")).drop("_p", "_u")
    if draw == "exact_m":
        kept = df.withColumn("_p", p).where(score > 0).withColumn("_k", -F.log(1.0 - unit) / score)
        return kept.orderBy("_k").limit(int(round(m))).withColumn(weight, 1.0 / F.col("_p")).drop("_p", "_k")
    if draw == "with_replacement":
        # Inversion: the smallest k with P(count <= k) > u; above a mean of 30 the normal quantile is as good.
        step = lambda acc, k: F.struct((acc["term"] * F.col("_e") / k).alias("term"), (acc["sum"] + acc["term"]).alias("sum"), F.when(acc["sum"] + acc["term"] <= F.col("_u"), k).otherwise(acc["n"]).alias("n"))
        begin = F.struct(F.exp(-F.col("_e")).alias("term"), F.lit(0.0).alias("sum"), F.lit(0).alias("n"))
        low = F.aggregate(F.sequence(F.lit(1), F.lit(100)), begin, step, lambda acc: acc["n"])
        count = F.when(F.col("_e") > 30, F.round(F.col("_e"))).otherwise(low)
        drawn = df.withColumn("_e", expected).withColumn("_u", unit).withColumn("_n", count).where("_n > 0")
        return drawn.withColumn(weight, F.col("_n") / F.col("_e")).drop("_e", "_u", "_n")
    raise ValueError(draw)
