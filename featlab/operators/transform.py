"""Data transforms: each takes and returns a DataFrame and stays a declarative plan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.kernels import estimated_bytes


def select_rows(df: DataFrame, predicate: str | Column) -> DataFrame:
    return df.where(predicate)


def project(df: DataFrame, *names: str) -> DataFrame:
    return df.select(*names)


def with_feature(df: DataFrame, name: str, expression: str | Column) -> DataFrame:
    return df.withColumn(name, F.expr(expression) if isinstance(expression, str) else expression)


#: Estimated bytes up to which a broadcast that is asked for is made; in memory a side takes several times its estimate.
BROADCAST_LIMIT = 16 << 20


def join(df: DataFrame, other: DataFrame, on, how: str = "inner", hint: str | None = None, limit: int = BROADCAST_LIMIT) -> DataFrame:
    """A hinted join.  A side whose estimated size is beyond ``limit`` is not broadcast, since driver and executors would have to
    hold it whole: Spark then joins by a shuffle.  Select the columns that are needed before.
    """
    if hint == "broadcast" and estimated_bytes(other) > limit:
        hint = None
    return df.join(other.hint(hint) if hint else other, on, how)


def union(df: DataFrame, other: DataFrame) -> DataFrame:
    return df.unionByName(other)


def intersect(df: DataFrame, other: DataFrame) -> DataFrame:
    return df.intersect(other)


def minus(df: DataFrame, other: DataFrame) -> DataFrame:
    return df.exceptAll(other)


def distinct(df: DataFrame, *names: str) -> DataFrame:
    return df.dropDuplicates(list(names) or None)


def aggregate_by(df: DataFrame, keys: list[str], **aggregates: Column) -> DataFrame:
    return df.groupBy(*keys).agg(*[c.alias(n) for n, c in aggregates.items()])


def range_join(left: DataFrame, right: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """Rows of ``left`` whose ``at`` (integer) lies in [low, high] of ``right``, over buckets of ``width``: an equi-join."""
    l = left.withColumn("_b", F.floor(F.col(at) / width))
    r = right.withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return l.join(r, "_b").where(F.col(at).between(F.col(low), F.col(high))).drop("_b")


def asof_join(left: DataFrame, right: DataFrame, by: str, left_at: str, right_at: str, value: str, out: str) -> DataFrame:
    """The last value of ``right`` before or at each row of ``left``, per key: one union and one window, no pairs."""
    names = left.columns
    l = left.select(F.struct(*names).alias("_row"), F.col(by).alias("_k"), F.col(left_at).alias("_t"), F.lit(1).alias("_s"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"))
    r = right.select(F.lit(None).cast(l.schema["_row"].dataType).alias("_row"), F.col(by).alias("_k"), F.col(right_at).alias("_t"), F.lit(0).alias("_s"), F.col(value).alias("_v"))
    past = W.partitionBy("_k").orderBy("_t", "_s").rowsBetween(W.unboundedPreceding, 0)
    both = l.unionByName(r).withColumn(out, F.last("_v", ignorenulls=True).over(past)).where("_s = 1")
    return both.select(*[F.col("_row")[n].alias(n) for n in names], out)


def pivot(df: DataFrame, key: str, column: str, values: list, aggregate: Column) -> DataFrame:
    return df.groupBy(key).pivot(column, values).agg(aggregate)


def unpivot(df: DataFrame, ids: list[str], values: list[str], name: str = "feature", value: str = "value") -> DataFrame:
    return df.unpivot(ids, values, name, value)


def top_rows(df: DataFrame, order: Column, k: int) -> DataFrame:
    return df.orderBy(order).limit(k)


def cross(df: DataFrame, small: DataFrame, rows: int = 10_000) -> DataFrame:
    """Every row with every row of a table of checked size (models to score, a grid of parameters)."""
    if small.limit(rows + 1).count() > rows:
        raise ValueError(f"the right side has more than {rows} rows")
    return df.crossJoin(F.broadcast(small))


def ranked(df: DataFrame, by: list[str], order: list[Column], tiles: int = 4) -> DataFrame:
    """Adds ``rank``, ``dense_rank`` and ``tile`` per group."""
    w = W.partitionBy(*by).orderBy(*order)
    return df.withColumns({"rank": F.rank().over(w), "dense_rank": F.dense_rank().over(w), "tile": F.ntile(tiles).over(w)})


def quantiles(df: DataFrame, column: str, at: list[float], by: list[str] | None = None, exact: bool = True, accuracy: int = 10_000) -> DataFrame:
    """Quantiles per group, exact (all values of a group meet) or approximate (a bounded sketch)."""
    f = F.percentile(column, F.array(*[F.lit(x) for x in at])) if exact else F.percentile_approx(column, at, accuracy)
    return df.groupBy(*(by or [])).agg(f.alias("q")).select(*(by or []), F.posexplode("q").alias("at", "value"))


def model_as_map(names: list[str], weights: list[float]) -> Column:
    return F.map_from_arrays(F.array(*[F.lit(n) for n in names]), F.array(*[F.lit(float(w)) for w in weights]))
