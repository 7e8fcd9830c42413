"""Design tables: the given tables turned into numeric rows with a hash per row, folds and planted targets.

Row identity is a hash of the row's own text, never a key that repeats; ``u`` in [0, 1) and ``fold`` come from it, so
draws and folds are stable under retries and repartitioning and any engine can redo them.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.kernels import derive, estimated_bytes
from .tables import kept, read

LINE16 = ["qty", "price", "disc", "tax", "lineno", "p_size", "p_retail", "s_bal", "c_bal", "o_total", "delay_days", "ship_month", "ship_dow", "order_month", "is_return", "is_open"]
EVENT10 = ["hour", "dow", "lag1", "run_mean", "run_count", "k", "is_click", "is_error", "is_purchase", "is_signup"]


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("bigint")


def with_row_hash(df: DataFrame, *parts: Column, folds: int = 5) -> DataFrame:
    """Adds ``u`` and ``fold`` from the first bits of the md5 of the joined parts, and the intercept ``one``.

    ``draw`` in [0, 1) comes from other bits: samples must not hang on ``u``, which planted noise is made of.
    """
    text = F.md5(F.concat_ws("|", *[p.cast("string") for p in parts]))
    h, g = (F.conv(F.substring(text, at, 8), 16, 10).cast("bigint") for at in (1, 9))
    return df.withColumn("draw", g / 4294967296.0).withColumn("_h", h).withColumn("u", F.col("_h") / 4294967296.0).withColumn("fold", F.pmod("_h", F.lit(folds)).cast("int")).withColumn("one", F.lit(1.0)).drop("_h")


def standardized(df: DataFrame, columns: list[str], prefix: str = "z_") -> DataFrame:
    """Adds (x - mean) / population deviation of each column: one aggregate, then a narrow pass."""
    s = df.agg(*[f(c).alias(f"{n}_{c}") for c in columns for n, f in (("m", F.avg), ("s", F.stddev_pop))]).first()
    return df.withColumns({prefix + c: (F.col(c) - F.lit(s[f"m_{c}"])) / F.lit(s[f"s_{c}"] or 1.0) for c in columns})


def planted(df: DataFrame, weights: dict[str, float], noise: float, out: str) -> DataFrame:
    z = standardized(df, list(weights), "_z_")
    y = reduce(lambda a, b: a + b, [F.col("_z_" + c) * w for c, w in weights.items()]) + noise * (F.col("u") - 0.5)
    return z.withColumn(out, y).drop(*["_z_" + c for c in weights])


def star_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with part, orders, supplier and customer; broadcasts are Spark's choice, by its own size threshold."""
    t = {n: read(spark, sf_dir, n) for n in ("lineitem", "part", "orders", "supplier", "customer")}
    df = t["lineitem"].join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey"))
    df = df.join(t["part"], F.col("l_partkey") == F.col("p_partkey")).join(t["supplier"], F.col("l_suppkey") == F.col("s_suppkey"))
    return df.join(t["customer"], F.col("o_custkey") == F.col("c_custkey"))


def line_rows(spark: SparkSession, sf_dir: str, wide: bool = False) -> DataFrame:
    """The 16 features of a line as one plan over the five tables, without targets."""
    d = lambda c: F.col(c).cast("double")
    base = star_join(spark, sf_dir)
    extra = ["l_returnflag", "l_linestatus", "o_orderstatus", "o_orderpriority", "c_mktsegment", "p_type", "p_brand", "s_nationkey"] if wide else []
    df = base.select(
        d("l_quantity").alias("qty"), d("l_extendedprice").alias("price"), d("l_discount").alias("disc"), d("l_tax").alias("tax"), d("l_linenumber").alias("lineno"),
        d("p_size").alias("p_size"), d("p_retailprice").alias("p_retail"), d("s_acctbal").alias("s_bal"), d("c_acctbal").alias("c_bal"), d("o_totalprice").alias("o_total"),
        F.datediff("l_shipdate", "o_orderdate").cast("double").alias("delay_days"), F.month("l_shipdate").cast("double").alias("ship_month"),
        (F.dayofweek("l_shipdate") - 1).cast("double").alias("ship_dow"), F.month("o_orderdate").cast("double").alias("order_month"),
        (F.col("l_returnflag") == "R").cast("double").alias("is_return"), (F.col("l_linestatus") == "O").cast("double").alias("is_open"),
        F.col("l_orderkey"), F.col("l_partkey"), F.col("l_suppkey"), F.col("l_linenumber"), cents("l_extendedprice").alias("_c"), *extra,
    )
    return with_row_hash(df, *[F.col(c) for c in ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "_c")]).drop("_c")


#: Bytes of source that a task has at least before more tasks stop to pay.
SPREAD = 16 << 20


def spread(df: DataFrame, source: DataFrame) -> DataFrame:
    """A design made of few files of a source, dealt over all cores: what is derived from it has hundreds of columns a row."""
    n = 2 * df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(n) if estimated_bytes(source) < n * SPREAD else df


def joined_lines(spark: SparkSession, sf_dir: str, wide: bool = False) -> DataFrame:
    """The features of a line as they are stored; the join is done once a session."""
    build = lambda: spread(line_rows(spark, sf_dir, wide), read(spark, sf_dir, "lineitem")) if wide else line_rows(spark, sf_dir)
    return kept(spark, "line_wide" if wide else "line", sf_dir, build)


def line(spark: SparkSession, sf_dir: str, wide: bool = False) -> DataFrame:
    """16 features, the derived target ``net`` and the planted targets ``y`` and ``y01``."""
    df = planted(joined_lines(spark, sf_dir, wide), {"qty": 3.0, "disc": -2.0, "p_size": 1.0, "delay_days": 0.5}, 2.0, "y")
    return df.withColumn("net", F.col("price") * (1 - F.col("disc")) * (1 + F.col("tax"))).withColumn("y01", (F.col("y") > 0).cast("double")).withColumn("ypm", 2 * F.col("y01") - 1)


def event_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read(spark, sf_dir, "events")
    user = W.partitionBy("user_id").orderBy("ts", "event_id")
    past = user.rowsBetween(W.unboundedPreceding, -1)
    df = e.select(
        "event_id", F.hour("ts").cast("double").alias("hour"), (F.dayofweek("ts") - 1).cast("double").alias("dow"), F.coalesce(F.lag("value").over(user), F.lit(0.0)).alias("lag1"),
        F.coalesce(F.avg("value").over(past), F.lit(0.0)).alias("run_mean"), F.count("value").over(past).cast("double").alias("run_count"),
        F.get_json_object("props", "$.k").cast("double").alias("k"), *[(F.col("event_type") == t).cast("double").alias(f"is_{t}") for t in ("click", "error", "purchase", "signup")], "value",
    )
    return with_row_hash(df, F.col("event_id"))


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """10 features of an event from its user's past, and the planted target; the windows are computed once a session."""
    return planted(kept(spark, "events", sf_dir, lambda: event_rows(spark, sf_dir)), {"hour": 1.5, "k": 1.0, "lag1": -1.0}, 1.5, "y")


def embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read(spark, sf_dir, "embeddings")
    df = e.select("vec_id", "label", *[F.col("embedding")[i].cast("double").alias(f"e_{i}") for i in range(64)])
    df = with_row_hash(df, F.col("vec_id"))
    df = df.withColumn("y", 4 * F.col("e_0") - 3 * F.col("e_7") + 2 * F.col("e_21") + 0.2 * (F.col("u") - 0.5))
    return df.withColumn("y01", (F.col("label") < 5).cast("double")).withColumn("ypm", 2 * F.col("y01") - 1)


def text_ratios(text: Column) -> dict[str, Column]:
    n = F.greatest(F.length(text), F.lit(1)).cast("double")
    count = lambda p: F.length(text) - F.length(F.regexp_replace(text, p, ""))
    words = F.filter(F.split(text, r"\s+"), lambda w: w != "")
    return {"letter_ratio": count(r"\p{L}") / n, "digit_ratio": count("[0-9]") / n, "punct_ratio": count(r"\p{Punct}") / n, "upper_ratio": count(r"\p{Lu}") / n,
            "newline_ratio": count("\n") / n, "log_chars": F.log1p(n), "distinct_ratio": F.size(F.array_distinct(words)) / F.greatest(F.size(words), F.lit(1))}


def with_hashed_tokens(df: DataFrame, text: str, buckets: int) -> DataFrame:
    """Adds ``t_0`` .. : counts of a text's lower-case words by hash bucket, counted per Arrow batch in one pass over its words."""
    words = F.filter(F.split(F.lower(text), r"\s+"), lambda w: w != "")
    df = df.withColumn("_at", F.transform(words, lambda w: F.pmod(F.xxhash64(w), F.lit(buckets)).cast("int")))
    names = [c for c in df.columns if c != "_at"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at, n = batch.column(batch.schema.get_field_index("_at")), batch.num_rows
            lengths = np.diff(np.asarray(at.offsets)) if n else np.zeros(0, int)
            counts = np.bincount(np.repeat(np.arange(n), lengths) * buckets + np.asarray(at.flatten()), minlength=n * buckets).reshape(n, buckets).astype("f8")
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], *[pa.array(counts[:, j]) for j in range(buckets)]], [*names, *[f"t_{j}" for j in range(buckets)]])

    kinds = dict(df.dtypes)
    return df.mapInArrow(run, ", ".join([*[f"`{c}` {kinds[c]}" for c in names], *[f"t_{j} double" for j in range(buckets)]]))


def document_rows(spark: SparkSession, sf_dir: str, buckets: int = 0) -> DataFrame:
    df = read(spark, sf_dir, "documents").select("doc_id", "text").join(read(spark, sf_dir, "labels"), "doc_id")
    df = df.select("doc_id", "text", F.col("quality").cast("double").alias("quality"), F.col("toxic").cast("double").alias("toxic")).withColumns(text_ratios(F.col("text")))
    df = with_hashed_tokens(df, "text", buckets) if buckets else df
    return with_row_hash(df.drop("text"), F.col("doc_id")).withColumn("y01", F.col("quality")).withColumn("ypm", 2 * F.col("quality") - 1)


def documents(spark: SparkSession, sf_dir: str, buckets: int = 0) -> DataFrame:
    """Labelled documents: 7 text ratios (and ``buckets`` hashed token counts), targets ``quality`` and ``toxic``; derived once a session."""
    return kept(spark, f"documents_{buckets}", sf_dir, lambda: document_rows(spark, sf_dir, buckets))


def document_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Uneven leverage: lengths and counts, and ``rare``, which is 1 on one row only."""
    df = read(spark, sf_dir, "documents")
    count = lambda p: (F.length("text") - F.length(F.regexp_replace("text", p, ""))).cast("double")
    low = df.agg(F.min("doc_id")).first()[0]
    df = df.select("doc_id", F.col("n_chars").cast("double").alias("n_chars"), count("\n").alias("lines"), count("[0-9]").alias("digits"), count(r"\p{Lu}").alias("uppers"),
                   count(r"\p{Punct}").alias("puncts"), (F.col("doc_id") == low).cast("double").alias("rare"))
    df = with_row_hash(df, F.col("doc_id"))
    return planted(df, {"n_chars": 2.0, "lines": -1.0}, 1.0, "y")


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = read(spark, sf_dir, "pages")
    return with_row_hash(p.select("page_id", F.length("html").cast("double").alias("html_len"), F.regexp_count("html", F.lit("<a ")).cast("double").alias("n_links"),
                         F.regexp_count("html", F.lit("<[a-zA-Z]")).cast("double").alias("n_tags"), F.regexp_count("url", F.lit("/")).cast("double").alias("url_depth"),
                         F.col("url").contains("/en/").cast("double").alias("y01")), F.col("page_id"))


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = read(spark, sf_dir, "conversations").withColumn("_m", F.md5("text"))
    df = c.select("conv_id", "_m", F.col("turn").cast("double").alias("turn"), F.length("text").cast("double").alias("text_len"),
                  F.size(F.split("text", " ")).cast("double").alias("n_words"), (F.col("role") == "assistant").cast("double").alias("y01"))
    return with_row_hash(df, F.col("conv_id"), F.col("turn"), F.col("_m")).drop("_m")


def benchmark_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents per benchmark item that share one of its eight-word runs (a join-derived feature)."""
    runs = lambda t: F.when(F.size(F.split(t, " ")) >= 8, F.transform(F.sequence(F.lit(1), F.greatest(F.size(F.split(t, " ")) - 7, F.lit(1))), lambda i: F.xxhash64(F.slice(F.split(t, " "), i, 8))))
    b = read(spark, sf_dir, "benchmark").select("item_id", F.explode(runs(F.col("text"))).alias("g")).distinct()
    d = read(spark, sf_dir, "documents").select("doc_id", F.split("text", " ").alias("w")).where(F.size("w") >= 8)
    d = d.select("doc_id", F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - 7), lambda i: F.xxhash64(F.slice(F.col("w"), i, 8)))).alias("g"))
    hits = d.join(b, "g").groupBy("item_id").agg(F.countDistinct("doc_id").alias("n_docs"))
    return read(spark, sf_dir, "benchmark").select("item_id").join(hits, "item_id", "left").select("item_id", F.coalesce("n_docs", F.lit(0)).cast("bigint").alias("n_docs"))


def levels(df: DataFrame, columns: list[str], limit: int = 200) -> dict[str, list[str]]:
    """Sorted levels per column, the first one dropped.  The lists are bounded by ``limit`` per column (checked)."""
    out: dict[str, list[str]] = {}
    for c in columns:
        found = sorted(r[0] for r in df.select(F.col(c).cast("string").alias("v")).where("v is not null").distinct().limit(limit + 1).collect())
        if len(found) > limit:
            raise ValueError(f"{c} has more than {limit} levels: hash it instead")
        out[c] = found[1:]
    return out


def one_hot(df: DataFrame, columns: list[str], limit: int = 200) -> tuple[DataFrame, list[str]]:
    """One-hot columns, first level (sorted) dropped."""
    new = {f"{c}={v}": (F.col(c).cast("string") == v).cast("double") for c, vs in levels(df, columns, limit).items() for v in vs}
    return df.withColumns(new), list(new)


def line_wide(spark: SparkSession, sf_dir: str, width: int = 161) -> tuple[DataFrame, list[str]]:
    """The 16 features, one-hot levels, and ordered products up to ``width`` features (numeric ones standardized)."""
    coded = ["l_returnflag", "l_linestatus", "o_orderstatus", "o_orderpriority", "c_mktsegment", "p_type", "p_brand", "s_nationkey"]
    df = line(spark, sf_dir, wide=True)
    found = levels(df, coded)
    plain = {h: "h_" + "".join(ch if ch.isalnum() else "_" for ch in h) for c, vs in found.items() for h in (f"{c}={v}" for v in vs)}
    df = standardized(df, LINE16)
    base = ["z_" + c for c in LINE16]
    # A 0/1 feature times itself is itself, and the two that come from one-hot columns repeat them: no products of those.
    numeric = [b for b in base if b not in ("z_is_return", "z_is_open")]
    pairs = [(a, b) for i, a in enumerate(numeric) for b in numeric[i:]]
    names = [*base[:14], *plain.values()]
    pairs = pairs[: max(0, width - len(names))]
    codes = {"c_" + c: F.array_position(F.array(*[F.lit(v) for v in vs]), F.col(c).cast("string")).cast("double") for c, vs in found.items() if vs}
    rules = {plain[f"{c}={v}"]: {"of": ["c_" + c], "level": float(i + 1)} for c, vs in found.items() for i, v in enumerate(vs)}
    rules |= {f"{a}_x_{b[2:]}": {"of": [a, b]} for a, b in pairs}
    return derive(df.withColumns(codes), rules), [*names, *[f"{a}_x_{b[2:]}" for a, b in pairs]][:width]


def scale_grid(spark: SparkSession, sf_dir: str, rows: int, width: int, seed: int = 1) -> tuple[DataFrame, list[str]]:
    """Generated uniforms by hash of row and column, target on three of them; ``rows`` x ``width``."""
    names = [f"g_{j}" for j in range(width)]
    df = spark.range(rows).withColumns({n: (F.pmod(F.xxhash64(F.lit(seed * 100003 + j), F.col("id")), F.lit(1_000_003)) / 1_000_003.0) for j, n in enumerate(names)})
    df = with_row_hash(df, F.col("id"))
    return df.withColumn("y", 2 * F.col("g_0") - F.col("g_3") + 0.5 * F.col("g_5") + 0.1 * (F.col("u") - 0.5)), names


def sparse(df: DataFrame, features: list[str], out: str = "nonzero") -> DataFrame:
    """Adds the non-zero features of a row as an array of (index, value); indices follow ``features``."""
    entries = F.array(*[F.struct(F.lit(i).alias("index"), F.col(c).cast("double").alias("value")) for i, c in enumerate(features)])
    return df.withColumn(out, F.filter(entries, lambda e: e["value"] != 0))


def sparse_tokens(df: DataFrame, text: str, buckets: int, out: str = "nonzero") -> DataFrame:
    """Hashed token counts of a text as sparse entries, without ever making the dense row."""
    words = F.filter(F.split(F.lower(text), r"\s+"), lambda w: w != "")
    at = F.transform(words, lambda w: F.pmod(F.xxhash64(w), F.lit(buckets)).cast("int"))

    def bound(value: Column, then: Callable[[Column], Column]) -> Column:
        """``then`` of a value that is computed once: a name in a projection would be replaced by its expression wherever it stands."""
        return F.transform(F.array(value), then)[0]

    def runs(a: Column) -> Column:
        n = F.size(a)
        firsts = F.when(n > 0, F.filter(F.sequence(F.lit(0), n - 1), lambda i: (i == 0) | (F.get(a, i) != F.get(a, i - 1)))).otherwise(F.array().cast("array<int>"))
        entry = lambda starts: lambda i, j: F.struct(F.get(a, i).alias("index"), (F.coalesce(F.get(starts, j + 1), n) - i).cast("double").alias("value"))
        return bound(firsts, lambda starts: F.transform(starts, entry(starts)))

    return df.withColumn(out, bound(F.sort_array(at), runs))


def event_poly(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read(spark, sf_dir, "events").select("event_id", "value", (F.col("value") * F.col("value")).alias("value2"), F.col("user_id").cast("double").alias("user"), F.get_json_object("props", "$.k").cast("double").alias("k"), F.hour("ts").cast("double").alias("hour"))
    return planted(with_row_hash(e, F.col("event_id")), {"value": 1.0, "value2": -0.5}, 1.0, "y")


def clean(df: DataFrame, columns: list[str]) -> DataFrame:
    """Rows with a null in any needed column are dropped (listwise)."""
    return df.dropna(subset=columns)


