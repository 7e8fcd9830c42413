"""Host-level quality rules: document rules, failures aggregated by host, rates shrunk by an empirical beta prior.

Everything on the main path is a DataFrame expression.  The document rules are evaluated once over whole texts and
staged as a narrow table of counts; what follows (host totals, prior, verdicts) reads only that table.

Two rules reject a document wherever it stands (``base_failed``: few words, repeated runs of words).  Two softer ones
(share of symbols, repeated lines) fail documents whose fault alone is no proof.  A host's rate is the share of its
documents that fail any of the four, shrunk towards the prior; a host above ``max_rate`` is judged strictly, and its
documents that fail a soft rule are rejected too.  Documents that fail no rule always stay.

Defined results
---------------
* null, empty or blank text: no words, ``base_failed`` (fewer than ``min_words``);
* null host: the documents without a host form one host of their own;
* repeated rows: each row is judged and counted by itself; empty input: empty output;
* extra columns of any name pass through :func:`judge` untouched unless they carry the name of a result column, in
  which case the result column replaces them; inside, the caller's columns live in one struct, so no name can clash.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE_CHARS, staged, words

#: Characters that count as symbols (fixed values of the rule).
SYMBOLS = "#*$%&|<>"
METRICS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
RESULTS = [*METRICS, "base_failed", "soft_failed", "host_docs", "host_failed", "host_rate", "host_rejected", "kept"]


@dataclass(frozen=True)
class HostRules:
    """Parameters of the document rules and of the host verdict.

    A host is rejected when its shrunk failure rate exceeds ``max_rate`` and at least ``min_docs`` of its documents were
    seen; a rejected host takes down only its documents that fail a ``soft`` rule (symbols in more than
    ``soft_symbol_pct`` percent of the characters of words, or ``soft_dup_lines`` repeated lines or more).
    """

    min_words: int = 20
    max_repeat_pct: int = 30
    window: int = 8
    max_rate: float = 0.1
    min_docs: int = 5
    soft_symbol_pct: int = 5
    soft_dup_lines: int = 3


def _with_window_hashes(df: DataFrame, width: int) -> DataFrame:
    """Turns the column ``_h`` of word hashes into hashes of every ``width`` neighbours (a power of two; null where there
    is one window at most), by doubling: log2(width) linear passes, each in a projection of its own.
    """
    df = df.withColumn("_h", F.when(F.size("_h") > width, F.col("_h")))
    step = 1
    while step < width:
        left = F.slice("_h", F.lit(1), F.size("_h") - step)
        right = F.slice("_h", F.lit(step + 1), F.size("_h") - step)
        df = df.withColumn("_h", F.zip_with(left, right, lambda a, b: F.xxhash64(a, b)))
        step *= 2
    return df


def _with_covered(df: DataFrame, width: int) -> DataFrame:
    """Adds ``n_repeat_words``: positions covered by windows that occur twice or more (the first occurrence included).

    Lambdas refer to columns only: an array expression inside one would be evaluated for every element.
    """
    df = df.withColumn("_h", F.when(F.size(F.array_distinct("_h")) < F.size("_h"), F.col("_h")))
    df = df.withColumn("_h", F.sort_array(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i")))))

    def repeated(x: Column, k: Column) -> Column:
        before, after = F.get("_h", k - 1)["h"], F.get("_h", k + 1)["h"]
        return F.coalesce(x["h"] == before, F.lit(False)) | F.coalesce(x["h"] == after, F.lit(False))

    df = df.withColumn("_h", F.filter("_h", repeated))
    df = df.withColumn("_h", F.sort_array(F.transform("_h", lambda x: x["i"])))
    walked = F.aggregate(
        "_h",
        F.struct(F.lit(0).cast("long").alias("n"), F.lit(-1 - 2 * width).alias("last")),
        lambda acc, p: F.struct((acc["n"] + F.least(F.lit(width), p - acc["last"])).cast("long").alias("n"), p.alias("last")),
    )
    return df.withColumn("n_repeat_words", F.coalesce(walked["n"], F.lit(0).cast("long")))


def document_rules(docs: DataFrame, keep: list[str], rules: HostRules = HostRules(), text: str = "text") -> DataFrame:
    """``keep`` columns plus the counts of :data:`METRICS`, ``base_failed`` and ``soft_failed``, from whole texts, without a shuffle."""
    if rules.window & (rules.window - 1):
        raise ValueError("window must be a power of two")
    body = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(body, "\n"), lambda s: F.length(F.btrim(s, F.lit(SPACE_CHARS))) > 0)
    df = docs.select(
        *keep,
        words(F.col(text)).alias("_w"),
        F.length(F.regexp_replace(body, f"[^{SYMBOLS}]+", "")).cast("long").alias("n_symbols"),
        lines.alias("_lines"),
    )
    # One projection each, so that no expensive expression is evaluated twice.
    df = df.select(
        *keep,
        F.size("_w").cast("long").alias("n_words"),
        F.length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        "n_symbols",
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        F.transform("_w", lambda x: F.xxhash64(x)).alias("_h"),
    )
    df = _with_covered(_with_window_hashes(df, rules.window), rules.window)
    failed = (F.col("n_words") < rules.min_words) | (F.col("n_repeat_words") * 100 > F.col("n_words") * rules.max_repeat_pct)
    # Through a generator: else a later filter on the verdict would be pushed below these projections, where every
    # reference to an array would repeat its whole computation.
    soft = (F.col("n_symbols") * 100 > F.col("word_chars") * rules.soft_symbol_pct) | (F.col("n_dup_lines") >= rules.soft_dup_lines)
    df = df.select(*keep, F.inline(F.array(F.struct(*METRICS, failed.alias("base_failed"), soft.alias("soft_failed")))))
    return df.select(*keep, *METRICS, "base_failed", "soft_failed")


def host_rates(judged: DataFrame, host: str) -> DataFrame:
    """Per host: documents, failures and the failure rate shrunk towards a beta prior fitted by moments to all hosts.

    With m the mean and v the variance of the observed rates and h the mean of 1/documents, the prior strength is
    a + b = (m(1 - m) - v) / (v - m(1 - m) h), bounded to [1, 10000]; hosts that vary no more than chance get the bound.
    Two numbers, m and a + b, come to the driver.
    """
    failed = (F.col("base_failed") | F.col("soft_failed")).cast("long")
    hosts = judged.groupBy(host).agg(F.count("*").alias("host_docs"), F.sum(failed).alias("host_failed"))
    rate = F.col("host_failed") / F.col("host_docs")
    moments = hosts.agg(
        (F.sum("host_failed") / F.sum("host_docs")).alias("m"),
        (F.avg(rate * rate) - F.avg(rate) * F.avg(rate)).alias("v"),
        F.avg(1 / F.col("host_docs")).alias("h"),
    )
    m, v, h = F.col("m"), F.col("v"), F.col("h")
    spread = v - m * (1 - m) * h
    strength = F.when(spread > 0, F.greatest(F.lit(1.0), F.least(F.lit(10000.0), (m * (1 - m) - v) / spread))).otherwise(10000.0)
    prior = moments.select(m.alias("m"), strength.alias("s")).first()
    shrunk = (F.col("host_failed") + (prior["m"] or 0.0) * prior["s"]) / (F.col("host_docs") + prior["s"])
    return hosts.select(host, "host_docs", "host_failed", shrunk.alias("host_rate"))


def _boxed(docs: DataFrame, columns: list[str], host: str, text: str) -> DataFrame:
    """``_row`` (the caller's columns), ``_host`` and ``_text``: a name space of its own."""
    row = F.struct(*[F.col(f"`{c}`") for c in columns]) if columns else F.struct(F.lit(None).cast("string").alias("none"))
    return docs.select(row.alias("_row"), F.col(f"`{host}`").alias("_host"), F.col(f"`{text}`").alias("_text"))


def rejected_hosts(judged: DataFrame, host: str, rules: HostRules) -> DataFrame:
    """:func:`host_rates` with the verdict ``host_rejected``."""
    return host_rates(judged, host).withColumn("host_rejected", (F.col("host_docs") >= rules.min_docs) & (F.col("host_rate") > rules.max_rate))


def judge(docs: DataFrame, rules: HostRules = HostRules(), host: str = "source", text: str = "text", broadcast_hosts: int = 100_000) -> DataFrame:
    """All columns of ``docs`` but ``text``, with the counts, the host's figures and the verdict ``kept``.

    The host table is broadcast only when its counted rows are at most ``broadcast_hosts``; beyond that Spark joins by
    shuffle and splits hot hosts at run time.
    """
    columns = [c for c in docs.columns if c != text and c not in RESULTS]
    judged = staged(document_rules(_boxed(docs, columns, host, text), ["_row", "_host"], rules, "_text"), "quality")
    hosts = staged(rejected_hosts(judged, "_host", rules), "hosts").withColumnRenamed("_host", "_of")
    small = hosts.limit(broadcast_hosts + 1).count() <= broadcast_hosts
    joined = judged.join(F.broadcast(hosts) if small else hosts, F.col("_host").eqNullSafe(F.col("_of")))
    kept = ~F.col("base_failed") & ~(F.col("host_rejected") & F.col("soft_failed"))
    return joined.select(*[F.col("_row")[c].alias(c) for c in columns], *RESULTS[:-1], kept.alias("kept"))


def keep_documents(docs: DataFrame, rules: HostRules = HostRules(), host: str = "source", text: str = "text") -> DataFrame:
    """The documents whose verdict is ``kept``, with their original columns and whole texts.

    The verdict depends on a row only through its own counts and its host, so the rules are evaluated again on the
    text scan and only the small table of rejected hosts joins; whole texts are never shuffled.
    """
    columns = docs.columns
    boxed = _boxed(docs, columns, host, text)
    judged = staged(document_rules(boxed.select("_host", "_text"), ["_host"], rules, "_text"), "quality")
    bad = rejected_hosts(judged, "_host", rules).where("host_rejected").select(F.col("_host").alias("_of"), F.lit(True).alias("_bad"))
    bad = staged(bad, "hosts")
    marked = document_rules(boxed, ["_row", "_host"], rules, "_text")
    joined = marked.join(bad, F.col("_host").eqNullSafe(F.col("_of")), "left")
    kept = joined.where(~F.col("base_failed") & ~(F.coalesce(F.col("_bad"), F.lit(False)) & F.col("soft_failed")))
    return kept.select(*[F.col("_row")[c].alias(c) for c in columns])
