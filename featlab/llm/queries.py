"""One query per operator over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import html_mincut, licenses, mih, mixing, neardup, packing, quality, secrets, toolcalls, warc
from .common import table


def tokenizer_path() -> str:
    from featlab import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_warc_derivatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.derivatives(warc.responses(table(spark, sf_dir, "pages"))).drop("record")


def op2_html_mincut(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_mincut.extract(table(spark, sf_dir, "pages"), ["page_id", "url"])


def op3_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = quality.judge(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return judged.select("doc_id", *quality.METRICS, "base_failed", "kept")


def op4_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = mixing.plan_mix(table(spark, sf_dir, "documents"), ["doc_id"], common_block=True)  # as its SQL says
    return plan.select("doc_id", "size", "source_size", "target", "taken")


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), tokenizer_path())


def op6_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.join_near(table(spark, sf_dir, "documents")).drop("digest")


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = secrets.train(secrets.labelled_samples(docs))
    return secrets.scan(docs, ["doc_id"], model)


def op8_tool_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    calls, results = toolcalls.from_conversations(table(spark, sf_dir, "conversations"))
    return toolcalls.link(calls, results, toolcalls.ANSWER)


def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"))


def op10_multi_index_hashing(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return mih.search(vectors, vectors.where(F.col("vec_id") % 20 == 0))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [op1_warc_derivatives, op2_html_mincut, op3_host_rules, op4_source_mix, op5_best_fit_packing, op6_ngram_jaccard, op7_secret_scan, op8_tool_calls, op9_license_scan, op10_multi_index_hashing, pipeline]
    return {f.__name__: f for f in found}


OP3_SQL = r"""
WITH base AS (
  SELECT doc_id, source, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w, coalesce(text, '') AS t FROM documents
), spread AS (
  SELECT doc_id, unnest(w) AS x, unnest(range(len(w))) AS i FROM base
), grams AS (
  SELECT doc_id, i, concat_ws(' ', x, lead(x, 1) OVER o, lead(x, 2) OVER o, lead(x, 3) OVER o, lead(x, 4) OVER o, lead(x, 5) OVER o, lead(x, 6) OVER o, lead(x, 7) OVER o) AS g,
         lead(x, 7) OVER o AS eighth
  FROM spread WINDOW o AS (PARTITION BY doc_id ORDER BY i)
), repeated AS (
  SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM grams WHERE eighth IS NOT NULL) WHERE n > 1
), covered AS (
  SELECT doc_id, count(DISTINCT i + k) AS n FROM repeated, (SELECT unnest(range(8)) AS k) GROUP BY doc_id
), judged AS (
  SELECT b.doc_id, b.source, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
         CAST(length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g')) AS BIGINT) AS n_symbols,
         CAST(len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')))
              - len(list_distinct(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')))) AS BIGINT) AS n_dup_lines,
         CAST(coalesce(c.n, 0) AS BIGINT) AS n_repeat_words
  FROM base b LEFT JOIN covered c USING (doc_id)
), failed AS (
  SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed, n_symbols * 100 > word_chars * 5 OR n_dup_lines >= 3 AS soft_failed FROM judged
), hosts AS (
  SELECT source, count(*) AS n, sum(CASE WHEN base_failed OR soft_failed THEN 1 ELSE 0 END) AS f FROM failed GROUP BY source
), moments AS (
  SELECT sum(f) / sum(n) AS m, avg((f / n) * (f / n)) - avg(f / n) * avg(f / n) AS v, avg(1 / n) AS h FROM hosts
), prior AS (
  SELECT m, CASE WHEN v - m * (1 - m) * h > 0 THEN greatest(1.0, least(10000.0, (m * (1 - m) - v) / (v - m * (1 - m) * h))) ELSE 10000.0 END AS s FROM moments
), verdicts AS (
  SELECT source, n >= 5 AND (f + m * s) / (n + s) > 0.1 AS bad FROM hosts, prior
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND NOT (bad AND soft_failed) AS kept
FROM failed JOIN verdicts ON failed.source IS NOT DISTINCT FROM verdicts.source
"""

OP4_SQL = r"""
WITH sizes AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents
), sources AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, [5, 2, 1][(row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1] AS w FROM sizes GROUP BY source
), levels AS (
  SELECT *, source_size * 3 / w AS ratio,
         (sum(source_size) OVER () - 3 * coalesce(sum(source_size) OVER (ORDER BY source_size * 3 / w, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
         / sum(w) OVER (ORDER BY source_size * 3 / w, source IS NULL, source ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM sources
), water AS (
  SELECT level FROM levels WHERE ratio >= level ORDER BY ratio, level LIMIT 1
), targets AS (
  SELECT source, source_size, least(w * level, CAST(source_size * 3 AS DOUBLE)) AS target FROM sources, water
), facts AS (
  SELECT greatest(1, least(65536, CAST(ceil((SELECT count(*) FROM sizes) / 512) AS BIGINT))) AS shards,
         greatest(1, least(256, CAST(floor(coalesce(min(target), 1) / 100) AS BIGINT))) AS len, CAST(coalesce(sum(source_size), 0) AS BIGINT) AS words
  FROM targets WHERE target > 0
), seats AS (SELECT *, (2 * words + len) // (2 * len) AS seats FROM facts
), bids AS (
  SELECT source, unnest(range(CAST(floor(target * seats / words) AS BIGINT) + 8)) AS s, target FROM targets, seats WHERE words > 0
), won AS (
  SELECT source, count(*) AS quota FROM (SELECT source, row_number() OVER (ORDER BY target / (2 * s + 1) DESC, source IS NULL, source, s) AS r FROM bids WHERE target > 0), seats WHERE r <= seats GROUP BY source
), placed AS (
  SELECT doc_id, source, size, CAST('0x' || substr(md5(concat_ws('|', '7', coalesce(CAST(doc_id AS VARCHAR), '~'))), 1, 15) AS BIGINT) % shards AS shard,
         CAST('0x' || substr(md5(concat_ws('|', '8', coalesce(CAST(doc_id AS VARCHAR), '~'))), 1, 15) AS BIGINT) AS o
  FROM sizes, facts
), shard_words AS (
  SELECT source, shard, CAST(sum(size) AS BIGINT) AS words FROM placed GROUP BY source, shard
), shard_bids AS (
  SELECT x.source, x.shard, x.words, coalesce(w.quota, 0) AS quota, unnest(range(CAST(floor(x.words * coalesce(w.quota, 0) / greatest(t.source_size, 1)) AS BIGINT) + 8)) AS s
  FROM shard_words x JOIN targets t ON x.source IS NOT DISTINCT FROM t.source LEFT JOIN won w ON x.source IS NOT DISTINCT FROM w.source
), shard_won AS (
  SELECT source, shard, sum(CASE WHEN words > 0 AND r <= quota THEN 1 ELSE 0 END) AS q
  FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY words = 0, words / (2 * s + 1) DESC, shard, s) AS r FROM shard_bids) GROUP BY source, shard
), quotas AS (
  SELECT x.source, x.shard, len, greatest(1, x.words // len) AS n, least(CAST(q AS BIGINT), 3 * greatest(1, x.words // len)) AS quota,
         CAST('0x' || substr(md5(concat_ws('|', '9', coalesce(x.source, '~'), CAST(x.shard AS VARCHAR))), 1, 15) AS BIGINT) % greatest(1, x.words // len) AS start
  FROM shard_words x JOIN shard_won y ON x.source IS NOT DISTINCT FROM y.source AND x.shard = y.shard, facts
), stream AS (
  SELECT *, CAST(sum(size) OVER (PARTITION BY source, shard ORDER BY o, doc_id, size ROWS UNBOUNDED PRECEDING) AS BIGINT) AS stop FROM placed
), edges AS (
  SELECT s.doc_id, s.source, s.size, q.n, q.start, q.len, q.quota // q.n AS whole, q.quota % q.n AS rest, stop, stop - size AS first,
         least((stop - size) // q.len, q.n - 1) AS k0, least(stop // q.len, q.n - 1) AS k1
  FROM stream s JOIN quotas q ON s.source IS NOT DISTINCT FROM q.source AND s.shard = q.shard
), counted AS (
  SELECT *, (k0 + start) * rest // n - start * rest // n AS r0, (k0 + 1 + start) * rest // n - (k0 + start) * rest // n AS c0,
         (k1 + start) * rest // n - start * rest // n AS r1, (k1 + 1 + start) * rest // n - (k1 + start) * rest // n AS c1
  FROM edges
)
SELECT c.doc_id, c.size, t.source_size, t.target,
       CAST(CASE WHEN c.size > 0 THEN whole * c.size + (r1 * len + c1 * (stop - k1 * len)) - (r0 * len + c0 * (first - k0 * len)) ELSE 0 END AS BIGINT) AS taken
FROM counted c JOIN targets t ON c.source IS NOT DISTINCT FROM t.source
"""


def oracle_sql() -> dict[str, str]:
    return {"op3_host_rules": OP3_SQL, "op4_source_mix": OP4_SQL}
