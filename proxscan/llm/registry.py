"""Queries of this package, each over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import decontamination, gif_media, html_mincut, mixing, near_dedup, quality, sharding, substring_dedup, token_records, toxicity


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.uniform_shards(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op2_gif_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gif_media.text_media(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.repeated_passages(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op4_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_scores(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.contamination(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def op6_html_mincut(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_mincut.extracted(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicate_classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity_scores(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op9_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    from proxscan import _tokenizer_assets

    return token_records.token_records(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("word_bpe_49k.json"))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = mixing.mixed(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return rows.selectExpr("doc_id", "_domain AS domain", "lang", "source", "_tokens AS tokens", "_budget AS leaf_budget", "CAST(_epoch AS BIGINT) AS epoch")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_sharding, op2_gif_media, op3_substring_dedup, op4_quality_classifier, op5_decontamination, op6_html_mincut, op7_near_dedup, op8_toxicity, op9_token_records, op10_mixing)}


_WORDS = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_FOLD = "translate(coalesce({0}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP5_SQL = f"""
WITH d AS (SELECT doc_id, regexp_extract_all({_FOLD.format('text')}, '{_WORDS}') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all({_FOLD.format('text')}, '{_WORDS}') AS w FROM benchmark),
win AS (
  SELECT DISTINCT item_id, least(len(w), 13) AS n, array_to_string(w[s:s + least(len(w), 13) - 1], ' ') AS t
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS s FROM b WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM win),
runs AS (SELECT doc_id, n, s, array_to_string(w[s:s + n - 1], ' ') AS t
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS s FROM d, sizes WHERE len(w) >= n)),
hit AS (SELECT doc_id, s, runs.n, item_id FROM runs JOIN win ON runs.n = win.n AND runs.t = win.t),
places AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + n)) AS p FROM (SELECT DISTINCT doc_id, s, n FROM hit)) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS names FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS i FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN places USING (doc_id) LEFT JOIN items USING (doc_id)
"""


def _case(name: str, weights: dict[str, int]) -> str:
    return f"CASE {name} " + " ".join(f"WHEN '{k}' THEN {v}" for k, v in weights.items()) + f" ELSE {mixing.OTHER} END"


def _divided_sql(children: str, parent: str, child: str) -> str:
    """Budgets of children (parent, child, weight, capacity, total)."""
    return f"""(SELECT *, CASE WHEN is_full THEN capacity ELSE ((total - coalesce(sum(capacity) FILTER (is_full) OVER (PARTITION BY {parent}), 0)) * weight)
      // greatest(sum(weight) FILTER (NOT is_full) OVER (PARTITION BY {parent}), 1) END AS budget
    FROM (SELECT *, capacity * sum(weight) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) <= (total - coalesce(sum(capacity) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) * weight AS is_full
      FROM {children} WINDOW o AS (PARTITION BY {parent} ORDER BY CAST(capacity AS DOUBLE) / weight, {child})))"""


OP10_SQL = f"""
WITH d AS (SELECT doc_id, lang, source, CASE WHEN coalesce(text, '') = '' THEN 0 ELSE CAST(length(text) - length(replace(text, ' ', '')) + 1 AS BIGINT) END AS tokens,
  'domain' || CAST((strpos('0123456789abcdef', substr(md5(coalesce(source, '')), 1, 1)) - 1) // 4 AS VARCHAR) AS domain, coalesce(lang, '') AS language, coalesce(source, '') AS origin FROM documents),
leaf AS (SELECT domain, language, origin, CAST(sum(tokens) AS HUGEINT) AS t, CAST(sum(tokens) AS HUGEINT) * {mixing.EPOCHS} AS capacity, 1 AS weight FROM d GROUP BY ALL HAVING sum(tokens) > 0),
d1 AS (SELECT domain, sum(capacity) AS capacity, {_case("domain", mixing.DOMAINS)} AS weight, (SELECT sum(t) FROM leaf) AS total FROM leaf GROUP BY domain),
b1 AS (SELECT domain, budget AS total FROM {_divided_sql("d1", "1", "domain")}),
d2 AS (SELECT leaf.domain, language, sum(capacity) AS capacity, {_case("language", mixing.LANGUAGES)} AS weight, any_value(total) AS total FROM leaf JOIN b1 USING (domain) GROUP BY leaf.domain, language),
b2 AS (SELECT domain, language, budget AS total FROM {_divided_sql("d2", "domain", "language")}),
d3 AS (SELECT leaf.*, total FROM leaf JOIN b2 USING (domain, language)),
b3 AS (SELECT domain, language, origin, t, budget FROM {_divided_sql("d3", "domain, language", "origin")}),
r AS (SELECT d.*, budget, budget // t AS whole, budget % t AS rest FROM d JOIN b3 USING (domain, language, origin)),
k AS (SELECT *, md5('{mixing.SEED}:' || CAST(whole AS VARCHAR) || ':' || CAST(doc_id AS VARCHAR)) AS key FROM r),
o AS (SELECT *, sum(tokens) OVER (PARTITION BY domain, language, origin ORDER BY key, doc_id) AS upto FROM k),
e AS (SELECT *, unnest(range(0, CAST(whole AS BIGINT) + CASE WHEN upto <= rest THEN 1 ELSE 0 END)) AS epoch FROM o)
SELECT doc_id, domain, lang, source, tokens, CAST(budget AS BIGINT) AS leaf_budget, epoch FROM e
"""


def oracle_sql() -> dict[str, str]:
    return {"op5_decontamination": OP5_SQL, "op10_mixing": OP10_SQL}
