"""The queries of the training-data operators, and the SQL of those that it can express."""

from __future__ import annotations

from idlink import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from idlink.llm import byte_bpe, language_models, prefix_hashes, quality_rules, repeated_bytes, sharding, shingle_join, string_tiling, toxicity_network, url_cascade
from idlink.llm.common import table


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.encoded(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op2_toxicity_network(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity_network.scored(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_repeated_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_bytes.deduplicated(table(spark, sf_dir, "documents"))


BLOCK, ALLOW = ["net/", "example.com/de/"], ["example.net/en/", "org/fr/"]


def op4_url_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_cascade.judged(table(spark, sf_dir, "pages"), BLOCK, ALLOW)


OP4_SQL = r"""
WITH parts AS (
  SELECT page_id,
         translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 2) AS path
  FROM pages),
rules(rule, rule_host, rule_path, rule_verdict) AS (
  VALUES ('net/', 'net', '/', 'block'), ('example.com/de/', 'example.com', '/de/', 'block'),
         ('example.net/en/', 'example.net', '/en/', 'allow'), ('org/fr/', 'org', '/fr/', 'allow')),
fits AS (
  SELECT p.page_id, host, path, rule, rule_verdict,
         row_number() OVER (PARTITION BY p.page_id, host, path ORDER BY length(rule) DESC NULLS LAST) AS place
  FROM parts p LEFT JOIN rules r ON (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path))
SELECT page_id, host, path, rule, coalesce(rule_verdict, 'allow') AS verdict FROM fits WHERE place = 1
"""


def op5_string_tiling(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return string_tiling.tested(docs, table(spark, sf_dir, "benchmark")).drop("text")


def op6_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shingle_join.linked(table(spark, sf_dir, "documents"), size=4, percent=85).drop("tag")


def _labels(rounds: int) -> str:
    """The least doc_id reachable in `rounds` steps over links."""
    out = "l0 AS (SELECT doc_id, doc_id AS l FROM sizes)"
    for i in range(1, rounds + 1):
        out += f""",
l{i} AS (
  SELECT p.doc_id, least(any_value(p.l), coalesce(min(q.l), any_value(p.l))) AS l
  FROM l{i - 1} p LEFT JOIN links k ON k.x = p.doc_id LEFT JOIN l{i - 1} q ON q.doc_id = k.y GROUP BY p.doc_id)"""
    return out


OP6_SQL = rf"""
WITH w AS (
  SELECT doc_id, list_transform(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'),
         lambda x: translate(x, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS ws
  FROM documents),
sets AS (
  SELECT doc_id, CASE WHEN len(ws) >= 4 THEN list_distinct(list_transform(range(1, len(ws) - 2), lambda i: array_to_string(ws[i:i + 3], ' ')))
                      WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END AS s
  FROM w),
sizes AS (SELECT doc_id, len(s) AS n FROM sets),
each AS (SELECT doc_id, unnest(s) AS g FROM sets),
pairs AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS n FROM each a JOIN each b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
near AS (
  SELECT x, y FROM pairs p JOIN sizes a ON a.doc_id = x JOIN sizes b ON b.doc_id = y WHERE 100 * p.n >= 85 * (a.n + b.n - p.n)),
links AS (SELECT x, y FROM near UNION ALL SELECT y, x FROM near),
{_labels(10)}
SELECT doc_id, n AS n_shingles, l AS component_id FROM sizes JOIN l10 USING (doc_id)
"""


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.sharded(table(spark, sf_dir, "documents"), 24)


def op8_language_models(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_models.identified(table(spark, sf_dir, "documents"))


def op10_prefix_hashes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefix_hashes.fingerprinted(table(spark, sf_dir, "documents"))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.scored(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def queries() -> dict:
    return {"op1_byte_bpe": op1_byte_bpe, "op2_toxicity_network": op2_toxicity_network, "op3_repeated_bytes": op3_repeated_bytes, "op4_url_cascade": op4_url_cascade, "op5_string_tiling": op5_string_tiling, "op6_shingle_join": op6_shingle_join, "op7_sharding": op7_sharding, "op8_language_models": op8_language_models, "op9_quality_rules": op9_quality_rules, "op10_prefix_hashes": op10_prefix_hashes}


def oracle_sql() -> dict[str, str]:
    return {"op4_url_cascade": OP4_SQL, "op6_shingle_join": OP6_SQL}
