"""The dealt operators' queries over whole tables, with their contracts' columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import ship
from . import covertree, decision_list, ecoc, katz, licences, nbest, packing, simhash, surrogates, urlrules
from .common import table


def _on(name: str, operator):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return operator(table(spark, sf_dir, name))

    return query


def _pii(docs: DataFrame) -> DataFrame:
    return surrogates.anonymise(docs.select("doc_id", "text", F.size(surrogates.found_in(F.col("text"))).alias("n_entities")))


QUERIES = {
    "op1_pii_surrogates": _on("documents", _pii),
    "op2_simhash": _on("documents", simhash.near_duplicates),
    "op3_language_codes": _on("documents", ecoc.identify),
    "op4_katz_backoff": _on("documents", katz.score),
    "op5_licence_notices": _on("documents", licences.notices),
    "op6_url_rules": lambda spark, sf_dir: urlrules.judge(table(spark, sf_dir, "pages"), urlrules.rule_table(spark)),
    "op7_packing": _on("documents", packing.pack),
    "op8_quality_rules": lambda spark, sf_dir: decision_list.verdicts(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")),
    "op9_cover_tree": _on("embeddings", covertree.near_vectors),
    "op10_nbest_pieces": _on("documents", lambda docs: nbest.segmentations(docs, with_ids=False)),
}

ORACLES = {
    "op6_url_rules": """
WITH parts AS (
  SELECT page_id,
         CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest
  FROM pages),
split AS (
  SELECT page_id,
         translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path
  FROM parts),
rules(rule_host, rule_path, action) AS (
  VALUES ('net', '/', 'block'), ('example.net', '/en/', 'allow'), ('example.com', '/de/', 'block'), ('org', '/fr/', 'allow'))
SELECT page_id, host, path, max_by(rule_host || rule_path, length(rule_host || rule_path)) AS rule,
       coalesce(max_by(action, length(rule_host || rule_path)), 'allow') AS verdict
FROM split LEFT JOIN rules
  ON (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path)
GROUP BY page_id, host, path
""",
}
