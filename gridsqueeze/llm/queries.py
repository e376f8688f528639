"""The registered queries of the training-data operators, and SQL for those that SQL can state."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from gridsqueeze.llm import ecoc, html_extract, latent_decontam, license_rules, mixing, nbsvm, suffix_lm, tensor_minhash, warc, weak_rules
from gridsqueeze.llm.common import read


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(read(spark, sf_dir, "documents", "doc_id", "source", "text")).drop("source")


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return latent_decontam.find_leaks(read(spark, sf_dir, "documents", "doc_id", "text"), read(spark, sf_dir, "benchmark", "item_id", "text"))


def op3_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.main_text(read(spark, sf_dir, "pages", "page_id", "url", "html"))


def op4_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_lm.score(read(spark, sf_dir, "documents", "doc_id", "text"))


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_rules.scan(read(spark, sf_dir, "documents", "doc_id", "text"))


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nbsvm.classify(read(spark, sf_dir, "documents", "doc_id", "text"), read(spark, sf_dir, "labels", "doc_id", "quality"))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ecoc.identify(read(spark, sf_dir, "documents", "doc_id", "text", "lang"))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(read(spark, sf_dir, "pages", "page_id", "url", "html"))


def op9_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tensor_minhash.near_duplicates(read(spark, sf_dir, "documents", "doc_id", "text"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return weak_rules.score_rules(read(spark, sf_dir, "documents", "doc_id", "text"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {k: f for k, f in globals().items() if k.startswith("op") and callable(f)}
    return dict(sorted(found.items(), key=lambda kf: int(kf[0][2:].split("_")[0])))


OP8_SQL = """
WITH p AS (
  SELECT page_id, url, coalesce(html, '') AS body FROM pages
), d AS (
  SELECT page_id, url, octet_length(encode(body)) AS payload_bytes, sha256(body) AS payload_digest FROM p
), f AS (
  SELECT payload_digest, min(page_id) AS first_id FROM d WHERE payload_bytes >= 100 GROUP BY payload_digest
)
SELECT d.page_id, CAST(d.payload_bytes AS BIGINT) AS payload_bytes, d.payload_digest,
  CASE WHEN f.first_id <> d.page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN f.first_id <> d.page_id THEN f.first_id END AS refers_to, d.url
FROM d LEFT JOIN f ON d.payload_digest = f.payload_digest AND d.payload_bytes >= 100
"""


OP9_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents
), s AS (
  SELECT DISTINCT doc_id, sh FROM (
    SELECT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 4 THEN [ws] ELSE [ws[i:i + 3] FOR i IN range(1, len(ws) - 2)] END) AS sh FROM w)
), n AS (
  SELECT w.doc_id, count(s.doc_id) AS c FROM w LEFT JOIN s USING (doc_id) GROUP BY w.doc_id
), p AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS shared FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id
), e AS (
  SELECT p.x, p.y FROM p JOIN n nx ON nx.doc_id = p.x JOIN n ny ON ny.doc_id = p.y WHERE 100 * shared >= 80 * (nx.c + ny.c - shared)
), both_ways AS (
  SELECT x, y FROM e UNION ALL SELECT y, x FROM e
), r(node, reached) AS (
  SELECT doc_id, doc_id FROM documents UNION SELECT r.node, b.y FROM r JOIN both_ways b ON b.x = r.reached
), c AS (
  SELECT node, min(reached) AS component_id FROM r GROUP BY node
)
SELECT n.doc_id, CAST(n.c AS BIGINT) AS n_shingles, c.component_id, n.doc_id = c.component_id AS kept FROM n JOIN c ON c.node = n.doc_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op8_warc": OP8_SQL, "op9_near_dedup": OP9_SQL}
