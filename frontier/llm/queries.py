"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from frontier.llm import html_extract, jaccard, media, packing, quality, quality_rules, secrets, sentencepiece_codec, sstable, toxicity
from frontier.llm.common import read


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.find_secrets(read(spark, sf_dir, "documents", "doc_id", "text"))


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(read(spark, sf_dir, "documents", "doc_id", "text"), read(spark, sf_dir, "labels"))


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentencepiece_codec.coded(read(spark, sf_dir, "documents", "doc_id", "text"))


def op4_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sstable.round_trip(read(spark, sf_dir, "documents", "doc_id", "text"))


def op5_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.components(read(spark, sf_dir, "documents", "doc_id", "text"))


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.apply_rules(read(spark, sf_dir, "documents", "doc_id", "text"), read(spark, sf_dir, "labels"))


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read(spark, sf_dir, "documents", "doc_id", "text"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.classify(read(spark, sf_dir, "documents", "doc_id", "text"), read(spark, sf_dir, "labels"))


def op9_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.features(media.store(read(spark, sf_dir, "documents", "doc_id", "text")))


def op10_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(read(spark, sf_dir, "pages", "page_id", "url", "html"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (
        op1_secret_scan, op2_quality_classifier, op3_sentencepiece, op4_token_shards, op5_ngram_jaccard, op6_quality_rules, op7_packing, op8_toxicity,
        op9_media_columns, op10_html_extraction,
    )}


UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
NGRAM_JACCARD = rf"""
WITH RECURSIVE d AS (
    SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
  s AS (
    SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN []::VARCHAR[] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
      ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS grams FROM d),
  n AS (SELECT doc_id, len(grams)::BIGINT AS n FROM s),
  u AS (SELECT doc_id, unnest(grams) AS gram FROM s),
  p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS overlap FROM u a JOIN u b ON a.gram = b.gram AND a.doc_id <> b.doc_id GROUP BY 1, 2),
  l AS (SELECT x, y FROM p JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * overlap >= 75 * (nx.n + ny.n - overlap)),
  c(v, component) USING KEY (v) AS (
    SELECT doc_id, doc_id FROM n
    UNION
    SELECT l.y, min(c.component) FROM c JOIN l ON l.x = c.v JOIN recurring.c o ON o.v = l.y WHERE c.component < o.component GROUP BY l.y)
SELECT n.doc_id, n.n AS n_shingles, c.component AS component_id FROM n JOIN c ON c.v = n.doc_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op5_ngram_jaccard": NGRAM_JACCARD}
