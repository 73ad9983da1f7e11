"""Queries of the training-data operators, one opN_<name> each, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .common import small_batches


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_syncmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .syncmers import edited_likeness

    return edited_likeness(table(spark, sf_dir, "documents"))


def op2_compression_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import classify

    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_contextual_bootstrap(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .private_data import report

    return report(table(spark, sf_dir, "documents"))


def op4_quadratic_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import classify

    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_grouping_genetic(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack

    return pack(table(spark, sf_dir, "documents"))


def op6_template_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontamination import report

    return report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op7_merkle_fixity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Audits the pages against a replica in which set records are changed (id % 101 = 7) or lost (id % 257 = 3)."""
    from pyspark.sql import functions as F

    from .warc_fixity import audit

    pages = table(spark, sf_dir, "pages")
    damaged = F.when(F.col("page_id") % 101 == 7, F.concat("html", F.lit("#"))).otherwise(F.col("html"))
    replica = pages.where("page_id is null or page_id % 257 <> 3").select("page_id", "url", damaged.alias("html"))
    return audit(pages, replica)


OP7_SQL = r"""
WITH plain AS (
  SELECT page_id, coalesce(url, '') AS url, coalesce(html, '') AS html FROM pages
), made AS (
  SELECT page_id, 'WARC/1.1' || chr(13) || chr(10) || 'WARC-Type: resource' || chr(13) || chr(10) || 'WARC-Target-URI: ' || url || chr(13) || chr(10)
    || 'WARC-Payload-Digest: sha256:' || sha256(html) || chr(13) || chr(10) || 'Content-Type: text/html' || chr(13) || chr(10)
    || 'Content-Length: ' || octet_length(encode(html)) || chr(13) || chr(10) || chr(13) || chr(10) || html AS record
  FROM plain
), sized AS (
  SELECT page_id, page_id // 1024 AS file, CAST(page_id % 1024 AS INTEGER) AS slot, sha256(record) AS digest, CAST(octet_length(encode(record)) + 4 AS BIGINT) AS length FROM made
)
SELECT page_id, file, slot,
  CAST(coalesce(sum(length) OVER (PARTITION BY file ORDER BY slot, digest ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS "offset",
  length, digest,
  CASE WHEN page_id % 257 = 3 THEN 'missing' WHEN page_id % 101 = 7 THEN 'changed' ELSE 'same' END AS status
FROM sized
"""


def op8_line_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .line_templates import line_report

    return line_report(table(spark, sf_dir, "documents"))


def op9_composite_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .html_text import extract

    return extract(table(spark, sf_dir, "pages"))


OP10_SQL = r"""
WITH RECURSIVE worded AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[ \x09-\x0D]+'), lambda x: x <> '') AS w
  FROM documents
), shingled AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN CAST([] AS VARCHAR[]) WHEN len(w) = 1 THEN w
    ELSE list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) END AS s
  FROM worded
), parts AS (
  SELECT doc_id, len(s) AS n, unnest(s) AS shingle FROM shingled
), shared AS (
  SELECT a.doc_id AS a, b.doc_id AS b, any_value(a.n) AS na, any_value(b.n) AS nb, count(*) AS k
  FROM parts a JOIN parts b ON a.shingle = b.shingle AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)
  GROUP BY 1, 2
), linked AS (
  SELECT a, b FROM shared WHERE 100 * k >= 80 * (na + nb - k)
), both_ways AS (
  SELECT a, b FROM linked UNION ALL SELECT b, a FROM linked
), reach(node, other) AS (
  SELECT a, b FROM both_ways
  UNION
  SELECT r.node, e.b FROM reach r JOIN both_ways e ON r.other = e.a
), lowest AS (
  SELECT node, min(other) AS low FROM reach GROUP BY node
)
SELECT s.doc_id, CAST(len(s.s) AS BIGINT) AS n_shingles, least(s.doc_id, coalesce(l.low, s.doc_id)) AS component_id,
  s.doc_id = least(s.doc_id, coalesce(l.low, s.doc_id)) AS kept
FROM shingled s LEFT JOIN lowest l ON s.doc_id = l.node
"""


def op10_lsh_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .lsh_forest import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), words=2, threshold=80)


QUERIES = {
    "op1_syncmers": op1_syncmers,
    "op2_compression_toxicity": op2_compression_toxicity,
    "op3_contextual_bootstrap": op3_contextual_bootstrap,
    "op4_quadratic_quality": op4_quadratic_quality,
    "op5_grouping_genetic": op5_grouping_genetic,
    "op6_template_decontamination": op6_template_decontamination,
    "op7_merkle_fixity": op7_merkle_fixity,
    "op8_line_templates": op8_line_templates,
    "op9_composite_density": op9_composite_density,
    "op10_lsh_forest": op10_lsh_forest,
}
ORACLE_SQL: dict[str, str] = {"op7_merkle_fixity": OP7_SQL, "op10_lsh_forest": OP10_SQL}
