"""The thin queries over the operators of this subpackage, each on its whole table with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes of fingerprints within three bits, over documents."""
    from .simhash import op9_simhash as op

    return op(_table(spark, sf_dir, "documents"))


def op3_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secret spans of documents."""
    from .secrets import op3_secrets as op

    return op(_table(spark, sf_dir, "documents"))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality features and verdicts of documents."""
    from .quality import op4_quality as op

    return op(_table(spark, sf_dir, "documents"))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where each piece of documents lies."""
    from .packing import op2_packing as op

    return op(_table(spark, sf_dir, "documents"))


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often the mix takes each of documents."""
    from .mixing import op8_mixing as op

    return op(_table(spark, sf_dir, "documents"))


def op1_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links and components of embeddings."""
    from .embedding_dedup import op1_embeddings as op

    return op(_table(spark, sf_dir, "embeddings"))


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """pages, written to archives and read back."""
    from .warc import op7_warc as op

    return op(_table(spark, sf_dir, "pages"))


def op10_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of documents by a model of six sevenths of them."""
    from .kneser_ney import op10_lm as op

    return op(_table(spark, sf_dir, "documents"))


def op6_suffix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents less their repeated passages, as digests."""
    from .suffix_index import op6_suffix as op

    return op(_table(spark, sf_dir, "documents"))


def op5_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """License notices of documents."""
    from .licenses import op5_licenses as op

    return op(_table(spark, sf_dir, "documents"))


def quality_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What op4_quality counts and refuses before any rule votes, which SQL can express."""
    from .quality import op4_quality as op

    return op(_table(spark, sf_dir, "documents")).drop("kept", "p_good")


def queries() -> dict:
    """Every operator on its whole table, and the part of op4_quality that has SQL."""
    return {k: f for k, f in globals().items() if k.startswith("op") and callable(f)} | {"quality_base": quality_base}


WARC = """
WITH q AS (
  SELECT page_id, coalesce(html, '') AS h, min(page_id) OVER (PARTITION BY coalesce(html, '')) AS f FROM pages),
b AS (
  SELECT page_id, f, strlen(h) AS payload_bytes, unhex(sha1(h))::BIT::VARCHAR AS bits FROM q)
SELECT page_id, payload_bytes,
       array_to_string(list_transform(range(32), lambda g: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
         1 + list_sum(list_transform(range(5), lambda k: (substr(bits, (5 * g + k + 1)::INT, 1) = '1')::INT * (16 >> k::INT)))::INT, 1)), '') AS payload_digest,
       CASE WHEN page_id > f THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN page_id > f THEN f END AS refers_to
FROM b
"""

QUALITY = """
WITH d AS (
  SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
l AS (
  SELECT doc_id, count(*) - count(DISTINCT line) AS n_dup_lines
  FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]') GROUP BY doc_id),
g AS (
  SELECT doc_id, i, [w[i], w[i + 1], w[i + 2]] AS gram FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM d WHERE len(w) >= 3)),
r AS (
  SELECT doc_id, count(DISTINCT i + o) AS n_repeat_words
  FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, gram) AS c FROM g), range(3) s(o) WHERE c > 1 GROUP BY doc_id),
f AS (
  SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars,
         length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS n_symbols, coalesce(n_dup_lines, 0) AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words
  FROM d LEFT JOIN l ON l.doc_id = d.doc_id LEFT JOIN r ON r.doc_id = d.doc_id)
SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM f
"""


def oracle_sql() -> dict[str, str]:
    from .mixing import ORACLE as MIXING

    return {"op8_mixing": MIXING, "op7_warc": WARC, "quality_base": QUALITY}
