"""A corpus pipeline: quality rules, near-duplicates, secrets, source mix, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pairsieve.llm.mixing import mixed
from pairsieve.llm.near_copies import near_copy_dedup
from pairsieve.llm.packing import pack_documents
from pairsieve.llm.quality import quality_filter
from pairsieve.llm.secrets import redact
from pairsieve.llm.store import written


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the weakly supervised rules keep."""
    return quality_filter(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group whose five-word shingles are alike by 0.8 or more, that with the smallest doc_id; candidates
    by SimHash and, for pairs beyond its bound, min-hash."""
    return near_copy_dedup(docs)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, secrets masked in their texts."""
    return redact(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources takes them; one taken twice is there twice."""
    return mixed(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where every piece of every document lies in the training sequences."""
    return pack_documents(docs)


STAGES = [
    ("quality rules", quality),
    ("near-dedup", near_duplicates),
    ("secret scan", secrets),
    ("source mix", mixing),
    ("best-fit packing", packing),
]

#: Expectation-maximisation, XXH64 fingerprints and byte-level BPE are beyond SQL; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each one's rows are written to the shared folder and read by the next."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = written(docs, f"stage{k}")
    return docs
