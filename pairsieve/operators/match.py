"""Matching: profiles are fetched for accepted pairs only."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import similarity as S

FUNCTIONS: dict[str, tuple[str, Callable[[Column, Column], Column]]] = {
    "jaccard": ("tokens", partial(S.jaccard, distinct=True)),
    "containment": ("tokens", partial(S.containment, distinct=True)),
    "exact": ("tokens", S.exact),
}


def scored(pairs: DataFrame, profiles: DataFrame, fn: str | Callable[[Column, Column], Column] = "jaccard", column: str | None = None, mode: str = "dirty") -> DataFrame:
    """pairs with score; fn names one of FUNCTIONS or is an expression of two columns."""
    own, f = FUNCTIONS[fn] if isinstance(fn, str) else (column, fn)
    column = column or own
    left = profiles.where("side = 0") if mode == "clean_clean" else profiles
    right = profiles.where("side = 1") if mode == "clean_clean" else profiles
    left = left.select(F.col("entity_id").alias("i"), F.col(column).alias("__x"))
    right = right.select(F.col("entity_id").alias("j"), F.col(column).alias("__y"))
    # few pairs would be broadcast to the profiles, which then are scanned, and scored, in a task or two
    return pairs.join(left.hint("merge"), "i").join(right, "j").select(*pairs.columns, f(F.col("__x"), F.col("__y")).alias("score"))


def decide(pairs: DataFrame, profiles: DataFrame, fn="jaccard", threshold: float = 0.5, column: str | None = None, mode: str = "dirty", out: str = "all") -> DataFrame:
    """(i, j, is_match, score, probability); out picks one of boolean, score and probability instead."""
    got = scored(pairs, profiles, fn, column, mode)
    got = got.select("i", "j", (F.col("score") >= threshold).alias("is_match"), "score", S.probability(F.col("score"), threshold).alias("probability"))
    pick = {"all": ["is_match", "score", "probability"], "boolean": ["is_match"], "score": ["score"], "probability": ["probability"]}[out]
    return got.select("i", "j", *pick)


def submit(matches: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite", partition_by: list[str] | None = None) -> None:
    """Hands results on as files; fmt noop only runs the plan."""
    w = matches.write.format(fmt).mode(mode)
    w = w.partitionBy(*partition_by) if partition_by else w
    w.save(path) if fmt != "noop" else w.save()


def submit_table(matches: DataFrame, table: str, buckets: int | None = None, key: str = "i", mode: str = "overwrite") -> None:
    """Hands results on as a table, bucketed by key where asked, so later joins need no shuffle."""
    w = matches.write.mode(mode)
    (w.bucketBy(buckets, key).sortBy(key) if buckets else w).saveAsTable(table)
