"""Profiles of records without a common schema, and blocks of profiles that share a key."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD = r"[\p{L}\p{N}]+"
BLOCK_COLUMNS = ("block_key", "entity_id", "side")


def words(text: Column) -> Column:
    """Distinct lower-case words of a text."""
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0)))


def profiles(df: DataFrame, entity: str, columns: list[str] | None = None, side: Column | int = 0) -> DataFrame:
    """(entity_id, side, attrs, tokens): the values of all other columns, whatever they are called, as a map and as words.

    A null value is left out of the map. side tells two sources apart, 0 and 1.
    """
    columns = [c for c in df.columns if c != entity] if columns is None else columns
    entries = F.array(*[F.struct(F.lit(c).alias("key"), F.col(f"`{c}`").cast("string").alias("value")) for c in columns])
    text = F.concat_ws(" ", *[F.col(f"`{c}`").cast("string") for c in columns])
    side = F.lit(side) if isinstance(side, int) else side
    return df.select(
        F.col(entity).cast("long").alias("entity_id"),
        side.cast("tinyint").alias("side"),
        F.map_from_entries(F.filter(entries, lambda e: e.value.isNotNull())).alias("attrs"),
        words(text).alias("tokens"),
    )


def with_token_hashes(p: DataFrame) -> DataFrame:
    """profiles with 64-bit hashes for tokens: a fraction of the bytes, and set operations on longs. For matching, not for keys."""
    return p.withColumn("tokens", F.transform("tokens", lambda t: F.xxhash64(t)))


def _blocks(df: DataFrame, key: Column) -> DataFrame:
    return df.select(F.explode(key).alias("block_key"), "entity_id", "side")


def token_blocks(p: DataFrame, min_len: int = 1) -> DataFrame:
    """An entity is in one block for every distinct word of any of its values."""
    tokens = F.col("tokens") if min_len <= 1 else F.filter("tokens", lambda t: F.length(t) >= min_len)
    return _blocks(p, tokens)


def _text(p: DataFrame) -> Column:
    return F.array_join(F.map_values("attrs"), "\n")


def line_blocks(p: DataFrame, min_chars: int = 20) -> DataFrame:
    """Keys are whole lines of at least min_chars characters."""
    return _blocks(p, F.array_distinct(F.filter(F.split(_text(p), "\n"), lambda x: F.length(x) >= min_chars)))


def shingle_blocks(p: DataFrame, w: int = 3) -> DataFrame:
    """Keys are runs of w words, in order and with repeats."""
    all_words = F.regexp_extract_all(F.lower(_text(p)), F.lit(WORD), F.lit(0))
    with_words = p.withColumn("w", all_words)
    runs = F.transform(F.sequence(F.lit(1), F.size("w") - w + 1), lambda i: F.array_join(F.slice("w", i, w), " "))
    return _blocks(with_words.where(F.size("w") >= w), F.array_distinct(runs))


def qgram_blocks(p: DataFrame, q: int = 4) -> DataFrame:
    """Keys are the runs of q characters inside words; shorter words are keys as they are."""
    grams = F.flatten(F.transform("tokens", lambda t: F.when(F.length(t) <= q, F.array(t)).otherwise(F.transform(F.sequence(F.lit(1), F.length(t) - q + 1), lambda i: F.substring(t, i, F.lit(q))))))
    return _blocks(p, F.array_distinct(grams))


def column_blocks(df: DataFrame, entity: str, columns: list[str], side: Column | int = 0) -> DataFrame:
    """The structured contrast: keys are values of named columns, with the column's name."""
    side = F.lit(side) if isinstance(side, int) else side
    keys = F.array(*[F.when(F.col(c).isNotNull(), F.concat(F.lit(f"{c}="), F.col(c).cast("string"))) for c in columns])
    out = df.select(F.col(entity).cast("long").alias("entity_id"), side.cast("tinyint").alias("side"), keys.alias("k"))
    return _blocks(out, F.filter("k", lambda k: k.isNotNull()))


def signbit_blocks(vectors: DataFrame, entity: str = "vec_id", column: str = "embedding", bits: int = 8, bands: int = 4) -> DataFrame:
    """Keys are the signs of consecutive components of a vector, one key a band."""
    keys = [
        F.concat(F.lit(f"{b}:"), F.array_join(F.transform(F.slice(column, b * bits + 1, bits), lambda x: F.when(x >= 0, "1").otherwise("0")), ""))
        for b in range(bands)
    ]
    out = vectors.select(F.col(entity).cast("long").alias("entity_id"), F.lit(0).cast("tinyint").alias("side"), F.array(*keys).alias("k"))
    return _blocks(out, F.col("k"))
