"""Block statistics and block cleaning."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def stats(blocks: DataFrame, mode: str = "dirty") -> DataFrame:
    """(block_key, n0, n1, size, comparisons); one partial and one final aggregate, no member lists."""
    out = blocks.groupBy("block_key").agg(F.count_if(F.col("side") == 0).alias("n0"), F.count_if(F.col("side") == 1).alias("n1"))
    size = F.col("n0") + F.col("n1")
    pairs = F.expr("n0 * n1") if mode == "clean_clean" else F.expr("(n0 + n1) * (n0 + n1 - 1) div 2")
    return out.select("block_key", "n0", "n1", size.alias("size"), pairs.cast("long").alias("comparisons"))


def purge(blocks: DataFrame, mode: str = "dirty", max_size: int | None = None, max_fraction: float | None = None, entities: int | None = None) -> DataFrame:
    """Whole blocks go that are too large, have one member, or in clean_clean mode members of one side only.

    The rows come back with the block's size, so nothing later has to count again.
    """
    s = stats(blocks, mode).where("comparisons > 0")
    if max_fraction is not None:
        n = entities if entities is not None else blocks.select("side", "entity_id").distinct().count()
        cap = int(max_fraction * n)
        max_size = cap if max_size is None else min(max_size, cap)
    if max_size is not None:
        s = s.where(F.col("size") <= max_size)
    return blocks.join(s.select("block_key", "size"), "block_key").withColumnRenamed("size", "block_size")


def filter_entities(blocks: DataFrame, ratio: float = 0.8, mode: str = "dirty") -> DataFrame:
    """Every entity stays in the ceil(ratio * L) smallest of its L blocks; ties go by block key.

    blocks must carry block_size (purge() gives it). The sizes are those before filtering, as the rank needs them.
    """
    mine = W.partitionBy("side", "entity_id")
    ranked = blocks.withColumn("rn", F.row_number().over(mine.orderBy("block_size", "block_key"))).withColumn("of", F.count("*").over(mine))
    kept = ranked.where(F.col("rn") <= F.ceil(F.col("of") * ratio)).select("block_key", "entity_id", "side")
    return purge(kept, mode)


def block_lists(blocks: DataFrame) -> DataFrame:
    """(block_key, members): sorted entity ids of each block."""
    return blocks.groupBy("block_key").agg(F.sort_array(F.collect_set("entity_id")).alias("members"))
