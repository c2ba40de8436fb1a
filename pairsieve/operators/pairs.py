"""Pairs that blocks offer, as an equi-join on the block key."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import written
from .cleaning import stats
from .ordering import numbered, ordered

COLUMNS = ("o", "block_size", "block_key", "i", "j")


def enumerate_pairs(blocks: DataFrame, mode: str = "dirty", order: str | Column = "asc", seed: int = 42, tile: int | None = None, carry: list[str] | None = None) -> DataFrame:
    """(o, block_size, block_key, i, j[, carried_i, carried_j]) for all pairs of each block, repeats across blocks included.

    blocks carries block_size. dirty: i < j within a block; clean_clean: i from side 0, j from side 1. tile cuts
    blocks of more members into tiles and joins pairs of tiles, so the join's tasks stay even; the rows are the same.
    A lazy plan with block keys; offer() ranks blocks first, after which pairs are three integers.
    """
    keep = [*(carry or [])]
    b = ordered(blocks, order, seed).select("o", "block_size", "block_key", "entity_id", "side", *keep)
    on = ["block_key"]
    if tile:
        return _tiled(b, mode, tile, keep)
    left = b if mode == "dirty" else b.where("side = 0")
    right = b if mode == "dirty" else b.where("side = 1")
    return _joined(left, right, on, mode, keep)


#: Pairs that one task of the join makes at most, on average, and at least, while there are idle cores.
MOST_PAIRS, LEAST_PAIRS = 1 << 20, 1 << 12


def _joined(left, right, on, mode, keep, cells=False, parts=None):
    lead = [c for c in COLUMNS if c in (*left.columns, "i", "j")] if "block_key" in on else ["o", *(["block_key"] if "block_key" in left.columns else []), "i", "j"]
    own = [c for c in lead if c not in ("i", "j", *on)]
    tile = cells and mode == "dirty"
    left = left.select(*own, *on, F.col("entity_id").alias("i"), *(["t"] if tile else []), *[F.col(c).alias(f"{c}_i") for c in keep])
    right = right.select(*on, F.col("entity_id").alias("j"), *(["t_j"] if tile else []), *[F.col(c).alias(f"{c}_j") for c in keep])
    if parts:  # by the pairs to come; by the bytes of its small inputs the join would get a task or two
        left, right = left.repartition(parts, *on), right.repartition(parts, *on)
    out = left.join(right, on)
    out = out.where("i < j") if mode == "dirty" else out
    out = out.where("ta = tb OR t <> t_j") if tile else out
    return out.select(*lead, *[f"{c}_{s}" for c in keep for s in "ij"])


def _tiled(b: DataFrame, mode: str, tile: int, keep: list[str], on: str = "block_key", parts: int | None = None) -> DataFrame:
    """A member's tile is a hash of its id, and it goes to every cell of two tiles that has its own, so no block is
    ever sorted or counted as a whole; blocks up to one tile have one cell."""
    n = F.ceil(F.col("block_size") / tile).cast("int")
    t = b.withColumn("n", n).withColumn("t", F.pmod(F.xxhash64("entity_id"), F.col("n")).cast("int"))
    t = t.withColumn("u", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
    if mode == "dirty":
        t = t.select("*", F.least("t", "u").alias("ta"), F.greatest("t", "u").alias("tb"))
        left, right = t, t.select(on, "ta", "tb", "entity_id", F.col("t").alias("t_j"), *keep)
    else:
        left = t.where("side = 0").select("*", F.col("t").alias("ta"), F.col("u").alias("tb"))
        right = t.where("side = 1").select(on, F.col("u").alias("ta"), F.col("t").alias("tb"), "entity_id", F.lit(-1).alias("t_j"), *keep)
    return _joined(left, right, [on, "ta", "tb"], mode, keep, True, parts)


@dataclass(frozen=True)
class Offered:
    """Blocks in processing order, written once, and the pairs that they offer.

    blocks(o, entity_id, side, block_size): o is the block's place in the order, so pairs need no key and no string
    is shuffled or compared. heads(o, block_key, block_size, n0, n1). total: number of pairs, from block sizes.
    """

    blocks: DataFrame
    heads: DataFrame
    mode: str
    total: int
    largest: int
    entries: int
    tile: int = 4096
    keys: bool = False

    @property
    def labelled(self) -> Offered:
        """The same with block_key in every pair. Members carry it into the join, so no pair is shuffled to get it."""
        return replace(self, keys=True)

    @property
    def pairs(self) -> DataFrame:
        """(o, i, j) for all pairs of each block, repeats across blocks included; giant blocks in tiles."""
        return self.carrying([])

    @property
    def parts(self) -> int:
        """Tasks that the join is dealt to."""
        cores = self.blocks.sparkSession.sparkContext.defaultParallelism
        return int(max(-(-self.total // MOST_PAIRS), min(cores, 1 + self.total // LEAST_PAIRS)))

    def carrying(self, keep: list[str], blocks: DataFrame | None = None) -> DataFrame:
        b = self.blocks if blocks is None else blocks
        if self.keys:
            b = b.join(self.heads.select("o", "block_key"), "o")
        if self.largest > self.tile:
            return _tiled(b, self.mode, self.tile, keep, "o", self.parts)
        left = b if self.mode == "dirty" else b.where("side = 0")
        right = b if self.mode == "dirty" else b.where("side = 1")
        return _joined(left, right, ["o"], self.mode, keep, parts=self.parts)

    def keyed(self, pairs: DataFrame) -> DataFrame:
        """pairs with block_size and block_key; those of labelled blocks have the key."""
        if "block_key" in pairs.columns:
            return pairs
        return pairs.join(self.heads.select("o", "block_size", "block_key"), "o").select("o", "block_size", "block_key", *[c for c in pairs.columns if c != "o"])


def offer(blocks: DataFrame, mode: str = "dirty", order: str | Column = "asc", seed: int = 42, tile: int = 4096) -> Offered:
    """Ranks blocks(block_key, entity_id, side, block_size): one pass over them, a range sort of the blocks' heads, one join."""
    b = written(ordered(blocks, order, seed).select("o", "block_key", "entity_id", "side", "block_size"), "blocks")
    heads = b.groupBy("block_key").agg(
        F.min("o").alias("o"), F.min("block_size").alias("block_size"), F.count_if(F.col("side") == 0).alias("n0"), F.count_if(F.col("side") == 1).alias("n1")
    )
    heads = written(numbered(heads, ["o", "block_key"]).drop("o").withColumnRenamed("ord", "o"), "heads")
    ranked = written(b.join(heads.select("block_key", "o").withColumnRenamed("o", "r"), "block_key").select(F.col("r").alias("o"), "entity_id", "side", "block_size"), "ranked")
    count = F.expr("n0 * n1") if mode == "clean_clean" else F.expr("(n0 + n1) * (n0 + n1 - 1) div 2")
    total, largest, entries = heads.agg(*[F.coalesce(x, F.lit(0)).cast("long") for x in (F.sum(count), F.max("block_size"), F.sum(F.expr("n0 + n1")))]).first()
    return Offered(ranked, heads, mode, total, largest, entries, tile)


def all_pairs(profiles: DataFrame, mode: str = "dirty") -> DataFrame:
    """(i, j) of every pair without blocking: the ceiling for correctness, quadratic by nature and for small inputs only."""
    e = profiles.select("entity_id", "side")
    if mode == "dirty":
        return e.select(F.col("entity_id").alias("i")).join(e.select(F.col("entity_id").alias("j")), F.col("i") < F.col("j"))
    return e.where("side = 0").select(F.col("entity_id").alias("i")).crossJoin(e.where("side = 1").select(F.col("entity_id").alias("j")))


def comparisons(blocks: DataFrame, mode: str = "dirty") -> int:
    """How many pairs the blocks offer, from their sizes alone."""
    return int(stats(blocks, mode).agg(F.coalesce(F.sum("comparisons"), F.lit(0))).first()[0])
