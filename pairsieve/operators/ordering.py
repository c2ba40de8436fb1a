"""The order in which blocks are processed, as a sortable column; no global sort happens here."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Columns that order pairs totally. Pairs of ranked blocks have no block_key, as their o tells blocks apart.
ORDER = ("o", "block_key", "i", "j")


def order_of(pairs: DataFrame) -> list[str]:
    return [c for c in ORDER if c in pairs.columns]


def order_key(how: str = "asc", seed: int = 42) -> Column:
    """The leading order column o of a block: its size, minus its size, or a seeded hash of its key."""
    if how == "asc":
        return F.col("block_size").cast("long")
    if how == "desc":
        return -F.col("block_size").cast("long")
    if how == "random":
        return F.conv(F.substring(F.md5(F.concat("block_key", F.lit(f"|{seed}"))), 1, 15), 16, 10).cast("long")
    raise ValueError("order must be asc, desc or random")


def by(column: str) -> Column:
    """Any numeric column of the blocks as the order."""
    return F.col(column).cast("long")


def ordered(blocks: DataFrame, how: str | Column = "asc", seed: int = 42) -> DataFrame:
    return blocks.withColumn("o", order_key(how, seed) if isinstance(how, str) else how)


def numbered(rows: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Adds ord, the position from 0 in the sequence of all rows (of pairs, unless ``by`` names other columns).

    Rows are range-sorted; what reaches the driver is one count a partition of the sort, and each row's number is its
    partition's offset plus its place in the partition.
    """
    from ..plans.scratch import written

    local = written(rows.orderBy(*(by or order_of(rows))).withColumn("__id", F.monotonically_increasing_id()), "ordered")
    part = F.shiftright("__id", 33)
    start, at = {}, 0
    for p, n in sorted(map(tuple, local.groupBy(part.alias("p")).count().collect())):
        start[p], at = at, at + n
    offsets = F.create_map(*[F.lit(x) for kv in (start or {0: 0}).items() for x in kv]).cast("map<bigint,bigint>")
    return local.withColumn("ord", F.element_at(offsets, part) + F.col("__id").bitwiseAND((1 << 33) - 1)).drop("__id")


def running(rows: DataFrame, by: list[str], weight: str) -> DataFrame:
    """Adds start, the sum of weight over the rows before a row in the order of ``by``, as numbered() counts them."""
    from ..plans.scratch import written

    local = written(rows.orderBy(*by).withColumn("__id", F.monotonically_increasing_id()), "ordered")
    part = F.shiftright("__id", 33)
    start, at = {}, 0
    for p, n in sorted(map(tuple, local.groupBy(part.alias("p")).agg(F.sum(weight)).collect())):
        start[p], at = at, at + n
    offsets = F.create_map(*[F.lit(x) for kv in (start or {0: 0}).items() for x in kv]).cast("map<bigint,bigint>")
    before = F.sum(weight).over(W.partitionBy(part).orderBy("__id").rowsBetween(W.unboundedPreceding, -1))
    return local.withColumn("start", F.element_at(offsets, part) + F.coalesce(before, F.lit(0))).drop("__id")


def tiles(ordinal: Column, total: int | Column, n: int) -> Column:
    """Which of n nearly equal runs, from 1, a position from 0 among total rows falls in; longer runs come first, as with ntile."""
    total = F.lit(total) if isinstance(total, int) else total
    size, more = F.floor(total / n), total % n
    head = more * (size + 1)
    return F.when(ordinal < head, F.floor(ordinal / (size + 1)) + 1).otherwise(more + F.floor((ordinal - head) / F.greatest(size, F.lit(1))) + 1).cast("int")
