"""Readers: the given tables with pruned columns, other formats, truth pairs, and a synthetic pair source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

FORMATS = ("parquet", "csv", "json", "orc", "text", "binaryFile", "jdbc")


def load(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A table of a test-data folder; columns prune the scan itself."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    return df.select(*columns) if columns else df


def read(spark: SparkSession, fmt: str, path: str | None = None, schema=None, **options) -> DataFrame:
    """Any of FORMATS through Spark's readers; options pass as they are."""
    if fmt not in FORMATS:
        raise ValueError(f"format {fmt!r} is not one of {', '.join(FORMATS)}")
    reader = spark.read.format(fmt).options(**options)
    reader = reader.schema(schema) if schema else reader
    return reader.load(path) if path else reader.load()


def truth(pairs: DataFrame, mode: str = "dirty", left: str = "i", right: str = "j") -> DataFrame:
    """Truth pairs in canonical form: distinct, no loops; in dirty mode the smaller id first."""
    i, j = F.col(left).cast("long"), F.col(right).cast("long")
    out = pairs.select(F.least(i, j).alias("i"), F.greatest(i, j).alias("j")) if mode == "dirty" else pairs.select(i.alias("i"), j.alias("j"))
    return (out.where("i <> j") if mode == "dirty" else out).where("i IS NOT NULL AND j IS NOT NULL").distinct()


def truth_file(spark: SparkSession, path: str, fmt: str = "csv", mode: str = "dirty", **options) -> DataFrame:
    return truth(read(spark, fmt, path, schema="i long, j long" if fmt == "csv" else None, **options), mode)


def window_pairs(df: DataFrame, entity: str, size: int = 4, stride: int = 2) -> DataFrame:
    """(block_size, block_key, i, j) for load tests, like SyntheticPairs on the distinct ids of a table: block b holds the
    ids from b * stride on, below b * stride + size, so that consecutive blocks overlap."""
    e = F.col(entity).cast("long")
    last = F.floor(e / stride)
    first = F.greatest(F.ceil((e - size + 1) / stride), F.lit(0))
    of = df.where(e >= 0).select(e.alias("e"), F.explode(F.sequence(first, last)).alias("b"))
    blocks = of.groupBy("b").agg(F.sort_array(F.collect_list("e")).alias("es")).where(F.size("es") > 1)
    lead = [F.size("es").cast("long").alias("block_size"), F.format_string("b%09d", "b").alias("block_key")]
    pairs = blocks.select(*lead, "es", F.explode("es").alias("i")).select("block_size", "block_key", "i", F.explode("es").alias("j"))
    return pairs.where("i < j")


class SyntheticPairs(DataSource):
    """``spark.read.format("synthetic_pairs")``: rows (block_size, block_key, i, j) of equal blocks, for load tests.

    Options: blocks, size, partitions. A block b holds the ids b * stride ... so that consecutive blocks overlap.
    """

    @classmethod
    def name(cls) -> str:
        return "synthetic_pairs"

    def schema(self) -> str:
        return "block_size long, block_key string, i long, j long"

    def reader(self, schema):
        return _SyntheticReader({k: int(self.options.get(k, d)) for k, d in (("blocks", 100), ("size", 4), ("stride", 2), ("partitions", 4))})


class _SyntheticReader(DataSourceReader):
    def __init__(self, o: dict[str, int]):
        self.o = o

    def partitions(self):
        return [InputPartition(p) for p in range(self.o["partitions"])]

    def read(self, partition):
        o = self.o
        for b in range(partition.value, o["blocks"], o["partitions"]):
            low = b * o["stride"]
            for i in range(low, low + o["size"]):
                for j in range(i + 1, low + o["size"]):
                    yield o["size"], f"b{b:09d}", i, j
