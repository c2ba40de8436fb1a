"""Workload settings on the given tables, chosen for their share of repeats."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import blocking, cleaning
from ..operators.alike import alike
from ..operators.pairs import Offered, enumerate_pairs, offer
from ..sources import load
from .scratch import written


@dataclass(frozen=True)
class Setting:
    name: str
    mode: str
    keys: str  # tokens or lines
    tables: tuple[str, ...]
    cap: int | None

    def profiles(self, spark: SparkSession, folder: str) -> DataFrame:
        if self.tables == ("part",):
            part = load(spark, folder, "part", ["p_partkey", "p_name", "p_brand", "p_type", "p_size"])
            part = part.withColumn("p_size", F.concat(F.lit("size"), F.col("p_size").cast("string")))
            text = F.lower(F.concat_ws(" ", "p_name", "p_brand", "p_type", "p_size"))
            return part.select(
                F.col("p_partkey").cast("long").alias("entity_id"), (F.col("p_partkey") % 2).cast("tinyint").alias("side"),
                F.create_map(F.lit("text"), text).alias("attrs"), F.array_distinct(F.split(text, " ")).alias("tokens"),
            )
        side = F.col("doc_id") % 2 if self.mode == "clean_clean" and len(self.tables) == 1 else 0
        out = blocking.profiles(load(spark, folder, "documents", ["doc_id", "text"]), "doc_id", ["text"], side)
        if "benchmark" in self.tables:
            out = out.unionByName(blocking.profiles(load(spark, folder, "benchmark"), "item_id", ["text"], 1))
        return out

    def blocks(self, spark: SparkSession, folder: str) -> DataFrame:
        """Cleaned blocks; what profiles give is written once, so that texts are not read again for block sizes."""
        p = self.profiles(spark, folder)
        b = blocking.line_blocks(p, 20) if self.keys == "lines" else blocking.token_blocks(p)
        return cleaning.purge(written(b, "built"), self.mode, self.cap)

    def offered(self, spark: SparkSession, folder: str, order="asc") -> Offered:
        return offer(self.blocks(spark, folder), self.mode, order)

    def pairs(self, spark: SparkSession, folder: str, order="asc") -> DataFrame:
        return enumerate_pairs(self.blocks(spark, folder), self.mode, order)


SETTINGS = {
    s.name: s
    for s in (
        Setting("S1", "clean_clean", "tokens", ("documents",), 30),
        Setting("S2", "clean_clean", "tokens", ("part",), None),
        Setting("S3", "clean_clean", "lines", ("documents",), None),
        Setting("S4", "clean_clean", "tokens", ("documents", "benchmark"), 20),
        Setting("S4d", "dirty", "tokens", ("documents",), 5),
        Setting("S5", "dirty", "lines", ("documents",), None),
        Setting("S6", "dirty", "tokens", ("documents",), None),
        Setting("S7", "dirty", "tokens", ("documents",), 50),
    )
}


def truth(spark: SparkSession, folder: str, setting: Setting, threshold: float = 0.5) -> DataFrame:
    """Pairs of the setting's profiles with word Jaccard from threshold up; for S4 containment of 0.9."""
    p = setting.profiles(spark, folder)
    if setting.tables != ("documents", "benchmark"):
        return alike(p, threshold, setting.mode).select("i", "j")
    return _contained(p)


def _contained(p: DataFrame, threshold: float = 0.9) -> DataFrame:
    """Pairs of a profile of side 0 and one of side 1 of whose words it has ``threshold`` or more.

    Such a set shares one of the rarest few words of the other, so candidates come from an equi-join on those, and no
    pair is missed.
    """
    word = p.select("entity_id", "side", F.size("tokens").alias("n"), F.explode("tokens").alias("t"))
    df = word.groupBy("t").agg(F.count("*").alias("df"))
    ranked = word.join(df, "t").groupBy("entity_id", "side", "n").agg(F.transform(F.array_sort(F.collect_list(F.struct("df", "t"))), lambda x: x.t).alias("by"))
    # words of a set of n that must be looked at where at least that share of it is shared
    head = (F.col("n") - F.ceil(F.col("n") * threshold) + 1).cast("int")
    keys = written(ranked.select("entity_id", "side", "n", F.posexplode("by").alias("at", "t"), head.alias("head")), "prefix")
    x = keys.where("side = 0 AND at < n").select(F.col("entity_id").alias("i"), "t")
    y = keys.where("side = 1 AND at < head").select(F.col("entity_id").alias("j"), "t")
    on = x.join(y, "t").select("i", "j").distinct()
    from ..operators.match import scored

    return scored(on, p, "containment", mode="clean_clean").where(F.col("score") >= threshold).select("i", "j")
