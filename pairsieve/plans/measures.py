"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators import cells, sieves, walks
from ..operators.cleaning import stats
from ..operators.ordering import numbered, running, tiles
from ..operators.pairs import Offered
from .scratch import written


def comparisons(blocks: DataFrame, mode: str = "dirty") -> DataFrame:
    return stats(blocks, mode).agg(F.coalesce(F.sum("comparisons"), F.lit(0)).cast("long").alias("comparisons"))


def brute_force(n0: int, n1: int | None = None) -> int:
    return n0 * (n0 - 1) // 2 if n1 is None else n0 * n1


def redundancy(pairs: DataFrame) -> DataFrame:
    """(offered, distinct_pairs, redundancy)."""
    out = pairs.groupBy("i", "j").agg(F.count("*").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("offered"), F.count("*").cast("long").alias("distinct_pairs"))
    return out.withColumn("redundancy", F.when(F.col("offered") > 0, 1 - F.col("distinct_pairs") / F.col("offered")).otherwise(0.0))


def redundancy_of(offered: Offered) -> DataFrame:
    """The same from blocks: their sizes give the pairs offered, and cells count the distinct ones without a shuffle of pairs."""
    out = cells.distinct_pairs(offered).select(F.lit(offered.total).cast("long").alias("offered"), "distinct_pairs")
    return out.withColumn("redundancy", F.when(F.col("offered") > 0, 1 - F.col("distinct_pairs") / F.col("offered")).otherwise(0.0))


def canonical(pairs: DataFrame) -> DataFrame:
    """Distinct (i, j) with the smaller id first, so that sides don't matter in comparisons with truth."""
    return pairs.select(F.least("i", "j").alias("i"), F.greatest("i", "j").alias("j")).distinct()


def recall(executed: DataFrame, truth: DataFrame, mode: str = "dirty") -> DataFrame:
    """(found, truth, recall): truth pairs among the comparisons made."""
    form = canonical if mode != "two_tables" else (lambda x: x.select("i", "j").distinct())
    hit = form(truth).join(form(executed).withColumn("hit", F.lit(1)), ["i", "j"], "left")
    out = hit.agg(F.count("hit").cast("long").alias("found"), F.count("*").cast("long").alias("truth"))
    return out.withColumn("recall", F.when(F.col("truth") > 0, F.col("found") / F.col("truth")).otherwise(0.0))


def outcomes(pairs: DataFrame, accepted: DataFrame, truth: DataFrame) -> DataFrame:
    """Every offered pair with its outcome.

    tn: accepted here; tp: rejected after it was accepted; fp: rejected and never accepted, which is a miss_match at a
    truth pair and pruned_superfluous else. first tells the first occurrence.
    """
    rn = F.row_number().over(W.partitionBy("i", "j").orderBy("o", "block_key"))
    all_ = pairs.withColumn("first", rn == 1)
    a = accepted.select("i", "j").distinct().withColumn("a", F.lit(True))
    t = canonical(truth).withColumn("t", F.lit(True))
    out = all_.withColumns({"ci": F.least("i", "j"), "cj": F.greatest("i", "j")}).join(a, ["i", "j"], "left").join(t.toDF("ci", "cj", "t"), ["ci", "cj"], "left")
    label = F.when(F.col("a") & F.col("first"), "tn").when(F.col("a"), "tp").otherwise("fp")
    detail = F.when(F.col("a").isNotNull(), label).when(F.col("t"), "miss_match").otherwise("pruned_superfluous")
    return out.select(*pairs.columns, "first", F.coalesce(label, F.lit("fp")).alias("outcome"), detail.alias("detail"))


def outcome_counts(labelled: DataFrame) -> DataFrame:
    """(outcome, detail, n); repeats of a falsely rejected pair count once."""
    return labelled.where("outcome <> 'fp' OR first").groupBy("outcome", "detail").agg(F.count("*").cast("long").alias("n"))


def error_curve(labelled: DataFrame, buckets: int = 10) -> DataFrame:
    """(bucket, tn, fp, error) over first occurrences, by progress."""
    first = numbered(labelled.where("first"))
    first = first.withColumn("bucket", tiles(F.col("ord"), first.count(), buckets))
    out = first.groupBy("bucket").agg(F.count_if(F.col("outcome") == "tn").cast("long").alias("tn"), F.count_if(F.col("outcome") == "fp").cast("long").alias("fp"))
    return out.withColumn("error", F.col("fp") / (F.col("fp") + F.col("tn")))


def _starts(offered: Offered, counts: DataFrame, at: list[int]) -> list[tuple[int, int, int]]:
    """(o, i, j) of the first occurrences at these places from 0; counts: walks.counts() with running starts."""
    here = counts.withColumn("at", F.explode(F.array(*[F.lit(x).cast("long") for x in at]))).where("start <= at AND at < start + n")
    here = F.broadcast(here.select("o", "i", (F.col("at") - F.col("start") + 1).alias("rank")))
    other = F.col("entity_id") > F.col("i") if offered.mode == "dirty" else F.col("side") == 1
    some = offered.blocks.join(F.broadcast(here.select("o", "i").distinct()), "o").where(other).select("o", "i", F.col("entity_id").alias("j"))
    some = written(some.distinct(), "near")
    some = some.join(sieves.shared(offered, some), ["o", "i", "j"], "left_semi")
    some = some.withColumn("rank", F.row_number().over(W.partitionBy("o", "i").orderBy("j")))
    return sorted(map(tuple, some.join(here, ["o", "i", "rank"]).select("o", "i", "j").collect()))


def filtered_curve(offered: Offered, m: int, buckets: int = 10) -> DataFrame:
    """error_curve() for a filter of m positions with one hash, without its pairs: buckets begin where counts of first
    occurrences say, and a position that is set has one accepted pair, its first."""
    spark = offered.blocks.sparkSession
    counts = written(running(walks.counts(offered), ["o", "i"], "n"), "counts")
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    size, more = divmod(total, buckets)
    sizes = [n for n in (size + (b < more) for b in range(buckets)) if n]
    at = [sum(sizes[:b]) for b in range(1, len(sizes))]
    tn = walks.first_marks(offered, m, _starts(offered, counts, at) if at else [])
    out = spark.createDataFrame([(b, n) for b, n in enumerate(sizes)], "b int, size long").join(tn.toDF("b", "tn"), "b")
    out = out.select((F.col("b") + 1).alias("bucket"), "tn", (F.col("size") - F.col("tn")).alias("fp"))
    return out.withColumn("error", F.col("fp") / (F.col("fp") + F.col("tn")))


def alike_by_position(offered: Offered, alike: DataFrame) -> DataFrame:
    """similarity_by_position() for alike(i, j, score), all pairs from the least score up: first occurrences are counted by
    block and entity, and only those that are alike leave their tasks."""
    runs = running(walks.counts(offered, alike), ["o", "i"], "n").where(F.size("found") > 0)
    return runs.select("start", "i", F.inline("found")).select((F.col("start") + F.col("rank") + 1).alias("x"), "i", "j", "score")


def similarity_by_position(firsts: DataFrame, least: float = 0.5) -> DataFrame:
    """(x, i, j, score): scored first occurrences by their place in the order, from ``least`` up."""
    return numbered(firsts).withColumn("x", F.col("ord") + 1).where(F.col("score") >= least).select("x", "i", "j", "score")


def filtered_counts(offered: Offered, truth: DataFrame, m: int) -> DataFrame:
    """outcome_counts() for a filter of m positions with one hash, without its pairs: a position that is set has one
    accepted pair, and only pairs that repeat or are truth need to be told apart."""
    again, true = written(cells.repeats(offered), "repeats"), written(sieves.shared(offered, canonical(truth)), "offered")
    some = again.withColumn("t", F.lit(False)).unionByName(true.select("o", "i", "j", F.lit(1).cast("long").alias("n"), F.lit(True).alias("t")))
    got = sieves.accepted(offered, some, m).agg(F.coalesce(F.sum(F.when(~F.col("t"), F.col("n") - 1)), F.lit(0)).alias("tp"), F.count_if("t").alias("hit"))
    one = got.crossJoin(sieves.filter_fill(sieves.build_filter(offered, m, 1)).select(F.coalesce("set_bits", F.lit(0)).alias("tn")))
    one = one.crossJoin(cells.distinct_pairs(offered)).crossJoin(true.agg(F.count("*").alias("true")))
    miss = F.col("true") - F.col("hit")
    rows = (("tn", "tn", F.col("tn")), ("tp", "tp", F.col("tp")), ("fp", "miss_match", miss), ("fp", "pruned_superfluous", F.col("distinct_pairs") - F.col("tn") - miss))
    each = F.array(*[F.struct(F.lit(o).alias("outcome"), F.lit(d).alias("detail"), n.cast("long").alias("n")) for o, d, n in rows])
    return one.select(F.inline(each)).where("n > 0")


def quality(executed: DataFrame | int, matches: DataFrame, truth: DataFrame, ceiling: int) -> DataFrame:
    """(precision, recall, f1, reduction): of the matches found, and the share of all pairs not compared. executed: the
    comparisons made, or how many they are."""
    m, t = canonical(matches), canonical(truth)
    hits = m.join(t, ["i", "j"], "left_semi").agg(F.count("*").alias("h"))
    out = hits.crossJoin(m.agg(F.count("*").alias("m"))).crossJoin(t.agg(F.count("*").alias("t")))
    out = out.withColumn("e", F.lit(executed)) if isinstance(executed, int) else out.crossJoin(executed.agg(F.count("*").alias("e")))
    p, r = F.when(F.col("m") > 0, F.col("h") / F.col("m")).otherwise(0.0), F.when(F.col("t") > 0, F.col("h") / F.col("t")).otherwise(0.0)
    out = out.select(p.alias("precision"), r.alias("recall"), (1 - F.col("e") / F.lit(ceiling)).alias("reduction"))
    f1 = F.when(F.col("precision") + F.col("recall") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0)
    return out.select("precision", "recall", f1.alias("f1"), "reduction")


def dataset_card(profiles: DataFrame, truth: DataFrame, mode: str = "dirty") -> DataFrame:
    """(n0, n1, duplicates, brute_force)."""
    n = profiles.agg(F.count_if(F.col("side") == 0).cast("long").alias("n0"), F.count_if(F.col("side") == 1).cast("long").alias("n1"))
    total = F.expr("n0 * n1") if mode == "clean_clean" else F.expr("(n0 + n1) * (n0 + n1 - 1) div 2")
    return n.crossJoin(canonical(truth).agg(F.count("*").cast("long").alias("duplicates"))).select("n0", "n1", "duplicates", total.cast("long").alias("brute_force"))


def gain(ours: float, others: list[float]) -> float:
    """How much below the best of the others, as a share of it."""
    best = min(others)
    return (best - ours) / best


def set_bits_to_mb(n_bits: float) -> float:
    return n_bits / 8e6


#: Bytes an entry of a hash set of boxed keys takes in a JVM, and of an entry of a block list.
SET_ENTRY_BYTES, LIST_ENTRY_BYTES = 90, 4
