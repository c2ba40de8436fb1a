"""Mixing sources to target weights by capped water-filling, with seeded whole and fractional repetitions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import bounded, written

WEIGHTS = (5, 2, 1)
MAX_EPOCHS = 3
SEED = 42
#: Hash bits that order the documents of a source, split in two halves of this many bits.
HALF_BITS = 16


def size_in_words(text: Column) -> Column:
    """Number of runs of characters other than space and U+0009 to U+000D; 0 for null."""
    spaced = F.trim(F.translate(F.coalesce(text, F.lit("")), "\t\n\x0b\x0c\r", "     "))
    # a run of blanks counts once: word starts are non-blank characters after a blank
    return F.when(spaced == "", 0).otherwise(F.size(F.split(spaced, " +"))).cast("long")


def place(doc_id: Column, seed: int = SEED) -> Column:
    """A document's place in its source's order: 32 bits of an MD5, the same in any engine."""
    text = F.concat(F.coalesce(doc_id.cast("string"), F.lit("null")), F.lit(f":{seed}"))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def ranked(sources: DataFrame) -> DataFrame:
    """Adds rank (from 0) in code-point order, null last; rows are range-sorted, only task counts reach the driver."""
    ordered = sources.orderBy(F.col("source").asc_nulls_last())
    local = written(ordered.withColumn("__id", F.monotonically_increasing_id()), "sources")
    local = local.withColumn("__part", F.shiftright("__id", 33))
    start, at = {}, 0
    for part, n in sorted(map(tuple, local.groupBy("__part").count().collect())):  # one row a task of the sort
        start[part], at = at, at + n
    offset = F.create_map(*[F.lit(x) for kv in start.items() for x in kv]) if start else F.create_map(F.lit(0), F.lit(0))
    rank = F.element_at(offset.cast("map<bigint,bigint>"), F.col("__part")) + F.col("__id").bitwiseAND((1 << 33) - 1)
    return local.withColumn("rank", rank).drop("__id", "__part")


def water_fill(sources: DataFrame, epochs: int = MAX_EPOCHS) -> DataFrame:
    """sources(source, source_size, weight) -> adds target, with sum(target) = sum(source_size).

    Every round shares what the clamped sources leave among the others by weight and clamps those that would pass
    epochs times their size; a round is one aggregate of four numbers. At least one source is clamped a round, and
    in practice a handful of rounds settle it. Sources without words get 0.
    """
    total = sources.agg(F.sum("source_size")).first()[0] or 0
    cap, weight = F.col("source_size") * epochs, F.col("weight").cast("long")  # products of weights and words pass 32 bits
    # a source is clamped once weight * level >= cap for the level so far; the level only rises
    level_num, level_den = None, None
    while True:
        clamped = F.lit(False) if level_num is None else weight * F.lit(level_num) > cap * F.lit(level_den)
        caps, weights = sources.agg(
            F.sum(F.when(clamped, cap).otherwise(0)), F.sum(F.when(clamped, 0).otherwise(F.col("weight")))
        ).first()
        num, den = total - (caps or 0), weights or 0
        if den == 0 or (num, den) == (level_num, level_den):
            break
        level_num, level_den = num, den
    if level_num is None or level_den in (None, 0):
        return sources.withColumn("target", cap.cast("double"))
    share = F.lit(float(level_num)) * F.col("weight").cast("double") / F.lit(float(level_den))
    return sources.withColumn("target", F.when(weight * F.lit(level_num) > cap * F.lit(level_den), cap.cast("double")).otherwise(share))


#: Keys of one run of a running sum, as bits.
RUN_BITS = 8


def running(rows: DataFrame, by: str, key: str) -> DataFrame:
    """rows(by, key, words, ...) with upto, the running sum of words in a group in the order of key, which is distinct there.

    In two steps, so that a group of any size is in no single task: sums of runs of 2 ** RUN_BITS keys, their running
    sum, and the sums inside each run on top. Keys have at most 2 * HALF_BITS bits.
    """
    from pyspark.sql import Window as W

    rows = written(rows.withColumn("__run", F.shiftright(key, RUN_BITS)), "runs")
    runs = rows.groupBy(F.col(by).alias("__by"), F.col("__run").alias("__r")).agg(F.sum("words").alias("__w"))
    upto = F.sum("__w").over(W.partitionBy("__by").orderBy("__r").rowsBetween(W.unboundedPreceding, 0))
    runs = runs.select("__by", "__r", (upto - F.col("__w")).alias("__before"))
    inner = F.sum("words").over(W.partitionBy(by, "__run").orderBy(key).rowsBetween(W.unboundedPreceding, 0))
    out = rows.withColumn("__inner", inner).join(runs, F.col(by).eqNullSafe(F.col("__by")) & (F.col("__run") == F.col("__r")))
    return out.withColumn("upto", F.col("__before") + F.col("__inner")).drop("__by", "__r", "__run", "__before", "__inner")


def _cut(sized: DataFrame, by: str, need: str, key: Column) -> DataFrame:
    """Per group of ``by``: the last key whose documents are wholly below the words needed, and the words before it.

    Counting is by a fixed number of key values a group, so a source of any size is a bounded histogram.
    """
    hist = sized.groupBy(by, key.alias("k")).agg(F.sum("size").alias("words"), F.first(need).alias(need))
    hist = running(hist, by, "k")
    return hist.where(F.col("upto") <= F.col(need)).groupBy(by).agg(F.max("k").alias("k"), F.max("upto").alias("done"))


def plan(docs: DataFrame, weights=WEIGHTS, epochs: int = MAX_EPOCHS, seed: int = SEED) -> tuple[DataFrame, DataFrame]:
    """(doc_id, source, size, place) of every row, and (source, source_size, target, whole, need, top) of every source: its
    documents come whole times, and those up to place top once more."""
    sized = written(
        docs.select(
            F.col("doc_id").cast("long").alias("doc_id"), "source", size_in_words(F.col("text")).alias("size"),
            place(F.col("doc_id"), seed).alias("place"),
        ),
        "sized",
    )
    totals = written(sized.groupBy("source").agg(F.sum("size").alias("source_size")), "totals")
    w = F.element_at(F.array(*[F.lit(x) for x in weights]), (F.col("rank") % len(weights) + 1).cast("int"))
    goals = water_fill(ranked(totals).withColumn("weight", w), epochs)
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("int")
    goals = goals.withColumn("whole", whole).withColumn("need", F.col("target") - F.col("whole") * F.col("source_size"))
    goals = written(goals.select("source", "source_size", "target", "whole", "need"), "goals")
    each = sized.withColumnRenamed("source", "s").join(goals, F.col("s").eqNullSafe(F.col("source"))).drop("s")
    high, low = F.shiftright("place", HALF_BITS), F.col("place").bitwiseAND((1 << HALF_BITS) - 1)
    # the cut to 2 ** 16 values of the order's high half, then the same inside the one value that is cut through
    coarse = _cut(each, "source", "need", high).withColumnsRenamed({"source": "s1", "k": "k1", "done": "done1"})
    coarse = written(coarse, "cut")
    near = each.join(coarse, F.col("source").eqNullSafe(F.col("s1")), "left").drop("s1")
    near = near.withColumn("k1", F.coalesce("k1", F.lit(-1))).withColumn("done1", F.coalesce("done1", F.lit(0)))
    nxt = near.where(high > F.col("k1")).groupBy("source").agg(F.min(high).alias("edge")).withColumnRenamed("source", "s2")
    edge = near.join(nxt, F.col("source").eqNullSafe(F.col("s2"))).where(high == F.col("edge"))
    edge = edge.withColumn("rest", F.col("need") - F.col("done1"))
    edge = written(edge.select("source", "place", "size", "rest"), "edge")
    # one of 65,536 slices of a source: its distinct places, running words, and the crossing place if that is nearer
    steps = edge.groupBy("source", "place").agg(F.sum("size").alias("words"), F.first("rest").alias("rest"))
    steps = running(steps, "source", "place")
    fits = (F.col("upto") <= F.col("rest")) | (F.col("upto") - F.col("words") / 2 <= F.col("rest"))
    extra = steps.where(fits).groupBy("source").agg(F.max("place").alias("last")).withColumnRenamed("source", "s3")
    cuts = goals.select("source").join(coarse, F.col("source").eqNullSafe(F.col("s1")), "left").drop("s1")
    cuts = cuts.join(extra, F.col("source").eqNullSafe(F.col("s3")), "left").drop("s3")
    # every place up to the end of the last whole slice, and up to the crossing place after it
    top = F.greatest(F.coalesce(F.shiftleft(F.col("k1") + 1, HALF_BITS) - 1, F.lit(-1)), F.coalesce("last", F.lit(-1)))
    cuts = cuts.select(F.col("source").alias("s4"), top.alias("top"))
    goals = goals.join(cuts, F.col("source").eqNullSafe(F.col("s4"))).select("source", "source_size", "target", "whole", "need", "top")
    return sized, written(goals, "plan")


def _reps(epochs: int, lead: str = "") -> Column:
    place, top, need, whole = (F.col(lead + c) for c in ("place", "top", "need", "whole"))
    return whole + F.when((place <= top) & (need > 0) & (whole < epochs), 1).otherwise(0)


def mix(docs: DataFrame, weights=WEIGHTS, epochs: int = MAX_EPOCHS, seed: int = SEED) -> DataFrame:
    """(doc_id, size, source_size, target, reps, taken) for every row of docs(doc_id, text, source).

    reps is the whole part of target / source_size, plus one for the documents first in a seeded order whose words
    fit into the fractional part; the document at the cut comes in when that is nearer to the target. Null texts
    have size 0, a null source is a source of its own, repeated rows share a place and their verdict, an empty
    table gives an empty one. Sources are the only thing gathered, and they stay distributed.
    """
    sized, goals = plan(docs, weights, epochs, seed)
    out = sized.withColumnRenamed("source", "s").join(bounded(goals), F.col("s").eqNullSafe(F.col("source"))).drop("s").withColumn("reps", _reps(epochs))
    return out.select("doc_id", "source", "place", "size", "source_size", "target", "reps", (F.col("size") * F.col("reps")).alias("taken"))


def op8_mixing(docs: DataFrame) -> DataFrame:
    """The plan of mix, without places and repetitions."""
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


def mixed(docs: DataFrame) -> DataFrame:
    """docs with every row repeated as often as the mix takes it (not at all where reps is 0), columns unchanged.

    A row's verdict depends on its place and on three numbers of its source, so texts stay where they are while the
    sources are few enough to broadcast. Nulls, repeated rows and an empty table are as in mix().
    """
    _, goals = plan(docs)
    goals = goals.select(F.col("source").alias("__s"), "whole", "need", "top").withColumnsRenamed({c: f"__{c}" for c in ("whole", "need", "top")})
    out = docs.withColumn("__place", place(F.col("doc_id"))).join(bounded(goals), F.col("source").eqNullSafe(F.col("__s")))
    out = out.withColumn("__reps", _reps(MAX_EPOCHS, "__"))
    return out.withColumn("__n", F.explode(F.expr("sequence(1, greatest(__reps, 1))"))).where("__reps > 0").select(*docs.columns)


ORACLE = """
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null') || ':42'), 1, 8))::BIGINT AS place
  FROM documents),
s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight
  FROM d GROUP BY source),
o AS (
  SELECT *, (SELECT sum(source_size) FROM s) - coalesce(sum(3 * source_size) OVER prev, 0) AS left_words,
         sum(weight) OVER (ORDER BY 3.0 * source_size / weight, source ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS left_weight
  FROM s WINDOW prev AS (ORDER BY 3.0 * source_size / weight, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
lv AS (
  SELECT left_words, left_weight FROM o WHERE weight * left_words <= 3 * source_size * left_weight
  ORDER BY 3.0 * source_size / weight, source LIMIT 1),
g AS (
  SELECT s.source, source_size,
         CASE WHEN weight * left_words > 3 * source_size * left_weight THEN (3 * source_size)::DOUBLE
              ELSE left_words::DOUBLE * weight::DOUBLE / left_weight::DOUBLE END AS target
  FROM s, lv),
h AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END::BIGINT AS whole FROM g),
p AS (
  SELECT d.source, d.place, sum(size) AS words, any_value(target - whole * source_size) AS need
  FROM d JOIN h ON d.source IS NOT DISTINCT FROM h.source GROUP BY d.source, d.place),
r AS (
  SELECT *, sum(words) OVER (PARTITION BY source ORDER BY place) AS upto FROM p),
c AS (
  SELECT source, max(place) AS top FROM r WHERE upto <= need OR upto - words / 2.0 <= need GROUP BY source)
SELECT doc_id, size, source_size, target,
       size * (whole + CASE WHEN place <= coalesce(top, -1) AND target - whole * source_size > 0 AND whole < 3 THEN 1 ELSE 0 END)::BIGINT AS taken
FROM d JOIN h ON d.source IS NOT DISTINCT FROM h.source LEFT JOIN c ON d.source IS NOT DISTINCT FROM c.source
"""
