"""Sieves: which of the offered pairs are compared.

The functions take pairs (o, [block_size, block_key,] i, j, ...) and return a subset of their rows, each pair once at
most and at its first occurrence in the order (o, [block_key,] i, j); ``none`` alone returns all. Results depend on the
parameters and the number of shards, never on partitioning or the cluster. The classes at the end wrap them as layers of
a pipeline, over ranked blocks.
"""

from __future__ import annotations

import sys
from collections.abc import Callable
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import bloom as B
from ..functions.keys import halves, positions, shard
from ..plans import planner
from ..plans.scratch import stored, written
from . import cells, walks
from .ordering import order_of
from .pairs import Offered

ENGINES = ("sharded", "relational", "sequential")
#: Partitions that shards are dealt to at most; beyond it a task has several shards, one after another.
MOST_TASKS = 1 << 16
#: Pairs offered beyond which an exact set is built by cells, without a shuffle of pairs.
CELL_PAIRS = 1 << 23


def none(pairs: DataFrame) -> DataFrame:
    """No cleaning."""
    return pairs


# -- exact sieves ----------------------------------------------------------------------------------------------------


def _first(pairs: DataFrame) -> tuple[list[str], list[str]]:
    rest = [c for c in pairs.columns if c not in ("i", "j")]
    lead = [c for c in order_of(pairs) if c in rest]
    return rest, lead + [c for c in rest if c not in lead]


def exact_set(pairs: DataFrame) -> DataFrame:
    """First occurrence of every pair; the minimum is taken partially before the shuffle, so repeats hardly move.

    Pairs of ranked blocks are integers alone, which a hash aggregate takes; others need a sort.
    """
    rest, lead = _first(pairs)
    if rest == ["o"]:
        return pairs.groupBy("i", "j").agg(F.min("o").alias("o")).select(*pairs.columns)
    return pairs.groupBy("i", "j").agg(F.min(F.struct(*lead)).alias("f")).select(*[F.col("f." + c).alias(c) if c in rest else F.col(c) for c in pairs.columns])


def exact_set_window(pairs: DataFrame) -> DataFrame:
    """The same by row number, which shuffles every occurrence."""
    rn = F.row_number().over(W.partitionBy("i", "j").orderBy(*[c for c in order_of(pairs) if c not in ("i", "j")]))
    return pairs.withColumn("rn", rn).where("rn = 1").drop("rn")


#: Bytes of block lists that every executor may hold a copy of.
BROADCAST_BYTES = 64 << 20


def inverted_index(offered: Offered) -> DataFrame:
    """(side, entity_id, ranks): the places of each entity's blocks, sorted; the lists of the common-block rule."""
    return offered.blocks.groupBy("side", "entity_id").agg(F.sort_array(F.collect_set("o")).alias("ranks"))


def lowest_common_block(offered: Offered, how: str = "auto") -> DataFrame:
    """A pair is compared in the first block that both entities share, by block lists and without any shuffle of pairs.

    lookup: an entity's list is in memory once, and a pair carries the two places of its block in the lists; it stays
    if the parts before them are disjoint. For lists of at most BROADCAST_BYTES in all. prefix: an entity carries the
    part of its list before a block into that block, for lists of any size, at a cost of the list's length squared.
    intersect: the first common entry of both whole lists must be the block itself; tasks have the lists of blocks that
    their entities are in, and make the pairs.
    """
    if how not in ("auto", "lookup", "prefix", "intersect"):
        raise ValueError("how must be auto, lookup, prefix or intersect")
    if how == "intersect":
        return walks.first_common(offered)
    index = written(inverted_index(offered), "index")
    size = 8 * offered.entries + 64 * index.count()
    if how == "auto":
        how = "lookup" if size <= BROADCAST_BYTES else "prefix"
    if how == "lookup" and size > BROADCAST_BYTES:
        raise ValueError("the block lists are too large to look up; use prefix")
    each = index.select("side", "entity_id", "ranks", F.posexplode("ranks").alias("at", "o"))
    names = ["o", *(["block_key"] if offered.keys else []), "i", "j"]

    def sized(rows):
        return rows.join(offered.heads.select("o", "block_size"), "o") if offered.largest > offered.tile else rows

    if how == "lookup":
        rows = sized(each.select("o", "side", "entity_id", "at"))
        disjoint = (F.col("at_i") == 0) | (F.col("at_j") == 0)
        left = index.where("side = 0") if offered.mode == "clean_clean" else index
        right = index.where("side = 1") if offered.mode == "clean_clean" else index
        pairs = offered.carrying(["at"], rows)
        pairs = pairs.join(F.broadcast(left.select(F.col("entity_id").alias("i"), F.col("ranks").alias("x"))), "i")
        pairs = pairs.join(F.broadcast(right.select(F.col("entity_id").alias("j"), F.col("ranks").alias("y"))), "j")
        kept = pairs.where(disjoint | ~F.arrays_overlap(F.slice("x", F.lit(1), F.col("at_i")), F.slice("y", F.lit(1), F.col("at_j"))))
        return kept.select(*names)
    carried = F.slice("ranks", F.lit(1), F.col("at"))
    pairs = offered.carrying(["list"], sized(each.select("o", "side", "entity_id", carried.alias("list"))))
    return pairs.where(~F.arrays_overlap("list_i", "list_j")).select(*names)


def shared(offered: Offered, some: DataFrame) -> DataFrame:
    """(o, i, j): those of some(i, j) that blocks offer, with their first block, by block lists; no other pair is made."""
    index = written(inverted_index(offered), "index")
    left = index.where("side = 0") if offered.mode == "clean_clean" else index
    right = index.where("side = 1") if offered.mode == "clean_clean" else index
    both = some.select("i", "j").distinct().join(left.select(F.col("entity_id").alias("i"), F.col("ranks").alias("x")), "i")
    both = both.join(right.select(F.col("entity_id").alias("j"), F.col("ranks").alias("y")), "j")
    # lists keep the processing order, and array_intersect keeps its first argument's
    return both.select(F.get(F.array_intersect("x", "y"), 0).alias("o"), "i", "j").where("o IS NOT NULL")


#: Positions of a filter that a task may hold a copy of, and rows that a task puts in order by their position, about.
WANTED, PLACED = 1 << 24, 1 << 20


def accepted(offered: Offered, some: DataFrame, m: int, family: str = "md5") -> DataFrame:
    """Those of some(o, i, j, ...), first occurrences, that a filter of m positions with one hash accepts of all offered
    pairs: they are the first at their position. Tasks make and hash the pairs, of blocks up to the last one of some, and
    only those at the positions of some leave them; more than WANTED positions take several rounds over the pairs."""
    some = written(walks.placed(some, m, family), "some")
    n, last = some.agg(F.count("*"), F.max("o")).first()
    before = replace(offered, blocks=offered.blocks.where(F.col("o") <= (-1 if last is None else last)))
    rounds, others = max(1, -(-n // WANTED)), None
    for r in range(rounds):
        path = stored(some.where(F.col("pos") % rounds == r).select("pos").distinct(), "wanted")
        here = walks.at_positions(before, path, m, family)
        others = here if others is None else others.unionByName(here)
    cores = offered.blocks.sparkSession.sparkContext.defaultParallelism
    return walks.first_ones(some, others, int(max(1, min(cores, 1 + n // 1024), -(-2 * n // PLACED)))).drop("pos")


# -- dictionaries ----------------------------------------------------------------------------------------------------
#
# A dictionary is what a shard keeps of the pairs seen so far: feed(a, b) takes the hashes of rows in order and tells
# which are let through, report() gives (stages, bits, bytes held, bits set). Any class with these two will do.


class OneFilter:
    """A Bloom filter in packed bits. A row is let through if it is the first to touch one of its positions."""

    def __init__(self, m: int, k: int):
        self.m, self.k, self.bits, self.set = m, k, np.zeros((m + 7) // 8, np.uint8), 0

    def positions(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        a, b = a % self.m, b % self.m
        return a[:, None] if self.k == 1 else (a[:, None] + np.arange(self.k, dtype=np.int64)[None] * b[:, None]) % self.m

    def has(self, pos: np.ndarray) -> np.ndarray:
        return (self.bits[pos >> 3] >> (pos & 7).astype(np.uint8)) & 1 == 1

    def owners(self, pos: np.ndarray) -> np.ndarray:
        """For every entry of pos: whether it is the first here to touch a position unset so far."""
        flat = pos.ravel()
        fresh = np.nonzero(~self.has(flat))[0]
        _, first = np.unique(flat[fresh], return_index=True)
        own = np.zeros(len(flat), bool)
        own[fresh[first]] = True
        return own.reshape(pos.shape)

    def add(self, fresh: np.ndarray) -> None:
        """Sets distinct positions that are unset."""
        fresh = np.sort(fresh)
        byte = fresh >> 3
        at = np.nonzero(np.diff(byte, prepend=-1))[0]
        if len(at):
            self.bits[byte[at]] |= np.bitwise_or.reduceat(np.uint8(1) << (fresh & 7).astype(np.uint8), at)
        self.set += len(fresh)

    def feed(self, a, b) -> np.ndarray:
        pos = self.positions(a, b)
        own = self.owners(pos)
        self.add(pos[own])
        return own.any(1)

    def report(self) -> tuple[int, int, int, int]:
        return 1, self.m, self.bits.nbytes, self.set


class Growing:
    """A list of filters: rows that an older one knows are dropped, the others go to the newest, cut where it is full."""

    def __init__(self, growth: B.Growth, full_rule: str):
        self.growth, self.rule, self.all = growth, full_rule, []
        self._open()

    def _open(self):
        self.stage = self.growth.stage(len(self.all))
        self.all.append(OneFilter(self.stage.m, self.stage.k))
        self.accepted = 0

    def _unknown(self, a, b, rows) -> np.ndarray:
        for f in self.all[:-1]:
            rows = rows[~f.has(f.positions(a[rows], b[rows])).all(1)]
        return rows

    def feed(self, a, b) -> np.ndarray:
        out, rows = np.zeros(len(a), bool), np.arange(len(a))
        while len(rows):
            rows = self._unknown(a, b, rows)
            f, st = self.all[-1], self.stage
            pos = f.positions(a[rows], b[rows])
            own = f.owners(pos)
            gain = own.sum(1)
            if self.rule == "fill":
                over = f.set + np.cumsum(gain) >= st.limit
            else:
                over = self.accepted + np.cumsum(gain > 0) >= st.s
            full = bool(len(over) and over.any())
            stop = int(np.argmax(over)) + 1 if full else len(rows)
            f.add(pos[:stop][own[:stop]])
            self.accepted += int((gain[:stop] > 0).sum())
            out[rows[:stop][gain[:stop] > 0]] = True
            if not full:
                break
            rows = rows[stop:]
            self._open()
        return out

    def report(self) -> tuple[int, int, int, int]:
        each = [f.report() for f in self.all]
        return len(each), *(sum(x[k] for x in each) for k in (1, 2, 3))


class KeySet:
    """An exact set of the pairs' 112 hash bits, the baseline's dictionary in the place of a filter."""

    def __init__(self):
        self.keys: set[int] = set()

    def feed(self, a, b) -> np.ndarray:
        out = np.zeros(len(a), bool)
        for n, key in enumerate(zip(a.tolist(), b.tolist(), strict=True)):
            key = key[0] << 56 | key[1]
            if key not in self.keys:
                self.keys.add(key)
                out[n] = True
        return out

    def report(self) -> tuple[int, int, int, int]:
        each = sys.getsizeof(next(iter(self.keys))) if self.keys else 0
        held = sys.getsizeof(self.keys) + each * len(self.keys)
        return 1, 8 * held, held, len(self.keys)


REPORT = "shard int, offered long, accepted long, stages long, bits long, bytes long, set_bits long"


def _ties_sorted(batches):
    """Batches sorted by o, with the rows of equal o sorted by (i, j). The rows of the last o wait for the next batch; they
    are pairs of one block in one shard."""
    rest = []
    for batch in batches:
        o = batch.column("o").to_numpy()
        if not len(o):
            continue
        last = int(np.searchsorted(o, o[-1]))
        if last or (rest and rest[-1].column("o")[-1].as_py() != o[0]):
            yield _by_pair([*rest, batch.slice(0, last)])
            rest = []
        rest.append(batch.slice(last))
    if rest:
        yield _by_pair(rest)


def _by_pair(parts):
    batch = parts[0] if len(parts) == 1 else pa.Table.from_batches(parts).combine_chunks().to_batches()[0]
    return batch.take(pa.array(np.lexsort([batch.column(c).to_numpy() for c in ("j", "i", "o")])))


def by_dictionary(pairs: DataFrame, new: Callable[[], object], shards: int, family: str = "xxhash", report: bool = False) -> DataFrame:
    """The pairs that dictionaries let through, one from new() a shard; report: one row a shard on its dictionary instead.

    Pairs are dealt to shards by their hash and sorted inside them: one shuffle, of pairs as they are offered, since a
    shard's own dictionary is what drops the repeats.
    """
    columns, order = pairs.columns, order_of(pairs)
    tasks = min(shards, MOST_TASKS)
    of = shard(F.col("i"), F.col("j"), shards, family)
    ranked = order == ["o", "i", "j"]
    if tasks == shards:  # a partition is a shard; ranked pairs are sorted by one number, and ties settled below
        rows = pairs.repartitionById(tasks, of).sortWithinPartitions(*(["o"] if ranked else order))
    else:
        rows = pairs.withColumn("__shard", of).repartitionById(tasks, F.pmod("__shard", F.lit(tasks))).sortWithinPartitions("__shard", *order)
    a, b = halves(F.col("i"), F.col("j"), family)
    rows = rows.withColumns({"__a": a, "__b": b})

    def step(batches):
        now, state, n, kept = None, None, 0, 0
        schema = pa.schema([("shard", pa.int32()), *((c, pa.int64()) for c in ("offered", "accepted", "stages", "bits", "bytes", "set_bits"))])

        def summary():
            name = TaskContext.get().partitionId() if tasks == shards else now
            return pa.RecordBatch.from_pydict(dict(zip(schema.names, ([x] for x in (name, n, kept, *state.report())), strict=True)), schema)

        for batch in _ties_sorted(batches) if ranked and tasks == shards else batches:
            ha, hb = batch.column("__a").to_numpy(), batch.column("__b").to_numpy()
            keep = np.zeros(len(ha), bool)
            mine = np.zeros(len(ha), np.int32) if tasks == shards else batch.column("__shard").to_numpy()
            cuts = np.concatenate([[0], np.nonzero(np.diff(mine))[0] + 1, [len(mine)]]) if len(mine) else []
            for x, y in zip(cuts[:-1], cuts[1:], strict=True):
                if mine[x] != now:
                    if report and state:
                        yield summary()
                    now, state, n, kept = int(mine[x]), new(), 0, 0
                keep[x:y] = state.feed(ha[x:y], hb[x:y])
                n, kept = n + int(y - x), kept + int(keep[x:y].sum())
            if not report:
                yield batch.select(columns).filter(pa.array(keep))
        if report and state:
            yield summary()

    return rows.mapInArrow(step, REPORT if report else pairs.schema)


# -- Bloom sieves ----------------------------------------------------------------------------------------------------


def bloom(pairs: DataFrame, p_max: float = 0.5, s: float | None = None, k: int | None = None, sizing: str = "published", engine: str = "sharded", shards: int | None = None, family: str = "xxhash", report: bool = False) -> DataFrame:
    """Pairs that find a bit unset in one filter for s keys at error p_max.

    An insertion that changes no bit could as well be made, so the filter before any pair is the union of all earlier
    ones, and a pair is accepted exactly if it is the first to touch one of its positions. relational: that, as one
    aggregate. sharded: pairs dealt by hash, each shard a bitmap of its share of the bits over its sorted rows.
    sequential: one filter over one sorted partition, as a reference for tests. s comes from block sizes
    (Offered.total); only where it is None are the pairs counted. shards: as the planner says for s, where None.
    """
    s = pairs.count() if s is None else s
    if engine not in ENGINES:
        raise ValueError(f"engine must be one of {', '.join(ENGINES)}")
    if engine == "relational":
        m, k = B.size(s, p_max, sizing, k)
        return bloom_relational(pairs, m, k, family)
    shards = 1 if engine == "sequential" else shards or planner.shards_for(s, p_max)
    m, k = B.size(s / shards, p_max, sizing, k)
    return by_dictionary(pairs, lambda: OneFilter(m, k), shards, family, report)


def bloom_relational(pairs: DataFrame, m: int, k: int, family: str = "md5", by_shard: int | None = None) -> DataFrame:
    """First toucher of every position; distinct, as one pair may be first at several. No state and no sort."""
    rest, lead = _first(pairs)
    a, b = halves(F.col("i"), F.col("j"), family)
    where = [shard(F.col("i"), F.col("j"), by_shard, family).alias("shard")] if by_shard else []
    pos, order = positions(a, b, m, k), order_of(pairs)
    touched = pairs.select(*where, (F.explode(pos) if k > 1 else F.get(pos, 0)).alias("pos"), F.struct(*order, *[c for c in lead if c not in order]).alias("f"))
    first = touched.groupBy(*(["shard"] if by_shard else []), "pos").agg(F.min("f").alias("f")).select("f")
    return (first.distinct() if k > 1 else first).select(*[F.col("f." + c).alias(c) for c in pairs.columns])


def scalable_bloom(pairs: DataFrame, s0: float | None = None, s0_fraction: float = 0.5, p0: float = 0.5, theta: float = 0.9, sigma: float = 2, tightening: str = "geometric", full_rule: str = "fill", sizing: str = "published", engine: str = "sharded", shards: int | None = None, family: str = "xxhash", report: bool = False) -> DataFrame:
    """The same with a list of filters that grows as long as it has to: looked up in all, inserted into the newest.

    s0 is the first capacity (s0_fraction of the pairs offered, which are counted, where None). full_rule fill: a
    filter is full once its error estimate reaches its bound; count: once it has accepted as many keys as its capacity.
    """
    if full_rule not in ("fill", "count"):
        raise ValueError("full_rule must be fill or count")
    if engine not in ENGINES:
        raise ValueError(f"engine must be one of {', '.join(ENGINES)}")
    s0 = s0_fraction * pairs.count() if s0 is None else s0
    if engine == "relational":
        return scalable_relational(pairs, B.Growth(s0, p0, theta, sigma, tightening, sizing), full_rule, family)[0]
    shards = 1 if engine == "sequential" else shards or planner.shards_for(s0 / s0_fraction, p0)
    growth = B.Growth(s0 / shards, p0, theta, sigma, tightening, sizing)
    return by_dictionary(pairs, lambda: Growing(growth, full_rule), shards, family, report)


def _cut(rows: DataFrame, limit: float, order: list[str]):
    """The order key at which the running sum of w reaches limit, or None; one partition of a range sort is looked into."""
    table = written(rows.repartitionByRange(*order).withColumn("part", F.spark_partition_id()), "cut")
    total = 0
    for part, n in sorted(map(tuple, table.groupBy("part").agg(F.sum("w")).collect())):
        if total + n >= limit:
            run_sum = F.sum("w").over(W.partitionBy("part").orderBy(*order).rowsBetween(W.unboundedPreceding, 0))
            hit = table.where(F.col("part") == part).withColumn("run", run_sum + total).where(F.col("run") >= limit)
            return hit.orderBy(*order).select(*order).first()
        total += n
    return None


def scalable_relational(pairs: DataFrame, growth: B.Growth, full_rule: str = "fill", family: str = "md5") -> tuple[DataFrame, int]:
    """(accepted pairs, number of stages) with one global list of filters: a round of aggregates for each stage.

    Filters that are full are sets of positions; a round drops what they know, lets first touches decide in the new
    one, and cuts where it is full.
    """
    a, b = halves(F.col("i"), F.col("j"), family)
    left, order = written(pairs.withColumns({"__a": a, "__b": b}), "left"), order_of(pairs)
    types, key, out, n = dict(pairs.dtypes), F.struct(*order), None, 0
    while True:
        st = growth.stage(n)
        here = F.array_distinct(positions(F.col("__a"), F.col("__b"), st.m, st.k))
        touched = left.select(*pairs.columns, F.explode(here).alias("pos"))
        first = written(touched.groupBy("pos").agg(F.min(key).alias("f")), "first")
        owners = first.groupBy("f").agg(F.count("*").alias("bits")).select("f.*", "bits")
        at = _cut(owners.select(*order, (F.col("bits") if full_rule == "fill" else F.lit(1)).alias("w")), st.limit if full_rule == "fill" else st.s, order)
        upto = F.lit(True) if at is None else F.struct(*order) <= F.struct(*[F.lit(x).cast(types[c]).alias(c) for c, x in zip(order, at, strict=True)])
        got = left.join(owners.where(upto).select(*order), order, "left_semi").select(*pairs.columns)
        out = got if out is None else out.unionByName(got)
        n += 1
        if at is None:
            return out, n
        known = first.select("f.*", "pos").where(upto).select("pos")
        rest = left.where(~upto)
        hits = rest.select(*order, F.explode(here).alias("pos"), F.size(here).alias("of"))
        seen = hits.join(known, "pos", "left_semi").groupBy(*order, "of").count().where(F.col("count") == F.col("of"))
        left = written(rest.join(seen.select(*order), order, "left_anti"), "left")


def chain(offered: Offered, **options) -> DataFrame:
    """The common-block rule first, then a Bloom sieve: the same pairs as the Bloom sieve alone, and no repeat is shuffled."""
    options.setdefault("s", offered.total)
    return bloom(lowest_common_block(offered), **options)


# -- filters as values -----------------------------------------------------------------------------------------------

PAGE_BITS = 1 << 15


def build_filter(pairs: DataFrame | Offered, m: int, k: int, family: str = "md5") -> DataFrame:
    """(page, bits): the filter after all pairs, in pages of 32,768 bits; pages are built by partial aggregation. For blocks
    and one hash, tasks make the pairs, and no row of a pair is made."""
    if isinstance(pairs, Offered):
        if k == 1:
            return walks.pages(pairs, m, family)
        pairs = pairs.pairs
    a, b = halves(F.col("i"), F.col("j"), family)
    pos = pairs.select(F.explode(positions(a, b, m, k)).alias("pos"))
    return pos.groupBy(F.bitmap_bucket_number(F.col("pos") + 1).alias("page")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("pos") + 1)).alias("bits"))


def probe_filter(pairs: DataFrame, pages: DataFrame, m: int, k: int, family: str = "md5") -> DataFrame:
    """pairs with maybe: false where the filter has certainly not got the pair. Pages join by number, whatever the filter's size."""
    a, b = halves(F.col("i"), F.col("j"), family)
    each = pairs.withColumn("__p", F.array_distinct(positions(a, b, m, k)))
    hits = each.select("i", "j", F.explode("__p").alias("pos")).distinct()
    hits = hits.withColumn("page", F.bitmap_bucket_number(F.col("pos") + 1)).withColumn("at", F.bitmap_bit_position(F.col("pos") + 1))
    byte = F.conv(F.hex(F.substring("bits", (F.floor(F.col("at") / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    on = F.coalesce(F.get(F.split(F.lpad(F.bin(byte.cast("long")), 8, "0"), ""), (7 - F.col("at") % 8).cast("int")) == "1", F.lit(False))
    verdict = hits.join(pages, "page", "left").withColumn("on", on).groupBy("i", "j").agg(F.bool_and("on").alias("maybe"))
    return pairs.join(verdict, ["i", "j"])


def filter_fill(pages: DataFrame) -> DataFrame:
    return pages.agg(F.sum(F.bitmap_count("bits")).cast("long").alias("set_bits"))


# -- weights (for comparison with methods that need all pairs first) -------------------------------------------------


def weighted_edges(pairs: DataFrame, weight: str = "cbs", prune: str = "wep", top: int = 5, blocks: DataFrame | None = None) -> DataFrame:
    """(i, j, weight) by number of common blocks (cbs) or its Jaccard form (js), kept from the mean up (wep) or among the
    top of either entity (cnp). It can't be interleaved with matching and is here as a contrast only."""
    e = pairs.groupBy("i", "j").agg(F.count("*").cast("double").alias("weight"))
    if weight == "js":
        n = blocks.groupBy("entity_id").agg(F.count("*").alias("n"))
        e = e.join(n.toDF("i", "ni"), "i").join(n.toDF("j", "nj"), "j")
        e = e.select("i", "j", (F.col("weight") / (F.col("ni") + F.col("nj") - F.col("weight"))).alias("weight"))
    if prune == "wep":
        return e.join(F.broadcast(e.agg(F.avg("weight").alias("mean"))), F.col("weight") >= F.col("mean")).select("i", "j", "weight")
    both = e.select("i", "j", "weight", F.explode(F.array("i", "j")).alias("e"))
    rn = F.row_number().over(W.partitionBy("e").orderBy(F.desc("weight"), "i", "j"))
    return both.withColumn("rn", rn).where(F.col("rn") <= top).select("i", "j", "weight").distinct()


def weighted_cells(offered: Offered, prune: str = "wep", top: int = 5) -> DataFrame:
    """weighted_edges() by common blocks from their mean up (wep), or by the Jaccard form among the top (cnp), counted in
    cells: all that is shuffled of pairs is each cell's top of its entities."""
    if prune == "wep":
        distinct = cells.distinct_pairs(offered).first()[0]
        return cells.weights(offered, offered.total / max(1, distinct))
    rn = F.row_number().over(W.partitionBy("e").orderBy(F.desc("weight"), "i", "j"))
    return cells.top_weights(offered, top).withColumn("rn", rn).where(F.col("rn") <= top).select("i", "j", "weight").distinct()


# -- layers of a pipeline --------------------------------------------------------------------------------------------


class Sieve:
    """A comparison-cleaning layer: select() gives the pairs (o, i, j) to compare, space() one row (bits, bytes, stages)
    of the memory that it holds for them, over all shards."""

    def select(self, offered: Offered) -> DataFrame:
        raise NotImplementedError

    def space(self, offered: Offered) -> DataFrame:
        """Nothing is held, unless a sieve says otherwise."""
        return offered.heads.limit(0).agg(*[F.lit(0).cast("long").alias(c) for c in ("bits", "bytes", "stages")])


def _touched(offered: Offered, shards: int, family: str) -> int:
    """How many shards have pairs; only as many of the first blocks are looked at as it takes to see all shards."""
    blocks, upto = offered.heads.count(), 64 * shards
    count = F.expr("n0 * n1") if offered.mode == "clean_clean" else F.expr("(n0 + n1) * (n0 + n1 - 1) div 2")
    while True:
        total = offered.heads.where(F.col("o") < upto).agg(F.coalesce(F.sum(count), F.lit(0))).first()[0]
        some = replace(offered, blocks=offered.blocks.where(F.col("o") < upto), total=total, keys=False)
        n = some.pairs.select(shard(F.col("i"), F.col("j"), shards, family)).distinct().count()
        if n == shards or upto >= blocks:
            return n
        upto *= 64


def _row(offered: Offered, *values: int) -> DataFrame:
    return offered.blocks.sparkSession.createDataFrame([values], "bits long, bytes long, stages long")


#: Bytes of filters that a task of Scalable.space() holds at most.
HELD_BYTES = 128 << 20


def _sum(report: DataFrame) -> DataFrame:
    return report.agg(*[F.coalesce(x, F.lit(0)).cast("long").alias(c) for c, x in (("bits", F.sum("bits")), ("bytes", F.sum("bytes")), ("stages", F.max("stages")))])


@dataclass(frozen=True)
class Nothing(Sieve):
    def select(self, offered: Offered) -> DataFrame:
        return offered.pairs


def _set_sizes(batches):
    """(n, bytes) of a KeySet of n keys for each n: a set grows as keys are added, whichever they are, and is measured at each n."""
    key, held, now = sys.getsizeof((1 << 112) - 1), set(), 0
    for n in sorted(n for batch in batches for n in batch.column(0).to_pylist()):
        for x in range(now, n):
            held.add(x)
        now = n
        yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([sys.getsizeof(held) + key * n])], ["n", "bytes"])


@dataclass(frozen=True)
class HashSet(Sieve):
    """All pairs seen. space() measures a set a shard, as a single machine would hold it, of as many keys as the shard has
    distinct pairs; these are counted in tasks that shuffle no pair.

    how: shuffle groups the pairs; cells deals the blocks' members to sets and shuffles no pair; auto: cells for many
    pairs and wherever they carry keys.
    """

    how: str = "auto"

    def select(self, offered: Offered) -> DataFrame:
        if self.how not in ("auto", "shuffle", "cells"):
            raise ValueError("how must be auto, shuffle or cells")
        if self.how == "cells" or (self.how == "auto" and (offered.keys or offered.total > CELL_PAIRS)):
            return cells.firsts(offered, offered.keys)
        return exact_set(offered.pairs)

    def space(self, offered: Offered) -> DataFrame:
        each = written(walks.by_shard(offered, planner.shards_for(offered.total, 0.5)), "shards")
        return _sum(each.select("n").repartition(1).mapInArrow(_set_sizes, "n long, bytes long").select((8 * F.col("bytes")).alias("bits"), "bytes", F.lit(1).alias("stages")))


@dataclass(frozen=True)
class CommonBlock(Sieve):
    """space() is that of the block lists in memory: their entries, and a header a list."""

    how: str = "auto"

    def select(self, offered: Offered) -> DataFrame:
        return lowest_common_block(offered, self.how)

    def space(self, offered: Offered) -> DataFrame:
        held = F.sum(8 * F.size("ranks") + 16)
        return inverted_index(offered).agg((8 * held).cast("long").alias("bits"), held.cast("long").alias("bytes"), F.lit(1).cast("long").alias("stages"))


@dataclass(frozen=True)
class Bloom(Sieve):
    """One filter, for the pairs offered unless s says otherwise. It is made for s keys at once, so space() measures it empty,
    one for every shard that has pairs."""

    p_max: float = 0.5
    s: float | None = None
    k: int | None = None
    sizing: str = "published"
    engine: str = "sharded"
    shards: int | None = None
    family: str = "xxhash"

    def _run(self, offered: Offered, **more) -> DataFrame:
        s = max(1, offered.total) if self.s is None else self.s
        return bloom(offered.pairs, self.p_max, s, self.k, self.sizing, self.engine, self.shards, self.family, **more)

    def select(self, offered: Offered) -> DataFrame:
        return self._run(offered)

    def space(self, offered: Offered) -> DataFrame:
        if self.engine != "sharded":
            return _sum(self._run(offered, report=True))
        s = max(1, offered.total) if self.s is None else self.s
        shards = self.shards or planner.shards_for(s, self.p_max)
        n = _touched(offered, shards, self.family)
        stages, bits, held, _ = OneFilter(*B.size(s / shards, self.p_max, self.sizing, self.k)).report()
        return _row(offered, n * bits, n * held, stages if n else 0)


@dataclass(frozen=True)
class Scalable(Sieve):
    """A list of filters that grows, from a share of the pairs offered or from s0."""

    s0_fraction: float = 0.5
    p0: float = 0.5
    s0: float | None = None
    theta: float = 0.9
    sigma: float = 2
    tightening: str = "geometric"
    full_rule: str = "fill"
    sizing: str = "published"
    engine: str = "sharded"
    shards: int | None = None
    family: str = "xxhash"

    def _run(self, offered: Offered, **more) -> DataFrame:
        total = max(1, offered.total)
        s0 = self.s0_fraction * total if self.s0 is None else self.s0
        shards = self.shards or planner.shards_for(total, self.p0)
        return scalable_bloom(offered.pairs, s0, self.s0_fraction, self.p0, self.theta, self.sigma, self.tightening, self.full_rule, self.sizing, self.engine, shards, self.family, **more)

    def select(self, offered: Offered) -> DataFrame:
        return self._run(offered)

    def space(self, offered: Offered) -> DataFrame:
        """The lists of filters are fed with all pairs, each task making the pairs and feeding those of its own shards; no pair is shuffled."""
        if self.engine != "sharded" or self.family != "xxhash":
            return _sum(self._run(offered, report=True))
        if self.full_rule not in ("fill", "count"):
            raise ValueError("full_rule must be fill or count")
        total = max(1, offered.total)
        s0 = self.s0_fraction * total if self.s0 is None else self.s0
        shards = self.shards or planner.shards_for(total, self.p0)
        growth, rule = B.Growth(s0 / shards, self.p0, self.theta, self.sigma, self.tightening, self.sizing), self.full_rule
        cores = offered.blocks.sparkSession.sparkContext.defaultParallelism
        need = B.bits(total, self.p0 * self.theta, self.sizing) // 8 * 2  # the filters that a list has in the end, about
        groups = min(shards, max(cores, -(-need // HELD_BYTES)))
        return _sum(walks.reports(offered, lambda: Growing(growth, rule), shards, groups))


@dataclass(frozen=True)
class Dictionary(Sieve):
    """Any other dictionary: new() makes an empty one with feed(a, b) and report()."""

    new: Callable[[], object]
    shards: int | None = None
    family: str = "xxhash"

    def _run(self, offered: Offered, report: bool) -> DataFrame:
        return by_dictionary(offered.pairs, self.new, self.shards or planner.shards_for(offered.total, 0.5), self.family, report)

    def select(self, offered: Offered) -> DataFrame:
        return self._run(offered, False)

    def space(self, offered: Offered) -> DataFrame:
        return _sum(self._run(offered, True))
