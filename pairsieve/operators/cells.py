"""Pairs by cells of two entity tiles, for work that needs all occurrences of a pair together.

An entity's tile is a hash of its id, and a pair belongs to the cell of its two tiles. What is shuffled is each block's
members by cell, never a pair: a block of n members is at most two lists a cell, where it offers n * (n - 1) / 2 pairs.
A cell has bounded many distinct pairs, so what is known of them is a plain array, one entry a pair.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .pairs import Offered

#: Bytes of the array that a task holds for a cell, and pairs that a task makes on average at most.
CELL_BYTES, TASK_PAIRS = 1 << 26, 1 << 18


def tiles_of(offered: Offered, each: int = 1) -> int:
    """Tiles such that a cell's array of ``each`` bytes a pair takes about CELL_BYTES."""
    n = offered.blocks.agg(F.count_distinct("entity_id")).first()[0]
    return max(1, -(-n // int((CELL_BYTES / each) ** 0.5)))


def cells(offered: Offered, tiles: int, keyed: bool = False, counts: bool = False) -> DataFrame:
    """(ta, tb, o[, block_key], a, b[, na, nb]): the members of block o in either tile of a cell, sorted; partitions hold whole cells.

    dirty: ta <= tb, and where they are equal a and b are the same list; clean_clean: a is of side 0, b of side 1.
    counts: na and nb tell how many blocks each entity of the lists is in.
    """
    dirty = offered.mode == "dirty"
    t = offered.blocks.withColumn("t", F.pmod(F.xxhash64("entity_id"), F.lit(tiles)).cast("int"))
    member = F.col("entity_id")
    if counts:
        t = t.join(offered.blocks.groupBy("side", "entity_id").agg(F.count("*").alias("n")), ["side", "entity_id"])
        member = F.struct("entity_id", "n")
    sides = [t, t] if dirty else [t.where("side = 0"), t.where("side = 1")]
    a, b = (x.groupBy("o", "t").agg(F.sort_array(F.collect_list(member)).alias("ids")).toDF("o", at, ids) for x, at, ids in zip(sides, ("ta", "tb"), "ab", strict=True))
    a = a.join(offered.heads.select("o", "block_key"), "o") if keyed else a
    out = a.join(b, "o")
    out = out.where("ta < tb OR (ta = tb AND size(a) > 1)") if dirty else out
    lists = ["a", "b"]
    if counts:
        lists = [F.col(f"{c}.{f}").alias(x) for f, x2 in (("entity_id", ("a", "b")), ("n", ("na", "nb"))) for c, x in zip("ab", x2, strict=True)]
    grid = tiles * (tiles + 1) // 2 if dirty else tiles * tiles
    parts = max(1, min(grid, -(-offered.total // TASK_PAIRS)))
    return out.select("ta", "tb", "o", *(["block_key"] if keyed else []), *lists).repartition(parts, "ta", "tb")


def pairs_of(offered: Offered, rows: DataFrame) -> DataFrame:
    """(ta, tb, o[, block_key], i, j) of cells(), in the partitions of the cells."""
    lead = [c for c in rows.columns if c not in ("a", "b")]
    out = rows.select(*lead, F.explode("a").alias("x"), "b").select(*lead, "x", F.explode("b").alias("y"))
    if offered.mode != "dirty":
        return out.select(*lead, F.col("x").alias("i"), F.col("y").alias("j"))
    return out.where("ta < tb OR x < y").select(*lead, F.least("x", "y").alias("i"), F.greatest("x", "y").alias("j"))


def _tables(batches, size: int = 2):
    """Whole cells, as lists of batches, of rows that are sorted by (ta, tb)."""
    held, now = [], None
    for b in batches:
        if not b.num_rows:
            continue
        ta, tb = b.column(0).to_numpy().astype(np.int64), b.column(1).to_numpy().astype(np.int64)
        cell = ta << 32 | tb
        cuts = np.concatenate([[0], np.nonzero(np.diff(cell))[0] + 1, [len(cell)]])
        for x, y in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            if held and cell[x] != now:
                yield pa.Table.from_batches(held)
                held = []
            held.append(b.slice(x, y - x))
            now = cell[x]
    if held:
        yield pa.Table.from_batches(held)


def _lists(column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(distinct ids, sorted; places among them of all entries; where each row begins)."""
    flat = column.combine_chunks()
    flat = flat if isinstance(flat, pa.Array) else pa.concat_arrays(flat.chunks)
    n = np.diff(flat.offsets.to_numpy())
    ids, at = np.unique(flat.flatten().to_numpy(), return_inverse=True)
    return ids, at, np.concatenate([[0], np.cumsum(n)])


def _walk(table, dirty: bool):
    """(ids of a, ids of b, rows): rows gives (row, places in a, places in b, mask of real pairs or None) of each block."""
    ids_a, at_a, cut_a = _lists(table["a"])
    ids_b, at_b, cut_b = _lists(table["b"])
    own = dirty and table["ta"][0].as_py() == table["tb"][0].as_py()

    def rows():
        for r in range(table.num_rows):
            x, y = at_a[cut_a[r] : cut_a[r + 1]], at_b[cut_b[r] : cut_b[r + 1]]
            yield r, x, y, (x[:, None] < y[None, :]) if own else None

    return ids_a, ids_b, rows()


def firsts(offered: Offered, keyed: bool = False, tiles: int | None = None) -> DataFrame:
    """(o[, block_key], i, j): the first occurrence of every pair. The set of a cell's pairs is an array of a byte a pair."""
    dirty, names = offered.mode == "dirty", ["o", *(["block_key"] if keyed else [])]
    rows = cells(offered, tiles or tiles_of(offered), keyed).sortWithinPartitions("ta", "tb", "o")

    def batch(out):
        o, key, x, ys, n = out
        flat = np.concatenate(ys) if ys else np.zeros(0, np.int64)
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32)), pa.array(flat))
        cols = [pa.array(np.concatenate(o)), *([pa.array(key, pa.string())] if keyed else []), pa.array(np.concatenate(x)), lists]
        return pa.RecordBatch.from_arrays(cols, [*names, "x", "ys"])

    def run(batches):
        out, held = ([], [], [], [], []), 0
        for table in _tables(batches):
            ids_a, ids_b, walk = _walk(table, dirty)
            seen = np.zeros((len(ids_a), len(ids_b)), bool)
            o = table["o"].to_numpy()
            keys = table["block_key"] if keyed else None
            for r, x, y, real in walk:
                for cut in range(0, len(x), 256):
                    some = x[cut : cut + 256]
                    at = np.ix_(some, y)
                    new = ~seen[at]
                    if real is not None:
                        new &= real[cut : cut + 256]
                    n = new.sum(1)
                    rows_ = np.nonzero(n)[0]
                    if not len(rows_):
                        continue
                    seen[at] |= new
                    out[0].append(np.full(len(rows_), o[r]))
                    if keyed:
                        out[1].extend([keys[r].as_py()] * len(rows_))
                    out[2].append(ids_a[some[rows_]])
                    out[3].append(ids_b[y[np.nonzero(new)[1]]])
                    out[4].extend(n[rows_].tolist())
                    held += int(n.sum()) + 8 * len(rows_)
                    if held > 1 << 18:
                        yield batch(out)
                        out, held = ([], [], [], [], []), 0
        if held:
            yield batch(out)

    schema = ", ".join(["o long", *(["block_key string"] if keyed else []), "x long", "ys array<long>"])
    got = rows.mapInArrow(run, schema).select(*names, "x", F.explode("ys").alias("y"))
    i, j = (F.least("x", "y"), F.greatest("x", "y")) if dirty else (F.col("x"), F.col("y"))
    return got.select(*names, i.alias("i"), j.alias("j"))


def distinct_pairs(offered: Offered, tiles: int | None = None) -> DataFrame:
    """(distinct_pairs): how many there are; cells mark them and count the marks."""
    dirty = offered.mode == "dirty"
    rows = cells(offered, tiles or tiles_of(offered)).sortWithinPartitions("ta", "tb")

    def run(batches):
        for table in _tables(batches):
            ids_a, ids_b, walk = _walk(table, dirty)
            seen = np.zeros((len(ids_a), len(ids_b)), bool)
            for _, x, y, real in walk:
                if real is None:
                    seen[np.ix_(x, y)] = True
                else:
                    seen[np.ix_(x, y)] |= real
            yield pa.RecordBatch.from_arrays([pa.array([int(seen.sum())])], ["n"])

    return rows.mapInArrow(run, "n long").agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("distinct_pairs"))


def firsts_window(offered: Offered, tiles: int | None = None) -> DataFrame:
    """(o, block_key, i, j): firsts() by row number, sorted inside the partitions of the cells, which no pair leaves."""
    rows = pairs_of(offered, cells(offered, tiles or _small_tiles(offered), True))
    rn = F.row_number().over(W.partitionBy("ta", "tb", "i", "j").orderBy("o"))
    return rows.withColumn("rn", rn).where("rn = 1").select("o", "block_key", "i", "j")


def first_keys(offered: Offered, tiles: int | None = None) -> DataFrame:
    """(i, j, first_block) by an aggregate inside the partitions of the cells."""
    rows = pairs_of(offered, cells(offered, tiles or _small_tiles(offered), True))
    return rows.groupBy("ta", "tb", "i", "j").agg(F.min_by("block_key", "o").alias("first_block")).select("i", "j", "first_block")


def _small_tiles(offered: Offered) -> int:
    """Tiles such that a cell's pairs can be sorted in memory: about TASK_PAIRS a cell on average."""
    return max(tiles_of(offered, 4), int((2 * offered.total / TASK_PAIRS) ** 0.5))


def weights(offered: Offered, least: float = 0.0, tiles: int | None = None) -> DataFrame:
    """(i, j, weight): in how many blocks a pair is, where these are ``least`` or more."""
    dirty = offered.mode == "dirty"
    rows = cells(offered, tiles or tiles_of(offered, 4)).sortWithinPartitions("ta", "tb")

    def run(batches):
        for table in _tables(batches):
            ids_a, ids_b, count = _counted(table, dirty)
            x, y = np.nonzero(count >= max(least, 1))
            yield from _edges(ids_a[x], ids_b[y], count[x, y].astype(np.float64), dirty)

    return rows.mapInArrow(run, "i long, j long, weight double")


def repeats(offered: Offered, tiles: int | None = None) -> DataFrame:
    """(o, i, j, n): pairs in two blocks or more, with the first of them and how many they are."""
    dirty = offered.mode == "dirty"
    rows = cells(offered, tiles or tiles_of(offered, 12)).sortWithinPartitions("ta", "tb", "o")

    def run(batches):
        for table in _tables(batches):
            ids_a, ids_b, walk = _walk(table, dirty)
            count, first = np.zeros((len(ids_a), len(ids_b)), np.uint32), np.zeros((len(ids_a), len(ids_b)), np.int64)
            o = table["o"].to_numpy()
            for r, x, y, real in walk:
                at = np.ix_(x, y)
                one = count[at]
                new = (one == 0) if real is None else (one == 0) & real
                first[at] = np.where(new, o[r], first[at])
                count[at] = one + (np.uint32(1) if real is None else real.astype(np.uint32))
            x, y = np.nonzero(count > 1)
            for batch in _edges(ids_a[x], ids_b[y], count[x, y].astype(np.int64), dirty, first[x, y]):
                yield pa.RecordBatch.from_arrays(batch.columns, ["o", "i", "j", "n"])

    return rows.mapInArrow(run, "o long, i long, j long, n long")


def top_weights(offered: Offered, top: int, tiles: int | None = None) -> DataFrame:
    """(e, i, j, weight): candidates for the ``top`` pairs of either entity by the Jaccard form of the number of common
    blocks; a cell passes on its own top pairs of each entity, among which those of all cells are."""
    dirty = offered.mode == "dirty"
    rows = cells(offered, tiles or tiles_of(offered, 4), counts=True).sortWithinPartitions("ta", "tb")

    def best(e, other, w):
        order = np.lexsort((other, -w, e))  # of one entity's pairs, (i, j) ascends with the other entity
        e = e[order]
        new = np.ones(len(e), bool)
        new[1:] = e[1:] != e[:-1]
        start = np.nonzero(new)[0]
        return order[np.arange(len(e)) - start[np.cumsum(new) - 1] < top] if len(e) else order

    def run(batches):
        for table in _tables(batches):
            ids_a, ids_b, count = _counted(table, dirty)
            blocks_a, blocks_b = (_blocks_of(table, c) for c in "ab")
            x, y = np.nonzero(count)
            c = count[x, y].astype(np.float64)
            w = c / (blocks_a[x] + blocks_b[y] - c)
            for e, other in ((ids_a[x], ids_b[y]), (ids_b[y], ids_a[x])):
                keep = best(e, other, w)
                yield from _edges(ids_a[x][keep], ids_b[y][keep], w[keep], dirty, e[keep])

    return rows.mapInArrow(run, "e long, i long, j long, weight double")


def _counted(table, dirty: bool):
    ids_a, ids_b, walk = _walk(table, dirty)
    count = np.zeros((len(ids_a), len(ids_b)), np.uint32)
    for _, x, y, real in walk:
        count[np.ix_(x, y)] += np.uint32(1) if real is None else real.astype(np.uint32)
    return ids_a, ids_b, count


def _blocks_of(table, side: str) -> np.ndarray:
    """How many blocks each distinct entity of a side is in, in the order of its ids."""
    _, at, _ = _lists(table[side])
    n, values, _ = _lists(table[f"n{side}"])
    out = np.zeros(at.max() + 1 if len(at) else 0, np.float64)
    out[at] = n[values]
    return out


def _edges(a, b, w, dirty: bool, e=None):
    i, j = (np.minimum(a, b), np.maximum(a, b)) if dirty else (a, b)
    for k in range(0, len(w), 1 << 16):
        cols = [*([e] if e is not None else []), i, j, w]
        yield pa.RecordBatch.from_arrays([pa.array(c[k : k + (1 << 16)]) for c in cols], [*(["e"] if e is not None else []), "i", "j", "weight"])


def filter_pages(offered: Offered, m: int, k: int) -> DataFrame:
    """(page, bits): sieves.build_filter() of all pairs by md5, for filters of which every task can hold a copy, a byte a bit.
    Once a task's copy has all bits set, its other pairs can set no more, and are not hashed."""
    if m > CELL_BYTES:
        raise ValueError("the filter is too large for a copy a task; use build_filter")
    cores = offered.blocks.sparkSession.sparkContext.defaultParallelism
    dirty, page = offered.mode == "dirty", 1 << 15
    rows = cells(offered, max(1, int((4 * cores) ** 0.5)))

    def run(batches):
        bits, left = np.zeros(-(-m // page) * page, bool), m
        for batch in batches:
            if not left:
                continue
            own = (batch.column(0).to_numpy() == batch.column(1).to_numpy()) & dirty
            for r, (xs, ys) in enumerate(zip(batch.column(3), batch.column(4), strict=True)):
                ys = ys.as_py()
                for n, x in enumerate(xs.as_py()):
                    if not left:
                        break
                    for y in ys[n + 1 :] if own[r] else ys:
                        i, j = (y, x) if dirty and y < x else (x, y)
                        h = hashlib.md5(b"%d:%d" % (i, j)).hexdigest()
                        a, b = int(h[:14], 16), int(h[14:28], 16)
                        for q in range(k):
                            at = (a + q * b) % m
                            if not bits[at]:
                                bits[at] = True
                                left -= 1
        packed = np.packbits(bits.reshape(-1, page), axis=1, bitorder="little")
        some = np.nonzero(packed.any(1))[0]
        yield pa.RecordBatch.from_arrays([pa.array(some + 1), pa.array([packed[p].tobytes() for p in some], pa.binary())], ["page", "bits"])

    return rows.mapInArrow(run, "page long, bits binary").groupBy("page").agg(F.bitmap_or_agg("bits").alias("bits"))
