"""Pairs made inside tasks from blocks' member lists, for work that would have to shuffle them otherwise.

by_entity: a task has the pairs of some entities, all blocks of each, so it knows which are first occurrences. in_order: a
task has all pairs in the processing order, and keeps what its part of the work is. What is shuffled are member lists, once
for each task that has to do with a block, and never a pair.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hashing
from ..plans.scratch import written
from .pairs import Offered

#: Pairs a task of by_entity() on average, and tiles that entities are dealt to at most.
TASK_PAIRS, MOST_TILES = 1 << 20, 32
#: Pairs that a step makes at once, about.
STEP = 1 << 16


def lists(offered: Offered) -> DataFrame:
    """(o, a, b): the members of each block, sorted; clean_clean: those of side 0 and of side 1, else b is null."""
    if offered.mode == "dirty":
        return offered.blocks.groupBy("o").agg(F.sort_array(F.collect_set("entity_id")).alias("a")).withColumn("b", F.lit(None).cast("array<long>"))
    a, b = (offered.blocks.where(F.col("side") == s).groupBy("o").agg(F.sort_array(F.collect_set("entity_id")).alias(c)) for s, c in enumerate("ab"))
    return a.join(b, "o")


def _flat(column) -> tuple[np.ndarray, np.ndarray]:
    """(all entries, where each row begins)."""
    sizes = [np.diff(c.offsets.to_numpy()) for c in column.chunks]
    flat = [c.flatten().to_numpy() for c in column.chunks]
    return np.concatenate([np.zeros(0, np.int64), *flat]), np.concatenate([[0], np.cumsum(np.concatenate([np.zeros(0, np.int64), *sizes]))])


class Runs(NamedTuple):
    """First occurrences in runs of one block and one entity: o, places of i, lengths, places of j run after run."""

    o: np.ndarray
    i: np.ndarray
    n: np.ndarray
    j: np.ndarray


def _runs(table, dirty: bool, t: int, tiles: int, size: int) -> tuple[np.ndarray, Iterator[Runs]]:
    """(ids, runs of about ``size`` pairs) of the entities of tile t; entities, a run's places of j ascend, as do an entity's blocks."""
    o = table["o"].to_numpy()
    flat_a, cut_a = _flat(table["a"])
    flat_b, cut_b = (flat_a, cut_a) if dirty else _flat(table["b"])
    ids, places = np.unique(flat_a if dirty else np.concatenate([flat_a, flat_b]), return_inverse=True)
    at_a = places[: len(flat_a)]
    at_b = at_a if dirty else places[len(flat_a) :]
    row = np.repeat(np.arange(len(o)), np.diff(cut_a))
    mine = np.nonzero((hashing.tile(ids, tiles) == t)[at_a])[0]
    mine = mine[np.argsort(at_a[mine], kind="stable")]

    def walk():
        seen = np.full(len(ids), -1, np.int64)
        lists_ = at_a[mine].tolist()
        begin = (mine + 1 if dirty else cut_b[row[mine]]).tolist()
        end = cut_b[row[mine] + 1].tolist()
        ranks = o[row[mine]].tolist()
        out, held, before = ([], [], [], []), 0, -1
        for k, i in enumerate(lists_):
            j = at_b[begin[k] : end[k]]
            if i == before:
                j = j[seen[j] != i]
            if k + 1 < len(lists_) and lists_[k + 1] == i:
                seen[j] = i
            before = i
            if len(j):
                for c, x in zip(out, (ranks[k], i, len(j), j), strict=True):
                    c.append(x)
                held += len(j)
                if held >= size:
                    yield Runs(*(np.array(c, np.int64) for c in out[:3]), np.concatenate(out[3]))
                    out, held = ([], [], [], []), 0
        if held:
            yield Runs(*(np.array(c, np.int64) for c in out[:3]), np.concatenate(out[3]))

    return ids, walk()


def by_entity(offered: Offered, do: Callable, schema: str, tiles: int | None = None, more: DataFrame | None = None, size: int = STEP) -> DataFrame:
    """What do(ids, runs, rows) yields, record batches of schema, for each tile of entities. Every pair is in the tile of its
    i, which is the smaller id, or of side 0. rows: those of more(i, ...) of the tile's entities, or None."""
    return _by_tile(offered, lambda table, dirty, t, of, rows: do(*_runs(table, dirty, t, of, size), rows), schema, tiles, more)


def _by_tile(offered: Offered, do: Callable, schema: str, tiles: int | None = None, more: DataFrame | None = None) -> DataFrame:
    """What do(table, dirty, t, tiles, rows) yields for each tile t; table has the lists() of the blocks of its entities, by o,
    with block_key where the pairs have it."""
    cores = offered.blocks.sparkSession.sparkContext.defaultParallelism
    tiles = tiles or max(1, min(MOST_TILES, max(cores, -(-offered.total // TASK_PAIRS)), 1 + offered.total // (1 << 12)))
    dirty, names = offered.mode == "dirty", more.columns if more is not None else []
    of = F.array_distinct(F.transform("a", lambda x: F.pmod(F.xxhash64(x), F.lit(tiles)).cast("int")))
    each = lists(offered)
    each = each.join(offered.heads.select("o", "block_key"), "o") if offered.keys else each
    rows = each.select(F.explode(of).alias("t"), "o", "a", *([] if dirty else ["b"]), *(["block_key"] if offered.keys else []))
    if more is not None:
        rows = rows.unionByName(more.withColumns({"t": F.pmod(F.xxhash64("i"), F.lit(tiles)).cast("int"), "o": F.lit(-1).cast("long")}), allowMissingColumns=True)
    rows = rows.repartitionById(tiles, "t").sortWithinPartitions("t", "o")

    def run(batches):
        # a partition's rows are lists of the blocks of its entities, or their other rows; sorted by tile
        table = pa.Table.from_batches([b for b in batches if b.num_rows] or [pa.RecordBatch.from_pylist([])])
        if not table.num_rows:
            return
        t = table["t"].to_numpy()
        cuts = np.concatenate([[0], np.nonzero(np.diff(t))[0] + 1, [len(t)]]).tolist()
        for x, y in zip(cuts[:-1], cuts[1:], strict=True):
            part = table.slice(x, y - x)
            own = int(np.searchsorted(part["o"].to_numpy(), 0))
            yield from do(part.slice(own), dirty, int(t[x]), tiles, part.slice(0, own).select(names) if names else None)

    return rows.mapInArrow(run, schema)


def first_common(offered: Offered, tiles: int | None = None) -> DataFrame:
    """(o[, block_key], i, j): the pairs of each block that is the first common entry of both entities' lists of blocks. A task
    has all blocks of its i, so of the lists of j it has what they may have in common."""
    keyed = offered.keys
    names = ["o", *(["block_key"] if keyed else [])]

    def do(table, dirty, t, of, _):
        flat_a, cut_a = _flat(table["a"])
        flat_b, cut_b = (flat_a, cut_a) if dirty else _flat(table["b"])
        block_a, block_b = (np.repeat(np.arange(table.num_rows), np.diff(c)) for c in (cut_a, cut_b))
        # the blocks of each j, ascending, as all rows are by o
        ids, at = np.unique(flat_b, return_inverse=True)
        entries = block_b[np.argsort(at, kind="stable")]
        start = np.concatenate([[0], np.cumsum(np.bincount(at, minlength=len(ids)))])
        mine = np.nonzero(hashing.tile(flat_a, of) == t)[0]
        _, own = np.unique(flat_a[mine], return_inverse=True)
        order = np.argsort(own, kind="stable")
        of_i, cut_i = block_a[mine[order]], np.concatenate([[0], np.cumsum(np.bincount(own))])
        o, keys = table["o"].to_numpy(), table["block_key"] if keyed else None
        common, out, held = np.zeros(table.num_rows, bool), [], 0

        def batch():
            rows, i, js = zip(*out, strict=True)
            ends = np.concatenate([[0], np.cumsum([len(j) for j in js])]).astype(np.int32)
            cols = [pa.array(o[list(rows)]), *([keys.take(pa.array(rows)).combine_chunks()] if keys is not None else []), pa.array(i, pa.int64())]
            return pa.RecordBatch.from_arrays([*cols, pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(js)))], [*names, "i", "js"])

        lists_of, now = None, -1
        for k, e in zip(mine.tolist(), own.tolist(), strict=True):
            row = int(block_a[k])
            if row != now:  # the lists of all members of the block, one after another
                now, members = row, at[cut_b[row] : cut_b[row + 1]]
                n = start[members + 1] - start[members]
                first = np.cumsum(n) - n
                lists_of = entries[np.repeat(start[members] - first, n) + np.arange(n.sum())]
            x = k + 1 - cut_a[row] if dirty else 0
            if x >= len(members):
                continue
            common[of_i[cut_i[e] : cut_i[e + 1]]] = True
            some = lists_of[first[x] :]
            lowest = np.minimum.reduceat(np.where(common[some], some, table.num_rows), first[x:] - first[x])
            common[of_i[cut_i[e] : cut_i[e + 1]]] = False
            j = flat_b[cut_b[row] + x : cut_b[row + 1]][lowest == row]
            if len(j):
                out.append((row, flat_a[k], j))
                held += len(j) + 8
                if held > 1 << 18:
                    yield batch()
                    out, held = [], 0
        if out:
            yield batch()

    schema = ", ".join(["o long", *(["block_key string"] if keyed else []), "i long", "js array<long>"])
    return _by_tile(offered, do, schema, tiles).select(*names, "i", F.explode("js").alias("j"))


def in_order(offered: Offered, groups: int, do: Callable, schema: str) -> DataFrame:
    """What do(group, pairs) yields, record batches of schema, for each of groups; pairs gives arrays (i, n, j) of all pairs in
    the order (o, i, j), piece by piece, n telling how many of j each of i is with. Each group makes all pairs, so its work on those that it drops should be small."""
    spark, dirty = offered.blocks.sparkSession, offered.mode == "dirty"
    rows = written(lists(offered), "lists").crossJoin(F.broadcast(spark.range(groups).select(F.col("id").cast("int").alias("g"))))
    rows = rows.select("g", "o", "a", *([] if dirty else ["b"])).repartitionById(groups, "g").sortWithinPartitions("g", "o")

    def pairs(batches):
        for batch in batches:
            table = pa.Table.from_batches([batch])
            a, cut_a = _flat(table["a"])
            b, cut_b = (a, cut_a) if dirty else _flat(table["b"])
            row = np.repeat(np.arange(batch.num_rows), np.diff(cut_a))
            begin = np.arange(1, len(a) + 1) if dirty else cut_b[row]
            count = cut_b[row + 1] - begin
            upto, x = np.cumsum(count), 0
            while x < len(a):
                y = max(x + 1, int(np.searchsorted(upto, (upto[x - 1] if x else 0) + STEP, "right")))
                n = count[x:y]
                at = np.arange(n.sum()) + np.repeat(begin[x:y] - np.cumsum(n) + n, n)
                if len(at):
                    yield a[x:y], n, b[at]
                x = y

    def run(batches):
        # groups are few and a partition has the whole of each of its own
        now, held = None, []
        for batch in batches:
            g = batch.column(0).to_numpy()
            cuts = np.concatenate([[0], np.nonzero(np.diff(g))[0] + 1, [len(g)]]).tolist() if len(g) else [0]
            for x, y in zip(cuts[:-1], cuts[1:], strict=True):
                if held and g[x] != now:
                    yield from do(now, pairs(held))
                    held = []
                now = int(g[x])
                held.append(batch.slice(x, y - x))
        if held:
            yield from do(now, pairs(held))

    return rows.mapInArrow(run, schema)


def counts(offered: Offered, wanted: DataFrame | None = None, tiles: int | None = None) -> DataFrame:
    """(o, i, n): how many first occurrences a block has with each i. wanted(i, j, score): with found as well, a list of
    (j, score, rank) of those among them, rank from 0 by j."""
    more, plain = None, wanted is None
    if not plain:
        more = wanted.groupBy("i").agg(F.sort_array(F.collect_list(F.struct("j", "score"))).alias("w")).select("i", "w.j", "w.score")
    item = pa.struct([("j", pa.int64()), ("score", pa.float64()), ("rank", pa.int64())])

    def do(ids, runs, rows):
        want = {}
        if rows is not None:
            js, cut = _flat(rows["j"])
            scores, _ = _flat(rows["score"])
            for r, i in enumerate(rows["i"].to_pylist()):
                want[i] = js[cut[r] : cut[r + 1]], scores[cut[r] : cut[r + 1]]
        for o, i, n, j in runs:
            cols = [pa.array(o), pa.array(ids[i]), pa.array(n)]
            if plain:
                yield pa.RecordBatch.from_arrays(cols, ["o", "i", "n"])
                continue
            ends, sizes, parts = np.cumsum(n).tolist(), np.zeros(len(n), np.int64), ([], [], [])
            for r, one in enumerate(ids[i].tolist()):
                if one not in want:
                    continue
                has, (y, score) = ids[j[ends[r] - n[r] : ends[r]]], want[one]
                rank = np.searchsorted(has, y)
                hit = np.nonzero(has[np.minimum(rank, len(has) - 1)] == y)[0]
                sizes[r] = len(hit)
                for c, x in zip(parts, (y, score, rank), strict=True):
                    c.append(x[hit])
            flat = [np.concatenate([np.zeros(0, t), *c]) for c, t in zip(parts, (np.int64, np.float64, np.int64), strict=True)]
            found = pa.StructArray.from_arrays([pa.array(c) for c in flat], fields=list(item))
            found = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), found)
            yield pa.RecordBatch.from_arrays([*cols, found], ["o", "i", "n", "found"])

    schema = "o long, i long, n long" + ("" if plain else ", found array<struct<j: long, score: double, rank: long>>")
    return by_entity(offered, do, schema, tiles, more)


def by_shard(offered: Offered, shards: int, tiles: int | None = None) -> DataFrame:
    """(shard, n): distinct pairs of each shard that has any, for shards by keys.shard() of the family xxhash."""

    def do(ids, runs, _):
        count = np.zeros(shards, np.int64)
        for _, i, n, j in runs:
            count += np.bincount(hashing.shard(ids[i], ids[j], shards, n), minlength=shards)
        some = np.nonzero(count)[0]
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(count[some])], ["shard", "n"])

    return by_entity(offered, do, "shard int, n long", tiles).groupBy("shard").agg(F.sum("n").alias("n"))


#: Positions of a filter that a task marks at once, at most, and pairs that are sorted before their positions leave a task.
PART, SORTED = 1 << 25, 1 << 23


def _packed(x: np.ndarray) -> bytes:
    """Ascending numbers under 2 ** 32: their differences, the lowest bytes of all first, compressed."""
    d = np.diff(x, prepend=0).astype("<u4")
    return pa.compress(np.ascontiguousarray(d.view(np.uint8).reshape(-1, 4).T).tobytes(), "zstd", asbytes=True)


def _unpacked(data: bytes, n: int) -> np.ndarray:
    raw = pa.decompress(data, 4 * n, "zstd", asbytes=True)
    return np.cumsum(np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(4, n).T).view("<u4")[:, 0].astype(np.int64))


def first_marks(offered: Offered, m: int, starts: list[tuple[int, int, int]], tiles: int | None = None) -> DataFrame:
    """(bucket, n): how many pairs a filter of m positions with one md5 hash accepts of all offered pairs, by buckets of the
    order (o, i, j): starts has the first pairs of all but bucket 0. A position's accepted pair is its first, so its bucket
    is the least of its pairs' buckets; a task sends the positions of each bucket as packed differences, about a byte and a half each."""
    parts = max(1, -(-m // PART))
    levels = len(starts) + 1

    def level(ids, o, i, n, j):
        """Buckets of all pairs of runs."""
        one, open_ = np.zeros(len(o), np.int64), []
        for bo, bi, bj in starts:
            same = (o == bo) & (ids[i] == bi)
            one += (o > bo) | ((o == bo) & (ids[i] > bi))
            open_.extend((r, bj) for r in np.nonzero(same)[0].tolist())
        out = np.repeat(one, n)
        ends = np.cumsum(n)
        for r, bj in open_:
            run = slice(int(ends[r] - n[r]), int(ends[r]))
            out[run] += ids[j[run]] >= bj
        return out

    def sent(keys):
        keys = np.sort(np.concatenate(keys))
        keys = keys[np.diff(keys // levels, prepend=-1) > 0]  # the least bucket of each position
        pos, bucket = keys // levels, keys % levels
        cuts = np.searchsorted(pos, np.arange(parts + 1) * PART)
        for p in range(parts):
            x, b = pos[cuts[p] : cuts[p + 1]] - p * PART, bucket[cuts[p] : cuts[p + 1]]
            for k in range(levels):
                some = x[b == k]
                if len(some):
                    yield pa.RecordBatch.from_pydict({"p": pa.array([p], pa.int32()), "bucket": pa.array([k], pa.int32()), "n": pa.array([len(some)]), "data": pa.array([_packed(some)], pa.binary())})

    def do(ids, runs, _):
        digests, keys, held = hashing.PairDigests(ids), [], 0
        for o, i, n, j in runs:
            keys.append(hashing.rest(digests.halves(np.repeat(i, n), j), m) * levels + level(ids, o, i, n, j))
            held += len(j)
            if held >= SORTED:
                yield from sent(keys)
                keys, held = [], 0
        if held:
            yield from sent(keys)

    def marked(batches):
        bits, now, got = None, None, np.zeros(levels, np.int64)
        for batch in batches:
            for p, k, n, data in zip(*batch.columns, strict=True):
                if p.as_py() != now:
                    bits, now = np.zeros(min(m, PART), bool), p.as_py()
                x = _unpacked(data.as_buffer(), n.as_py())
                got[k.as_py()] += len(x) - int(bits[x].sum())
                bits[x] = True
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(levels, dtype=np.int32)), pa.array(got)], ["bucket", "n"])

    rows = by_entity(offered, do, "p int, bucket int, n long, data binary", tiles)
    rows = rows.repartitionById(parts, "p").sortWithinPartitions("p", "bucket")
    return rows.mapInArrow(marked, "bucket int, n long").groupBy("bucket").agg(F.sum("n").cast("long").alias("n"))


def placed(pairs: DataFrame, m: int, family: str = "md5") -> DataFrame:
    """pairs(i, j, ...) with pos, the position of each in a filter of m positions with one hash."""

    def run(batches):
        for b in batches:
            i, j = (b.column(c).to_numpy() for c in ("i", "j"))
            if family == "md5":
                ids, at = np.unique(np.concatenate([i, j]), return_inverse=True)
                one = hashing.PairDigests(ids).halves(at[: len(i)], at[len(i) :])
            else:
                one = hashing.halves(i, j)[0]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(hashing.rest(one, m))], [*b.schema.names, "pos"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pairs.schema.fields)
    return pairs.mapInArrow(run, f"{fields}, pos long")


def _column(uri: str, name: str, kind) -> np.ndarray:
    """A column of a table of longs, read file by file, as kind."""
    import urllib.parse

    import pyarrow.parquet as pq
    from pyarrow import fs

    parts = urllib.parse.urlparse(uri)
    store, path = (fs.LocalFileSystem(), urllib.parse.unquote(parts.path)) if parts.scheme in ("", "file") else fs.FileSystem.from_uri(uri)
    out = [np.zeros(0, kind)]
    for f in store.get_file_info(fs.FileSelector(path, allow_not_found=True)):
        if f.path.endswith(".parquet"):
            with store.open_input_file(f.path) as file:
                out += [b.column(0).to_numpy().astype(kind) for b in pq.ParquetFile(file).iter_batches(columns=[name])]
    return np.concatenate(out)


class _Wanted:
    """A set of positions of a filter of m: sorted, and as bits of their lowest digits, which most others are not among."""

    #: Digits of positions whose bits are held at most.
    DIGITS = 29

    def __init__(self, uri: str, m: int):
        self.at = _column(uri, "pos", np.uint32 if m <= 1 << 32 else np.int64)
        self.at.sort()
        self.mask = (1 << max(3, min(self.DIGITS, (m - 1).bit_length()))) - 1
        self.bits = np.zeros((self.mask + 1) // 8, np.uint8)
        for x in range(0, len(self.at), 1 << 20):
            low = self.at[x : x + (1 << 20)].astype(np.int64) & self.mask
            np.bitwise_or.at(self.bits, low >> 3, np.uint8(1) << (low & 7).astype(np.uint8))

    def among(self, pos: np.ndarray) -> np.ndarray:
        """Which entries of pos are in the set, by their places."""
        low = pos & self.mask
        some = np.nonzero((self.bits[low >> 3] >> (low & 7).astype(np.uint8)) & 1)[0]
        if not len(self.at) or not len(some):
            return some[:0]
        has = pos[some].astype(self.at.dtype)
        return some[self.at[np.minimum(np.searchsorted(self.at, has), len(self.at) - 1)] == has]


def _first_at(pos, o, i, j) -> np.ndarray:
    """Places of the first of the rows at each position."""
    order = np.lexsort((j, i, o, pos))
    return order[np.diff(pos[order], prepend=-1) != 0]


def at_positions(offered: Offered, uri: str, m: int, family: str = "md5", tiles: int | None = None) -> DataFrame:
    """(pos, o, i, j): of all first occurrences those at positions of the table at uri, in a filter of m positions with one
    hash. Of several that a task has at once at a position, the first."""

    def do(ids, runs, _):
        wanted, digests = _Wanted(uri, m), hashing.PairDigests(ids) if family == "md5" else None
        held, kept = [], 0

        def batch():
            cols = [np.concatenate(c) for c in zip(*held, strict=True)]
            some = _first_at(*cols)
            return pa.RecordBatch.from_arrays([pa.array(c[some]) for c in cols], ["pos", "o", "i", "j"])

        for o, i, n, j in runs:
            row = np.repeat(np.arange(len(n)), n)
            pos = hashing.rest(digests.halves(i[row], j) if digests else hashing.halves(ids[i[row]], ids[j])[0], m)
            at = wanted.among(pos)
            held.append((pos[at], o[row[at]], ids[i[row[at]]], ids[j[at]]))
            kept += len(at)
            if kept >= HELD // 4:
                yield batch()
                held, kept = [], 0
        if kept:
            yield batch()

    return by_entity(offered, do, "pos long, o long, i long, j long", tiles)


def first_ones(some: DataFrame, others: DataFrame, parts: int) -> DataFrame:
    """Those of some(o, i, j, pos, ...) that no row of others(pos, o, i, j) precedes at their position."""
    columns, types = some.columns, dict(some.dtypes)
    rows = some.withColumn("__own", F.lit(True)).unionByName(others.withColumn("__own", F.lit(False)), allowMissingColumns=True)

    def run(batches):
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        pos, o, i, j, own = (table[c].to_numpy() for c in ("pos", "o", "i", "j", "__own"))
        order = np.lexsort((j, i, o, pos))
        pos, o, i, j = (c[order] for c in (pos, o, i, j))
        new = np.diff(pos, prepend=-1) != 0
        lead = np.nonzero(new)[0][np.cumsum(new) - 1]  # the first row of each row's position
        first = (o == o[lead]) & (i == i[lead]) & (j == j[lead])
        keep = np.zeros(len(pos), bool)
        keep[order[first]] = True
        yield from table.filter(pa.array(keep & own)).select(columns).to_batches(max_chunksize=1 << 16)

    return rows.repartition(parts, "pos").mapInArrow(run, ", ".join(f"`{c}` {types[c]}" for c in columns))


def pages(offered: Offered, m: int, family: str = "md5", tiles: int | None = None) -> DataFrame:
    """(page, bits): sieves.build_filter() of all offered pairs with one hash. Tasks send sorted positions as packed
    differences, about a byte each, and a part of the filter is put together by one task."""
    parts, kind = max(1, -(-m // PART)), np.uint32 if m <= 1 << 32 else np.int64

    def sent(keys, n):
        keys = keys[:n]
        keys.sort()
        cuts = np.searchsorted(keys, (np.arange(parts + 1) * PART).clip(max=m - 1).astype(kind))
        cuts[-1] = n
        for p in range(parts):
            x = keys[cuts[p] : cuts[p + 1]]
            if len(x):
                x = x[np.concatenate([[True], x[1:] != x[:-1]])].astype(np.int64) - p * PART
                yield pa.RecordBatch.from_pydict({"p": pa.array([p], pa.int32()), "n": pa.array([len(x)]), "data": pa.array([_packed(x)], pa.binary())})

    def do(ids, runs, _):
        digests = hashing.PairDigests(ids) if family == "md5" else None
        keys, held = np.empty(0, kind), 0
        for _, i, n, j in runs:
            if held + len(j) > len(keys):
                if held >= SENT:
                    yield from sent(keys, held)
                    held = 0
                if held + len(j) > len(keys):  # as large as it has to be, or as it may
                    keys = np.concatenate([keys[:held], np.empty(max(len(j), min(held, SENT) + len(j)), kind)])
            x = np.repeat(i, n)
            keys[held : held + len(j)] = hashing.rest(digests.halves(x, j) if digests else hashing.halves(ids[x], ids[j])[0], m)
            held += len(j)
        if held:
            yield from sent(keys, held)

    def marked(batches):
        bits, now = None, None

        def packed():
            whole = np.packbits(bits.reshape(-1, PAGE), axis=1, bitorder="little")
            some = np.nonzero(whole.any(1))[0]
            for x in range(0, len(some), 256):
                at = some[x : x + 256]
                yield pa.RecordBatch.from_arrays([pa.array(at + (now * (PART // PAGE) + 1)), pa.array([whole[k].tobytes() for k in at], pa.binary())], ["page", "bits"])

        for batch in batches:
            for p, n, data in zip(*batch.columns, strict=True):
                if p.as_py() != now:
                    if bits is not None:
                        yield from packed()
                    bits, now = np.zeros(-(-min(m, PART) // PAGE) * PAGE, bool), p.as_py()
                bits[_unpacked(data.as_buffer(), n.as_py())] = True
        if bits is not None:
            yield from packed()

    rows = by_entity(offered, do, "p int, n long, data binary", tiles)
    return rows.repartitionById(parts, "p").sortWithinPartitions("p").mapInArrow(marked, "page long, bits binary")


#: Positions that a task of pages() sorts at once, and bits of a page.
SENT, PAGE = 1 << 24, 1 << 15
#: Pairs that a task of reports() holds before it feeds them.
HELD = 1 << 20


def reports(offered: Offered, new: Callable[[], object], shards: int, groups: int) -> DataFrame:
    """(shard, stages, bits, bytes, set_bits) of dictionaries fed with all pairs in order, one from new() a shard that has any, by keys.shard()
    and keys.halves() of the family xxhash."""

    def do(group, pairs):
        state, held, kept, own = {}, [], 0, np.arange(shards) % groups == group

        def feed():
            of, i, j = (np.concatenate(c) for c in zip(*held, strict=True))
            order = np.argsort(of, kind="stable")
            of, (a, b) = of[order], hashing.halves(i[order], j[order])
            cuts = np.concatenate([[0], np.nonzero(np.diff(of))[0] + 1, [len(of)]]).tolist()
            for x, y in zip(cuts[:-1], cuts[1:], strict=True):
                s = int(of[x])
                if s not in state:
                    state[s] = new()
                state[s].feed(a[x:y], b[x:y])

        for i, n, j in pairs:
            of = hashing.shard(i, j, shards, n)
            mine = np.nonzero(own[of])[0]
            held.append((of[mine], np.repeat(i, n)[mine], j[mine]))
            kept += len(mine)
            if kept >= HELD:
                feed()
                held, kept = [], 0
        if kept:
            feed()
        rows = [(s, *d.report()) for s, d in sorted(state.items())]
        cols = zip(*rows, strict=True) if rows else [[]] * 5
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), *[pa.int64()] * 4), strict=True)], ["shard", "stages", "bits", "bytes", "set_bits"])

    return in_order(offered, groups, do, "shard int, stages long, bits long, bytes long, set_bits long")
