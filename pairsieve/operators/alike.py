"""All pairs of word sets that are alike, without a shuffle of pairs or of words.

Sets are written once, as sorted hashes of their words in tiles, and a task compares two tiles. A signature has the parity
of a set's words at each of its bits, so two sets differ in as many words at least as their signatures in bits: pairs that
differ too much are out, and the words of the others are compared. Exact up to collisions of 64-bit hashes inside a pair
of sets.
"""

from __future__ import annotations

import urllib.parse
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import folder, made

#: Sets of a tile at most, rows and columns compared at once, pairs that are looked into at once, counts held to make signatures.
TILE_SETS, ROWS, COLUMNS, SOME, HELD = 1 << 14, 32, 1 << 10, 1 << 16, 1 << 21
#: Least sizes of the classes of sets; the bits of a signature follow from the class of the smaller set.
CLASSES = sorted({int(2 ** (c / 2)) for c in range(64)})
#: Bits of a signature for each word of the least set of a class.
BITS = 3.75


def _bits(c: int) -> int:
    return 64 * max(2, int(np.ceil(BITS * CLASSES[c] / 64)))


class _Tile:
    """The sets of a tile in the order of their sizes: ids, sides, sizes, sorted words one set after another."""

    def __init__(self, uri: str):
        import pyarrow.dataset as ds
        from pyarrow import fs

        parts = urllib.parse.urlparse(uri)
        store, path = (fs.LocalFileSystem(), urllib.parse.unquote(parts.path)) if parts.scheme in ("", "file") else fs.FileSystem.from_uri(uri)
        found = store.get_file_info(fs.FileSelector(path, allow_not_found=True))
        files = [f.path for f in found if f.path.endswith(".parquet")]
        schema = pa.schema([("entity_id", pa.int64()), ("side", pa.int8()), ("n", pa.int32()), ("h", pa.list_(pa.int64()))])
        t = ds.dataset(files, schema=schema, filesystem=store, format="parquet").to_table() if files else schema.empty_table()
        t = t.sort_by([("n", "ascending"), ("entity_id", "ascending")]).combine_chunks()
        self.ids, self.side, self.n = (t[c].to_numpy() for c in ("entity_id", "side", "n"))
        sets = [c for c in t["h"].chunks if len(c)]
        self.words = np.concatenate([c.flatten().to_numpy() for c in sets]) if sets else np.zeros(0, np.int64)
        self.start = np.concatenate([[0], np.cumsum(self.n, dtype=np.int64)])
        self.held: dict = {}

    def signatures(self, c: int, least: float) -> tuple[int, np.ndarray]:
        """(first set, signatures, a column each) of the sets that class c is compared with."""
        if c not in self.held:
            lo, hi = (int(x) for x in np.searchsorted(self.n, [CLASSES[c], np.floor((CLASSES[c + 1] - 1) / least + 1e-9) + 1]))
            bits = _bits(c)
            out, step = np.empty((bits // 64, hi - lo), np.uint64), max(1, HELD // bits)
            for x in range(lo, hi, step):
                y = min(hi, x + step)
                at = (self.words[self.start[x] : self.start[y]].view(np.uint64) % np.uint64(bits)).astype(np.int64)
                at += np.repeat(np.arange(y - x) * bits, self.n[x:y])
                odd = np.bincount(at, minlength=(y - x) * bits).astype(np.uint8) & 1
                out[:, x - lo : y - lo] = np.packbits(odd.reshape(y - x, bits), axis=1).view(np.uint64).T
            self.held[c] = lo, out
        return self.held[c]


def _near(a: _Tile, b: _Tile, own: bool, least: float):
    """(places in a, places in b) of pairs that may be alike, the set of a being the smaller one, or of the same size, piece
    by piece; own: a is b, and places ascend."""
    share = (1 - least) / (1 + least)  # alike sets differ in at most that share of their sizes' sum
    room_a, room_b = (np.ceil(t.n * share + 1e-9).astype(np.int32) for t in (a, b))
    c = int(np.searchsorted(CLASSES, a.n[np.searchsorted(a.n, 1)], "right")) - 1 if len(a.n) and a.n[-1] else len(CLASSES)
    while c + 1 < len(CLASSES) and CLASSES[c] <= a.n[-1]:
        first, last = (int(x) for x in np.searchsorted(a.n, [CLASSES[c], CLASSES[c + 1]]))
        found = []
        if first < last:
            (from_a, bits_a), (from_b, bits_b) = a.signatures(c, least), b.signatures(c, least)
            kind = np.int16 if _bits(c) + int(room_a[last - 1]) * 8 / least < 1 << 15 else np.int32
            for x in range(first, last, ROWS):
                y = min(last, x + ROWS)
                lo = x + 1 if own else int(np.searchsorted(b.n, a.n[x]))
                hi = int(np.searchsorted(b.n, np.floor(a.n[y - 1] / least + 1e-9), "right"))
                for u in range(lo, hi, COLUMNS):
                    v = min(hi, u + COLUMNS)
                    # bits in which signatures differ, less those in which they may
                    over = -(room_a[x:y, None] + room_b[None, u:v]).astype(kind)
                    both, ones = np.empty(over.shape, np.uint64), np.empty(over.shape, np.uint8)
                    for p, q in zip(bits_a[:, x - from_a : y - from_a], bits_b[:, u - from_b : v - from_b], strict=True):
                        np.bitwise_xor(p[:, None], q[None, :], out=both)
                        np.bitwise_count(both, out=ones)
                        over += ones
                    i, j = np.nonzero(over <= 0)
                    if len(i):
                        found.append((i + x, j + u))
        if found:
            i, j = (np.concatenate(z) for z in zip(*found, strict=True))
            keep = i < j if own else b.n[j] >= a.n[i]
            yield i[keep], j[keep]
        c += 1


def _common(a: _Tile, b: _Tile, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """How many words the sets of each pair have in common; i ascends."""
    out, cuts = np.zeros(len(i), np.int64), np.concatenate([[0], np.nonzero(np.diff(i))[0] + 1, [len(i)]]).tolist()
    for x, y in zip(cuts[:-1], cuts[1:], strict=True):
        words = a.words[a.start[i[x]] : a.start[i[x] + 1]]
        for k in range(x, y, 1 << 12):
            some = j[k : min(y, k + (1 << 12))]
            n = b.n[some].astype(np.int64)
            first = np.cumsum(n) - n
            other = b.words[np.repeat(b.start[some] - first, n) + np.arange(n.sum())]
            at = np.searchsorted(words, other)
            out[k : k + len(some)] = np.add.reduceat(words[np.minimum(at, len(words) - 1)] == other, first, dtype=np.int64)
    return out


def _compare(a: _Tile, b: _Tile, own: bool, least: float):
    """(places in a, places in b, similarity) of the pairs of one cell, piece by piece; own: a is b, and places ascend."""
    for s, t, turned in ((a, b, False),) if own else ((a, b, False), (b, a, True)):
        for i, j in _near(s, t, own, least):
            if turned:  # sets of the same size were compared already
                other = t.n[j] > s.n[i]
                i, j = i[other], j[other]
            order = np.argsort(i, kind="stable")
            for k in range(0, len(i), SOME):
                p, q = i[order[k : k + SOME]], j[order[k : k + SOME]]
                c = _common(s, t, p, q)
                score = c / (s.n[p].astype(np.int64) + t.n[q] - c)
                keep = score >= least
                yield (q[keep], p[keep], score[keep]) if turned else (p[keep], q[keep], score[keep])


def alike(sets: DataFrame, least: float = 0.5, mode: str = "dirty", tiles: int | None = None) -> DataFrame:
    """(i, j, score) of all pairs of sets(entity_id, side, tokens) with Jaccard similarity ``least``, over 0, or more.

    dirty: i < j; clean_clean: i of side 0, j of side 1.
    """
    spark = sets.sparkSession
    cores = spark.sparkContext.defaultParallelism
    tiles = tiles or max(-(-sets.count() // TILE_SETS), int((8 * cores) ** 0.5), 1)
    path = f"{folder(spark)}/sets-{uuid.uuid4().hex}"
    made(path)
    rows = sets.select("entity_id", "side", F.size("tokens").alias("n"), F.sort_array(F.transform("tokens", lambda t: F.xxhash64(t))).alias("h"))
    rows.withColumn("t", F.pmod(F.xxhash64("entity_id"), F.lit(tiles)).cast("int")).write.partitionBy("t").parquet(path)
    def run(batches):
        held: dict[int, _Tile] = {}
        for batch in batches:
            for x, y in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held = {t: held.get(t) or _Tile(f"{path}/t={t}") for t in (x, y)}
                a, b = held[x], held[y]
                for i, j, score in _compare(a, b, x == y, least):
                    i_id, j_id, i_side, j_side = a.ids[i], b.ids[j], a.side[i], b.side[j]
                    if mode == "dirty":
                        keep, turn = i_id != j_id, i_id > j_id
                    else:
                        keep, turn = i_side != j_side, i_side > j_side
                    i_id, j_id = np.where(turn, j_id, i_id)[keep], np.where(turn, i_id, j_id)[keep]
                    yield pa.RecordBatch.from_arrays([pa.array(i_id), pa.array(j_id), pa.array(score[keep])], ["i", "j", "score"])

    grid = spark.range(tiles).select(F.col("id").cast("int").alias("x"))
    grid = grid.crossJoin(grid.toDF("y")).where("x <= y")
    # tasks of some cells each read fewer tiles than as many tasks of one
    return grid.repartitionByRange(min(tiles * (tiles + 1) // 2, 16 * cores), "x", "y").sortWithinPartitions("x", "y").mapInArrow(run, "i long, j long, score double")
