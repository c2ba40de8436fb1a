"""Exact substring deduplication with a logarithmic family of sparse suffix arrays.

A byte goes if a 100-byte string over it also starts earlier. Every 100-byte window chooses an anchor, the leftmost of
its 48-byte strings with the smallest hash; equal windows choose alike, so only suffixes that start at anchors are
indexed, about one in 27. A suffix array is sorted by the first eight bytes of its suffixes, then by a hash of the
anchor string and a hash of all bytes that its windows reach, and cut into buckets at fixed points of that order.

An index lives in a shared folder: the texts that it has seen, levels of suffix arrays in one file a bucket, and a
manifest. add_batch() sorts the suffixes of a batch, merge-scans them along every stored level for long matches, writes
them as a new level, and merges levels of like size, so n batches leave about log n levels. Whichever of two equal
entries is later is a duplicate through and through. What is left are anchors whose string recurs with other bytes
around it: their windows are opened, hashed one by one, and settled in a second array of every level the same way.

Texts stay in place: a batch's bytes are written once to the shared folder, and only hashes and positions are moved.
"""

from __future__ import annotations

import hashlib
import json
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .store import buckets, delete, forget, get_bytes, new_path, pack, put, remove, sampled, text_batches, unpack, written

WINDOW, ANCHOR = 100, 48
REACH = WINDOW - ANCHOR
#: Bytes of text in a batch file, entries that a task gathers before it passes them on, input bytes a bucket.
BATCH_BYTES, GATHER, INPUT_BYTES = 1 << 20, 250_000, 4 << 20
#: Documents, and anchors of each, that the points between buckets come from; partitions that buckets are dealt to at most.
SAMPLE_DOCS, SAMPLE_ANCHORS, MOST_TASKS = 4096, 64, 1 << 14
#: Shares of the rows that a whole table is added in.
SHARES = (0.25, 0.25, 0.5)
NO_ID = np.int64(2**63 - 1)

#: Base of the rolling hash (odd, so that it has an inverse) and multiplier of the mixer.
BASE, MULT = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
_TABLE = np.random.default_rng(7).integers(0, 2**64, 256, np.uint64)
_POWERS: list[np.ndarray] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        size = max(n, BATCH_BYTES + (1 << 18))
        out = []
        for b in (BASE, pow(BASE, -1, 2**64)):
            x = np.full(size, b, np.uint64)
            x[0] = 1
            out.append(np.cumprod(x))
        _POWERS[:] = out
    return _POWERS[0], _POWERS[1]


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads every bit over all; one-to-one."""
    x = x.copy()
    for _ in range(2):
        x ^= x >> np.uint64(32)
        x *= np.uint64(MULT)
    x ^= x >> np.uint64(32)
    return x


class Text:
    """The bytes of a batch with prefix sums that give the hash of any range."""

    def __init__(self, raw: bytes):
        b = np.frombuffer(raw, np.uint8)
        self.bytes, self.n, (self.up, down) = b, len(b), _powers(len(b) + 1)
        self.sums = np.zeros(self.n + 1, np.uint64)
        np.take(_TABLE, b, out=self.sums[1:])
        self.sums[1:] *= down[: self.n]
        np.cumsum(self.sums[1:], out=self.sums[1:])

    def ranges(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return mix((self.sums[stop] - self.sums[start]) * self.up[start] + (stop - start).astype(np.uint64) * np.uint64(BASE))

    def words(self, start: np.ndarray) -> np.ndarray:
        """The eight bytes from each start as one number, which compares as the bytes do."""
        b, out = self.bytes, np.zeros(len(start), np.uint64)
        for i in range(8):
            out = out << np.uint64(8) | b[start + i]
        return out

    def every(self, length: int) -> np.ndarray:
        return mix((self.sums[length:] - self.sums[:-length]) * self.up[: self.n - length + 1] + np.uint64(length * BASE % 2**64))


def anchors(text: Text, starts: np.ndarray):
    """(first bytes, hash, context hash, document, anchor, first window, last window) of a batch; starts has each document's first byte and the end."""
    none = np.zeros(0, np.int64)
    if text.n < WINDOW:
        return none.astype(np.uint64), none.astype(np.uint32), none.astype(np.uint64), none, none, none, none
    hashes = text.every(ANCHOR)
    low = np.arange(len(hashes), dtype=np.uint64)
    low |= hashes & np.uint64(0xFFFFFFFF00000000)
    width, size = REACH + 1, 1
    while 2 * size <= width:
        low = np.minimum(low[:-size], low[size:])
        size *= 2
    if width > size:
        low = np.minimum(low[: len(low) - (width - size)], low[width - size :])
    room = np.repeat(starts[1:], np.diff(starts))[: len(low)]  # where the document of a window's first byte ends
    windows = np.nonzero(np.arange(len(low)) + WINDOW <= room)[0]
    chosen = (low[windows] & np.uint64(0xFFFFFFFF)).astype(np.int64)
    new = np.ones(len(chosen), bool)
    new[1:] = chosen[1:] != chosen[:-1]
    first = np.nonzero(new)[0]
    last = np.append(first[1:], len(chosen)) - 1 if len(first) else first
    at = chosen[first]
    doc = np.searchsorted(starts, at, "right") - 1
    around = text.ranges(np.maximum(at - REACH, starts[doc]), np.minimum(at + WINDOW, starts[doc + 1]))
    # chosen hashes are small ones; mixed once more their bits are even
    return text.words(at), (mix(hashes[at]) >> np.uint64(32)).astype(np.uint32), around, doc, at, windows[first], windows[last]


# -- suffix arrays ---------------------------------------------------------------------------------------------------
#
# An array is a list of columns: k key columns, then p columns of the place, in order of precedence, then others. It is
# sorted by keys and place, and has each key once, at its first place.


def order(cols: list[np.ndarray], k: int, p: int, runs: bool = False) -> np.ndarray:
    """The permutation that sorts by keys and place; sorted runs one after the other are merged where runs is true."""
    out = np.argsort(cols[0], kind="stable" if runs else None)
    first = cols[0][out]
    tie = np.zeros(len(out) + 1, bool)
    tie[1:-1] = first[1:] == first[:-1]
    rows = np.nonzero(tie[1:] | tie[:-1])[0]
    if len(rows):
        some = out[rows]
        out[rows] = some[np.lexsort([cols[c][some] for c in range(k + p - 1, -1, -1)])]
    return out


def _alike(cols: list[np.ndarray], start: int, stop: int) -> np.ndarray:
    """For every row whether these columns are those of the row before."""
    out = np.zeros(len(cols[0]), bool)
    if len(out):
        out[1:] = np.logical_and.reduce([c[1:] == c[:-1] for c in cols[start:stop]])
    return out


def firsts(cols: list[np.ndarray], k: int, p: int, runs: bool = False) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """(array, what is left over: later places of its keys); one place that comes twice is one entry."""
    cut = order(cols, k, p, runs)
    cols = [c[cut] for c in cols]
    again = _alike(cols, 0, k)
    later = again & ~_alike(cols, 0, k + p)
    return [c[~again] for c in cols], [c[later] for c in cols]


def joined(parts: list[list[np.ndarray]]) -> list[np.ndarray]:
    return [np.concatenate(x) for x in zip(*parts, strict=True)]


def scan(new: list[np.ndarray], old: list[np.ndarray], k: int, p: int, string: int = 0):
    """Walks an array along another: (rows of new, rows of old that are the later of two equal ones, and rows of each
    whose string, the first ``string`` columns, is there in new and with several keys in both together)."""
    n, cols = len(new[0]), joined([new, old])
    at = order(cols, k, p, True)
    cols = [c[at] for c in cols[: k + p]]
    equal = _alike(cols, 0, k)
    later, twin = equal & ~_alike(cols, 0, k + p), equal & _alike(cols, 0, k + p)
    hit = np.zeros(len(at), bool)
    hit[at[later]] = True
    for x in np.nonzero(twin)[0]:  # the same place, added before
        hit[[y for y in at[x - 1 : x + 1] if y < n]] = True
    if not string:
        return hit[:n], hit[n:], None, None
    run = np.cumsum(~_alike(cols, 0, string)) - 1
    several = (np.bincount(run, ~equal) > 1) & (np.bincount(run, at < n) > 0) if len(run) else np.zeros(0, bool)
    mixed = np.zeros(len(at), bool)
    mixed[at] = several[run]
    return hit[:n], hit[n:], mixed[:n], mixed[n:]


class Family:
    """Arrays of geometrically growing size in memory; of entries with equal keys the first stays, the others are gathered."""

    def __init__(self, n_key: int, n_place: int):
        self.k, self.p = n_key, n_place
        self.levels: list[list[np.ndarray]] = []
        self.later: list[list[np.ndarray]] = []

    def __len__(self):
        return sum(len(x[0]) for x in self.levels)

    def _put(self, cols: list[np.ndarray], runs: bool = False) -> None:
        array, later = firsts(cols, self.k, self.p, runs)
        self.levels.append(array)
        if len(later[0]):
            self.later.append(later)

    def add(self, cols: list[np.ndarray]) -> None:
        self._put(cols)
        while len(self.levels) > 1 and 2 * len(self.levels[-1][0]) > len(self.levels[-2][0]):
            b, a = self.levels.pop(), self.levels.pop()
            self._put(joined([a, b]), True)

    def all(self) -> list[np.ndarray]:
        """Everything as one array."""
        while len(self.levels) > 1:
            b, a = self.levels.pop(), self.levels.pop()
            self._put(joined([a, b]), True)
        return self.levels[0] if self.levels else []

    def repeats(self) -> list[np.ndarray]:
        out, self.later = joined(self.later), []
        return out


def cuts(cols: list[np.ndarray], splitters: list[np.ndarray]) -> np.ndarray:
    """Where each bucket of a sorted array starts, and its end."""
    out = [0]
    for point in zip(*splitters, strict=True):
        low, high = 0, len(cols[0])
        for c, x in zip(cols, point, strict=False):
            low, high = low + np.searchsorted(c[low:high], x), low + np.searchsorted(c[low:high], x, "right")
        out.append(int(low))
    return np.array([*out, len(cols[0])])


# -- batches in the shared folder ------------------------------------------------------------------------------------


def _batch_file(folder: str, batch: int) -> str:
    return f"{folder}/batch-{batch:016x}"


def save_batch(folder: str, batch: int, ids: list, texts: list[bytes]) -> np.ndarray:
    starts = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
    doc = np.array([NO_ID if i is None else i for i in ids], np.int64)
    head = pack(doc, np.diff(starts), np.array([i is None for i in ids]))
    put(_batch_file(folder, batch), [len(head).to_bytes(8, "little"), head, zstandard.ZstdCompressor(level=1).compress(b"".join(texts))])
    return starts


def load_batch(folder: str, batch: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, bytes]:
    """(ids, whether they were null, starts, text)."""
    raw = get_bytes(_batch_file(folder, batch))
    n = int.from_bytes(raw[:8], "little")
    doc, size, null = unpack(raw[8 : 8 + n], np.int64, np.int64, np.bool_)
    return doc, null, np.concatenate([[0], np.cumsum(size)]).astype(np.int64), zstandard.ZstdDecompressor().decompress(raw[8 + n :])


ROW = "bucket int, kind byte, batch long, payload binary"
#: Kinds of rows: entries of a family by bucket; covered ranges, anchors to open, and the mere presence of a batch.
ENTRIES, COVERED, OPEN, BATCH, SIZE = 0, 1, 2, 3, 4


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    cols = zip(*rows, strict=True) if rows else ([], [], [], [])
    types = [pa.int32(), pa.int8(), pa.int64(), pa.binary()]
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, types, strict=True)], ["bucket", "kind", "batch", "payload"])


#: Payloads of rows by batch: ranges of bytes, and anchors with the distances to their first and last window.
RANGE, OPENED = np.dtype([("low", "<u4"), ("high", "<u4")]), np.dtype([("at", "<u4"), ("first", "u1"), ("last", "u1")])


def _by_batch(kind: int, batch: np.ndarray, cols: list[np.ndarray], dtype: np.dtype) -> list[pa.RecordBatch]:
    """One row a batch with that batch's entries."""
    if not len(batch):
        return []
    order = np.argsort(batch, kind="stable")
    batch, rows = batch[order], np.empty(len(batch), dtype)
    for name, c in zip(dtype.names, cols, strict=True):
        rows[name] = c[order]
    cut = np.nonzero(np.diff(batch, prepend=batch[0] - 1))[0]
    ends = np.append(cut, len(batch)).astype(np.int32) * np.int32(dtype.itemsize)
    payload = pa.Array.from_buffers(pa.binary(), len(cut), [None, pa.py_buffer(ends.astype(np.int32).tobytes()), pa.py_buffer(rows.tobytes())])
    return [pa.RecordBatch.from_arrays([pa.array(np.zeros(len(cut), np.int32)), pa.array(np.full(len(cut), kind, np.int8)), pa.array(batch[cut]), payload], ["bucket", "kind", "batch", "payload"])]


@dataclass(frozen=True)
class Kind:
    """One of the two arrays of a level: column types, key columns (the first ``string`` of which name an anchor string)."""

    name: str
    types: tuple
    k: int
    string: int

    def covered(self, cols: list[np.ndarray]) -> list[pa.RecordBatch]:
        """Rows on the byte ranges that entries' windows cover."""
        at = cols[self.k + 2].astype(np.int64)
        if self.name == "windows":
            low, high = at, at + WINDOW
        else:
            low, high = at - cols[self.k + 3], at - cols[self.k + 4] + WINDOW
        return _by_batch(COVERED, cols[self.k + 1], [low, high], RANGE)


# first eight bytes, hash of the anchor string, hash of all bytes reached; document, batch, anchor; anchor - first and - last window
ANCHORS = Kind("anchors", (np.uint64, np.uint32, np.uint64, np.int64, np.int64, np.uint32, np.uint8, np.uint8), 3, 2)
# first eight bytes, hash of the window; document, batch, window
WINDOWS = Kind("windows", (np.uint64, np.uint64, np.int64, np.int64, np.uint32), 2, 0)


class Outbox:
    """Entries gathered in a task: its own repeats are settled at once, the rest goes out by bucket."""

    def __init__(self, kind: Kind, splitters: list[np.ndarray]):
        self.kind, self.splitters, self.rows, self.family = kind, splitters, [], Family(kind.k, 3)
        self.most = max(GATHER, 8 * len(splitters[0]))

    def add(self, cols) -> bool:
        self.family.add(cols)
        return len(self.family) >= self.most

    def flush(self):
        cols, out = self.family.all(), self.rows
        if cols:
            at = cuts(cols, self.splitters)
            out += [(int(b), ENTRIES, 0, pack(*[c[at[b] : at[b + 1]] for c in cols])) for b in np.nonzero(np.diff(at))[0]]
        for i in range(0, len(out), 256):
            yield _rows(out[i : i + 256])
        if self.family.later:
            yield from self.kind.covered(self.family.repeats())
        self.rows, self.family = [], Family(self.kind.k, 3)


def _strings(cols: list[np.ndarray]) -> np.ndarray:
    """One number for each entry's anchor string."""
    return mix(cols[0] ^ mix(cols[1].astype(np.uint64)))


def _level_file(folder: str, kind: Kind, level: int, bucket: int) -> str:
    return f"{folder}/{kind.name}-{level:08d}-{bucket:06d}"


def _save_level(folder: str, kind: Kind, level: int, bucket: int, cols: list[np.ndarray], opened: np.ndarray) -> None:
    main = pack(*cols)
    put(_level_file(folder, kind, level, bucket), [len(main).to_bytes(8, "little"), main, pack(opened)])


def _load_level(folder: str, kind: Kind, level: int, bucket: int) -> tuple[list[np.ndarray], np.ndarray]:
    """(array, strings opened with it) of one bucket of a level; a bucket that no entry fell in is empty."""
    raw = get_bytes(_level_file(folder, kind, level, bucket))
    if raw is None:
        return [np.zeros(0, t) for t in kind.types], np.zeros(0, np.uint64)
    n = int.from_bytes(raw[:8], "little")
    return unpack(raw[8 : 8 + n], *kind.types), unpack(raw[8 + n :], np.uint64)[0]


def _splitters(folder: str) -> list[np.ndarray]:
    """The points between buckets, read once in a worker."""
    if folder not in _POINTS:
        _POINTS.clear()
        _POINTS[folder] = unpack(get_bytes(f"{folder}/splitters"), *ANCHORS.types[:3])
    return _POINTS[folder]


_POINTS: dict[str, list[np.ndarray]] = {}


def _points(kind: Kind, splitters: list[np.ndarray]) -> list[np.ndarray]:
    if kind is ANCHORS:
        return splitters
    return [splitters[0], splitters[1].astype(np.uint64) << np.uint64(32) | splitters[2] >> np.uint64(32)]


def _settler(folder: str, kind: Kind, levels: list[int], level: int, keep: bool):
    """Gathers a bucket's arrays from all tasks, scans them along the stored levels and stores them as a level.

    Only files of earlier levels are read and only those of the new one written, so a task may run again.
    """

    def settle(bucket, family):
        out, k = [], kind.k
        new = family.all()
        if family.later:
            out += kind.covered(family.repeats())
        gone, opened = np.zeros(len(new[0]), bool), np.zeros(0, np.uint64)
        stored = [_load_level(folder, kind, x, bucket) for x in levels]
        if kind.string:
            again = _alike(new, 0, kind.string)
            open_ = again | np.append(again[1:], False)
            points = _splitters(folder)
            known = np.unique(np.concatenate([_strings(points[:2]), *(o for _, o in stored)]))
            # a string that buckets are cut at may go on in the next one, so it counts as one with several contexts
            open_ |= np.isin(_strings(new), known)
        for old, _ in stored:
            hit, old_hit, mixed, old_mixed = scan(new, old, k, 3, kind.string)
            gone |= hit
            if old_hit.any():
                out += kind.covered([c[old_hit] for c in old])
            if kind.string:
                open_ |= mixed
                fresh = old_mixed.copy()
                fresh[old_mixed] = ~np.isin(_strings([c[old_mixed] for c in old[:2]]), known)
                out += _by_batch(OPEN, old[k + 1][fresh], [c[fresh] for c in old[k + 2 :]], OPENED)
        if gone.any():
            out += kind.covered([c[gone] for c in new])
        if kind.string:
            pick = open_ & ~gone
            out += _by_batch(OPEN, new[k + 1][pick], [c[pick] for c in new[k + 2 :]], OPENED)
            opened = np.setdiff1d(_strings([c[open_] for c in new[:2]]), known)
        left = [c[~gone] for c in new]
        if keep:
            _save_level(folder, kind, level, bucket, left, opened)
        yield from out
        yield _rows([(bucket, SIZE, len(left[0]), b"")])

    def run(batches):
        now, family = None, Family(kind.k, 3)
        for b in batches:
            passed = b.filter(pc.not_equal(b.column(1), ENTRIES))
            if passed.num_rows:
                yield passed
            for bucket, what, payload in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(3), strict=True):
                if what != ENTRIES:
                    continue
                if bucket != now:
                    if now is not None:
                        yield from settle(now, family)
                    now, family = bucket, Family(kind.k, 3)
                family.add(unpack(payload.as_py(), *kind.types))
        if now is not None:
            yield from settle(now, family)

    return run


def _dealt(rows: DataFrame, n: int) -> DataFrame:
    tasks = min(n, MOST_TASKS)
    return rows.repartitionById(tasks, F.pmod("bucket", F.lit(tasks))).sortWithinPartitions("bucket")


def _sample(docs: DataFrame) -> list[np.ndarray]:
    """Keys of anchors of some documents, sorted: at most SAMPLE_ANCHORS of each, those with the smallest hashes."""

    def run(batches):
        for b in batches:
            for text in b.column(0):
                raw = (text.as_py() or "").encode("utf-8", "surrogatepass")
                word, h, around, *_ = anchors(Text(raw), np.array([0, len(raw)]))
                some = np.argsort(mix(around), kind="stable")[:SAMPLE_ANCHORS]
                if len(some):
                    yield pa.RecordBatch.from_arrays([pa.array([pack(word[some], h[some], around[some])], pa.binary())], ["payload"])

    rows = sampled(docs.select("doc_id", "text"), "doc_id", SAMPLE_DOCS).select("text").mapInArrow(run, "payload binary").collect()
    cols = joined([unpack(r[0], *ANCHORS.types[:3]) for r in rows]) if rows else [np.zeros(0, t) for t in ANCHORS.types[:3]]
    at = np.lexsort(cols[::-1])
    return [c[at] for c in cols]


@dataclass
class SuffixIndex:
    """A family of levels in a shared folder. levels: (name, entries), oldest and largest first."""

    spark: SparkSession
    folder: str
    n: int
    generation: int = 0
    levels: list[tuple[int, int]] = field(default_factory=list)
    returned: list[DataFrame] = field(default_factory=list)

    @classmethod
    def create(cls, docs: DataFrame, folder: str | None = None, n: int | None = None) -> SuffixIndex:
        """An empty index whose buckets suit texts like docs; n says how many, one for INPUT_BYTES of docs otherwise."""
        spark = docs.sparkSession
        n = n or buckets(docs, INPUT_BYTES)
        index = cls(spark, folder or new_path(spark, "suffixes"), n)
        keys = _sample(text_batches(docs))
        at = np.unique(np.arange(1, n) * len(keys[0]) // n) if len(keys[0]) else np.zeros(0, int)
        points = firsts([c[at] for c in keys], 3, 0)[0]
        index.n = len(points[0]) + 1
        put(f"{index.folder}/splitters", pack(*points))
        index._write_manifest()
        return index

    @classmethod
    def open(cls, spark: SparkSession, folder: str) -> SuffixIndex:
        got = json.loads(get_bytes(f"{folder}/manifest"))
        return cls(spark, folder, got["n"], got["generation"], [tuple(x) for x in got["levels"]])

    def _write_manifest(self) -> None:
        put(f"{self.folder}/manifest", json.dumps({"n": self.n, "generation": self.generation, "levels": self.levels}).encode())

    def add_batch(self, docs: DataFrame, keep: bool = True) -> DataFrame:
        """Ranges (bucket, kind, batch, payload) that go now that docs(doc_id, text, ...) are known: of docs, and of
        earlier documents where docs have smaller ids. Where keep is false the batch is only compared, and no level
        is stored. The manifest is replaced last, so a batch that fails leaves the index as it was."""
        folder, generation, levels = self.folder, self.generation + 1, [x for x, _ in self.levels]
        for kind in (ANCHORS, WINDOWS):  # what an attempt that failed may have left
            remove(self.spark, f"{folder}/{kind.name}-{generation:08d}-*")

        def index(batches):
            out, ids, texts, held, number, part = Outbox(ANCHORS, _splitters(folder)), [], [], 0, 0, 0

            def close():
                nonlocal ids, texts, held, number
                batch = (generation << 44) + (part << 24) + number
                starts = save_batch(folder, batch, ids, texts)
                word, h, around, doc, at, first, last = anchors(Text(b"".join(texts)), starts)
                names = np.array([NO_ID if i is None else i for i in ids], np.int64)[doc]
                out.rows.append((0, BATCH, batch, b""))
                full = out.add([word, h, around, names, np.full(len(h), batch, np.int64), at.astype(np.uint32), (at - first).astype(np.uint8), (at - last).astype(np.uint8)])
                ids, texts, held, number = [], [], 0, number + 1
                return full

            for b in batches:
                if b.num_rows:
                    part = b.column(2)[0].as_py()
                for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                    raw = (text.as_py() or "").encode("utf-8", "surrogatepass")
                    ids.append(doc)
                    texts.append(raw)
                    held += len(raw)
                    if held >= BATCH_BYTES and close():
                        yield from out.flush()
            if ids:
                close()
            yield from out.flush()

        def windows(batches):
            out = Outbox(WINDOWS, _points(WINDOWS, _splitters(folder)))
            for batch, parts in _groups(batches):
                doc, _, starts, raw = load_batch(folder, batch)
                text = Text(raw)
                rows = np.frombuffer(b"".join(p for _, p in parts), OPENED)
                low, count = rows["at"].astype(np.int64) - rows["first"], rows["first"].astype(np.int64) - rows["last"] + 1
                s = np.repeat(low - np.concatenate([[0], np.cumsum(count)[:-1]]), count) + np.arange(count.sum())
                names = doc[np.searchsorted(starts, s, "right") - 1]
                if out.add([text.words(s), text.ranges(s, s + WINDOW), names, np.full(len(s), batch, np.int64), s.astype(np.uint32)]):
                    yield from out.flush()
            yield from out.flush()

        base = text_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.spark_partition_id().cast("long").alias("part"))
        first = written(_dealt(base.mapInArrow(index, ROW), self.n).mapInArrow(_settler(folder, ANCHORS, levels, generation, keep), ROW), "anchors")
        todo = first.where(F.col("kind") == OPEN).repartition(self.n, "batch").sortWithinPartitions("batch")
        second = written(_dealt(todo.mapInArrow(windows, ROW), self.n).mapInArrow(_settler(folder, WINDOWS, levels, generation, keep), ROW), "windows")
        size = first.where(F.col("kind") == SIZE).agg(F.coalesce(F.sum("batch"), F.lit(0))).first()[0]
        self.generation = generation
        self.returned += [first, second]
        if keep:
            self.levels.append((generation, size))
            self._merge()
        self._write_manifest()
        return first.unionByName(second).where(F.col("kind").isin(COVERED, BATCH))

    def _merge(self) -> None:
        """Merges the newest levels while the last is over half as large as the one before it."""
        old = []
        while len(self.levels) > 1 and 2 * self.levels[-1][1] > self.levels[-2][1]:
            (b, _), (a, _) = self.levels.pop(), self.levels.pop()
            self.generation += 1
            self.levels.append((self.generation, self._merged(a, b, self.generation)))
            old += [a, b]
        if old:
            self._write_manifest()
            for x in old:
                for kind in (ANCHORS, WINDOWS):
                    remove(self.spark, f"{self.folder}/{kind.name}-{x:08d}-*")

    def _merged(self, a: int, b: int, name: int) -> int:
        folder = self.folder

        def run(batches):
            for batch in batches:
                for bucket in batch.column(0).to_pylist():
                    size = 0
                    for kind in (ANCHORS, WINDOWS):
                        (x, ox), (y, oy) = (_load_level(folder, kind, level, bucket) for level in (a, b))
                        cols = firsts(joined([x, y]), kind.k, 3, True)[0]
                        if len(cols[0]) or len(ox) or len(oy):
                            _save_level(folder, kind, name, bucket, cols, np.union1d(ox, oy))
                        size += len(cols[0]) if kind is ANCHORS else 0
                    yield pa.RecordBatch.from_arrays([pa.array([size], pa.int64())], ["n"])

        rows = self.spark.range(0, self.n, 1, min(self.n, MOST_TASKS)).mapInArrow(run, "n long")
        return int(rows.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])

    def delete(self) -> None:
        """Removes the index and the ranges that its batches have returned."""
        delete(self.spark, self.folder)
        for table in self.returned:
            forget(table)


def removed(docs: DataFrame, shares: tuple[float, ...] = SHARES):
    """(ranges that go, index with the texts) for docs(doc_id, text, ...), taken in batches by a hash of the row.

    The last batch is compared with the levels of those before and not stored, as no other follows.
    """
    index, out, low = SuffixIndex.create(docs), None, 0.0
    at = F.pmod(F.xxhash64("doc_id", F.lit("batch")), F.lit(1000)) / 1000.0
    for k, share in enumerate(shares):
        last = k + 1 == len(shares)
        ranges = index.add_batch(docs.where(at >= low) if last else docs.where((at >= low) & (at < low + share)), keep=not last)
        out, low = ranges if out is None else out.unionByName(ranges), low + share
    return out, index


def _groups(batches):
    """(batch, [(kind, payload)]) of rows sorted by batch."""
    now, parts = None, []
    for b in batches:
        for kind, batch, payload in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
            if batch != now:
                if parts:
                    yield now, parts
                now, parts = batch, []
            parts.append((kind, payload))
    if parts:
        yield now, parts


def _removal(batches, folder: str):
    """(ids, nulls, starts, text, mask of removed bytes) of every batch."""
    for batch, parts in _groups(batches):
        doc, null, starts, raw = load_batch(folder, batch)
        rows = np.frombuffer(b"".join(p for kind, p in parts if kind == COVERED), RANGE)
        change = np.bincount(rows["low"], minlength=len(raw) + 1) - np.bincount(rows["high"], minlength=len(raw) + 1)
        yield doc, null, starts, raw, np.cumsum(change[:-1]) > 0


def dedup_digest(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) for every row of docs.

    Null texts are empty; texts under 100 bytes lose nothing; of repeated rows the first read stays (rows of one
    doc_id come in the order read, rows without one after all others); an empty table gives an empty one; other
    columns are not read. docs should be a table or another plan that gives the same partitions when run again.
    Documents come in batches by a hash of their id, so all rows of one id are of one batch.
    """
    ranges, index = removed(docs)
    folder = index.folder
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"

    def digest(batches):
        for doc, null, starts, raw, gone in _removal(batches, folder):
            b = np.frombuffer(raw, np.uint8)
            upto = np.concatenate([[0], np.cumsum(gone)])
            opens = gone.copy()
            opens[1:] &= ~gone[:-1]
            inner = starts[:-1][starts[:-1] < len(gone)]
            opens[inner] = gone[inner]
            spans = np.concatenate([[0], np.cumsum(opens)])
            shas = []
            for x, y in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True):
                kept = raw[x:y] if upto[y] == upto[x] else b[x:y][~gone[x:y]].tobytes()
                shas.append(hashlib.sha256(kept).hexdigest())
            cols = [pa.array(doc, mask=null), pa.array(np.diff(starts)), pa.array(np.diff(upto[starts])), pa.array(np.diff(spans[starts])), pa.array(shas, pa.string())]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    out = ranges.repartition(buckets(docs, INPUT_BYTES), "batch").sortWithinPartitions("batch").mapInArrow(digest, schema)
    out = written(out, "kept")
    index.delete()
    return out


def dedup_texts(docs: DataFrame) -> DataFrame:
    """(doc_id, text) with the removed bytes cut out; what a cut leaves of a split character is dropped.

    Nulls, repeats, ties and an empty table are as in dedup_digest().
    """
    ranges, index = removed(docs)
    folder = index.folder

    def cut(batches):
        for doc, null, starts, raw, gone in _removal(batches, folder):
            b = np.frombuffer(raw, np.uint8)
            texts = [b[x:y][~gone[x:y]].tobytes().decode("utf-8", "ignore") for x, y in zip(starts[:-1], starts[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(doc, mask=null), pa.array(texts, pa.string())], ["doc_id", "text"])

    out = ranges.repartition(buckets(docs, INPUT_BYTES), "batch").sortWithinPartitions("batch").mapInArrow(cut, "doc_id long, text string")
    out = written(out, "cut")
    index.delete()
    return out


def op6_suffix(docs: DataFrame) -> DataFrame:
    """dedup_digest at its defaults."""
    return dedup_digest(docs)
