"""Interpolated modified Kneser-Ney n-gram model: counted in Spark, kept as sorted arrays that workers memory-map.

The vocabulary is a sorted array of word hashes; a word's id is its place in it. A level of the model holds all n-grams
of one length as a sorted array of contexts, each with the sorted ids of the words after it and their counts: raw counts
at the highest level, numbers of distinct words to the left below it. Levels are cut into shards at points of their own
order, each written by one task to the shared folder, so neither the driver nor any task ever holds the model, and a
context of any size may be cut. Scoring looks sorted, distinct n-grams of a batch of texts up in the maps.
"""

from __future__ import annotations

import itertools
import string
import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import buckets, delete, forget, mapped, new_path, pack, put, put_arrays, sampled, text_batches, unpack, written
from .suffix_index import cuts, order

#: Words that a probability looks at, the last one included; 2 to 4.
ORDER = 3
#: The end token's text holds a blank, so no word equals it.
END = xxhash.xxh64_intdigest(b" end")
#: Bytes of text that a worker tokenises at once, keys it gathers before passing them on, input bytes and keys a shard.
TEXT_BYTES, GATHER, INPUT_BYTES, SHARD_KEYS = 4 << 20, 2_000_000, 16 << 20, 2_000_000
#: Documents, and n-grams of each, that the points between shards come from.
SAMPLE_DOCS, SAMPLE_GRAMS = 2048, 128
#: Counts from here on are kept apart in full; contexts with more words than this (255 at most) have their sums kept.
LARGE, MANY = 255, 64
#: What a count of 0, 1, 2, 3 or more adds to a tally of ones, twos and larger counts of eight bits each.
TALLY = np.array([0, 1, 1 << 8, 1 << 16], np.uint32)
HELD_OUT = (7, 2)
#: The multipliers of XXH64.
PRIMES = np.array([0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5], np.uint64)
BLANKS = b" \t\n\v\f\r"
LOWER = bytes.maketrans(string.ascii_uppercase.encode(), string.ascii_lowercase.encode())


def held_out(doc_id) -> bool:
    """crc32 of the id as text, modulo 7, is 2; a missing id counts as the empty text."""
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % HELD_OUT[0] == HELD_OUT[1]


def chunks(batch: pa.RecordBatch):
    """Slices of a batch of (doc_id, text) with about TEXT_BYTES of text each."""
    size = pc.fill_null(pc.binary_length(batch.column(1)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    at = np.cumsum(size) // TEXT_BYTES
    for first, last in zip(*(lambda c: (np.append(0, c), np.append(c, len(at))))(np.nonzero(np.diff(at))[0] + 1), strict=True):
        if last > first:
            yield batch.slice(int(first), int(last - first))


def split(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """(lower-cased words of all texts one after another, number of each text's); cut as bytes, none made an object."""
    texts = pc.fill_null(texts, "").cast(pa.large_binary())
    _, at, raw = texts.buffers()
    if not len(texts) or raw is None:
        return pa.array([], pa.large_binary()), np.zeros(len(texts), np.int64)
    at = np.frombuffer(at, np.int64)[texts.offset : texts.offset + len(texts) + 1]
    raw = np.frombuffer(raw, np.uint8)[at[0] : at[-1]]
    at = at - at[0]
    solid = (raw != 32) & (raw - np.uint8(9) > 4)
    first, last = solid.copy(), solid.copy()
    first[1:] &= ~solid[:-1]
    last[:-1] &= ~solid[1:]
    begin, end = at[:-1][at[:-1] < len(raw)], at[1:][at[1:] > 0] - 1  # no word reaches into the next text
    first[begin], last[end] = solid[begin], solid[end]
    first, last = np.flatnonzero(first), np.flatnonzero(last)
    starts = np.zeros(len(first) + 1, np.int64)
    np.cumsum(last - first + 1, out=starts[1:])
    kept = raw.tobytes().translate(LOWER, BLANKS)
    return pa.Array.from_buffers(pa.large_binary(), len(first), [None, pa.py_buffer(starts), pa.py_buffer(kept)]), np.diff(np.searchsorted(first, at))


def digests(words: pa.Array) -> np.ndarray:
    """XXH64 of every word; those under 32 bytes, nearly all, side by side."""
    if not len(words):
        return np.zeros(0, np.uint64)
    _, at, raw = words.buffers()
    at, raw = np.frombuffer(at, np.int64)[words.offset : words.offset + len(words) + 1], raw.to_pybytes() + bytes(8)
    eights, fours, ones = (np.ndarray(len(raw) - 7, t, raw, strides=(1,)) for t in ("<u8", "<u4", "u1"))
    size = np.diff(at)
    out = size.astype(np.uint64) + PRIMES[4]

    def turned(x, by):
        return x << np.uint64(by) | x >> np.uint64(64 - by)

    for k in range(3):
        live = np.flatnonzero(size >= 8 * (k + 1))
        lane = turned(eights[at[live] + 8 * k] * PRIMES[1], 31) * PRIMES[0]
        out[live] = turned(out[live] ^ lane, 27) * PRIMES[0] + PRIMES[3]
    live = np.flatnonzero(size & 4)
    lane = fours[at[live] + (size[live] & ~7)].astype(np.uint64) * PRIMES[0]
    out[live] = turned(out[live] ^ lane, 23) * PRIMES[1] + PRIMES[2]
    for k in range(3):
        live = np.flatnonzero((size & 3) > k)
        lane = ones[at[live] + (size[live] & ~3) + k].astype(np.uint64) * PRIMES[4]
        out[live] = turned(out[live] ^ lane, 11) * PRIMES[0]
    for by, prime in ((33, 1), (29, 2)):
        out = (out ^ out >> np.uint64(by)) * PRIMES[prime]
    out ^= out >> np.uint64(32)
    for i in np.flatnonzero(size >= 32):
        out[i] = xxhash.xxh64_intdigest(raw[at[i] : at[i + 1]])
    return out


def tokens(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(sorted distinct word hashes, each token's place among them, ends) of all texts one after another, each with the
    end token; ends is where each text stops."""
    words, n = split(texts)
    coded = words.dictionary_encode()
    hashes = np.append(digests(coded.dictionary), np.uint64(END))
    turn = np.argsort(hashes)
    place = np.empty(len(turn), np.int64)
    place[turn] = np.arange(len(turn))
    ends = np.cumsum(n + 1)
    out = np.full(int(ends[-1]) if len(ends) else 0, place[-1], np.int64)
    keep = np.ones(len(out), bool)
    keep[ends - 1] = False
    out[keep] = place[coded.indices.to_numpy()]
    return hashes[turn], out, ends


# -- n-grams as columns of ids -----------------------------------------------------------------------------------------


def packed(cols: list[np.ndarray]) -> list[np.ndarray]:
    """The same rows in fewer columns of the same order: ids of 32 bits, two to a number."""
    return [a.astype(np.uint64) << np.uint64(32) | b.astype(np.uint64) for a, b in zip(cols[::2], cols[1::2], strict=False)] + ([cols[-1].astype(np.uint64)] if len(cols) % 2 else [])


def keyed(cols: list[np.ndarray]) -> tuple[np.ndarray, list[tuple[int, int]]] | None:
    """One number a row that compares as the rows do, and each column's least value and bits; None beyond 64 bits."""
    if not len(cols[0]):
        return np.zeros(0, np.uint64), [(0, 0)] * len(cols)
    spans = [(low := int(c.min()), (int(c.max()) - low).bit_length()) for c in cols]
    if sum(b for _, b in spans) > 64:
        return None
    out = np.zeros(len(cols[0]), np.uint64)
    for c, (low, bits) in zip(cols, spans, strict=True):
        if bits:
            out = (out << np.uint64(bits)) if bits < 64 else out
            out += c.astype(np.uint64) - np.uint64(low)
    return out, spans


def columns(key: np.ndarray, spans: list[tuple[int, int]], kind) -> list[np.ndarray]:
    """The columns that keyed() made one number of."""
    out = []
    for low, bits in reversed(spans):
        out.insert(0, ((key & np.uint64((1 << bits) - 1)) + np.uint64(low)).astype(kind))
        key = key >> np.uint64(bits) if bits < 64 else np.zeros(len(key), np.uint64)
    return out


def turns(key: np.ndarray, spans: list[tuple[int, int]], runs: bool = False) -> np.ndarray:
    """The permutation that sorts keyed() numbers; a place that fits below the key is sorted along, which is faster."""
    place, bits = np.arange(len(key), dtype=np.uint64), len(key).bit_length()
    low = np.uint64(bits)

    def sorted_places(x):
        return (np.sort(x << low | place) & np.uint64((1 << bits) - 1)).astype(np.int64)

    size = sum(b for _, b in spans)
    if size + bits <= 64:
        return sorted_places(key)
    last = spans[-1][1]
    if not runs and last < 64 and max(size - last, bits + last) + bits <= 64:  # what is before the last column first: its rank
        head = key >> np.uint64(last)
        at = sorted_places(head)
        rank = np.empty(len(at), np.uint64)
        rank[at] = np.cumsum(_changed([head[at]])).astype(np.uint64)
        return sorted_places(rank << np.uint64(last) | key & np.uint64((1 << last) - 1))
    return np.argsort(key, kind="stable" if runs else None)


def sorted_rows(cols: list[np.ndarray], runs: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(permutation that sorts the rows, which sorted rows differ from the one before)."""
    if one := keyed(cols):
        at = turns(*one, runs)
        return at, _changed([one[0][at]])
    keys = packed(cols)
    if len(cols) == 3 and not runs:  # two numbers become one: the first's rank and the second
        turn = np.argsort(keys[0])
        rank, first = np.empty(len(turn), np.uint64), keys[0][turn]
        rank[turn] = np.cumsum(_changed([first])).astype(np.uint64) if len(turn) else 0
        at = np.argsort(rank << np.uint64(32) | keys[1])
    else:
        at = order(keys, len(keys), 0, runs)
    new = np.ones(len(at), bool)
    if len(at):
        new[1:] = np.logical_or.reduce([(k := key[at])[1:] != k[:-1] for key in keys])
    return at, new


def merged(parts: list[list[np.ndarray]]) -> list[np.ndarray]:
    """Rows of parts (ids ..., counts) sorted, each once, counts added."""
    *cols, counts = [np.concatenate(x) for x in zip(*parts, strict=True)]
    at, new = sorted_rows(cols, len(parts) > 1)
    first = np.nonzero(new)[0]
    return [*(c[at][first] for c in cols), np.add.reduceat(counts[at], first) if len(first) else counts]


def counted(cols: list[np.ndarray]) -> list[np.ndarray]:
    """Rows sorted, each once, and how often each occurs."""
    if not (one := keyed(cols)):
        return merged([[*cols, np.ones(len(cols[0]), np.uint64)]])
    key = np.sort(one[0])
    first = np.flatnonzero(_changed([key]))
    return [*columns(key[first], one[1], cols[0].dtype), np.diff(np.append(first, len(key))).astype(np.uint64)]


class Gathered:
    """Sorted rows with counts, merged as they come; full ones are passed on by shard."""

    def __init__(self, cut, n_buckets: int):
        self.cut, self.n, self.parts, self.size = cut, n_buckets, [], 0
        self.most = max(GATHER, 8 * n_buckets)

    def add(self, rows: list[np.ndarray]) -> bool:
        """Takes sorted distinct rows with their counts; true where rows() is due."""
        self.parts.append(rows)
        self.size += len(self.parts[-1][0])
        if self.size >= 2 * self.most:
            self.parts = [merged(self.parts)]
            self.size = len(self.parts[0][0])
        return self.size >= self.most

    def rows(self):
        if self.parts:
            cols = merged(self.parts)
            at = self.cut(cols[:-1])
            full = np.nonzero(np.diff(at))[0]
            for i in range(0, len(full), 256):
                some = full[i : i + 256]
                blobs = [pack(*[c[at[b] : at[b + 1]] for c in cols]) for b in some]
                yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(blobs, pa.binary())], ["bucket", "payload"])
        self.parts, self.size = [], 0


def by_bucket(rows: DataFrame, n_buckets: int, types: list, finish, schema: str) -> DataFrame:
    """finish(bucket, merged columns) -> RecordBatches, for every bucket of rows(bucket, payload); one bucket in memory at a time."""

    def run(batches):
        now, parts = None, []
        for b in batches:
            for bucket, payload in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                if bucket != now and parts:
                    yield from finish(now, merged(parts))
                    parts = []
                now = bucket
                parts.append(unpack(payload.as_py(), *types))
                if sum(len(x[0]) for x in parts) > 4 * GATHER:
                    parts = [merged(parts)]
        if parts:
            yield from finish(now, merged(parts))

    return rows.repartitionById(n_buckets, F.col("bucket")).sortWithinPartitions("bucket").mapInArrow(run, schema)


def _file(folder: str, name: str, shard: int) -> str:
    return f"{folder}/{name}-{shard:06d}"


# -- a level's shards --------------------------------------------------------------------------------------------------


def _starts(new: np.ndarray) -> np.ndarray:
    return np.nonzero(new)[0]


def _changed(cols: list[np.ndarray]) -> np.ndarray:
    out = np.ones(len(cols[0]), bool)
    out[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in cols])
    return out


def sums(counts: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Per run of counts: their sum, and how many are 1, 2, and 3 or more."""
    parts = [counts, counts == 1, counts == 2, counts >= 3]
    return np.stack([np.add.reduceat(x.astype(np.int64), starts) if len(starts) else np.zeros(0, np.int64) for x in parts], 1)


def shard_arrays(cols: list[np.ndarray], counts: np.ndarray) -> list[np.ndarray]:
    """What a shard's file has: distinct beginnings of contexts; contexts as numbers of their beginning and last word;
    where each one's words start, the words, their counts up to LARGE; places and values of larger counts; contexts of
    over MANY words and their sums."""
    counts = counts.astype(np.int64)
    ctx = _starts(_changed(cols[:-1]))
    head = packed([c[ctx] for c in cols[:-2]])[0] if len(cols) > 2 else np.zeros(len(ctx), np.uint64)
    top = _starts(_changed([head])) if len(head) else np.zeros(0, int)
    size = np.diff(np.append(ctx, len(counts)))
    large, many = np.nonzero(counts >= LARGE)[0], np.nonzero(size > MANY)[0]
    return [
        head[top], (np.cumsum(_changed([head])) - 1).astype(np.uint64) << np.uint64(32) | cols[-2][ctx].astype(np.uint64), np.append(ctx, len(counts)).astype(np.uint32),
        cols[-1].astype(np.uint32), np.minimum(counts, LARGE).astype(np.uint8), large.astype(np.uint32), counts[large], many.astype(np.uint32), sums(counts, ctx)[many],
    ]


ARRAY_TYPES = (np.uint64, np.uint64, np.uint32, np.uint32, np.uint8, np.uint32, np.int64, np.uint32, np.int64)


def within(a: np.ndarray, low: np.ndarray, high: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Places of x in the sorted runs a[low:high], -1 where it is not."""
    at, left, hit = low.copy(), high - low, low < high
    live, steps = np.nonzero(left > 1)[0], 0
    base, size, want = at[live], left[live], x[live].astype(a.dtype)
    while len(live):
        half = size >> 1
        base += half * (a[base + half - 1] < want)  # a run of one is left alone: half is 0
        size -= half
        steps += 1
        if steps % 4 == 0 or size.max() == 1:
            done = size == 1
            at[live[done]] = base[done]
            live, base, size, want = (v[~done] for v in (live, base, size, want))
    hit[hit] = a[at[hit]] == x[hit]
    return np.where(hit, at, -1)


def few_sums(counts: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """sums() of runs of at most MANY counts."""
    tally = np.add.reduceat(TALLY[np.minimum(counts, 3)], starts)
    return np.stack([np.add.reduceat(counts, starts), *(tally >> np.uint32(8 * k) & np.uint32(255) for k in range(3))], 1)


def look_up(shard: list[np.ndarray], cols: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(counts, sums of the context) of sorted n-grams in a shard; zeros for what is not there."""
    count, found, group = by_context(shard, cols)
    return count, found[group]


def by_context(shard: list[np.ndarray], cols: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(counts of sorted n-grams in a shard, sums of each of their contexts, the context of each n-gram)."""
    heads, contexts, word_at, words, small, large_at, large, many_at, many = shard
    count = np.zeros(len(cols[0]), np.int64)
    if not len(contexts):
        return count, np.zeros((1, 4), np.int64), np.zeros(len(count), np.int64)

    def counts_of(at):
        out = small[at].astype(np.int64)
        big = out == LARGE
        out[big] = large[np.searchsorted(large_at, at[big])]
        return out

    new = _changed(cols[:-1])
    first, group = np.flatnonzero(new), np.cumsum(new) - 1
    at, there = np.zeros(len(first), np.int64), np.ones(len(first), bool)
    if len(cols) > 2:
        head = packed([c[first] for c in cols[:-2]])[0]
        fresh = _changed([head])
        top = np.minimum(np.searchsorted(heads, head[fresh]), len(heads) - 1)
        back = np.cumsum(fresh) - 1
        at, there = top[back], (heads[top] == head[fresh])[back]
    key = at.astype(np.uint64) << np.uint64(32) | cols[-2][first].astype(np.uint64)
    ctx = np.minimum(np.searchsorted(contexts, key), len(contexts) - 1)
    there &= contexts[ctx] == key
    ctx = np.where(there, ctx, 0)
    low, high = np.where(there, word_at[ctx], 0).astype(np.int64), np.where(there, word_at[ctx + 1], 0).astype(np.int64)
    size = high - low
    found = np.zeros((len(first), 4), np.int64)
    few = np.flatnonzero(there & (size <= MANY))
    if len(few):
        n = size[few]
        starts = np.cumsum(n) - n
        found[few] = few_sums(counts_of(np.repeat(low[few] - starts, n) + np.arange(n.sum())), starts)
    rest = np.flatnonzero(size > MANY)
    found[rest] = many.reshape(-1, 4)[np.searchsorted(many_at, ctx[rest])]
    word = within(words, low[group], high[group], cols[-1])
    hit = word >= 0
    count[hit] = counts_of(word[hit])
    return count, found, group


@dataclass
class Level:
    """n-grams of one length: the points between shards, discounts, and the sums of contexts that a point cuts."""

    n: int
    points: list[np.ndarray]
    discounts: list[float] = field(default_factory=list)
    split: dict[tuple[int, ...], tuple[int, ...]] = field(default_factory=dict)

    @property
    def shards(self) -> int:
        return len(self.points[0]) + 1

    def cut(self, cols: list[np.ndarray]) -> np.ndarray:
        return cuts(cols, self.points)


@dataclass
class Model:
    """Where the arrays are, and what is small beside them: a few numbers a shard."""

    folder: str
    v_starts: list[int]  # id of the first word of each vocabulary shard, and the number of words
    train_tokens: int
    order: int = ORDER
    levels: dict[int, Level] = field(default_factory=dict)
    discounts: list[float] = field(default_factory=list)  # of single words' continuation counts
    continuations: int = 0
    uniform: float = 0.0  # weight left for words never seen as a continuation

    @property
    def n_words(self) -> int:
        return self.v_starts[-1]

    def word_ids(self, hashes: np.ndarray) -> np.ndarray:
        """Ids of sorted distinct hashes, -1 where unknown."""
        out, n = np.full(len(hashes), -1, np.int64), len(self.v_starts) - 1
        for s, (a, b) in _ranges(_shard_of_hash(hashes, n)):
            keys = mapped(_file(self.folder, "words", s), (np.uint64,))[0]
            at = np.searchsorted(keys, hashes[a:b])
            hit = at < len(keys)
            hit[hit] = keys[at[hit]] == hashes[a:b][hit]
            out[a:b][hit] = at[hit] + self.v_starts[s]
        return out

    def numbers(self, name: str, ids: np.ndarray) -> np.ndarray:
        """Entries of a per-word array at sorted ids."""
        out = np.zeros(len(ids), np.int64)
        shard = np.searchsorted(np.array(self.v_starts), ids, "right") - 1
        for s, (a, b) in _ranges(shard):
            have = mapped(_file(self.folder, name, s), (np.int64,))[0]
            out[a:b] = have[ids[a:b] - self.v_starts[s]] if len(have) else 0
        return out

    def grams(self, ids: np.ndarray, inv: np.ndarray, starts: np.ndarray, n: int) -> tuple[list[np.ndarray], np.ndarray]:
        """The n-gram that ends at every token, as columns of codes that compare as ids do, and the codes' ids; tokens
        are places inv among sorted distinct words with these ids. Before a text's start stands the number of words,
        and for an unknown word the number after it, neither of which is any word's."""
        known = ids >= 0
        code = np.where(known, np.cumsum(known) - 1, known.sum() + 1)[inv]
        start = int(known.sum())
        out, place = [code], np.arange(len(code)) - np.repeat(starts, np.diff(np.append(starts, len(code))))
        for back in range(1, n):
            x = np.full(len(code), start, np.int64)
            x[back:] = code[:-back] if back < len(code) else code[:0]
            out.insert(0, np.where(place >= back, x, start))
        return out, np.append(ids[known], [self.n_words, self.n_words + 1])

    def probability(self, cols: list[np.ndarray], codes: np.ndarray) -> np.ndarray:
        """p(last | others) of sorted distinct n-grams as grams() gives them."""
        if len(cols) == 1:
            return self.lower(codes[cols[0]])
        at, new = sorted_rows(cols[1:])
        back = np.empty(len(at), np.int64)
        back[at] = np.cumsum(new) - 1
        low = self.probability([c[at[new]] for c in cols[1:]], codes)[back]
        level, cols = self.levels[len(cols)], [codes[c] for c in cols]
        count, total, weight, d = np.zeros(len(low), np.int64), np.zeros(len(low), np.int64), np.zeros(len(low)), np.array(level.discounts)
        ends = level.cut(cols)
        for s in np.flatnonzero(np.diff(ends)):
            a, b = ends[s], ends[s + 1]
            count[a:b], found, group = by_context(mapped(_file(self.folder, f"level{level.n}", s), ARRAY_TYPES), [c[a:b] for c in cols])
            total[a:b], weight[a:b] = found[:, 0][group], (found[:, 1:] * d).sum(1)[group]
        for ctx, whole in level.split.items():
            first, end = 0, len(low)
            for c, x in zip(cols, ctx, strict=False):
                first, end = first + np.searchsorted(c[first:end], x), first + np.searchsorted(c[first:end], x, "right")
            total[first:end], weight[first:end] = whole[0], (np.array(whole[1:]) * d).sum()
        out = np.maximum(count - discount(count, level.discounts), 0) + weight * low
        return np.divide(out, total, out=low, where=total > 0)

    def lower(self, ids: np.ndarray) -> np.ndarray:
        """Probability of sorted words as continuations, interpolated with a uniform share for all words and one unknown."""
        a = np.zeros(len(ids), np.int64)
        known = np.searchsorted(ids, self.n_words)
        a[:known] = self.numbers("continuations", ids[:known])
        share = self.uniform / (self.n_words + 1)
        return np.maximum(a - discount(a, self.discounts), 0) / max(1, self.continuations) + share


def _ranges(shards: np.ndarray):
    """(shard, (from, to)) of runs of equal shards."""
    if len(shards):
        cut = np.nonzero(np.diff(shards))[0] + 1
        for a, b in zip(np.append(0, cut), np.append(cut, len(shards)), strict=True):
            yield int(shards[a]), (int(a), int(b))


def _shard_of_hash(hashes: np.ndarray, n: int) -> np.ndarray:
    return ((hashes >> np.uint64(32)) * np.uint64(n) >> np.uint64(32)).astype(np.int64)


def discount(c: np.ndarray, d: list[float]) -> np.ndarray:
    return np.array([0.0, *d])[np.minimum(c, 3)]


def discounts(n1: int, n2: int, n3: int, n4: int) -> list[float]:
    """Modified Kneser-Ney discounts of counts 1, 2 and 3 and more; 0.5, 1, 1.5 where the counts of counts are too thin."""
    if min(n1, n2, n3) <= 0:
        return [0.5, 1.0, 1.5]
    y = n1 / (n1 + 2 * n2)
    raw = [1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3]
    return [min(k - 0.01, max(0.01, x)) for k, x in enumerate(raw, 1)]


def _texts(docs: DataFrame) -> DataFrame:
    return text_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text")


def _columns(cols: list[np.ndarray]) -> list[np.ndarray]:
    return [c.astype(np.uint32) for c in cols]


def _points(docs: DataFrame, model: Model) -> dict[int, list[np.ndarray]]:
    """Points between the shards of every level, from evenly spaced n-grams of some documents."""
    n = int(max(4, -(-model.train_tokens // SHARD_KEYS)))

    def run(batches):
        for b in batches:
            for part in chunks(b):
                uniq, inv, ends = tokens(part.column(1))
                starts = np.append(0, ends[:-1])
                cols, codes = model.grams(model.word_ids(uniq), inv, starts, model.order)
                cols = [codes[c] for c in cols]
                pick = np.unique(np.concatenate([np.linspace(x, y - 1, min(SAMPLE_GRAMS, y - x)).astype(int) for x, y in zip(starts, ends, strict=True)]))
                pick = pick[np.logical_and.reduce([c[pick] <= model.n_words for c in cols])]
                yield pa.RecordBatch.from_arrays([pa.array([pack(*_columns([c[pick] for c in cols]))], pa.binary())], ["payload"])

    rows = sampled(docs, "doc_id", SAMPLE_DOCS).mapInArrow(run, "payload binary").collect()
    got = [unpack(r[0], *[np.uint32] * model.order) for r in rows] or [[np.zeros(0, np.uint32)] * model.order]
    cols = [np.concatenate(x).astype(np.int64) for x in zip(*got, strict=True)]
    out = {}
    for k in range(2, model.order + 1):
        some = cols[-k:]
        at, _ = sorted_rows(some)
        some = [c[at] for c in some]
        pick = np.unique(np.arange(1, n) * len(at) // n) if len(at) else np.zeros(0, int)
        some = [c[pick] for c in some]
        at, new = sorted_rows(some)
        out[k] = [c[at][new] for c in some]
    return out


def train(docs: DataFrame, learn=lambda doc_id: not held_out(doc_id), folder: str | None = None, n: int = ORDER) -> Model:
    """Counts docs whose id learn() accepts and writes the model of order n; the driver gets a few numbers a shard.

    Null texts are the end token alone; repeated rows count each; an empty table gives a model that knows no word;
    other columns are not read.
    """
    if not 2 <= n <= 4:
        raise ValueError("the order must be 2, 3 or 4")
    spark = docs.sparkSession
    folder = folder or new_path(spark, "lm")
    docs = _texts(docs)
    n_vocab = buckets(docs, INPUT_BYTES)

    def each(batches):
        for batch in batches:
            ids = batch.column(0).to_pylist()
            mask = pa.array([bool(learn(i)) for i in ids], pa.bool_())
            yield from chunks(batch.filter(mask))

    def unigrams(batches):
        held = Gathered(lambda cols: np.searchsorted(_shard_of_hash(cols[0], n_vocab), np.arange(n_vocab + 1)), n_vocab)
        for part in each(batches):
            keys, place, _ = tokens(part.column(1))
            held.parts.append([keys, np.bincount(place, minlength=len(keys)).astype(np.uint64)])
            held.size += len(keys)
            if held.size >= held.most:
                yield from held.rows()
        yield from held.rows()

    def write_words(shard, cols):
        keys, counts = cols
        put_arrays(_file(folder, "words", shard), [keys])
        put_arrays(_file(folder, "word-counts", shard), [counts.astype(np.int64)])
        yield pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([len(keys)], pa.int64()), pa.array([int(counts.sum())], pa.int64())], ["shard", "n", "t"])

    rows = docs.mapInArrow(unigrams, "bucket int, payload binary")
    got = {r[0]: (r[1], r[2]) for r in by_bucket(rows, n_vocab, [np.uint64, np.uint64], write_words, "shard int, n long, t long").collect()}
    starts = np.concatenate([[0], np.cumsum([got.get(s, (0, 0))[0] for s in range(n_vocab)])]).tolist()
    if starts[-1] >= (1 << 32) - 2:
        raise ValueError("more than 2 ** 32 distinct words")
    total = sum(t for _, t in got.values())
    model = Model(folder, [int(x) for x in starts], int(total), n)
    model.levels = {k: Level(k, p) for k, p in _points(docs, model).items()}
    bos = model.n_words

    def highest(batches):
        held = Gathered(model.levels[n].cut, model.levels[n].shards)
        for part in each(batches):
            uniq, inv, ends = tokens(part.column(1))
            cols, codes = model.grams(model.word_ids(uniq), inv, np.append(0, ends[:-1]), n)
            *cols, counts = counted(cols)
            if held.add([*_columns([codes[c] for c in cols]), counts]):
                yield from held.rows()
        yield from held.rows()

    schema = "bucket int, payload binary, numbers array<long>"

    def writer(level):
        """Writes a shard, and sends each n-gram less its first word on, once; numbers: counts of counts, then the
        sums of the shard's first and last context."""

        def write(shard, got):
            *cols, counts = got
            put_arrays(_file(folder, f"level{level.n}", shard), shard_arrays(cols, counts))
            # what starts at a text's start has no word to its left, so its own count goes on
            more = np.where((cols[0] == bos) & (cols[1] == bos), counts, 1).astype(np.uint64)
            next_ = merged([[*cols[1:], more]])
            if level.n > 2:
                lower = model.levels[level.n - 1]
                at, m = lower.cut(next_[:-1]), lower.shards
            else:
                at, m = np.searchsorted(np.searchsorted(np.array(model.v_starts), next_[0].astype(np.int64), "right") - 1, np.arange(n_vocab + 1)), n_vocab
            ctx = _starts(_changed(cols[:-1]))
            some = sums(counts, ctx)
            numbers = [int((counts == k).sum()) for k in (1, 2, 3, 4)]
            for k in (0, len(ctx) - 1):
                numbers += [*(int(c[ctx[k]]) for c in cols[:-1]), *some[k].tolist()]
            numbers = numbers if len(ctx) > 1 else numbers[: 4 + level.n - 1 + 4]
            full = np.nonzero(np.diff(at))[0]
            for i in range(0, len(full), 256):
                blobs = [pack(*[c[at[b] : at[b + 1]] for c in next_]) for b in full[i : i + 256]]
                told = [numbers if i == k == 0 else None for k in range(len(blobs))]
                yield pa.RecordBatch.from_arrays([pa.array(full[i : i + 256].astype(np.int32)), pa.array(blobs, pa.binary()), pa.array(told, pa.list_(pa.int64()))], ["bucket", "payload", "numbers"])

        return write

    rows, done = docs.mapInArrow(highest, "bucket int, payload binary"), []
    for k in range(n, 1, -1):
        level = model.levels[k]
        rows = written(by_bucket(rows, level.shards, [*[np.uint32] * k, np.uint64], writer(level), schema), f"level{k}")
        told = [r[0] for r in rows.where("numbers IS NOT NULL").select("numbers").collect()]
        level.discounts = discounts(*[sum(x[i] for x in told) for i in range(4)])
        cut = {tuple(int(c[i]) for c in level.points[:-1]) for i in range(level.shards - 1)}
        found = {ctx: np.zeros(4, np.int64) for ctx in cut}
        for x in told:
            for at in range(4, len(x), k + 3):
                ctx = tuple(x[at : at + k - 1])
                if ctx in found:
                    found[ctx] += np.array(x[at + k - 1 : at + k + 3])
        level.split = {ctx: tuple(int(v) for v in x) for ctx, x in found.items()}
        done.append(rows)
        rows = rows.select("bucket", "payload")

    def write_continuations(shard, cols):
        words, counts = cols
        dense = np.zeros(model.v_starts[shard + 1] - model.v_starts[shard], np.int64)
        dense[words.astype(np.int64) - model.v_starts[shard]] = counts
        put_arrays(_file(folder, "continuations", shard), [dense])
        yield pa.RecordBatch.from_arrays([pa.array([int(x)], pa.int64()) for x in (dense.sum(), *((dense == k).sum() for k in (1, 2, 3, 4)), (dense >= 3).sum())], ["a", "n1", "n2", "n3", "n4", "n3p"])

    low = by_bucket(rows, n_vocab, [np.uint32, np.uint64], write_continuations, "a long, n1 long, n2 long, n3 long, n4 long, n3p long")
    a, m1, m2, m3, m4, m3p = low.agg(*[F.coalesce(F.sum(c), F.lit(0)) for c in ("a", "n1", "n2", "n3", "n4", "n3p")]).first()
    for table in done:
        forget(table)
    model.discounts = discounts(m1, m2, m3, m4)
    model.continuations = int(a)
    d = model.discounts
    model.uniform = (d[0] * m1 + d[1] * m2 + d[2] * m3p) / a if a else 1.0
    return model


def _texts(docs: DataFrame) -> DataFrame:
    return text_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text")


def score(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, n_tokens, n_known, base_score, score) for every row of docs; texts are whole and read once.

    base_score is the add-one unigram score, score the model's; both are log10 of a text's probability. Null texts
    are the end token alone; repeated rows are scored each; with nothing to learn from all words share one probability.
    """
    n, v = model.train_tokens, model.n_words

    def run(batches):
        for batch in batches:
            for part in chunks(batch):
                uniq, inv, ends = tokens(part.column(1))
                starts = np.append(0, ends[:-1])
                ids = model.word_ids(uniq)
                counts = np.zeros(len(uniq), np.int64)
                counts[ids >= 0] = model.numbers("word-counts", ids[ids >= 0])
                base = (np.log10(counts + 1) - np.log10(n + v + 1))[inv]
                cols, codes = model.grams(ids, inv, starts, model.order)
                at, new = sorted_rows(cols)
                back = np.empty(len(at), np.int64)
                back[at] = np.cumsum(new) - 1
                p = np.log10(model.probability([c[at[new]] for c in cols], codes))[back]
                known = (counts > 0)[inv]
                cols = [part.column(0), pa.array(ends - starts), pa.array(np.add.reduceat(known.astype(np.int64), starts)), pa.array(np.add.reduceat(base, starts)), pa.array(np.add.reduceat(p, starts))]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "n_tokens", "n_known", "base_score", "score"])

    return _texts(docs).mapInArrow(run, "doc_id long, n_tokens long, n_known long, base_score double, score double")


def perplexity(scored: DataFrame) -> DataFrame:
    """Adds perplexity per token of the model's and of the base score."""
    return scored.withColumns({k: F.pow(F.lit(10.0), -F.col(c) / F.col("n_tokens")) for k, c in (("perplexity", "score"), ("base_perplexity", "base_score"))})


def op10_lm(docs: DataFrame) -> DataFrame:
    """Scores of all texts by a model of those that are not held out; the model is removed once the rows are kept."""
    model = train(docs)
    mod, rest = HELD_OUT
    out = F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")), F.lit(mod)) == rest
    out = score(docs, model).select("doc_id", out.alias("held_out"), "n_tokens", "n_known", F.lit(model.train_tokens).cast("long").alias("train_tokens"), "base_score", "score")
    out = written(out, "scores")
    delete(docs.sparkSession, model.folder)
    return out
