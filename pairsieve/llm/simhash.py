"""SimHash near-duplicates with a generalised pigeonhole search.

A pair of 64-bit fingerprints within tau bits must agree to within t_i bits in some part i whenever the
thresholds satisfy sum(t_i + 1) = tau + 1, part widths and thresholds being free (t_i = -1 leaves a part out).
Bits that go together are put in the same part, and every fingerprint gets its own thresholds from a dynamic
programme over candidate counts that bounded histograms of all fingerprints predict. Equal fingerprints are one
class beforehand; a class then probes and is verified by exact bit counts.
"""

from __future__ import annotations

import itertools
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components, forest
from .store import bounded, forget, sampled, text_batches, written

TAU = 3
SEED = 42
SHINGLE = 3
#: Bits of a histogram's index; a wider part is estimated from several histograms as if they were independent.
HIST_BITS = 11
#: Numbers of parts to choose from, and the price of moving one probe row in units of one verified candidate.
PARTS = (2, 3, 4, 5, 6)
PROBE_PRICE = 40.0
#: Rows of one bucket that a task compares at once; larger buckets are dealt out block by block.
BLOCK = 2048
SAMPLE = 4096


def hashes(text: str | None, shingle: int = SHINGLE, seed: int = SEED) -> np.ndarray:
    """64-bit hashes of the word shingles, repeats included; of a text of fewer words, its words are one shingle."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    n = len(words) - shingle + 1
    grams = [b" ".join(words)] if n < 1 else map(b" ".join, zip(*(words[i:] for i in range(shingle)), strict=False))
    return np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(seed)), np.uint64, max(n, 1))


def majority(h: np.ndarray) -> int:
    """The fingerprint of a text's hashes: unsigned, 0 without any."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), 1 << 16):
        part = h[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(0, dtype=np.uint32)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view(np.uint64)[0])


def fingerprint(text: str | None, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """Unsigned 64-bit SimHash of a whole text; 0 for a text without words."""
    return majority(hashes(text, shingle, seed))


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """(doc_id, fp): one row per row of docs, fp the fingerprint's bits as a signed long."""

    def run(batches):
        for b in batches:
            got = np.fromiter((fingerprint(t.as_py(), shingle, seed) for t in b.column(1)), np.uint64, b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got.view(np.int64))], ["doc_id", "fp"])

    return text_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, fp long")


# -- partitioning and threshold allocation ---------------------------------------------------------------------------


def bit_parts(together: np.ndarray, n: int, m: int) -> list[list[int]]:
    """m groups of the 64 bits; together[i, j] counts the fingerprints with both bits set, n is their number."""
    p = np.diag(together) / max(n, 1)
    sd = np.sqrt(np.maximum(p * (1 - p), 1e-12))
    corr = np.abs(together / max(n, 1) - np.outer(p, p)) / np.outer(sd, sd)
    np.fill_diagonal(corr, 0)
    free, out = set(range(64)), []
    for k in range(m):
        size = (64 - sum(map(len, out))) // (m - k)
        group = [max(free, key=lambda b: (corr[b, sorted(free)].sum(), -b))]
        free.discard(group[0])
        while len(group) < size:
            nxt = max(free, key=lambda b: (corr[b, group].sum(), -b))
            group.append(nxt)
            free.discard(nxt)
        out.append(group)
    return out


def extract(fp: np.ndarray, bits: list[int]) -> np.ndarray:
    out = np.zeros(len(fp), np.int64)
    for k, b in enumerate(bits):
        out |= ((fp >> np.uint64(b)) & np.uint64(1)).astype(np.int64) << k
    return out


def sub_parts(bits: list[int]) -> list[list[int]]:
    k = -(-len(bits) // HIST_BITS)
    return [list(map(int, x)) for x in np.array_split(np.array(bits), k)]


class Allocation:
    """Predicted candidate counts and the per-fingerprint thresholds for one way of grouping the bits."""

    def __init__(self, parts: list[list[int]], hists: list[list[np.ndarray]], n: int, tau: int = TAU):
        self.parts, self.tau, self.n = parts, tau, max(n, 1)
        self.near = []  # per part and sub-part: shares of fingerprints at each distance from a value
        for hs in hists:
            row = []
            for h in hs:
                w, at = int(len(h)).bit_length() - 1, [h / self.n]
                idx = np.arange(len(h))
                for d in range(1, tau + 1):
                    acc = np.zeros(len(h))
                    for flips in itertools.combinations(range(w), d):
                        acc += at[0][idx ^ sum(1 << f for f in flips)]
                    at.append(acc)
                row.append(at)
            self.near.append(row)

    def estimates(self, fp: np.ndarray) -> np.ndarray:
        """[part, u, fingerprint]: predicted price of threshold u - 1 in each part."""
        out = np.zeros((len(self.parts), self.tau + 2, len(fp)))
        for i, bits in enumerate(self.parts):
            dist = np.zeros((self.tau + 1, len(fp)))
            for k, sub in enumerate(sub_parts(bits)):
                v = extract(fp, sub)
                own = np.array([a[v] for a in self.near[i][k]])
                if k == 0:
                    dist = own
                else:
                    dist = np.array([sum(dist[e] * own[d - e] for e in range(d + 1)) for d in range(self.tau + 1)])
            probes, share = 0.0, np.zeros(len(fp))
            for t in range(self.tau + 1):
                probes += float(_choose(len(bits), t))
                share = share + dist[t]
                out[i, t + 1] = PROBE_PRICE * probes + self.n * share
        return out

    def thresholds(self, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(u [part, fingerprint], price): u_i = t_i + 1, summing to tau + 1, of the smallest predicted price."""
        cost, total = self.estimates(fp), self.tau + 1
        best = np.full((total + 1, len(fp)), np.inf)
        best[0] = 0
        picks = []
        for i in range(len(self.parts)):
            new, pick = np.full_like(best, np.inf), np.zeros(best.shape, np.int8)
            for used in range(total + 1):
                for u in range(total - used + 1):
                    c = best[used] + cost[i, u]
                    better = c < new[used + u]
                    new[used + u][better] = c[better]
                    pick[used + u][better] = u
            best, picks = new, [*picks, pick]
        u, left = np.zeros((len(self.parts), len(fp)), np.int8), np.full(len(fp), total)
        for i in reversed(range(len(self.parts))):
            u[i] = picks[i][left, np.arange(len(fp))]
            left = left - u[i]
        return u, best[total]


def _choose(n: int, k: int) -> int:
    out = 1
    for i in range(k):
        out = out * (n - i) // (i + 1)
    return out


def _counted(classes: DataFrame, tally, n: int) -> np.ndarray:
    """Sum over all fingerprints of tally(uint64 array) -> counts[n]; n is fixed, so is what reaches the driver."""

    def run(batches):
        total = np.zeros(n, np.int64)
        for b in batches:
            total += tally(b.column(0).to_numpy().view(np.uint64))
        keep = np.nonzero(total)[0]
        yield pa.RecordBatch.from_arrays([pa.array(keep), pa.array(total[keep])], ["k", "c"])

    out = np.zeros(n, np.int64)
    for k, c in classes.select("fp").mapInArrow(run, "k long, c long").groupBy("k").agg(F.sum("c")).collect():
        out[k] = c
    return out


def plan(classes: DataFrame, tau: int = TAU, parts=PARTS) -> Allocation:
    """Bit groups and histograms from all fingerprints; the number of groups by predicted price of a bounded sample."""

    def pairs(fp):
        bits = np.unpackbits(fp.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
        return np.rint(bits.T @ bits).astype(np.int64).ravel()

    together = _counted(classes, pairs, 4096).reshape(64, 64)
    n = classes.count()
    options = [bit_parts(together, n, m) for m in parts]
    subs = [s for groups in options for g in groups for s in sub_parts(g)]
    starts = np.concatenate([[0], np.cumsum([1 << len(s) for s in subs])])

    def histograms(fp):
        return np.concatenate([np.bincount(extract(fp, s), minlength=1 << len(s)) for s in subs])

    flat = _counted(classes, histograms, int(starts[-1]))
    hists = iter([flat[a:b] for a, b in itertools.pairwise(starts)])
    tried = [Allocation(groups, [[next(hists) for _ in sub_parts(g)] for g in groups], n, tau) for groups in options]
    rows = sampled(classes.select("fp"), "fp", SAMPLE).collect()
    sample = np.array([r[0] for r in rows], np.int64).view(np.uint64)
    return min(tried, key=lambda a: float(a.thresholds(sample)[1].sum()) if len(sample) else 0.0)


# -- probing and verification ----------------------------------------------------------------------------------------


def _masks(width: int, t: int) -> np.ndarray:
    return np.array([sum(1 << f for f in c) for d in range(t + 1) for c in itertools.combinations(range(width), d)], np.int64)


def probe_rows(classes: DataFrame, alloc: Allocation) -> DataFrame:
    """(key, fp, rep, role): role has bit 1 where the row is found under its own value and bit 2 where it probes."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 2048):
                b = batch.slice(at, 2048)
                signed = b.column(0).to_numpy()
                fp, rep = signed.view(np.uint64), b.column(1).to_numpy(zero_copy_only=False)
                u, _ = alloc.thresholds(fp)
                for i, bits in enumerate(alloc.parts):
                    own, top = extract(fp, bits), np.int64(i) << 56
                    cols = [[top | own], [signed], [rep], [np.where(u[i] > 0, 3, 1).astype(np.int8)]]
                    for t in range(1, alloc.tau + 1):
                        who = np.nonzero(u[i] == t + 1)[0]
                        if len(who):
                            masks = _masks(len(bits), t)[1:]
                            rows = np.repeat(who, len(masks))
                            for c, x in zip(cols, (top | (own[rows] ^ np.tile(masks, len(who))), signed[rows], rep[rows], np.full(len(rows), 2, np.int8)), strict=True):
                                c.append(x)
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in cols], ["key", "fp", "rep", "role"])

    return classes.select("fp", "rep").mapInArrow(run, "key long, fp long, rep long, role byte")


def dealt(rows: DataFrame, block: int = BLOCK) -> DataFrame:
    """Adds (mb, qb): buckets of over ``block`` rows become a grid of block pairs, so that no task has to hold one."""
    heavy = rows.groupBy("key").agg(F.count("*").alias("c")).where(F.col("c") > block)
    heavy = heavy.select("key", F.ceil(F.col("c") / block).cast("int").alias("s"))
    rows = rows.join(heavy, "key", "left").withColumn("s", F.coalesce("s", F.lit(1)))
    mine = F.pmod(F.xxhash64("fp"), F.col("s")).cast("int")
    light = rows.where("s = 1").select("key", F.lit(0).alias("mb"), F.lit(0).alias("qb"), "fp", "rep", "role")
    grid = F.sequence(F.lit(0), F.col("s") - 1)
    members = rows.where("s > 1 AND (role & 1) > 0").select("key", mine.alias("mb"), F.explode(grid).alias("qb"), "fp", "rep", F.lit(1).cast("byte").alias("role"))
    probes = rows.where("s > 1 AND (role & 2) > 0").select("key", F.explode(grid).alias("mb"), mine.alias("qb"), "fp", "rep", F.lit(2).cast("byte").alias("role"))
    return light.unionByName(members).unionByName(probes)


def _runs(batches, n_key: int):
    """Chunks of columns that never split a run of equal keys (the first n_key columns)."""
    held: list[list[np.ndarray]] = []
    for b in batches:
        cols = [c.to_numpy(zero_copy_only=False) for c in b.columns]
        if not len(cols[0]):
            continue
        if held:
            cols = [np.concatenate([h, c]) for h, c in zip(held.pop(), cols, strict=True)]
        same = np.ones(len(cols[0]), bool)
        for c in cols[:n_key]:
            same &= c == c[-1]
        cut = int(np.argmax(same)) if not same.all() else 0
        cut = cut if same[cut:].all() else len(same) - int(np.argmin(same[::-1]))
        if cut:
            yield [c[:cut] for c in cols]
        held.append([c[cut:] for c in cols])
    if held:
        yield held[0]


def verified(rows: DataFrame, tau: int = TAU, parts: int | None = None) -> DataFrame:
    """(u, v): within every group of (key, mb, qb), a spanning forest of the pairs at most tau bits apart."""

    def run(batches):
        for key, mb, qb, fp, rep, role in _runs(batches, 3):
            fp, n = fp.view(np.uint64), len(fp)
            new = np.ones(n, bool)
            new[1:] = (key[1:] != key[:-1]) | (mb[1:] != mb[:-1]) | (qb[1:] != qb[:-1])
            first = np.nonzero(new)[0]
            end = np.repeat(np.append(first[1:], n), np.diff(np.append(first, n)))
            live, links, held, d = np.nonzero(np.arange(n) + 1 < end)[0], [], 0, 1
            while len(live):
                other = live + d
                near = np.bitwise_count(fp[live] ^ fp[other]) <= tau
                near &= ((role[live] & 1) & (role[other] >> 1) | (role[live] >> 1) & (role[other] & 1)) > 0
                if near.any():
                    links.append((rep[live[near]], rep[other[near]]))
                    held += int(near.sum())
                    if held > 1 << 20:
                        links = [forest(*(np.concatenate(x) for x in zip(*links, strict=True)))]
                        held = len(links[0][0])
                d += 1
                live = live[live + d < end[live]]
            if links:
                u, v = forest(*(np.concatenate(x) for x in zip(*links, strict=True)))
                yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])

    by = ["key", "mb", "qb"]
    rows = rows.repartition(parts, *by) if parts else rows.repartition(*by)
    return rows.sortWithinPartitions(*by).mapInArrow(run, "u long, v long")


def simhash_groups(docs: DataFrame, tau: int = TAU, shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """(doc_id, fp, component_id) for every row of docs(doc_id, text, ...).

    Links are all pairs of fingerprints at most tau bits apart; component_id is the smallest doc_id reachable.
    Null and wordless texts have fingerprint 0 and link like any other; repeated rows share a class; an empty
    table gives an empty one; other columns are not read. Rows without a doc_id belong to their class but never name it.
    """
    return fingerprint_groups(written(fingerprints(docs, shingle, seed), "simhash"), tau)


def fingerprint_groups(prints: DataFrame, tau: int = TAU) -> DataFrame:
    """simhash_groups() from written fingerprints (doc_id, fp), of any kind of id."""
    classes = written(prints.groupBy("fp").agg(F.min("doc_id").alias("rep")), "classes")
    named = classes.where("rep IS NOT NULL")
    rows = written(probe_rows(named, plan(named, tau)), "probes")
    links = written(verified(dealt(rows), tau), "links")
    forget(rows)
    comp = components(links)
    forget(links)
    labels = written(
        classes.join(comp, classes.rep == comp.node, "left").select("fp", F.coalesce("component", "rep").alias("component_id")), "labels"
    )
    return prints.join(labels, "fp").select("doc_id", "fp", "component_id")


def representatives(docs: DataFrame, groups: DataFrame) -> DataFrame:
    """The rows of docs that name their group in groups(doc_id, component_id), one of equal rows; all without a doc_id.

    Texts stay where they are while the ids that go are few enough to broadcast; ids that repeat are settled apart,
    by a partial aggregate.
    """
    each = groups.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("component_id").alias("c"), F.count("*").alias("n"))
    each = written(each.where("doc_id <> c OR n > 1"), "gone")
    ids = docs.withColumn("__id", F.col("doc_id").cast("long"))
    gone = bounded(each.select(F.col("doc_id").alias("__id")))
    kept = ids.join(gone, "__id", "left_anti").select(*docs.columns)
    again = each.where("doc_id = c").select(F.col("doc_id").alias("__id"))
    if again.isEmpty():
        return kept
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    once = ids.join(bounded(again), "__id", "left_semi").groupBy("__id").agg(F.min_by(row, F.xxhash64("text")).alias("r"))
    return kept.unionByName(once.select("r.*"))


def simhash_dedup(docs: DataFrame, tau: int = TAU) -> DataFrame:
    """The rows of docs that stay: of each group the one of the smallest doc_id (one of equal rows).

    Rows without a doc_id can't be told apart and all stay.
    """
    return representatives(docs, simhash_groups(docs, tau))


def op9_simhash(docs: DataFrame) -> DataFrame:
    """The digest columns: fingerprint as 16 lower-case hex digits."""
    return simhash_groups(docs).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
