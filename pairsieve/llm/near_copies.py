"""Near copies by exact Jaccard similarity of word shingles.

A text is the set of its shingles. Equal sets are one class. Candidates are classes whose fingerprints the SimHash
search links (simhash.py, on this module's shingles), and classes that agree in all rows of one min-hash band; links to
the smallest class of each bucket join them into groups without a row a pair. The shingles of a group's classes are
then compared exactly, and only pairs of at least JACCARD link. SimHash alone would lose pairs: at similarity 0.8 two
fingerprints are about 10 of 64 bits apart, give or take 3, and a bound that wide hardly selects.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components, forest
from .simhash import SEED, fingerprint_groups, hashes, majority, representatives
from .store import bounded, forget, text_batches, written

SHINGLE = 5
#: Least similarity of a link, as a fraction, so that the comparison is one of whole numbers.
JACCARD = (4, 5)
#: Min-hashes a band and bands. A pair of similarity 0.8 shares no band with a chance of (1 - 0.8**5)**50 = 2.4e-9.
ROWS, BANDS = 5, 50
#: Classes of one group that a task holds of either side; a larger group is dealt out in blocks. Keys that a task gathers.
BLOCK, GATHER = 256, 2_000_000

_MIX = np.random.default_rng(SEED).integers(0, 1 << 63, (2, ROWS * BANDS), np.uint64)
_MIX[0] |= np.uint64(1)


def shingles(text: str | None, shingle: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; of a text of fewer words, its words are one shingle."""
    return np.unique(hashes(text, shingle))


def class_id(h: np.ndarray) -> int:
    return int(np.uint64(xxhash.xxh64_intdigest(h.tobytes(), SEED)).view(np.int64))


def band_keys(h: np.ndarray) -> np.ndarray:
    """One signed key a band; none for an empty set."""
    if not len(h):
        return np.zeros(0, np.int64)
    low = np.full(ROWS * BANDS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(h), 1024):
        np.minimum(low, ((h[at : at + 1024, None] ^ _MIX[1]) * _MIX[0]).min(0), out=low)
    raw = low.reshape(BANDS, ROWS)
    return np.array([xxhash.xxh64_intdigest(b.tobytes(), i) for i, b in enumerate(raw)], np.uint64).view(np.int64)


def prints(docs: DataFrame) -> DataFrame:
    """(doc_id, cid, keys, fp) for every row of docs: class, band keys and SimHash fingerprint, all of the same shingles."""

    def run(batches):
        for b in batches:
            all_ = [hashes(t.as_py(), SHINGLE) for t in b.column(1)]
            fp = np.array([majority(h) for h in all_], np.uint64).view(np.int64)
            sets = [np.unique(h) for h in all_]
            cols = [b.column(0), pa.array([class_id(h) for h in sets], pa.int64()), pa.array([band_keys(h) for h in sets], pa.list_(pa.int64())), pa.array(fp)]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "cid", "keys", "fp"])

    return text_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, cid long, keys array<long>, fp long")


def _nearest(key: np.ndarray, cid: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(distinct keys, the smallest class of each, links (u, v) of every other class to that one)."""
    order = np.lexsort((cid, key))
    key, cid = key[order], cid[order]
    new = np.ones(len(key), bool)
    new[1:] = key[1:] != key[:-1]
    low = cid[new][np.cumsum(new) - 1] if len(key) else cid
    other = cid != low
    return key[new], cid[new], *forest(cid[other], low[other])


def candidate_groups(found: DataFrame) -> DataFrame:
    """found(doc_id, cid, keys, fp) -> (node, component) of classes that share a band with another, or whose fingerprints
    the SimHash search links, each group linked through the smallest classes of its buckets.

    A task links the classes of its own rows and passes on one row a key, so a key that a third of all rows have
    arrives as a row a task; links travel in the same shuffle.
    """
    schema = "key long, cid long, link boolean"

    def rows(key, cid, link):
        return pa.RecordBatch.from_arrays([pa.array(key, pa.int64()), pa.array(cid, pa.int64()), pa.array(np.full(len(key), link))], ["key", "cid", "link"])

    def local(batches):
        keys, cids, held = [], [], 0

        def out():
            key, low, u, v = _nearest(np.concatenate(keys), np.concatenate(cids))
            yield rows(key, low, False)
            yield rows(u, v, True)

        for b in batches:
            flat, n = b.column(1).flatten().to_numpy(), pa.compute.list_value_length(b.column(1)).to_numpy()
            keys.append(flat)
            cids.append(np.repeat(b.column(0).to_numpy(), n))
            held += len(flat)
            if held >= GATHER:
                yield from out()
                keys, cids, held = [], [], 0
        if keys:
            yield from out()

    def merge(batches):
        key, cid, u, v = np.zeros(0, np.int64), np.zeros(0, np.int64), [], []
        for b in batches:
            link = b.column(2).to_numpy(zero_copy_only=False)
            k, c = b.column(0).to_numpy(), b.column(1).to_numpy()
            u.append(k[link])
            v.append(c[link])
            key, cid, x, y = _nearest(np.append(key, k[~link]), np.append(cid, c[~link]))
            u.append(x)
            v.append(y)
            if len(key):  # rows come by key, so only the last one may go on
                key, cid = key[-1:], cid[-1:]
            if sum(map(len, u)) > GATHER:
                u, v = ([x] for x in forest(np.concatenate(u), np.concatenate(v)))
        if u:
            x, y = forest(np.concatenate(u), np.concatenate(v))
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()), pa.array(y, pa.int64())], ["u", "v"])

    sent = found.where("doc_id IS NOT NULL").select("cid", "keys").mapInArrow(local, schema)
    links = written(sent.repartition("key").sortWithinPartitions("key").mapInArrow(merge, "u long, v long").distinct(), "links")
    # a class without shingles is alike nothing else
    near = written(found.where("doc_id IS NOT NULL AND size(keys) > 0").select(F.col("cid").alias("doc_id"), "fp").distinct(), "simhash")
    near = fingerprint_groups(near).select(F.col("doc_id").alias("u"), F.col("component_id").alias("v")).where("u <> v")
    groups = components(links.union(near))
    forget(links)
    return groups.union(groups.select("component", "component").distinct()).toDF("node", "component")


def linked(sets_a: list[np.ndarray], ids_a: np.ndarray, sets_b: list[np.ndarray], ids_b: np.ndarray, label_a: np.ndarray | None = None, label_b: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """A forest of the links between sets a and sets b. A pair that others, or equal labels, already join is not compared."""
    sizes_a, sizes_b = np.array([len(s) for s in sets_a]), np.array([len(s) for s in sets_b])
    nodes, first = np.unique(np.concatenate([ids_a, ids_b]), return_index=True)
    at_a, at_b, root = np.searchsorted(nodes, ids_a), np.searchsorted(nodes, ids_b), np.arange(len(nodes))
    if label_a is not None:
        _, one, root = np.unique(np.concatenate([label_a, label_b])[first], return_index=True, return_inverse=True)
        root = one[root]
    flat = np.concatenate(sets_b)
    universe, flat = np.unique(flat, return_inverse=True)
    starts = np.concatenate([[0], np.cumsum(sizes_b)[:-1]])
    mark, (p, q), u, v = np.zeros(len(universe), np.int32), JACCARD, [], []
    for i, h in enumerate(sets_a):
        open_ = (root[at_b] != root[at_a[i]]) & (q * np.minimum(sizes_a[i], sizes_b) >= p * np.maximum(sizes_a[i], sizes_b))
        if not open_.any():
            continue
        where = np.searchsorted(universe, h)
        where = where[(where < len(universe)) & (universe[np.minimum(where, len(universe) - 1)] == h)]
        mark[where] = 1
        both = np.add.reduceat(mark[flat], starts)
        mark[where] = 0
        near = np.nonzero(open_ & (q * both >= p * (sizes_a[i] + sizes_b - both)))[0]
        u += [ids_a[i]] * len(near)
        v += ids_b[near].tolist()
        if len(near):
            old = np.unique(np.append(root[at_b[near]], root[at_a[i]]))
            root[np.isin(root, old)] = old[0]
    return forest(np.array(u, np.int64), np.array(v, np.int64))


def _sets(docs: DataFrame, members: DataFrame) -> DataFrame:
    """members(cid, rep, ...) with the shingles of their texts; a class may come more than once where ids repeat."""

    def run(batches):
        for b in batches:
            sets = [shingles(t.as_py()) for t in b.column(0)]
            yield pa.RecordBatch.from_arrays([pa.array([class_id(h) for h in sets], pa.int64()), pa.array([h.view(np.int64) for h in sets], pa.list_(pa.int64()))], ["cid", "shingles"])

    texts = docs.select(F.col("doc_id").cast("long").alias("rep"), "text").join(bounded(members.select("rep").distinct()), "rep", "left_semi")
    return text_batches(texts).select("text").mapInArrow(run, "cid long, shingles array<long>").join(bounded(members), "cid")


def _taken(table: pa.Table, mask=None):
    """(shingle sets, classes, labels) of a table's rows, each class once."""
    cid = table["cid"].to_numpy()
    rows = np.arange(len(cid)) if mask is None else np.nonzero(mask)[0]
    rows = rows[np.unique(cid[rows], return_index=True)[1]]
    sets = table["shingles"].combine_chunks()
    return [sets[i].values.to_numpy().view(np.uint64) for i in rows.tolist()], cid[rows], (table["label"].to_numpy()[rows] if "label" in table.column_names else None)


def confirmed(docs: DataFrame, groups: DataFrame, reps: DataFrame) -> DataFrame:
    """(u, v): links of classes in one group whose shingle sets are JACCARD alike, all pairs considered. reps: (cid, rep),
    a doc_id of each class.

    A group of more than BLOCK classes is dealt to blocks, each with the group's smallest class beside its own; that
    joins most of a large group to one component. What then differs from the group's largest component is compared
    with all of it, block by block, and among itself; pairs of one component need no more looking at.
    """
    sizes = groups.groupBy("component").agg(F.count("*").alias("n"))
    members = groups.join(bounded(sizes), "component").join(reps, F.col("node") == F.col("cid")).withColumn("s", F.ceil(F.col("n") / BLOCK).cast("int"))
    members = written(members.select("cid", "rep", "component", "s", F.pmod(F.xxhash64("cid"), F.col("s")).cast("int").alias("own")), "members")
    schema = "u long, v long"

    def inside(table: pa.Table) -> pa.Table:
        sets, cid, _ = _taken(table)
        u, v = linked(sets, cid, sets, cid)
        return pa.table({"u": u, "v": v})

    at = F.when(F.col("cid") == F.col("component"), F.sequence(F.lit(0), F.col("s") - 1)).otherwise(F.array("own"))
    rows = _sets(docs, members).select("component", F.explode(at).alias("own"), "cid", "shingles")
    links = written(rows.groupBy("component", "own").applyInArrow(inside, schema), "links")
    large = members.where("s > 1")
    if large.isEmpty():
        return links
    found = components(links).toDF("node", "label")
    large = large.join(found, F.col("cid") == F.col("node"), "left").select("cid", "rep", "component", F.coalesce("label", "cid").alias("label"))
    large = written(large, "labels")
    parts = large.groupBy("component", "label").agg(F.count("*").alias("n")).groupBy("component")
    parts = parts.agg(F.max_by("label", F.struct("n", "label")).alias("main"), F.max("n").alias("most"), F.sum("n").alias("n")).where("n > most")
    cut = lambda c: F.ceil(c / BLOCK).cast("int")
    parts = parts.select(F.col("component").alias("g"), "main", cut(F.col("most")).alias("sm"), cut(F.col("n") - F.col("most")).alias("so"))
    todo = large.join(bounded(written(parts, "parts")), F.col("component") == F.col("g")).withColumn("rest", F.col("label") != F.col("main"))
    todo = todo.withColumn("own", F.pmod(F.xxhash64("cid"), F.when(F.col("rest"), F.col("so")).otherwise(F.col("sm"))).cast("int"))
    todo = written(todo.select("cid", "rep", "component", "label", "rest", "own", "sm", "so"), "rest")

    def cell(x, kind, y):
        return F.struct(x.cast("int").alias("x"), F.lit(kind).alias("kind"), y.cast("int").alias("y"))

    upto = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    to_main = F.transform(upto("sm"), lambda y: cell(F.col("own"), 0, y))
    to_rest = F.transform(upto("so"), lambda y: cell(F.least(F.col("own"), y), 1, F.greatest(F.col("own"), y)))
    cells = F.when(F.col("rest"), F.concat(to_main, to_rest)).otherwise(F.transform(upto("so"), lambda x: cell(x, 0, F.col("own"))))

    def across(table: pa.Table) -> pa.Table:
        rest, own, one = table["rest"].to_numpy(), table["own"].to_numpy(), table.slice(0, 1).to_pylist()[0]
        a = _taken(table, rest & (own == one["x"]))
        b = _taken(table, (rest if one["kind"] else ~rest) & (own == one["y"]))
        u, v = linked(a[0], a[1], b[0], b[1], a[2], b[2]) if len(a[1]) and len(b[1]) else (a[1][:0], a[1][:0])
        return pa.table({"u": u, "v": v})

    rows = _sets(docs, todo).withColumn("cell", F.explode(cells)).select("component", "cell.*", "cid", "label", "rest", "own", "shingles")
    return links.union(rows.groupBy("component", "x", "kind", "y").applyInArrow(across, schema))


def near_copy_groups(docs: DataFrame) -> DataFrame:
    """(doc_id, component_id) for every row of docs(doc_id, text, ...); component_id is the smallest doc_id reachable.

    Texts link when the Jaccard similarity of their shingle sets is at least JACCARD; null and wordless texts have equal
    sets. Rows without a doc_id belong to their class but never name or join one; an empty table gives an empty one.
    """
    found = written(prints(docs), "prints")
    classes = written(found.groupBy("cid").agg(F.min("doc_id").alias("rep")), "classes")
    groups = written(candidate_groups(found), "groups")
    links = written(confirmed(docs, groups, classes.where("rep IS NOT NULL")), "links")
    comp = components(links)
    forget(links)
    label = classes.select("cid", "rep").join(comp, F.col("cid") == F.col("node"), "left").select("cid", "rep", F.coalesce("component", "cid").alias("c"))
    label = written(label, "labels")
    least = label.groupBy("c").agg(F.min("rep").alias("component_id"))
    out = found.select("doc_id", "cid").join(label.join(least, "c").select("cid", "component_id"), "cid").select("doc_id", "component_id")
    out = written(out, "components")
    for done in (found, classes, groups, label):
        forget(done)
    return out


def near_copy_dedup(docs: DataFrame) -> DataFrame:
    """The rows of docs that stay: of each group the one of the smallest doc_id (one of equal rows).

    Rows without a doc_id can't be told apart and all stay.
    """
    return representatives(docs, near_copy_groups(docs))
