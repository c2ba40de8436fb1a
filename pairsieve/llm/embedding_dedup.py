"""Embedding near-duplicates: coarse inverted lists, residual subspace codes, table-lookup distances, exact rerank.

Vectors are compared only within a label. A quantiser is fitted on a bounded sample; every vector is indexed in the
list of its nearest centroid, with its residual coded by subspaces. A query visits each list that may hold a
neighbour: one whose boundary with the query's own list is no further away than the search radius allows. Codes give
a lower bound of the distance through table lookups (the quantised distance less the coding error), which drops most
members; the others are reranked by the exact cosine in double precision.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components, forest
from .store import forget, sampled, written

COSINE = 0.93
#: Vectors of the training sample (of all labels), rows an inverted list is meant to hold, most lists a label, and
#: vectors of the sample for each list at least. Beyond MAX_LISTS * LIST_ROWS vectors of a label lists grow longer.
SAMPLE, LIST_ROWS, MAX_LISTS, LIST_SAMPLE = 65_536, 256, 16_384, 4
#: Subspaces and codes a subspace.
SUBSPACES, CODES = 8, 64
#: Share of the search radius within which another list's boundary makes it worth a visit. The distances of a pair's two
#: ends to the boundary between their lists add up to the radius at most, so at half of it one end visits the other's
#: list; the link counts for both. 1 makes both ends visit.
REACH = 0.5
#: Rows of one block; a list of more is dealt out as a grid of block pairs.
BLOCK = 1024
SEED = 42


def kmeans(x: np.ndarray, k: int, rounds: int = 8, seed: int = SEED) -> np.ndarray:
    rng = np.random.default_rng(seed)
    k = max(1, min(k, len(x)))
    c = x[rng.choice(len(x), k, replace=False)].copy()
    for _ in range(rounds):
        near = nearest(x, c)
        total = np.zeros_like(c)
        np.add.at(total, near, x)
        n = np.bincount(near, minlength=k)
        c[n > 0] = total[n > 0] / n[n > 0, None]
    return c


def squared(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return np.maximum((x * x).sum(1)[:, None] + (c * c).sum(1)[None] - 2 * x @ c.T, 0)


def nearest(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return np.concatenate([squared(x[i : i + 4096], c).argmin(1) for i in range(0, len(x), 4096)]) if len(x) else np.zeros(0, int)


class Quantiser:
    """Coarse centroids and subspace codebooks of the unit vectors of one label and dimension."""

    def __init__(self, sample: np.ndarray, rows: int):
        self.coarse = kmeans(sample, max(1, min(MAX_LISTS, rows // LIST_ROWS, len(sample) // LIST_SAMPLE)))
        rest = sample - self.coarse[nearest(sample, self.coarse)]
        self.cuts = [p for p in np.array_split(np.arange(sample.shape[1]), min(SUBSPACES, sample.shape[1]))]
        self.books = [kmeans(rest[:, p], CODES, seed=SEED + 1 + i) for i, p in enumerate(self.cuts)]

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(list, codes, coding error) of each vector."""
        home = nearest(x, self.coarse)
        rest = x - self.coarse[home]
        codes = np.stack([nearest(rest[:, p], b) for p, b in zip(self.cuts, self.books, strict=True)], 1).astype(np.uint8)
        back = np.concatenate([b[codes[:, i]] for i, b in enumerate(self.books)], 1)
        return home, codes, np.sqrt(((rest - back) ** 2).sum(1))

    def visits(self, x: np.ndarray, radius: float, reach: float = REACH) -> tuple[np.ndarray, np.ndarray]:
        """(row, list) pairs: lists on the far side of a boundary at most reach * radius away, and the own list."""
        rows, lists = [], []
        for at in range(0, len(x), 256):
            d = squared(x[at : at + 256], self.coarse)
            home = d.argmin(1)
            gap = np.sqrt(np.maximum(squared(self.coarse[home], self.coarse), 1e-12))
            gap[np.arange(len(home)), home] = np.inf
            row, one = np.nonzero((d - d.min(1)[:, None]) / (2 * gap) <= reach * radius + 1e-9)
            rows.append(row + at)
            lists.append(one)
        return (np.concatenate(rows), np.concatenate(lists)) if rows else (np.zeros(0, int), np.zeros(0, int))

    def bounds(self, q: np.ndarray, home: int, codes: np.ndarray) -> np.ndarray:
        """[query, member]: distances from queries to the members' coded positions in list ``home``, from tables."""
        rest, out = q - self.coarse[home], 0.0
        for i, (p, b) in enumerate(zip(self.cuts, self.books, strict=True)):
            out = out + squared(rest[:, p], b)[:, codes[:, i]]
        return np.sqrt(out)


def unit_vectors(vectors: DataFrame) -> DataFrame:
    """(vec_id, label, dim, e): usable rows only, each scaled to length 1 in double precision."""
    e = F.col("embedding").cast("array<double>")
    fine = F.col("label").isNotNull() & F.col("vec_id").isNotNull() & (F.size("e") > 0)
    fine = fine & ~F.exists("e", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    # scaled by the largest component first, so that squares neither overflow nor vanish
    top = F.aggregate("e", F.lit(0.0), lambda a, x: F.greatest(a, F.abs(x)))
    out = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").cast("string").alias("label"), e.alias("e")).where(fine)
    out = out.withColumn("top", top).where("top > 0").withColumn("e", F.transform("e", lambda x: x / F.col("top")))
    norm = F.sqrt(F.aggregate("e", F.lit(0.0), lambda a, x: a + x * x))
    return out.withColumn("n", norm).select("vec_id", "label", F.size("e").alias("dim"), F.transform("e", lambda x: x / F.col("n")).alias("e"))


def _matrix(column, dim: int) -> np.ndarray:
    flat = column.flatten() if isinstance(column, pa.ListArray) else column.combine_chunks().flatten()
    return flat.to_numpy(zero_copy_only=False).reshape(-1, dim)


def quantisers(units: DataFrame) -> dict[tuple[str, int], Quantiser]:
    """One quantiser a label and dimension, from a sample of about SAMPLE vectors by hash, twice as many at most."""
    table = sampled(units, "vec_id", SAMPLE).select("label", "dim", "e").toArrow()
    if not table.num_rows:
        return {}
    labels, dims = np.array(table["label"].to_pylist(), object), table["dim"].to_numpy()
    each = sorted(set(zip(labels.tolist(), dims.tolist(), strict=True)))
    keys = F.broadcast(units.sparkSession.createDataFrame(each, "label string, dim int"))  # no more than the sample
    counts = {(r[0], r[1]): r[2] for r in units.join(keys, ["label", "dim"]).groupBy("label", "dim").agg(F.count("*")).collect()}
    return {k: Quantiser(_matrix(table.filter(pa.array((labels == k[0]) & (dims == k[1])))["e"], k[1]), counts[k]) for k in each}


def near_duplicates(vectors: DataFrame, cosine: float = COSINE, reach: float = REACH) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row of vectors(vec_id, embedding, label).

    Rows that are null, zero, hold null or non-finite components, or have no label link with nothing; vectors of
    different lengths aren't compared; equal vectors are one class with a count and link with each other; repeated
    ids count as rows of their own for links and share a component; an empty table gives an empty one. Of all links
    none is below ``cosine``; a label too rare to be in the sample is searched as one list without codes.
    """
    spark = vectors.sparkSession
    radius = float(np.sqrt(max(0.0, 2 - 2 * cosine)))
    units = written(unit_vectors(vectors), "units")
    classes = written(units.groupBy("label", "dim", "e").agg(F.min("vec_id").alias("rep"), F.count("*").alias("m")), "vectors")
    shared = spark.sparkContext.broadcast(quantisers(units))  # bounded by SAMPLE, MAX_LISTS and CODES

    def index(batches):
        for b in batches:
            dims = b.column(1).to_numpy()
            labels = np.array(b.column(0).to_pylist(), object)
            for label, dim in sorted(set(zip(labels.tolist(), dims.tolist(), strict=True))):
                part = b.filter(pa.array((labels == label) & (dims == dim)))
                x, q = _matrix(part.column(2), dim), shared.value.get((label, dim))
                if q is None:
                    home, codes, err = np.zeros(len(x), int), np.zeros((len(x), 0), np.uint8), np.zeros(len(x))
                    row, lists = np.arange(len(x)), np.zeros(len(x), int)
                else:
                    home, codes, err = q.encode(x)
                    row, lists = q.visits(x, radius, reach)
                member = [part.column(0), part.column(1), pa.array(home.astype(np.int32)), pa.array(np.ones(len(x), bool)), part.column(3), part.column(4), part.column(2),
                          pa.array([c.tobytes() for c in codes], pa.binary()), pa.array(err), pa.array(home.astype(np.int32)),
                          pa.ListArray.from_arrays(np.searchsorted(row, np.arange(len(x) + 1)).astype(np.int32), lists.astype(np.int32))]
                yield pa.RecordBatch.from_arrays(member, names)
                for at in range(0, len(row), 4096):
                    r = pa.array(row[at : at + 4096])
                    taken = part.take(r)
                    n = len(r)
                    yield pa.RecordBatch.from_arrays([taken.column(0), taken.column(1), pa.array(lists[at : at + 4096].astype(np.int32)), pa.array(np.zeros(n, bool)), taken.column(3), taken.column(4), taken.column(2),
                                                      pa.nulls(n, pa.binary()), pa.array(np.zeros(n)), pa.array(home[row[at : at + 4096]].astype(np.int32)), pa.nulls(n, pa.list_(pa.int32()))], names)

    schema = "label string, dim int, list int, member boolean, rep long, m long, e array<double>, codes binary, err double, home int, visits array<int>"
    names = [x.split()[0] for x in schema.split(", ")]
    rows = written(classes.select("label", "dim", "e", "rep", "m").mapInArrow(index, schema), "lists")
    key = ["label", "dim", "list"]
    sizes = rows.groupBy(*key).agg(F.count_if("member").alias("nm"), F.count_if(~F.col("member")).alias("nq")).where("nm > 0 AND nq > 0")
    sizes = sizes.select(*key, F.ceil(F.col("nm") / BLOCK).cast("int").alias("sm"), F.ceil(F.col("nq") / BLOCK).cast("int").alias("sq"))
    both = rows.join(sizes, key)
    own = F.pmod(F.xxhash64("rep"), F.when(F.col("member"), F.col("sm")).otherwise(F.col("sq"))).cast("int")
    both = both.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.when(F.col("member"), F.col("sq")).otherwise(F.col("sm")) - 1)))
    both = both.withColumn("mb", F.when(F.col("member"), F.col("own")).otherwise(F.col("other"))).withColumn("qb", F.when(F.col("member"), F.col("other")).otherwise(F.col("own")))

    def compare(table: pa.Table) -> pa.Table:
        dim, label, home = table["dim"][0].as_py(), table["label"][0].as_py(), table["list"][0].as_py()
        is_member = table["member"].to_numpy()
        mem, qry = table.filter(pa.array(is_member)), table.filter(pa.array(~is_member))
        x, y = _matrix(qry["e"], dim), _matrix(mem["e"], dim)
        u, v, weight = qry["rep"].to_numpy(), mem["rep"].to_numpy(), mem["m"].to_numpy()
        count, back, links, q = np.zeros(len(u), np.int64), np.zeros(len(v), np.int64), [], shared.value.get((label, dim))
        if len(u) and len(v):
            # [member, list]: visits of the members; a link that no visit of theirs finds counts for them here
            own = np.zeros((len(v), len(q.coarse) if q is not None else 1), bool)
            visits = mem["visits"].combine_chunks()
            own[np.repeat(np.arange(len(v)), visits.value_lengths().to_numpy()), visits.flatten().to_numpy()] = True
            come, worth = qry["home"].to_numpy(), qry["m"].to_numpy()
            if q is not None:
                codes = np.frombuffer(b"".join(mem["codes"].to_pylist()), np.uint8).reshape(len(v), -1)
                err = mem["err"].to_numpy()
            for at in range(0, len(u), 256):
                rows_q = slice(at, at + 256)
                if q is not None:
                    maybe = q.bounds(x[rows_q], home, codes) - err[None] <= radius + 1e-9
                    cols = np.nonzero(maybe.any(0))[0]
                else:
                    cols = np.arange(len(v))
                if not len(cols):
                    continue
                near = (x[rows_q] @ y[cols].T >= cosine) & (u[rows_q, None] != v[cols][None])
                count[rows_q] += (near * weight[cols]).sum(1)
                back[cols] += (near & ~own[cols][:, come[rows_q]].T).T @ worth[rows_q]
                i, j = np.nonzero(near)
                links.append((u[rows_q][i], v[cols][j]))
                if sum(len(a) for a, _ in links) > 1 << 20:
                    links = [forest(*map(np.concatenate, zip(*links, strict=True)))]
        a, b = forest(*map(np.concatenate, zip(*links, strict=True))) if links else (u[:0], u[:0])
        hit, too = np.nonzero(count)[0], np.nonzero(back)[0]
        return pa.table({"u": np.concatenate([u[hit], v[too], a]), "v": np.concatenate([u[hit], v[too], b]), "n": np.concatenate([count[hit], back[too], np.zeros(len(a), np.int64)])})

    cols = [*key, "mb", "qb", "member", "rep", "m", "e", "codes", "err", "home", "visits"]
    found = written(both.select(*cols).groupBy(*key, "mb", "qb").applyInArrow(compare, "u long, v long, n long"), "found")
    forget(rows)
    comp = components(found.select("u", "v"))
    counts = found.groupBy("u").agg(F.sum("n").alias("n"))
    done = classes.join(counts, classes.rep == counts.u, "left").join(comp, classes.rep == comp.node, "left")
    done = written(
        done.select("label", "dim", "e", (F.coalesce("n", F.lit(0)) + F.col("m") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id")), "classes"
    )
    linked = units.join(done, ["label", "dim", "e"]).groupBy("vec_id").agg(F.max("n_links").alias("n_links"), F.min("component_id").alias("component_id"))
    out = vectors.select(F.col("vec_id").cast("long").alias("vec_id")).join(linked, "vec_id", "left")
    out = out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.col("vec_id") == F.col("component_id"))


def op1_embeddings(vectors: DataFrame) -> DataFrame:
    """near_duplicates at its defaults."""
    return near_duplicates(vectors)
