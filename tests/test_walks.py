"""Walks over pairs inside tasks: equal to plain plans and to SQL, and no pair is shuffled."""

import hashlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from pairsieve.functions import hashing, keys
from pairsieve.operators import cleaning, pairs, sieves, walks
from pairsieve.plans import measures
from tests.test_cells import MANY, blocks_of, shuffled
from tests.test_measures_cells import many  # noqa: F401 (a fixture)

IDS = [0, 1, 9, 10, 12345, 10**9, 2**62, -1, -(2**63), 2**63 - 1]


def test_hashes_equal_those_of_columns(spark):
    i, j = (np.array(c, np.int64) for c in zip(*[(x, y) for x in IDS for y in IDS], strict=True))
    df = spark.createDataFrame(list(zip(i.tolist(), j.tolist(), strict=True)), "i long, j long").coalesce(1)
    a, b = keys.halves(F.col("i"), F.col("j"), "xxhash")
    got = df.select(a, b, keys.shard(F.col("i"), F.col("j"), 670, "xxhash"), F.pmod(F.xxhash64("i"), F.lit(7))).collect()
    assert [tuple(r) for r in got] == list(zip(*(x.tolist() for x in (*hashing.halves(i, j), hashing.shard(i, j, 670), hashing.tile(i, 7))), strict=True))
    ids = np.array(IDS, np.int64)
    places = np.array([(x, y) for x in range(len(IDS)) for y in range(len(IDS))])
    want = [int(hashlib.md5(b"%d:%d" % (x, y)).hexdigest()[:14], 16) for x in IDS for y in IDS]
    assert hashing.PairDigests(ids).halves(places[:, 0], places[:, 1]).tolist() == want


@pytest.mark.parametrize("name", ["c11_error_curve", "c12_similarity_by_position"])
def test_no_pair_is_shuffled(spark, many, name):  # noqa: F811
    import __spark_entry__ as E

    before = set(shuffled(spark))
    df = E.queries()[name](spark, many)
    got = sorted(tuple(r) for r in df.collect())
    assert sum(n for s, n in shuffled(spark).items() if s not in before) < MANY * (MANY - 1) // 4
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{many}/documents.parquet/*.parquet'")
    want = con.execute(E.oracle_sql()[name])
    assert [c[0] for c in want.description] == df.columns
    assert got == sorted(want.fetchall()) and got


LISTS = {"a": list(range(23)), "b": [1, 5, 9], "c": [2, 3], "d": [9, 5, 2**40], "e": [*range(3, 19, 2), -7]}
SIDES = {e: e % 2 for e in (*range(23), -7)}


@pytest.mark.parametrize("mode", ["dirty", "clean_clean"])
@pytest.mark.parametrize("lists", [LISTS, {"a": [1]}, {}])
def test_pairs_by_entity_and_in_order(spark, mode, lists, monkeypatch):
    off = pairs.offer(cleaning.purge(blocks_of(spark, lists, SIDES if mode == "clean_clean" else None), mode), mode)
    every = sorted(map(tuple, off.pairs.select("o", "i", "j").collect()))
    firsts = sorted(map(tuple, sieves.exact_set(off.pairs).select("o", "i", "j").collect()))
    n = {}
    for o, i, _ in firsts:
        n[o, i] = n.get((o, i), 0) + 1
    for tiles in (1, 3, None):
        assert {(r.o, r.i): r.n for r in walks.counts(off, tiles=tiles).collect()} == n
    got = walks.in_order(off, 2, lambda g, p: (pa.RecordBatch.from_arrays([pa.array(np.full(len(j), g)), pa.array(np.repeat(i, n)), pa.array(j)], ["g", "i", "j"]) for i, n, j in p), "g long, i long, j long").collect()
    for g in range(2):
        assert [(r.i, r.j) for r in got if r.g == g] == [x[1:] for x in every]
    some = spark.createDataFrame([(i, j, (i + j) % 10 / 10) for _, i, j in firsts[::3]] + [(100, 101, 0.5)], "i long, j long, score double")
    want = sorted((x + 1, i, j, (i + j) % 10 / 10) for x, (_, i, j) in list(enumerate(firsts))[::3])
    assert sorted(map(tuple, measures.alike_by_position(off, some).collect())) == want
    m = 17
    for buckets in (1, 4, 10, 400):
        size, more = divmod(len(firsts), buckets)
        cuts = np.cumsum([0, *(size + (b < more) for b in range(buckets))])
        taken, curve = set(), []
        for b in range(buckets):
            one = [int(hashlib.md5(b"%d:%d" % x[1:]).hexdigest()[:14], 16) % m for x in firsts[cuts[b] : cuts[b + 1]]]
            tn = len(set(one) - taken)
            taken |= set(one)
            if one:
                curve.append((b + 1, tn, len(one) - tn, (len(one) - tn) / len(one)))
        if buckets in (4, 400) and not firsts:
            continue
        got = measures.filtered_curve(off, m, buckets)
        assert got.dtypes == [("bucket", "int"), ("tn", "bigint"), ("fp", "bigint"), ("error", "double")]
        assert sorted(map(tuple, got.collect())) == curve


SPACES = [sieves.Bloom(), sieves.Bloom(0.1, shards=40), sieves.Bloom(0.8, shards=400_000), sieves.Scalable(), sieves.Scalable(0.02, 0.3, sigma=1, shards=5), sieves.Scalable(0.1, 0.5, full_rule="count"), sieves.HashSet()]


@pytest.mark.parametrize("sieve", SPACES, ids=str)
def test_space_shuffles_no_pair(spark, many, sieve):  # noqa: F811
    """Equal to what dictionaries fed with shuffled pairs report."""
    from pairsieve.functions import bloom as B
    from pairsieve.operators.sieves import KeySet, _sum, by_dictionary
    from pairsieve.plans import planner
    from pairsieve.plans.settings import SETTINGS

    off = SETTINGS["S5"].offered(spark, many)
    before = set(shuffled(spark))
    got = sieve.space(off).collect()
    most = MANY * (MANY - 1) // 4
    if getattr(sieve, "shards", None) != 400_000:  # where not all shards have pairs, all pairs are looked at
        assert sum(n for s, n in shuffled(spark).items() if s not in before) < most
    if isinstance(sieve, sieves.HashSet):
        want = by_dictionary(off.pairs, KeySet, planner.shards_for(off.total, 0.5), report=True)
    elif isinstance(sieve, sieves.Bloom) and sieve.shards == 400_000:
        n, (m, _) = off.pairs.select(keys.shard(F.col("i"), F.col("j"), 400_000, "xxhash")).distinct().count(), B.size(off.total / 400_000, 0.8)
        assert [tuple(r) for r in got] == [(n * m, n * ((m + 7) // 8), 1)] and n < 400_000
        return
    else:
        want = sieve._run(off, report=True)
    assert got == _sum(want).collect() and got[0].bytes > 0


@pytest.mark.parametrize("lists", [LISTS, {"a": [1]}, {}])
def test_space_of_edge_blocks(spark, lists):
    from pairsieve.operators.sieves import KeySet, _sum, by_dictionary
    from pairsieve.plans import planner

    for mode, side in (("dirty", None), ("clean_clean", SIDES)):
        off = pairs.offer(cleaning.purge(blocks_of(spark, lists, side), mode), mode)
        for sieve in (sieves.Bloom(), sieves.Scalable(0.1)):
            assert sieve.space(off).collect() == _sum(sieve._run(off, report=True)).collect()
        assert sieves.HashSet().space(off).collect() == _sum(by_dictionary(off.pairs, KeySet, planner.shards_for(off.total, 0.5), report=True)).collect()


def test_marks_in_parts(spark, many, monkeypatch):  # noqa: F811
    """Many parts of positions, and positions sent in many pieces, give the same curve."""
    from pairsieve.plans.settings import SETTINGS

    off = SETTINGS["S5"].offered(spark, many)
    want = sorted(map(tuple, measures.filtered_curve(off, 100_003).collect()))
    monkeypatch.setattr(walks, "PART", 9000)
    monkeypatch.setattr(walks, "SORTED", 5000)
    assert sorted(map(tuple, measures.filtered_curve(off, 100_003).collect())) == want
    assert sum(r[1] for r in want) == len({int(hashlib.md5(b"%d:%d" % (i, j)).hexdigest()[:14], 16) % 100_003 for i in range(MANY) for j in range(i + 1, MANY)})


@pytest.mark.parametrize("mode", ["dirty", "clean_clean"])
@pytest.mark.parametrize("lists", [LISTS, {"a": [1]}, {}])
def test_first_common_blocks_in_tasks(spark, mode, lists):
    """Pairs are in the first block of both lists, and no plan of Spark's joins members with members."""
    off = pairs.offer(cleaning.purge(blocks_of(spark, lists, SIDES if mode == "clean_clean" else None), mode), mode)
    want = sorted(map(tuple, sieves.exact_set(off.pairs).select("o", "i", "j").collect()))
    for tiles in (1, 3, None):
        assert sorted(map(tuple, walks.first_common(off, tiles).collect())) == want
    got = sieves.lowest_common_block(off.labelled, "intersect")
    assert got.columns == ["o", "block_key", "i", "j"] and "array_intersect" not in got._jdf.queryExecution().toString()
    assert sorted(tuple(r) for r in got.select("o", "i", "j").collect()) == want
    assert sorted(map(tuple, off.keyed(got).select("block_key", "i", "j").collect())) == sorted((r.block_key, r.i, r.j) for r in off.keyed(sieves.exact_set(off.pairs)).collect())
