"""Queries over all pairs of large blocks: no pair is shuffled, and results equal those of the plain plans."""

import duckdb
import pytest

from pairsieve.operators import blocking, cells, cleaning, pairs, sieves

#: Documents that share one line: 179,700 pairs from 600 members.
MANY = 600
NAMES = [
    "b1_hash_set",
    "b1_hash_set_window",
    "b2_lowest_common_intersect",
    "b2_lowest_common_lookup",
    "b2_lowest_common_prefix",
    "b3_nothing",
    "b5_weighted_cnp",
    "b5_weighted_wep",
    "c2_space",
    "c6_redundancy",
    "a5_min_by",
    "a9_bitmap_fill",
    "f2_md5_position",
]


@pytest.fixture(scope="module")
def many(spark, tmp_path_factory):
    line = "this is the one line that all of the documents have"
    rows = [(n, f"{line}\n{'line that a few have in common %d' % (n % 7 if n < 40 else n)}\nand a line of their own, number {n}") for n in range(MANY)]
    d = str(tmp_path_factory.mktemp("many"))
    spark.createDataFrame(rows, "doc_id long, text string").coalesce(1).write.parquet(f"{d}/documents.parquet")
    return d


def shuffled(spark) -> dict[int, int]:
    """Rows written to shuffles, by stage."""
    jvm, store = spark._jvm, spark.sparkContext._jsc.sc().statusStore()
    stages = store.stageList(jvm.java.util.ArrayList(), False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
    return {stages.apply(n).stageId(): stages.apply(n).shuffleWriteRecords() for n in range(stages.size())}


@pytest.mark.parametrize("name", NAMES)
def test_no_pair_is_shuffled(spark, many, name):
    import __spark_entry__ as E

    before = set(shuffled(spark))
    got = E.queries()[name](spark, many)
    rows = sorted(map(tuple, got.collect()), key=repr)
    assert sum(n for stage, n in shuffled(spark).items() if stage not in before) < MANY * (MANY - 1) // 8
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{many}/documents.parquet/*.parquet'")
    want = con.execute(E.oracle_sql()[name])
    assert got.columns == [c[0] for c in want.description] and rows == sorted(want.fetchall(), key=repr)


def blocks_of(spark, lists, sides=None):
    rows = [(k, e, (sides or {}).get(e, 0)) for k, es in lists.items() for e in es]
    return spark.createDataFrame(rows, "block_key string, entity_id long, side int")


def test_cells_give_the_same_pairs(spark):
    lists = {"a": list(range(23)), "b": [1, 5, 9], "c": [2, 3], "d": [9, 5, 2**40]}
    for mode, side in (("dirty", {}), ("clean_clean", {e: e % 2 for e in range(23)})):
        off = pairs.offer(cleaning.purge(blocks_of(spark, lists, side), mode), mode)
        want = sorted(map(tuple, sieves.exact_set(off.pairs).select("o", "i", "j").collect()))
        keyed = sorted((r.block_key, r.i, r.j) for r in off.keyed(sieves.exact_set(off.pairs)).collect())
        for tiles in (1, 3, 8):
            assert sorted(map(tuple, cells.firsts(off, tiles=tiles).collect())) == want
            assert sorted((r.block_key, r.i, r.j) for r in cells.firsts(off, True, tiles).collect()) == keyed
            assert cells.distinct_pairs(off, tiles).first()[0] == len(want)
            assert sorted(map(tuple, cells.firsts_window(off, tiles).select("o", "i", "j").collect())) == want
            n = {(r.i, r.j): r.weight for r in sieves.weighted_edges(off.pairs, prune="wep").collect()}
            assert {(r.i, r.j): r.weight for r in cells.weights(off, off.total / len(want), tiles).collect()} == n


@pytest.mark.parametrize("lists", [{}, {"a": [1]}, {"k": [2**62, 2**62 + 1]}])
def test_cells_of_edge_blocks(spark, lists):
    off = pairs.offer(cleaning.purge(blocks_of(spark, lists)))
    want = [(0, 2**62, 2**62 + 1)] if "k" in lists else []
    for got in (cells.firsts(off), sieves.HashSet("cells").select(off), cells.firsts_window(off).select("o", "i", "j"), sieves.CommonBlock("prefix").select(off.labelled).select("o", "i", "j")):
        assert list(map(tuple, got.collect())) == want
    assert cells.distinct_pairs(off).first()[0] == len(want) == cells.weights(off).count()
    assert sieves.weighted_cells(off, "cnp").count() == len(want)


def test_pages_of_a_filter(spark):
    p = blocking.line_blocks(blocking.profiles(spark.createDataFrame([(n, "a line of twenty chars\nor more") for n in range(40)], "doc_id long, text string"), "doc_id"))
    off = pairs.offer(cleaning.purge(p))
    for m, k in ((40000, 3), (64, 2), (1 << 15, 1)):
        want, got = sieves.build_filter(off.pairs, m, k), cells.filter_pages(off, m, k)
        assert sorted((r.page, bytes(r.bits)) for r in got.collect()) == sorted((r.page, bytes(r.bits)) for r in want.collect())


def test_self_join_of_one_key_has_many_tasks(spark, tmp_path):
    import __spark_entry__ as E

    d = str(tmp_path)
    rows = [(n, 3, "A") for n in range(2000)] + [(5000, None, "A"), (5001, None, "A"), (5002, 4, None), (5003, 4, "B")]
    spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_mktsegment string").write.parquet(f"{d}/customer.parquet")
    got = E.queries()["j1_self_equi"](spark, d)
    assert got.count() == 2000 * 1999 // 2 == got.distinct().where("i < j").count()
    assert got.rdd.getNumPartitions() > 4
