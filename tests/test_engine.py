"""The engine: sizing, hand-made blocks, equivalence of engines, reference figures, edge cases."""

import math
from itertools import combinations

import pytest
import xxhash

from pairsieve.functions import bloom as B
from pairsieve.operators import blocking, cleaning, match, pairs, sieves
from pairsieve.plans import measures, planner, presets
from pairsieve.plans.scratch import written
from pairsieve.plans.settings import SETTINGS, truth

SF = "/root/testdata/sf0.01"


def blocks_of(spark, lists, sides=None):
    rows = [(k, e, (sides or {}).get(e, 0)) for k, es in lists.items() for e in es]
    return spark.createDataFrame(rows, "block_key string, entity_id long, side int")


def keyed(df, offered=None):
    return sorted((r.block_key, r.i, r.j) for r in (offered.keyed(df) if offered else df).collect())


@pytest.fixture(scope="module")
def s5(spark):
    b = written(SETTINGS["S5"].blocks(spark, SF), "blocks")
    return b, written(pairs.enumerate_pairs(b), "pairs"), written(truth(spark, SF, SETTINGS["S5"]), "truth")


def found(accepted, t):
    return measures.recall(accepted, t).first()["found"]


# -- arithmetic ------------------------------------------------------------------------------------------------------


def test_sizing():
    assert B.bits(1000, 0.1) == 4784 and B.bits(1000, 0.5) == 1440 and B.bits(1000, 0.8) == 464
    assert B.bits(1000, 0.8, "exact") == 622
    assert [B.hashes(p) for p in (0.1, 0.5, 0.8)] == [3, 1, 1]
    with pytest.raises(ValueError):
        B.bits(10, 1.0)


def test_growing_list_of_filters():
    a, b = B.stages(100, 0.5, n=3), B.stages(100, 0.5, tightening="printed", n=3)
    assert [x.p for x in a] == pytest.approx([0.5, 0.45, 0.405]) and [x.p for x in b] == pytest.approx([0.5, 0.5, 0.45])
    assert [x.s for x in a] == [100, 200, 400] and [x.s for x in B.stages(100, 0.5, sigma=1, n=3)] == [100] * 3
    assert B.compound_bound(0.1, 0.9) == pytest.approx(1.0) and B.compound([0.5, 0.5]) == 0.75
    for bad in ({"theta": 1.0}, {"theta": 0.0}, {"sigma": 0.5}, {"tightening": "x"}):
        with pytest.raises(ValueError):
            B.stages(100, 0.5, **bad)


def test_published_brute_force_counts():
    assert (measures.brute_force(1354, 3039), measures.brute_force(9763), measures.brute_force(27615, 23182)) == (4114806, 47653203, 640170930)
    assert measures.gain(71, [103, 112]) == pytest.approx(0.3107, abs=1e-4)


def test_planner():
    assert planner.choose(10**6, need_all=True).sieve == "lowest_common_block"
    assert planner.choose(10**6, 95 * 10**4, match_us=0.5).sieve == "none"
    assert planner.choose(10**6, 2 * 10**5).sieve == "scalable_bloom" and planner.choose(10**6, 9 * 10**5).sieve == "bloom"
    with pytest.raises(ValueError):
        planner.check_memory(10**13, 0.5, 10, 100)
    assert planner.shards_for(10**5, 0.5) == planner.LEAST_SHARDS and planner.shards_for(10**13, 0.5) > 10**6
    planner.check_memory(10**13, 1e-6, planner.shards_for(10**13, 1e-6), 256)
    assert presets.recommended("bloom")["p_max"] == (0.5, 0.8)


# -- hand-made blocks ------------------------------------------------------------------------------------------------

TINY = {"a": [1, 2], "b": [1, 2, 3], "c": [1, 2, 3, 4]}


def test_tiny_dirty(spark):
    b = cleaning.purge(blocks_of(spark, TINY))
    p = pairs.enumerate_pairs(b)
    want = [("a", 1, 2), ("b", 1, 3), ("b", 2, 3), ("c", 1, 4), ("c", 2, 4), ("c", 3, 4)]
    assert p.count() == 10 and pairs.comparisons(b) == 10
    assert measures.redundancy(p).first()["redundancy"] == pytest.approx(0.4)
    for got in (sieves.exact_set(p), sieves.exact_set_window(p), sieves.bloom(p, 1e-9, engine="sharded", shards=4)):
        assert keyed(got) == want
    off = pairs.offer(b)
    assert (off.total, off.largest, off.entries) == (10, 4, 9)
    for sieve in (sieves.HashSet(), *map(sieves.CommonBlock, ("lookup", "prefix", "intersect")), sieves.Bloom(1e-9), sieves.Scalable(p0=1e-9), sieves.Dictionary(sieves.KeySet, 3)):
        assert keyed(sieve.select(off), off) == want
    assert sieves.Nothing().select(off).count() == 10


def test_tiny_two_sources(spark):
    b = cleaning.purge(blocks_of(spark, {"a": [1, 5], "b": [1, 2, 5], "c": [1, 2]}, {5: 1}), "clean_clean")
    p = pairs.enumerate_pairs(b, "clean_clean")
    assert keyed(p) == [("a", 1, 5), ("b", 1, 5), ("b", 2, 5)]
    off = pairs.offer(b, "clean_clean")
    for how in ("lookup", "prefix", "intersect"):
        assert keyed(sieves.lowest_common_block(off, how), off) == keyed(sieves.exact_set(p)) == [("a", 1, 5), ("b", 2, 5)]


def test_orders(spark):
    b = cleaning.purge(blocks_of(spark, TINY))
    assert {r[0] for r in keyed(sieves.exact_set(pairs.enumerate_pairs(b, order="desc")))} == {"c"}
    one, two = (keyed(sieves.exact_set(pairs.enumerate_pairs(b, order="random", seed=7))) for _ in range(2))
    assert one == two


@pytest.mark.parametrize("lists", [{}, {"a": [1]}, {"a": [1, 1]}, {"k": [2**62, 2**62 + 1], "é 漢": [2**62, 2**62 + 1]}, {f"b{n}": [1, 2, 3] for n in range(6)}])
def test_edge_blocks(spark, lists):
    b = cleaning.purge(blocks_of(spark, lists).distinct())
    p = pairs.enumerate_pairs(b)
    want = {x for es in lists.values() for x in combinations(sorted(set(es)), 2)}
    off = pairs.offer(b)
    for got in (sieves.exact_set(p), *(sieves.lowest_common_block(off, how) for how in ("auto", "prefix")), sieves.HashSet().select(off), sieves.bloom(p, 1e-6, s=100, engine="relational"), sieves.scalable_bloom(p, s0=100, p0=1e-6, shards=2)):
        assert {(r.i, r.j) for r in got.collect()} == want


def test_tiles_give_the_same_pairs(spark):
    lists = {"a": list(range(23)), "b": [1, 5, 9], "c": [2, 3]}
    for mode, side in (("dirty", {}), ("clean_clean", {e: e % 2 for e in range(23)})):
        b = cleaning.purge(blocks_of(spark, lists, side), mode)
        want, off = keyed(pairs.enumerate_pairs(b, mode)), pairs.offer(b, mode, tile=4)
        assert keyed(pairs.enumerate_pairs(b, mode, tile=4)) == want == keyed(off.pairs, off)
        for how in ("lookup", "prefix"):
            assert keyed(sieves.lowest_common_block(off, how), off) == keyed(sieves.exact_set(off.pairs), off)


def test_profiles_of_any_schema(spark):
    df = spark.createDataFrame([(1, "Ab ab", None, 3), (2, None, "x-y", 3), (3, None, None, None)], "id long, a string, b string, n int")
    p = blocking.profiles(df, "id")
    got = {r.entity_id: (dict(r.attrs), sorted(r.tokens)) for r in p.collect()}
    assert got == {1: ({"a": "Ab ab", "n": "3"}, ["3", "ab"]), 2: ({"b": "x-y", "n": "3"}, ["3", "x", "y"]), 3: ({}, [])}
    assert match.decide(spark.createDataFrame([(1, 2), (1, 3)], "i long, j long"), p).where("is_match").count() == 0


# -- engines and reference figures -----------------------------------------------------------------------------------


def test_s5_counts(s5):
    _, p, t = s5
    assert p.count() == 12292 and sieves.exact_set(p).count() == 11322
    assert t.count() == 191 and found(p, t) == 167


@pytest.mark.parametrize(("q", "accepted", "kept"), [(0.1, 11043, 167), (0.5, 8430, 165), (0.8, 4913, 164)])
def test_bloom_engines_agree(s5, q, accepted, kept):
    _, p, t = s5
    a = written(sieves.bloom(p, q, engine="relational", family="md5"), "a")
    b = sieves.bloom(p, q, engine="sequential", family="md5")
    assert a.count() == accepted and found(a, t) == kept and keyed(a) == keyed(b)
    assert abs(accepted - B.expected_accepted(11322, *B.size(12292, q))) < 0.03 * accepted


def test_sharded_equals_relational_by_shard(s5):
    _, p, t = s5
    m, k = B.size(12292 / 16, 0.5)
    a = sieves.bloom(p, 0.5, engine="sharded", shards=16, family="md5")
    assert keyed(a) == keyed(sieves.bloom_relational(p, m, k, "md5", by_shard=16))
    assert abs(a.count() - 8430) < 0.03 * 8430 and abs(found(a, t) - 165) <= 5


@pytest.mark.parametrize(("f", "q", "accepted", "kept", "n"), [(0.5, 0.5, 6844, 162, 2), (0.1, 0.3, 6453, 166, 3), (0.01, 0.5, 1706, 99, 5)])
def test_scalable_engines_agree(s5, f, q, accepted, kept, n):
    _, p, t = s5
    a = written(sieves.scalable_bloom(p, s0_fraction=f, p0=q, engine="sequential", family="md5"), "a")
    b, stages = sieves.scalable_relational(p, B.Growth(f * 12292, q), family="md5")
    assert a.count() == accepted and found(a, t) == kept and stages == n and keyed(a) == keyed(b)


def test_scalable_count_rule_engines_agree(s5):
    _, p, _ = s5
    a = sieves.scalable_bloom(p, p0=0.3, full_rule="count", engine="sequential", family="md5")
    assert keyed(a) == keyed(sieves.scalable_relational(p, B.Growth(0.5 * 12292, 0.3), "count", "md5")[0])


def test_list_that_never_fills_is_one_filter(s5):
    _, p, _ = s5
    a = sieves.scalable_bloom(p, s0=12292 * 4, p0=0.5, engine="sequential", family="md5")
    assert keyed(a) == keyed(sieves.bloom(p, 0.5, s=12292 * 4, engine="sequential", family="md5"))


def test_ascending_order_keeps_more(s5, spark):
    b, _, t = s5
    kept = {h: found(sieves.bloom(pairs.enumerate_pairs(b, order=h), 0.8, s=12292, engine="relational", family="md5"), t) for h in ("asc", "desc", "random")}
    assert kept == {"asc": 164, "desc": 24, "random": 57}


def test_chain_equals_sieve_alone(s5):
    b, p, _ = s5
    off = pairs.offer(b)
    assert keyed(sieves.chain(off, p_max=0.5, engine="relational", family="md5"), off) == keyed(sieves.bloom(p, 0.5, engine="relational", family="md5"))


def test_ranked_pairs_give_the_same_as_keyed_ones(s5):
    b, p, _ = s5
    off = pairs.offer(b)
    assert off.total == 12292 and keyed(off.pairs, off) == keyed(p)
    for layer, plain in (
        (sieves.Bloom(0.1, engine="sequential", family="md5"), sieves.bloom(p, 0.1, engine="sequential", family="md5")),
        (sieves.Scalable(0.1, 0.3, engine="relational", family="md5"), sieves.scalable_bloom(p, s0_fraction=0.1, p0=0.3, engine="sequential", family="md5")),
    ):
        assert keyed(layer.select(off), off) == keyed(plain)


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_bloom_sieves_shuffle_pairs_once_and_never_group_them(s5):
    b, _, _ = s5
    off = pairs.offer(b)
    for sieve in (sieves.Bloom(0.5), sieves.Scalable()):
        plan, base = _plan(sieve.select(off)), _plan(off.pairs)
        assert "Aggregate" not in plan and plan.count("MapInArrow") == 1
        assert plan.count("Exchange ") - plan.count("ReusedExchange ") - plan.count("BroadcastExchange ") == base.count("Exchange ") - base.count("ReusedExchange ") - base.count("BroadcastExchange ") + 1
    assert "SortAggregate" not in _plan(sieves.HashSet().select(off))


def _xx(i, j, family):
    """Spark's hashes of a pair by the xxhash library: every column's bytes, seeded by the hash so far."""
    h = 42
    for x in (i, j) if family == "a" else (j, b"b", i):
        h = xxhash.xxh64_intdigest(x if isinstance(x, bytes) else x.to_bytes(8, "little", signed=True), h)
    return h & ((1 << 56) - 1)


def _shard_of(i, j, n):
    h = 42
    for x in (b"shard", i, j):
        h = xxhash.xxh64_intdigest(x if isinstance(x, bytes) else x.to_bytes(8, "little", signed=True), h)
    return (h - (1 << 64) if h >> 63 else h) % n


@pytest.mark.parametrize("growing", [False, True])
def test_default_engine_against_a_loop(s5, growing):
    """The production family and engine, one pair at a time with sets for bits."""
    b, _, _ = s5
    off, shards = pairs.offer(b), 8
    seen, want = {}, []
    for o, i, j in sorted(map(tuple, off.pairs.collect())):
        filters = seen.setdefault(_shard_of(i, j, shards), [])
        st = [B.stages(0.05 * off.total / shards, 0.3, n=len(filters) + 2), [B.Stage(0, 0, 0.1, *B.size(off.total / shards, 0.1))] * 2][not growing]
        if not filters:
            filters.append(set())
        x, y = _xx(i, j, "a"), _xx(i, j, "b")
        places = [{(x + q * y) % s.m for q in range(s.k)} for s, _ in zip(st, filters, strict=False)]
        if any(pos <= f for pos, f in zip(places, filters, strict=True)):
            continue
        want.append((o, i, j))
        filters[-1] |= places[-1]
        if growing and len(filters[-1]) >= st[len(filters) - 1].limit:
            filters.append(set())
    sieve = sieves.Scalable(0.05, 0.3, shards=shards) if growing else sieves.Bloom(0.1, shards=shards)
    assert sorted(map(tuple, sieve.select(off).collect())) == want
    stages = max(len(f) for f in seen.values())
    assert sieve.space(off).first()["stages"] == (stages if growing else 1)


def test_planned_sieves(s5, spark):
    from pairsieve.plans.pipeline import planned

    off = pairs.offer(s5[0])
    assert planned(off, need_all=True) == sieves.CommonBlock() and planned(off, match_us=0.5) == sieves.Nothing()
    assert planned(off) == sieves.Bloom(0.5, shards=planner.LEAST_SHARDS)
    many = pairs.offer(cleaning.purge(blocks_of(spark, {f"b{n}": [1, 2, 3] for n in range(9)})))
    assert isinstance(planned(many), sieves.Scalable)


def test_space_is_what_is_held(s5):
    b, _, _ = s5
    off = pairs.offer(b)
    n = planner.LEAST_SHARDS
    m = B.size(off.total / n, 0.5)[0]
    assert tuple(sieves.Bloom(0.5).space(off).first()) == (n * m, n * ((m + 7) // 8), 1)
    assert sieves.Nothing().space(off).first()["bytes"] == 0
    assert sieves.HashSet().space(off).first()["bytes"] > 60 * 11322
    assert sieves.CommonBlock().space(off).first()["bytes"] >= 8 * off.entries


def test_lists_grow_as_far_as_they_must(s5):
    b, _, _ = s5
    off = pairs.offer(b)
    sieve = sieves.Scalable(0.01, 0.05, sigma=1, engine="sequential")
    assert sieve.space(off).first()["stages"] > 24


def test_outcomes_add_up(s5):
    _, p, t = s5
    a = sieves.bloom(p, 0.5, engine="relational", family="md5")
    got = {(r.outcome, r.detail): r.n for r in measures.outcome_counts(measures.outcomes(p, a, t)).collect()}
    assert got["tn", "tn"] == 8430 and got["fp", "miss_match"] == 2
    assert got["tn", "tn"] + got["fp", "miss_match"] + got["fp", "pruned_superfluous"] == 11322
    curve = [r.error for r in measures.error_curve(measures.outcomes(p, a, t)).orderBy("bucket").collect()]
    assert curve[0] < curve[4] < curve[-1]


@pytest.mark.parametrize("conf", [("1", "true"), ("8", "false"), ("50", "true")])
def test_results_do_not_depend_on_partitioning(s5, spark, conf):
    _, p, _ = s5
    old = spark.conf.get("spark.sql.shuffle.partitions"), spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.shuffle.partitions", conf[0])
    spark.conf.set("spark.sql.adaptive.enabled", conf[1])
    try:
        got = keyed(sieves.bloom(p.repartition(int(conf[0])), 0.5, s=12292, shards=8, family="md5"))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", old[0])
        spark.conf.set("spark.sql.adaptive.enabled", old[1])
    assert got == keyed(sieves.bloom(p, 0.5, s=12292, shards=8, family="md5"))


def test_filter_pages_have_no_false_negative(s5):
    _, p, _ = s5
    u = sieves.exact_set(p).select("i", "j")
    some = u.where("i % 2 = 0")
    out = sieves.probe_filter(u, sieves.build_filter(some, 60000, 3), 60000, 3)
    assert out.where("i % 2 = 0 AND NOT maybe").count() == 0
    wrong, n = out.where("i % 2 = 1 AND maybe").count(), out.where("i % 2 = 1").count()
    assert wrong / n < 2 * (1 - math.exp(-3 * some.count() / 60000)) ** 3 + 0.01


def test_rotating_filters_against_a_loop(s5, spark):
    """Two generations of sets, one pair at a time in the order of the micro-batches."""
    import hashlib

    from pairsieve.queries.surface import t6

    _, p, _ = s5
    m, k = B.size(300, 0.1)
    state, want = {}, []
    for r in sorted(p.collect(), key=lambda r: (r.o, r.block_key, r.i, r.j)):
        h = hashlib.md5(f"{r.i}:{r.j}".encode()).hexdigest()
        x, y = int(h[:14], 16), int(h[14:28], 16)
        young, old, n = state.setdefault(int(h[28:32], 16) % 4, [set(), set(), 0])
        pos = {(x + q * y) % m for q in range(k)}
        if pos <= old or pos <= young:
            continue
        want.append((r.block_key, r.i, r.j))
        now = [young | pos, old, n + 1]
        state[int(h[28:32], 16) % 4] = [set(), now[0], 0] if now[2] == 300 else now
    assert keyed(t6(spark, SF)) == sorted(want)


def test_scratch_tables_are_swept(spark):
    from pairsieve.plans import scratch

    t = scratch.written(spark.range(3), "x")
    assert t.count() == 3 and scratch.sweep(spark) > 0
    with pytest.raises(Exception):
        t.count()


def test_submit_table_and_stream_sink(spark, tmp_path):
    rows = spark.createDataFrame([(1, 2, 0.5), (3, 4, 0.9)], "i long, j long, score double")
    match.submit_table(rows, "ps_matches", buckets=2)
    assert spark.table("ps_matches").count() == 2
    assert "bucket" in spark.sql("DESCRIBE EXTENDED ps_matches").where("lower(col_name) LIKE '%bucket%'").first()[0].lower()
    spark.sql("DROP TABLE ps_matches")
    match.submit(rows, "", "noop")
    with pytest.raises(ValueError):
        B.capacity(10, how="given")
    assert (B.capacity(10, 30, 7, 5, "pairs"), B.capacity(10, 30, 7, 5, "squares"), B.capacity(10, 30, 7, 5, "distinct_estimate"), B.capacity(10, 30, 7, 5, "given")) == (10, 30, 7, 5)


def test_wide_keys_tell_all_pairs_apart(spark):
    from pairsieve.functions.keys import pair_key
    from pyspark.sql import functions as F

    ids = [0, 1, 2**31, 2**62, 2**63 - 1]
    df = spark.createDataFrame([(a, b) for a in ids for b in ids], "i long, j long")
    for how in ("wide", "digest"):
        assert df.select(pair_key(F.col("i"), F.col("j"), how=how)).distinct().count() == 25


def test_registry_pairs_queries_with_sql():
    import __spark_entry__ as e

    q, s = e.queries(), e.oracle_sql()
    assert set(s) <= set(q) and len(q) > 120


def test_flagship_runs(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 22
