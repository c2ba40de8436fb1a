"""Operators that users of the sieves need around them: scans, predicates, joins, aggregates, windows, sets, functions, streams."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .. import sources, streaming
from ..functions import keys, sqlapi
from ..operators import blocking, cells, cleaning, ordering, pairs, sieves
from ..operators.ordering import ORDER
from ..plans.scratch import folder, written
from ..plans.settings import SETTINGS, truth
from ..sources import load
from . import sql
from .registry import query

S5 = SETTINGS["S5"]


def p5(spark, d):
    return S5.pairs(spark, d)


# -- scans -----------------------------------------------------------------------------------------------------------


@query("o1_scan_pruned", "SELECT doc_id, source FROM documents WHERE lang = 'fr' AND n_chars >= 300")
def o1(spark, d):
    return load(spark, d, "documents", ["doc_id", "source", "lang", "n_chars"]).where("lang = 'fr' AND n_chars >= 300").select("doc_id", "source")


@query("o2_json_csv_orc", "SELECT c_custkey, c_name FROM customer")
def o2(spark, d):
    df, out = load(spark, d, "customer", ["c_custkey", "c_name"]), None
    for fmt in ("json", "csv", "orc"):
        path = f"{folder(spark)}/o2-{fmt}"
        df.where(F.col("c_custkey") % 3 == ("json", "csv", "orc").index(fmt)).write.mode("overwrite").format(fmt).save(path)
        got = sources.read(spark, fmt, path, "c_custkey long, c_name string")
        out = got if out is None else out.unionByName(got)
    return out


@query("o3_truth_canonical", f"WITH {sql.truth()} SELECT DISTINCT i, j FROM tr")
def o3(spark, d):
    t = truth(spark, d, S5)
    return sources.truth(t.union(t.select("j", "i")))


@query("o4_partitioned_roundtrip", "SELECT p_partkey, p_brand, p_retailprice FROM part")
def o4(spark, d):
    path = f"{folder(spark)}/o4"
    load(spark, d, "part", ["p_partkey", "p_brand", "p_retailprice"]).write.mode("overwrite").partitionBy("p_brand").parquet(path)
    return spark.read.parquet(path).select("p_partkey", F.col("p_brand").cast("string").alias("p_brand"), "p_retailprice")


@query("o5_filter_pages_roundtrip", f"WITH {sql.pairs('S5')}, q AS (SELECT {sql.HALVES} FROM p) SELECT count(DISTINCT (ha + g * hb) % 58800) AS set_bits FROM q, range(3) r(g)")
def o5(spark, d):
    return sieves.filter_fill(written(sieves.build_filter(p5(spark, d), 58800, 3), "pages"))


@query("o8_synthetic_pairs", "WITH m AS (SELECT o_orderkey AS e, unnest([o_orderkey // 2, o_orderkey // 2 - 1]) AS b FROM orders), n AS (SELECT b, count(*) AS size FROM m WHERE b >= 0 GROUP BY b) SELECT size AS block_size, printf('b%09d', n.b) AS block_key, x.e AS i, y.e AS j FROM n JOIN m x ON x.b = n.b JOIN m y ON y.b = n.b AND x.e < y.e")
def o8(spark, d):
    return sources.window_pairs(load(spark, d, "orders", ["o_orderkey"]), "o_orderkey")


@query("o10_profile_map", "SELECT p_partkey AS entity_id, 'p_size' AS attribute, p_size::VARCHAR AS v FROM part UNION ALL SELECT p_partkey, 'p_brand', p_brand FROM part")
def o10(spark, d):
    p = blocking.profiles(load(spark, d, "part", ["p_partkey", "p_size", "p_brand"]), "p_partkey")
    return p.select("entity_id", F.explode("attrs").alias("attribute", "v"))


@query("o11_block_predicates", f"WITH {sql.blocks('S5')} SELECT k AS block_key, size::BIGINT AS size FROM st WHERE size BETWEEN 2 AND 4")
def o11(spark, d):
    return cleaning.stats(S5.blocks(spark, d)).where("size BETWEEN 2 AND 4").select("block_key", "size")


@query("o12_predicates", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'mid' ELSE 'large' END AS band, coalesce(nullif(p_brand, 'Brand#11'), 'none') AS brand FROM part WHERE p_name LIKE '%a%' AND p_size BETWEEN 5 AND 45 AND regexp_matches(p_type, '[A-Z]') AND p_brand NOT IN ('Brand#22')")
def o12(spark, d):
    band = F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "mid").otherwise("large")
    df = load(spark, d, "part").where("p_name LIKE '%a%' AND p_size BETWEEN 5 AND 45 AND p_type RLIKE '[A-Z]' AND p_brand NOT IN ('Brand#22')")
    return df.select("p_partkey", band.alias("band"), F.coalesce(F.nullif(F.col("p_brand"), F.lit("Brand#11")), F.lit("none")).alias("brand"))


@query("o13_threshold", "SELECT doc_id, n_chars / 1000.0::DOUBLE >= 2 AS long_text, round(1 / (1 + exp(-10 * (n_chars / 1000.0::DOUBLE - 2))), 6) AS probability FROM documents WHERE n_chars BETWEEN 1000 AND 3000")
def o13(spark, d):
    from ..functions.similarity import probability

    s = F.col("n_chars") / 1000
    return load(spark, d, "documents", ["doc_id", "n_chars"]).where("n_chars BETWEEN 1000 AND 3000").select("doc_id", (s >= 2).alias("long_text"), F.round(probability(s, 2.0), 6).alias("probability"))


@query("o14_sample")
def o14(spark, d):
    return load(spark, d, "documents", ["doc_id", "lang"]).sampleBy("lang", {"en": 0.1, "fr": 0.5, "de": 0.5, "es": 0.5}, seed=42)


@query("o15_posexplode", "SELECT doc_id, g - 1 AS pos, w[g] AS word FROM (SELECT doc_id, string_split(text, ' ') AS w, unnest(range(1, len(string_split(text, ' ')) + 1)) AS g FROM documents)")
def o15(spark, d):
    w = F.split("text", " ")
    return load(spark, d, "documents", ["doc_id", "text"]).select("doc_id", F.posexplode(w).alias("pos", "word")).withColumn("pos", F.col("pos").cast("long"))


# -- joins -----------------------------------------------------------------------------------------------------------


#: Tiles of the self-join's ids, which give 136 cells.
J1_TILES = 16


@query("j1_self_equi", "SELECT x.c_custkey AS i, y.c_custkey AS j FROM customer x JOIN customer y ON x.c_nationkey = y.c_nationkey AND x.c_mktsegment = y.c_mktsegment AND x.c_custkey < y.c_custkey")
def j1(spark, d):
    """Few keys of many rows each: the join is one of id lists by cells, so its tasks are as many as the pairs need, and
    only half of a key's pairs are made."""
    c = load(spark, d, "customer", ["c_custkey", "c_nationkey", "c_mktsegment"]).where("c_custkey IS NOT NULL AND c_nationkey IS NOT NULL AND c_mktsegment IS NOT NULL")
    b = c.select(F.concat_ws("|", F.col("c_nationkey").cast("string"), "c_mktsegment").alias("block_key"), F.col("c_custkey").cast("long").alias("entity_id"), F.lit(0).cast("tinyint").alias("side"))
    off = pairs.offer(cleaning.purge(b))
    return cells.pairs_of(off, cells.cells(off, J1_TILES)).select("i", "j")


@query("j2_broadcast_nation", "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def j2(spark, d):
    n = load(spark, d, "nation").join(load(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return load(spark, d, "supplier", ["s_suppkey", "s_nationkey"]).join(n, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name", "r_name")


@query("j3_merge_hint", "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey")
def j3(spark, d):
    return load(spark, d, "orders", ["o_orderkey", "o_custkey"]).hint("merge").join(load(spark, d, "customer", ["c_custkey", "c_name"]), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name")


@query("j3_shuffle_hash_hint", "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey")
def j3h(spark, d):
    return load(spark, d, "orders", ["o_orderkey", "o_custkey"]).join(load(spark, d, "customer", ["c_custkey", "c_name"]).hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name")


@query("j4_theta", "SELECT x.n_nationkey AS i, y.n_nationkey AS j FROM nation x JOIN nation y ON x.n_name < y.n_name AND x.n_regionkey <> y.n_regionkey")
def j4(spark, d):
    n = load(spark, d, "nation")
    return n.alias("x").join(n.alias("y"), F.expr("x.n_name < y.n_name AND x.n_regionkey <> y.n_regionkey")).select(F.col("x.n_nationkey").alias("i"), F.col("y.n_nationkey").alias("j"))


@query("j5_semi", f"WITH {sql.pairs('S5')}, {sql.truth()} SELECT tr.i, tr.j FROM tr WHERE EXISTS (SELECT 1 FROM p WHERE p.i = tr.i AND p.j = tr.j)")
def j5(spark, d):
    return sieves.shared(S5.offered(spark, d), truth(spark, d, S5)).select("i", "j")


@query("j6_anti", f"WITH {sql.pairs('S5')}, {sql.truth()} SELECT tr.i, tr.j FROM tr WHERE NOT EXISTS (SELECT 1 FROM p WHERE p.i = tr.i AND p.j = tr.j)")
def j6(spark, d):
    return truth(spark, d, S5).join(p5(spark, d), ["i", "j"], "left_anti")


@query("j7_full_outer", "SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, d.lang, l.quality FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id + 500")
def j7(spark, d):
    lab = load(spark, d, "labels", ["doc_id", "quality"]).select((F.col("doc_id") + 500).alias("k"), F.col("doc_id").alias("own"), "quality")
    return load(spark, d, "documents", ["doc_id", "lang"]).join(lab, F.col("doc_id") == F.col("k"), "full").select(F.coalesce("doc_id", "own").alias("doc_id"), "lang", "quality")


_NEAR = "SELECT x.event_id AS i, y.event_id AS j FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_id < y.event_id AND y.ts BETWEEN x.ts - INTERVAL 30 MINUTE AND x.ts + INTERVAL 30 MINUTE"


@query("j8_interval_events", _NEAR)
def j8(spark, d):
    """Range join: each event goes to its half-hour bucket and the next ones on either side, so the join is an equi-join."""
    e = load(spark, d, "events", ["event_id", "user_id", "ts"]).withColumn("s", F.unix_micros(F.col("ts").cast("timestamp")))
    width = 30 * 60 * 1_000_000
    b = F.floor(F.col("s") / width)
    x = e.select(F.col("event_id").alias("i"), "user_id", F.col("s").alias("x"), F.explode(F.array(b - 1, b, b + 1)).alias("b"))
    y = e.select(F.col("event_id").alias("j"), "user_id", F.col("s").alias("y"), b.alias("b"))
    return x.join(y, ["user_id", "b"]).where(f"i < j AND abs(x - y) <= {width}").select("i", "j")


@query("j9_asof_events", "SELECT a.event_id, max(b.event_id) AS view_id FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND b.event_type = 'view' AND (b.ts, b.event_id) < (a.ts, a.event_id) AND NOT EXISTS (SELECT 1 FROM events c WHERE c.user_id = a.user_id AND c.event_type = 'view' AND (c.ts, c.event_id) < (a.ts, a.event_id) AND (c.ts, c.event_id) > (b.ts, b.event_id)) WHERE a.event_type <> 'view' GROUP BY a.event_id")
def j9(spark, d):
    e = load(spark, d, "events", ["event_id", "user_id", "ts", "event_type"])
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("view_id", last).where("event_type <> 'view'").select("event_id", "view_id")


@query("j10_star", "SELECT n_name, count(*) AS n, sum(l_quantity)::DOUBLE AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name <> 'ASIA' GROUP BY n_name")
def j10(spark, d):
    n = load(spark, d, "nation").join(load(spark, d, "region").where("r_name <> 'ASIA'"), F.col("n_regionkey") == F.col("r_regionkey"))
    o = load(spark, d, "orders", ["o_orderkey", "o_custkey"]).join(load(spark, d, "customer", ["c_custkey", "c_nationkey"]), F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey"))
    out = load(spark, d, "lineitem", ["l_orderkey", "l_quantity"]).join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    return out.groupBy("n_name").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("double").alias("quantity"))


@query("j11_lateral_topk", "SELECT s_suppkey, c_custkey FROM supplier, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = s_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2)")
def j11(spark, d):
    load(spark, d, "supplier").createOrReplaceTempView("ps_supplier")
    load(spark, d, "customer").createOrReplaceTempView("ps_customer")
    return spark.sql("SELECT s_suppkey, c_custkey FROM ps_supplier, LATERAL (SELECT c_custkey FROM ps_customer WHERE c_nationkey = s_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2)")


@query("j12_exists", "SELECT doc_id FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND toxic = 1) AND lang IN (SELECT lang FROM documents GROUP BY lang HAVING count(*) > 120)")
def j12(spark, d):
    load(spark, d, "documents", ["doc_id", "lang"]).createOrReplaceTempView("ps_documents")
    load(spark, d, "labels").createOrReplaceTempView("ps_labels")
    return spark.sql("SELECT doc_id FROM ps_documents d WHERE EXISTS (SELECT 1 FROM ps_labels l WHERE l.doc_id = d.doc_id AND toxic = 1) AND lang IN (SELECT lang FROM ps_documents GROUP BY lang HAVING count(*) > 120)")


# -- aggregates ------------------------------------------------------------------------------------------------------


@query("a1_block_stats", f"WITH {sql.blocks('S1')} SELECT k AS block_key, n0, n1, size::BIGINT AS size, n0 * n1 AS comparisons FROM st")
def a1(spark, d):
    return cleaning.stats(SETTINGS["S1"].blocks(spark, d), "clean_clean")


@query("a2_inverted_index", f"WITH {sql.blocks('S5')} SELECT e AS entity_id, count(*) AS n_blocks, min(size)::BIGINT AS smallest FROM b GROUP BY e")
def a2(spark, d):
    off = S5.offered(spark, d)
    i = sieves.inverted_index(off).select("entity_id", F.size("ranks").cast("long").alias("n_blocks"), F.get("ranks", 0).alias("o"))
    return i.join(off.heads.select("o", F.col("block_size").alias("smallest")), "o").drop("o")


@query("a2_block_lists", f"WITH {sql.blocks('S5')} SELECT k AS block_key, string_agg(e::VARCHAR, ',' ORDER BY e) AS members FROM b GROUP BY k")
def a2l(spark, d):
    return cleaning.block_lists(S5.blocks(spark, d)).select("block_key", F.array_join(F.col("members").cast("array<string>"), ",").alias("members"))


@query("a3_multi_distinct", "SELECT lang, count(DISTINCT source) AS sources, count(DISTINCT text) AS texts FROM documents GROUP BY lang")
def a3(spark, d):
    return load(spark, d, "documents").groupBy("lang").agg(F.count_distinct("source").alias("sources"), F.count_distinct("text").alias("texts"))


@query("a4_approx")
def a4(spark, d):
    p = p5(spark, d).agg(F.approx_count_distinct(F.xxhash64("i", "j")).alias("distinct_pairs"), F.hll_sketch_estimate(F.hll_sketch_agg(F.xxhash64("i", "j"))).alias("hll"))
    q = cleaning.stats(S5.blocks(spark, d)).agg(F.approx_percentile("size", [0.5, 0.9, 0.99]).alias("block_sizes"))
    return p.crossJoin(q)


@query("a5_min_by", f"WITH {sql.pairs('S5')} SELECT i, j, arg_min(k, (size, k)) AS first_block FROM p GROUP BY i, j")
def a5(spark, d):
    return cells.first_keys(S5.offered(spark, d))


@query("a6_rollup", "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
def a6r(spark, d):
    return load(spark, d, "documents", ["lang", "source"]).rollup("lang", "source").agg(F.count("*").alias("n"))


@query("a6_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def a6c(spark, d):
    return load(spark, d, "lineitem", ["l_returnflag", "l_linestatus"]).cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


_SETS = "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {t} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"


@query("a6_grouping_sets", _SETS.format(t="orders"))
def a6g(spark, d):
    load(spark, d, "orders", ["o_orderstatus", "o_orderpriority"]).createOrReplaceTempView("ps_orders")
    return spark.sql(_SETS.format(t="ps_orders"))


@query("a7_filter_clause", "SELECT lang, count(*) FILTER (n_chars > 1000) AS long_texts, bool_or(n_chars > 20000) AS any_huge, bool_and(n_chars > 0) AS none_empty FROM documents GROUP BY lang")
def a7(spark, d):
    return load(spark, d, "documents", ["lang", "n_chars"]).groupBy("lang").agg(F.count_if(F.col("n_chars") > 1000).alias("long_texts"), F.bool_or(F.col("n_chars") > 20000).alias("any_huge"), F.bool_and(F.col("n_chars") > 0).alias("none_empty"))


@query("a8_pivot", "SELECT source, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'fr') AS fr FROM documents GROUP BY source")
def a8(spark, d):
    return load(spark, d, "documents", ["source", "lang"]).groupBy("source").pivot("lang", ["en", "fr"]).count().na.fill(0)


@query("a8_unpivot", "SELECT p_partkey, 'p_brand' AS attribute, p_brand AS v FROM part UNION ALL SELECT p_partkey, 'p_type', p_type FROM part")
def a8u(spark, d):
    return load(spark, d, "part", ["p_partkey", "p_brand", "p_type"]).unpivot("p_partkey", ["p_brand", "p_type"], "attribute", "v")


@query("a9_bitmap_fill", f"WITH {sql.pairs('S5')}, q AS (SELECT {sql.HALVES} FROM p) SELECT count(DISTINCT ha % 17701) AS set_bits FROM q")
def a9(spark, d):
    return sieves.filter_fill(cells.filter_pages(S5.offered(spark, d), 17701, 1))


@query("a10_moments", f"WITH {sql.blocks('S5')} SELECT round(avg(size), 6) AS mean, round(stddev_samp(size), 6) AS sd, max(size)::BIGINT AS largest, median(size)::DOUBLE AS med FROM st")
def a10(spark, d):
    s = cleaning.stats(S5.blocks(spark, d))
    return s.agg(F.round(F.avg("size"), 6).alias("mean"), F.round(F.stddev_samp("size"), 6).alias("sd"), F.max("size").alias("largest"), F.percentile("size", 0.5).alias("med"))


@query("a11_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 12")
def a11(spark, d):
    return load(spark, d, "orders", ["o_custkey"]).groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 12")


# -- windows ---------------------------------------------------------------------------------------------------------


@query("n1_ranking", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
def n1(spark, d):
    w, v = W.partitionBy("o_custkey").orderBy("o_orderkey"), W.partitionBy("o_custkey").orderBy("o_orderpriority")
    long = lambda c: c.cast("long")
    return load(spark, d, "orders").select("o_orderkey", long(F.row_number().over(w)).alias("rn"), long(F.rank().over(v)).alias("rk"), long(F.dense_rank().over(v)).alias("dr"))


@query("n2_ntile_progress", f"WITH {sql.pairs('S5')} SELECT i, j, k AS block_key, ntile(10) OVER (ORDER BY o, k, i, j)::INT AS decile FROM p")
def n2(spark, d):
    n = ordering.numbered(p5(spark, d))
    return n.select("i", "j", "block_key", ordering.tiles(F.col("ord"), n.count(), 10).alias("decile"))


@query("n3_lag_lead", "SELECT event_id, event_id - lag(event_id) OVER w AS back, lead(event_type) OVER w AS nxt, first_value(event_id) OVER w AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def n3(spark, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, d, "events", ["event_id", "user_id", "ts", "event_type"]).select("event_id", (F.col("event_id") - F.lag("event_id").over(w)).alias("back"), F.lead("event_type").over(w).alias("nxt"), F.first_value("event_id").over(w).alias("f"))


@query("n4_running_fill", f"WITH {sql.pairs('S5')}, {sql.bloom(0.5, 1)}, g AS (SELECT sh, pos, row_number() OVER (PARTITION BY pos ORDER BY o, k, i, j) AS rn, o, k, i, j FROM t) SELECT i, j, count(*) OVER (ORDER BY o, k, i, j) AS set_bits FROM g WHERE rn = 1")
def n4(spark, d):
    p = written(p5(spark, d), "pairs")
    a = sieves.bloom(p, 0.5, engine="relational", family="md5")
    return ordering.numbered(a).select("i", "j", (F.col("ord") + 1).alias("set_bits"))


@query("n5_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS hour_before FROM events")
def n5(spark, d):
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    w = W.partitionBy("user_id").orderBy("s").rangeBetween(-3_600_000_000, 0)
    return load(spark, d, "events", ["event_id", "user_id", "ts"]).withColumn("s", micros).select("event_id", F.count("*").over(w).alias("hour_before"))


@query("n5_moving_rows", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS 4 PRECEDING), 6) AS mean5 FROM events")
def n5r(spark, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return load(spark, d, "events", ["event_id", "user_id", "ts", "value"]).select("event_id", F.round(F.avg("value").over(w), 6).alias("mean5"))


@query("n6_inline_count", "SELECT doc_id, count(*) OVER (PARTITION BY source) AS in_source FROM documents")
def n6(spark, d):
    return load(spark, d, "documents", ["doc_id", "source"]).select("doc_id", F.count("*").over(W.partitionBy("source")).alias("in_source"))


# -- sorting, limits, sets -------------------------------------------------------------------------------------------


@query("k1_numbered", f"WITH {sql.pairs('S5')} SELECT i, j, k AS block_key, row_number() OVER (ORDER BY o, k, i, j) - 1 AS ord FROM p")
def k1(spark, d):
    from ..operators.ordering import numbered

    return numbered(p5(spark, d)).select("i", "j", "block_key", "ord")


@query("k2_limit_offset", "SELECT doc_id FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20 OFFSET 10")
def k2(spark, d):
    return load(spark, d, "documents", ["doc_id", "n_chars"]).orderBy(F.desc("n_chars"), "doc_id").offset(10).limit(20).select("doc_id")


@query("k3_topk_blocks", f"WITH {sql.blocks('S6')} SELECT k AS block_key, size::BIGINT AS size FROM st ORDER BY size DESC, k LIMIT 10")
def k3(spark, d):
    return cleaning.stats(SETTINGS["S6"].blocks(spark, d)).orderBy(F.desc("size"), "block_key").limit(10).select("block_key", "size")


@query("k4_topk_per_entity", f"WITH {sql.pairs('S5')}, c AS (SELECT i, j, count(*) AS n FROM p GROUP BY i, j), r AS (SELECT *, row_number() OVER (PARTITION BY i ORDER BY n DESC, j) AS rn FROM c) SELECT i, j, n FROM r WHERE rn <= 3")
def k4(spark, d):
    c = p5(spark, d).groupBy("i", "j").agg(F.count("*").alias("n"))
    return c.withColumn("rn", F.row_number().over(W.partitionBy("i").orderBy(F.desc("n"), "j"))).where("rn <= 3").select("i", "j", "n")


@query("k5_budget", f"WITH {sql.pairs('S5')}, {sql.first()} SELECT i, j FROM u ORDER BY o, k, i, j LIMIT 500")
def k5(spark, d):
    return sieves.exact_set(p5(spark, d)).orderBy(*ORDER).limit(500).select("i", "j")


@query("u1_union_sources", "SELECT c_custkey AS id, c_name AS name, c_mktsegment AS segment FROM customer UNION ALL SELECT s_suppkey, s_name, NULL FROM supplier")
def u1(spark, d):
    c = load(spark, d, "customer").select(F.col("c_custkey").alias("id"), F.col("c_name").alias("name"), F.col("c_mktsegment").alias("segment"))
    return c.unionByName(load(spark, d, "supplier").select(F.col("s_suppkey").alias("id"), F.col("s_name").alias("name")), allowMissingColumns=True)


_BF = f"WITH {sql.pairs('S5')}, {sql.first()}, {sql.bloom(0.5, 1)}, {sql.truth()}"


def _bf(spark, d):
    return sieves.bloom(written(p5(spark, d), "pairs"), 0.5, engine="relational", family="md5").select("i", "j")


@query("u2_intersect", f"{_BF} SELECT i, j FROM acc INTERSECT SELECT i, j FROM tr")
def u2(spark, d):
    return _bf(spark, d).intersect(truth(spark, d, S5))


@query("u3_except", f"{_BF} SELECT i, j FROM u EXCEPT SELECT i, j FROM acc")
def u3(spark, d):
    return sieves.exact_set(p5(spark, d)).select("i", "j").subtract(_bf(spark, d))


@query("u3_except_all", f"{_BF} SELECT i, j FROM p EXCEPT ALL SELECT i, j FROM acc")
def u3a(spark, d):
    return p5(spark, d).select("i", "j").exceptAll(_bf(spark, d))


@query("u4_distinct", f"WITH {sql.pairs('S5')} SELECT DISTINCT i, j FROM p")
def u4(spark, d):
    return p5(spark, d).select("i", "j").distinct()


# -- functions -------------------------------------------------------------------------------------------------------


@query("f1_string", "SELECT p_partkey, upper(trim(p_name)) AS a, length(p_type) AS b, regexp_replace(p_name, '[aeiou]', '*', 'g') AS c, translate(p_brand, '#', '-') AS d, concat_ws('|', p_brand, p_type) AS e, levenshtein(p_name, p_type) AS f FROM part")
def f1(spark, d):
    return load(spark, d, "part").select("p_partkey", F.upper(F.trim("p_name")).alias("a"), F.length("p_type").cast("long").alias("b"), F.regexp_replace("p_name", "[aeiou]", "*").alias("c"), F.translate("p_brand", "#", "-").alias("d"), F.concat_ws("|", "p_brand", "p_type").alias("e"), F.levenshtein("p_name", "p_type").cast("long").alias("f"))


@query("f2_md5_position", f"WITH {sql.pairs('S5')}, {sql.first()}, q AS (SELECT i, j, {sql.HALVES} FROM u) SELECT i, j, g AS q, (ha + g * hb) % 58800 AS pos FROM q, range(3) r(g)")
def f2(spark, d):
    from ..functions.keys import halves, positions

    a, b = halves(F.col("i"), F.col("j"))
    u = sieves.HashSet("cells").select(S5.offered(spark, d))
    return u.select("i", "j", F.posexplode(positions(a, b, 58800, 3)).alias("q", "pos")).withColumn("q", F.col("q").cast("long"))


@query("f3_math_sizing", "SELECT p_partkey, ceil(1.44::DOUBLE * p_partkey * log2(10))::BIGINT AS m, round(sqrt(p_retailprice), 6) AS r, (p_partkey & 7) AS low, round(exp(-p_size / 50.0::DOUBLE), 9) AS e FROM part")
def f3(spark, d):
    return load(spark, d, "part").select("p_partkey", F.ceil(1.44 * F.col("p_partkey") * F.log2(F.lit(10.0))).cast("long").alias("m"), F.round(F.sqrt("p_retailprice"), 6).alias("r"), F.col("p_partkey").bitwiseAND(7).alias("low"), F.round(F.exp(-F.col("p_size") / 50), 9).alias("e"))


@query("f4_arrays", "SELECT vec_id, round(list_sum(list_transform(embedding::DOUBLE[], lambda x: x * x)), 6) AS norm2, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(embedding[1]::DOUBLE, 6) AS head FROM embeddings")
def f4(spark, d):
    sq = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda s, x: s + x)
    return load(spark, d, "embeddings").select("vec_id", F.round(sq, 6).alias("norm2"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.round(F.get("embedding", 0).cast("double"), 6).alias("head"))


@query("f5_maps", "SELECT p_partkey, 'p_brand,p_size' AS ks, p_size::VARCHAR AS size FROM part")
def f5(spark, d):
    m = blocking.profiles(load(spark, d, "part", ["p_partkey", "p_brand", "p_size"]), "p_partkey")
    return m.select(F.col("entity_id").alias("p_partkey"), F.array_join(F.sort_array(F.map_keys("attrs")), ",").alias("ks"), F.element_at("attrs", "p_size").alias("size"))


@query("f6_json_props", "SELECT event_id, len(json_keys(props)) AS n_keys FROM events")
def f6(spark, d):
    return load(spark, d, "events", ["event_id", "props"]).select("event_id", F.size(F.json_object_keys("props")).cast("long").alias("n_keys"))


@query("f7_dates", "SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS month, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, strftime(date_trunc('week', o_orderdate), '%Y-%m-%d') AS week FROM orders")
def f7(spark, d):
    o = F.col("o_orderdate")
    return load(spark, d, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.date_format(o, "yyyy-MM").alias("month"), F.datediff(F.to_date(o), F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.date_trunc("week", o), "yyyy-MM-dd").alias("week"))


@query("f8_pages_host", "SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS plain FROM pages")
def f8(spark, d):
    return load(spark, d, "pages").select("page_id", F.parse_url(F.col("url"), F.lit("HOST")).alias("host"), F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("long").alias("plain"))


@query("f9_nulls", "SELECT d.doc_id, coalesce(quality, -1) AS q, quality IS NULL AS unknown, CASE WHEN quality IS NOT NULL THEN 'labelled' ELSE 'not' END AS s FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def f9(spark, d):
    j = load(spark, d, "documents", ["doc_id"]).join(load(spark, d, "labels", ["doc_id", "quality"]), "doc_id", "left")
    return j.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.col("quality").isNull().alias("unknown"), F.nvl2(F.col("quality"), F.lit("labelled"), F.lit("not")).alias("s"))


# -- streams ---------------------------------------------------------------------------------------------------------


def _stamp(c):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


def _shown(df, by):
    return df.select(_stamp("start").alias("start"), by, "n")


@query("t1_tumbling", "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def t1(spark, d):
    return _shown(streaming.tumbling(load(spark, d, "events")), "event_type")


@query("t1_sliding", "SELECT strftime(time_bucket(INTERVAL 30 MINUTE, ts) - g * INTERVAL 30 MINUTE, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, range(2) r(g) GROUP BY ALL")
def t1s(spark, d):
    return _shown(streaming.sliding(load(spark, d, "events")), "event_type")


@query("t1_session", "WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS sid FROM g) SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM s GROUP BY user_id, sid")
def t1x(spark, d):
    return _shown(streaming.session(load(spark, d, "events")), "user_id")


def _replayed(spark, df, tag, run, files=4, by=None):
    """Writes df as files, streams them through run and gives back what the sink has."""
    base = f"{folder(spark)}/{tag}-{uuid.uuid4().hex}"
    staged = written((df.repartitionByRange(files, *by) if by else df.repartition(files)).withColumn("__part", F.spark_partition_id()), tag)
    for part in range(files):  # one after another, as a stream takes files by age
        staged.where(F.col("__part") == part).drop("__part").coalesce(1).write.mode("append").parquet(f"{base}/in")
    stream = streaming.source(spark, "parquet", f"{base}/in", df.schema, maxFilesPerTrigger=2)
    streaming.sink(run(stream), "parquet", f"{base}/state", f"{base}/out").awaitTermination()
    return spark.read.parquet(f"{base}/out")


@query("t2_watermarked", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR GROUP BY ALL")
def t2(spark, d):
    out = _replayed(spark, load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), "t2", lambda s: streaming.tumbling(streaming.event_time(s), "1 day"), by=["ts"])
    return _shown(out, "event_type")


@query("t3_stream_dedup", f"WITH {sql.pairs('S5')} SELECT DISTINCT i, j FROM p")
def t3(spark, d):
    return _replayed(spark, p5(spark, d), "t3", streaming.exact_dedup).select("i", "j")


@query("t4_stream_bloom", f"WITH {sql.pairs('S5')}, {sql.bloom(0.5, 1, 8, m=2213)} SELECT i, j FROM acc")
def t4(spark, d):
    if "RocksDB" not in (spark.conf.get("spark.sql.streaming.stateStore.providerClass", "") or ""):
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    return _replayed(spark, p5(spark, d), "t4", lambda s: streaming.bloom_sieve(s, 2213, 1, 8), files=2, by=list(ORDER)).select("i", "j")


@query("t6_rotation")
def t6(spark, d):
    if "RocksDB" not in (spark.conf.get("spark.sql.streaming.stateStore.providerClass", "") or ""):
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    return _replayed(spark, p5(spark, d), "t6", lambda s: streaming.rotating_sieve(s, 300, 0.1, 4), files=3, by=list(ORDER)).select("block_key", "i", "j")


@query("o6_stream_roundtrip", "SELECT event_id, event_type FROM events")
def o6(spark, d):
    return _replayed(spark, load(spark, d, "events", ["event_id", "event_type"]), "o6", lambda s: s)


@query("t5_stream_static", f"WITH {sql.blocks('S5')} SELECT x.k AS block_key, x.e AS i, y.e AS j FROM b x JOIN b y ON x.k = y.k AND x.e <> y.e WHERE x.e % 2 = 0 AND y.e % 2 = 1")
def t5(spark, d):
    b = written(S5.blocks(spark, d), "blocks")
    return _replayed(spark, b.where("entity_id % 2 = 1"), "t5", lambda s: streaming.candidate_pairs(s, b.where("entity_id % 2 = 0")))


@query("t5_stream_stream", _NEAR)
def t5s(spark, d):
    e = load(spark, d, "events", ["event_id", "user_id", "ts"]).withColumn("ts", F.col("ts").cast("timestamp"))

    def run(s):
        marked = s.withWatermark("ts", "60 days")
        return streaming.interval_pairs(marked, marked)

    return _replayed(spark, e, "t5s", run)


@query("t7_foreach_batch", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def t7(spark, d):
    base = f"{folder(spark)}/t7-{uuid.uuid4().hex}"
    load(spark, d, "events", ["event_id", "event_type"]).repartition(3).write.parquet(f"{base}/in")
    stream = streaming.source(spark, "parquet", f"{base}/in", "event_id long, event_type string", maxFilesPerTrigger=1)
    streaming.sink(stream, "", f"{base}/state", foreach=lambda b, n: b.groupBy("event_type").agg(F.count("*").alias("n")).write.mode("overwrite").parquet(f"{base}/out/batch={n}")).awaitTermination()
    return spark.read.parquet(f"{base}/out").groupBy("event_type").agg(F.sum("n").alias("n"))


# -- user functions --------------------------------------------------------------------------------------------------


@query("x1_sql_functions", f"WITH {sql.pairs('S5')}, {sql.first()} SELECT i, j, i * 1000 + j AS key, ceil(1.44::DOUBLE * (i + 1) * log2(10))::BIGINT AS m, round(1 - exp(-i / 1000.0::DOUBLE), 9) AS e, round(CASE WHEN i % 7 = 0 THEN 0.0::DOUBLE ELSE 1.0::DOUBLE / 3 END, 9) AS jac FROM u")
def x1(spark, d):
    sqlapi.register(spark)
    sieves.exact_set(p5(spark, d)).createOrReplaceTempView("ps_firsts")
    return spark.sql("SELECT i, j, pair_key(i, j, 1000) AS key, bloom_bits(i + 1, 0.1D) AS m, round(bloom_error(1000, 1, i), 9) AS e, round(jaccard(IF(i % 7 = 0, array(), array('a', 'b')), IF(i % 7 = 0, array(), array('b', 'c'))), 9) AS jac FROM ps_firsts")


@query("x2_arrow_match", f"WITH {sql.pairs('S5')}, {sql.first()} SELECT i, j, abs(x.n_chars - y.n_chars) AS gap FROM u JOIN documents x ON x.doc_id = i JOIN documents y ON y.doc_id = j")
def x2(spark, d):
    import pyarrow.compute as pc

    @F.arrow_udf("long")
    def gap(a, b):
        return pc.abs(pc.subtract(a, b))

    n = load(spark, d, "documents", ["doc_id", "n_chars"])
    u = sieves.exact_set(p5(spark, d)).select("i", "j")
    return u.join(n.toDF("i", "a"), "i").join(n.toDF("j", "b"), "j").select("i", "j", gap("a", "b").alias("gap"))


@query("x3_grouped_agg", "SELECT source, max(n_chars) - min(n_chars) AS spread FROM documents GROUP BY source")
def x3(spark, d):
    @F.pandas_udf("long")
    def spread(x: pd.Series) -> int:
        return int(x.max() - x.min())

    return load(spark, d, "documents", ["source", "n_chars"]).groupBy("source").agg(spread("n_chars").alias("spread"))


@query("x4_udtf_sieve", f"WITH {sql.pairs('S5')}, {sql.bloom(0.5, 1, 8)} SELECT k AS block_key, i, j FROM acc")
def x4(spark, d):
    from ..functions.bloom import bits

    sqlapi.register(spark)
    p = written(p5(spark, d), "pairs")
    p.withColumn("shard", keys.shard(F.col("i"), F.col("j"), 8)).createOrReplaceTempView("ps_pairs")
    return spark.sql(f"SELECT block_key, i, j FROM clean_comparisons(TABLE(ps_pairs) PARTITION BY shard ORDER BY (block_size, block_key, i, j), {bits(p.count() / 8, 0.5)}, 1)")


@query("x5_cogroup", "SELECT source, count(*) AS docs, (SELECT count(*) FROM labels l JOIN documents e ON e.doc_id = l.doc_id WHERE e.source = d.source) AS labelled FROM documents d GROUP BY source")
def x5(spark, d):
    import pyarrow as pa

    docs = load(spark, d, "documents", ["doc_id", "source"])
    lab = load(spark, d, "labels", ["doc_id"]).join(docs, "doc_id").select("doc_id", F.concat("source", F.lit("")).alias("source"))

    def count(key, left, right):
        return pa.table({"source": [key[0].as_py()], "docs": [left.num_rows], "labelled": [right.num_rows]})

    return docs.groupBy("source").cogroup(lab.groupBy("source")).applyInArrow(count, "source string, docs long, labelled long")
