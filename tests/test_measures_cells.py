"""Measures of S5 with a line that all texts share: pairs (179,700) are not shuffled, words (about 24,000) may be, and results equal SQL."""

import duckdb
import pytest

from tests.test_cells import shuffled

MANY = 600


@pytest.fixture(scope="module")
def many(spark, tmp_path_factory):
    def text(n):
        own = " ".join(f"w{n if n % 50 else n // 100}x{k}" for k in range(40))
        return f"this is the one line that all of the documents have\n{own}\n{'a line that some have in common %d' % (n % 7 if n < 40 else n)}"

    d = str(tmp_path_factory.mktemp("measures"))
    spark.createDataFrame([(n, text(n)) for n in range(MANY)], "doc_id long, text string").coalesce(1).write.parquet(f"{d}/documents.parquet")
    return d


@pytest.mark.parametrize("name", ["c3_recall", "c4_blocking_recall", "c5_recall_loss", "c10_outcome_counts", "c15_quality", "j5_semi"])
def test_no_pair_is_shuffled(spark, many, name):
    import __spark_entry__ as E

    before = set(shuffled(spark))
    df = E.queries()[name](spark, many)
    got = sorted(tuple(r) for r in df.collect())
    assert sum(n for s, n in shuffled(spark).items() if s not in before) < MANY * (MANY - 1) // 4
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{many}/documents.parquet/*.parquet'")
    want = con.execute(E.oracle_sql()[name])
    assert [c[0] for c in want.description] == df.columns
    for a, b in zip(got, sorted(want.fetchall()), strict=True):
        assert a == pytest.approx(b)


def test_rounds_of_positions(spark, many, monkeypatch):
    from pairsieve.operators import sieves
    from pairsieve.plans.settings import SETTINGS

    off = SETTINGS["S5"].offered(spark, many)
    some = off.pairs.where("i < 20").groupBy("i", "j").agg({"o": "min"}).toDF("i", "j", "o").select("o", "i", "j")
    want = {tuple(r) for r in sieves.bloom(off.pairs, 0.5, off.total, engine="relational", family="md5").collect()}
    monkeypatch.setattr(sieves, "WANTED", 3000)
    from pairsieve.functions import bloom as B

    got = sieves.accepted(off, some, B.size(off.total, 0.5)[0])
    assert {tuple(r) for r in got.collect()} == {r for r in want if r[1] < 20}


def test_filter_and_acceptance_make_no_row_of_a_pair(spark, many, monkeypatch):
    """Filters of blocks equal those of pairs, and only blocks up to the last of the pairs in question are gone through."""
    from pyspark.sql import functions as F

    from pairsieve.operators import sieves, walks
    from pairsieve.plans.settings import SETTINGS

    off = SETTINGS["S5"].offered(spark, many)
    for m, part in ((17, 1 << 15), (70_000, 1 << 15), (258_769, 1 << 25)):
        monkeypatch.setattr(walks, "PART", part)
        before = set(shuffled(spark))
        got = sorted((r.page, bytes(r.bits)) for r in sieves.build_filter(off, m, 1).collect())
        assert sum(n for s, n in shuffled(spark).items() if s not in before) < MANY * (MANY - 1) // 8
        assert got == sorted((r.page, bytes(r.bits)) for r in sieves.build_filter(off.pairs, m, 1).collect())
    some = off.pairs.where("i < 40 AND o < 5").groupBy("i", "j").agg(F.min("o").alias("o"))
    gone = []
    monkeypatch.setattr(walks, "at_positions", lambda o, *a, do=walks.at_positions: gone.append(o.blocks.agg(F.max("o")).first()[0]) or do(o, *a))
    want = {tuple(r) for r in sieves.bloom_relational(off.pairs, 70_000, 1).select("o", "i", "j").join(some, ["o", "i", "j"], "left_semi").collect()}
    assert {(r.o, r.i, r.j) for r in sieves.accepted(off, some, 70_000).collect()} == want
    assert len(gone) == 1 and gone[0] == some.agg(F.max("o")).first()[0] < off.blocks.agg(F.max("o")).first()[0]
