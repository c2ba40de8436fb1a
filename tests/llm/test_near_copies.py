"""The pipeline's near-dedup against all pairs by exact five-word Jaccard similarity."""

import random

import pytest


def grams(text):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())


def alike(a, b):
    return a == b or 5 * len(a & b) >= 4 * len(a | b)


def edited(rng, words, n):
    out = list(words)
    for i in rng.sample(range(len(out)), n):
        out[i] = f"e{rng.randrange(10**9)}"
    return out


@pytest.fixture(scope="module")
def rows():
    """Copies with 1 to 8 words replaced: their similarity lies on both sides of 0.8; one chain, one large group."""
    rng = random.Random(11)
    fresh = lambda n: [f"w{rng.randrange(3000)}" for _ in range(n)]
    texts = []
    for _ in range(60):
        base = fresh(rng.randrange(60, 300))
        texts += [base, *(edited(rng, base, rng.randrange(1, 9)) for _ in range(3))]
    hot = fresh(120)
    texts += [edited(rng, hot, 1) for _ in range(40)]
    chain = [fresh(150)]
    for _ in range(6):
        chain.append(edited(rng, chain[-1], 2))
    out = [" ".join(t) for t in texts + chain] + [None, "", "one two", "one two", "One  TWO three"]
    rng.shuffle(out)
    return list(enumerate(out))


def brute(rows):
    g, comp = [grams(t) for _, t in rows], list(range(len(rows)))
    near = [[j for j in range(len(g)) if alike(g[i], g[j])] for i in range(len(g))]
    while True:
        new = [min(comp[j] for j in n) for n in near]
        if new == comp:
            return comp
        comp = new


@pytest.mark.parametrize("block", [256, 8])
def test_groups_match_all_pairs(spark, rows, block, monkeypatch):
    from pairsieve.llm import near_copies as N

    monkeypatch.setattr(N, "BLOCK", block)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    assert sorted(map(tuple, N.near_copy_groups(df).collect())) == list(enumerate(brute(rows)))


def test_pipeline_stage_keeps_one_of_each_group(spark, rows, sf):
    import corpus_pipeline as c

    schema, more = "doc_id long, text string, source string", [(None, rows[0][1], "s"), (None, "alone", "s")]
    out = c.near_duplicates(spark, spark.createDataFrame([(*r, "s") for r in rows] + more, schema), "")
    assert out.columns == ["doc_id", "text", "source"]
    ids = [r[0] for r in out.select("doc_id").collect()]
    assert ids.count(None) == 2 and sorted(x for x in ids if x is not None) == sorted(set(brute(rows)))
    assert c.near_duplicates(spark, out.limit(0), "").count() == 0
    given = sorted(tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect())
    got = c.near_duplicates(spark, spark.read.parquet(f"{sf}/documents.parquet"), sf)
    assert sorted(r[0] for r in got.select("doc_id").collect()) == sorted({given[i][0] for i in brute(given)})


def test_simhash_proposes_candidates(spark):
    """Fingerprints within 3 bits make candidates of classes that share no band; one farther away stays alone."""
    from pairsieve.llm.near_copies import candidate_groups

    rows = [(1, 10, [1], 0b0), (2, 20, [2], 0b111), (3, 30, [3], 0b111111), (4, 40, [4], (1 << 40) - (1 << 20)), (5, 50, [], 0b1), (6, 60, [4], (1 << 62) - (1 << 45))]
    found = spark.createDataFrame(rows, "doc_id long, cid long, keys array<long>, fp long")
    assert {tuple(r) for r in candidate_groups(found).collect()} == {(10, 10), (20, 10), (30, 10), (40, 40), (60, 40)}
