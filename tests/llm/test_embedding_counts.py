"""Link counts of a hot group that many lists cut."""

import numpy as np
import pytest


@pytest.mark.parametrize("spread", [2, 8])
def test_links_count_for_both_ends(spark, spread, monkeypatch):
    from pairsieve.llm import embedding_dedup as E

    monkeypatch.setattr(E, "LIST_ROWS", 8)
    monkeypatch.setattr(E, "BLOCK", 64)
    rng = np.random.default_rng(spread)
    x = rng.normal(size=(600, 16))
    hot = rng.normal(size=16)
    x[:250] = hot / np.linalg.norm(hot)
    x[:250, :spread] += rng.normal(size=(250, spread)) * 0.5 / np.sqrt(spread)
    x[250:260] = x[:10]
    x = x.astype(np.float32)
    df = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], "vec_id long, embedding array<float>, label int").repartition(3)
    e = x.astype(float) / np.linalg.norm(x.astype(float), axis=1)[:, None]
    want = (e @ e.T >= E.COSINE).sum(1) - 1
    got = {r.vec_id: r.n_links for r in E.near_duplicates(df).collect()}
    assert [got[i] for i in range(len(x))] == want.tolist() and want.sum() > 1000
