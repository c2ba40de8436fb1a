"""Alike word sets by tiles against plain code."""

import random

import pytest

from pairsieve.operators import alike


def _sets(n=400):
    rng = random.Random(3)
    base = [[f"w{rng.randrange(60)}" for _ in range(rng.randrange(0, 40))] for _ in range(n // 4)]
    rows = []
    for k in range(n):
        words = set(base[k % len(base)])
        words = {w if rng.random() < 0.93 else f"x{rng.randrange(500)}" for w in words}
        rows.append((k * 3, k // len(base) % 2, sorted(words)))
    return [*rows, (5000, 0, []), (5001, 1, []), (5003, 1, ["one"]), (5004, 0, ["one"])]


@pytest.mark.parametrize("mode", ["dirty", "clean_clean"])
@pytest.mark.parametrize(("least", "tiles"), [(0.5, 3), (0.8, 1), (0.5, 5)])
def test_all_pairs(spark, mode, least, tiles):
    rows = _sets()
    want = {}
    for x, (i, s, a) in enumerate(rows):
        for j, u, b in rows[x + 1 :]:
            both = len(set(a) & set(b))
            if a and b and both / (len(a) + len(b) - both) >= least and (mode == "dirty" or s != u):
                want[(i, j) if mode == "dirty" or s < u else (j, i)] = both / (len(a) + len(b) - both)
    sets = spark.createDataFrame(rows, "entity_id long, side byte, tokens array<string>")
    got = alike.alike(sets, least, mode, tiles).collect()
    assert len(got) == len(want) > 50
    assert {(r.i, r.j): r.score for r in got} == pytest.approx(want)


def test_nothing(spark):
    assert not alike.alike(spark.createDataFrame([], "entity_id long, side byte, tokens array<string>")).collect()


def test_truth_shuffles_no_pair(spark, tmp_path):
    """200 texts of mostly the same words: 19,900 pairs, which the join by rare words sent through a shuffle."""
    from pairsieve.plans.settings import SETTINGS, truth
    from tests.test_cells import shuffled

    rows = [(n, " ".join(f"w{(n + k) % 210}" for k in range(200))) for n in range(200)]
    spark.createDataFrame(rows, "doc_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    before = set(shuffled(spark))
    assert truth(spark, str(tmp_path), SETTINGS["S5"]).count() == 19900
    assert sum(n for s, n in shuffled(spark).items() if s not in before) < 19900


def test_words_of_unlike_sets_are_not_compared(spark, tmp_path, monkeypatch):
    """Of 79,800 pairs of sets that share a third of their words, those that are alike, and hardly any other, are looked into."""
    rng = random.Random(5)

    def words(n):
        return [rng.randrange(-(2**63), 2**63) for _ in range(n)]

    often, copied = words(50), words(100)
    rows = [(k, 0, 150, sorted(often + (words(100) if k % 40 else copied))) for k in range(400)]
    path = str(tmp_path / "sets")
    spark.createDataFrame(rows, "entity_id long, side byte, n int, h array<long>").coalesce(1).write.parquet(path)
    tile, looked = alike._Tile(path), []
    monkeypatch.setattr(alike, "_common", lambda a, b, i, j, do=alike._common: looked.append(len(i)) or do(a, b, i, j))
    got = sorted((int(tile.ids[x]), int(tile.ids[y])) for i, j, _ in alike._compare(tile, tile, True, 0.5) for x, y in zip(i, j, strict=True))
    same = range(0, 400, 40)
    assert got == [(x, y) for x in same for y in same if x < y] and sum(looked) < 500
