"""Source sizes of large inputs, whose products with weights pass 32 bits while the sizes themselves do not."""

import pytest


@pytest.mark.parametrize("size", [500_000_000, 2_000_000_000, 40_000_000_000])
def test_targets_of_large_sources(spark, size):
    from pairsieve.llm.mixing import water_fill

    rows = [("a", size // 2, 5), ("b", size // 4, 2), ("c", size // 4, 1)]
    s = spark.createDataFrame(rows, "source string, source_size long, weight int")
    got = {r.source: r.target for r in water_fill(s).collect()}
    total = size // 2 + 2 * (size // 4)
    assert got == pytest.approx({"a": total * 5 / 8, "b": total * 2 / 8, "c": total / 8})
