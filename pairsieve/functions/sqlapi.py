"""SQL surface: functions that Catalyst inlines, and a table function that cleans pairs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.functions import arrow_udtf

FUNCTIONS = (
    "CREATE OR REPLACE TEMPORARY FUNCTION pair_key(i BIGINT, j BIGINT, n BIGINT) RETURNS BIGINT RETURN i * n + j",
    "CREATE OR REPLACE TEMPORARY FUNCTION bloom_bits(s DOUBLE, p DOUBLE) RETURNS BIGINT RETURN CAST(ceil(1.44D * s * log2(1D / p)) AS BIGINT)",
    "CREATE OR REPLACE TEMPORARY FUNCTION bloom_hashes(p DOUBLE) RETURNS INT RETURN CAST(greatest(1, round(log2(1D / p))) AS INT)",
    "CREATE OR REPLACE TEMPORARY FUNCTION bloom_error(m BIGINT, k INT, u BIGINT) RETURNS DOUBLE RETURN pow(1D - exp(-k * u / CAST(m AS DOUBLE)), k)",
    "CREATE OR REPLACE TEMPORARY FUNCTION jaccard(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE RETURN CASE WHEN size(array_union(a, b)) = 0 THEN 0D ELSE size(array_intersect(a, b)) / CAST(size(array_union(a, b)) AS DOUBLE) END",
)


@arrow_udtf(returnType="block_size: bigint, block_key: string, i: bigint, j: bigint")
class CleanComparisons:
    """clean_comparisons(TABLE(pairs) PARTITION BY shard ORDER BY block_size, block_key, i, j, bits, hashes)

    The instance of a partition holds that shard's filter; Arrow batches of rows arrive in order and accepted ones leave.
    """

    def __init__(self):
        self.filter = None

    def eval(self, rows, bits, hashes):
        import hashlib

        import pyarrow as pa

        from pairsieve.operators.sieves import OneFilter

        if not rows.num_rows:
            return
        if self.filter is None:
            self.filter = OneFilter(bits[0].as_py(), hashes[0].as_py())
        keys = (hashlib.md5(f"{i}:{j}".encode()).hexdigest() for i, j in zip(rows["i"].to_pylist(), rows["j"].to_pylist(), strict=True))
        a, b = np.array([(int(h[:14], 16), int(h[14:28], 16)) for h in keys], np.int64).T
        yield pa.table(rows.select(["block_size", "block_key", "i", "j"]).filter(pa.array(self.filter.feed(a, b))))


def register(spark: SparkSession) -> None:
    for text in FUNCTIONS:
        spark.sql(text)
    spark.udtf.register("clean_comparisons", CleanComparisons)
