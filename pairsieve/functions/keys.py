"""One integer or string per pair of entity ids, and hash positions of pairs."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

HOWS = ("affine", "cantor", "wide", "digest")


def canonical(i: Column, j: Column) -> tuple[Column, Column]:
    """The two ids with the smaller first, for pairs of one source."""
    return F.least(i, j), F.greatest(i, j)


def pair_key(i: Column, j: Column, n: int | Column | None = None, how: str = "affine") -> Column:
    """An injective key of (i, j).

    affine: i * n + j, ids in [0, n) with n * n under 2 ** 63; cantor: pairing function, ids under 2 ** 31;
    wide: the same as affine in decimals of 38 digits with n = 2 ** 63, for any non-negative ids; digest: 128 bits as hex.
    """
    if how == "affine":
        if isinstance(n, int) and n * n > 2**63:
            raise ValueError("affine keys overflow for this n; use wide")
        return i.cast("long") * n + j.cast("long")
    if how == "cantor":
        s = i.cast("long") + j.cast("long")
        return F.shiftright(s * (s + 1), 1) + j.cast("long")
    if how == "wide":
        return i.cast("decimal(19,0)") * F.lit("9223372036854775808").cast("decimal(19,0)") + j.cast("decimal(19,0)")
    if how == "digest":
        return F.md5(F.concat_ws(":", i.cast("string"), j.cast("string")))
    raise ValueError(f"how must be one of {', '.join(HOWS)}")


def halves(i: Column, j: Column, family: str = "md5") -> tuple[Column, Column]:
    """Two non-negative integers of at most 56 bits from which all of a pair's positions follow.

    md5 gives the same values in any engine; xxhash is the cheap family for production.
    """
    if family == "md5":
        h = F.md5(F.concat_ws(":", i.cast("string"), j.cast("string")))
        return tuple(F.conv(F.substring(h, at, 14), 16, 10).cast("long") for at in (1, 15))
    if family == "xxhash":
        mask = (1 << 56) - 1
        return F.xxhash64(i, j).bitwiseAND(mask), F.xxhash64(j, F.lit("b"), i).bitwiseAND(mask)
    raise ValueError("family must be md5 or xxhash")


def shard(i: Column, j: Column, shards: int, family: str = "md5") -> Column:
    """The shard in which a pair is decided; independent of its positions."""
    if family == "md5":
        h = F.md5(F.concat_ws(":", i.cast("string"), j.cast("string")))
        return F.pmod(F.conv(F.substring(h, 29, 4), 16, 10).cast("long"), F.lit(shards)).cast("int")
    return F.pmod(F.xxhash64(F.lit("shard"), i, j), F.lit(shards)).cast("int")


def positions(a: Column, b: Column, m: int | Column, k: int) -> Column:
    """The k bit positions of a pair in a filter of m bits."""
    m = F.lit(m) if isinstance(m, int) else m
    return F.array(*[F.pmod(F.pmod(a, m) + q * F.pmod(b, m), m) if q else F.pmod(a, m) for q in range(k)])
