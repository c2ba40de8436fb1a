"""Arithmetic of Bloom filters and of lists of them that grow."""

from __future__ import annotations

import math
from dataclasses import dataclass


def hashes(p: float) -> int:
    """Number of hash functions where none is given."""
    return max(1, round(math.log2(1 / p)))


def bits(s: float, p: float, sizing: str = "published", k: int | None = None) -> int:
    """Bits of a filter for s keys at error p.

    published: 1.44 s log2(1/p), which presumes a fractional number of hashes; exact: what k whole hashes need.
    """
    if not 0 < p < 1:
        raise ValueError("the error must lie between 0 and 1")
    if sizing == "published":
        return max(1, math.ceil(1.44 * s * math.log2(1 / p)))
    if sizing == "exact":
        k = k or hashes(p)
        return max(1, math.ceil(-k * s / math.log(1 - p ** (1 / k))))
    raise ValueError("sizing must be published or exact")


def size(s: float, p: float, sizing: str = "published", k: int | None = None) -> tuple[int, int]:
    """(bits, hashes)."""
    k = k or hashes(p)
    return bits(s, p, sizing, k), k


def error(m: int, k: int, u: float) -> float:
    """Expected error after u distinct keys."""
    return (1 - math.exp(-k * u / m)) ** k


def expected_accepted(distinct: int, m: int, k: int, steps: int = 2000) -> float:
    """Expected number of distinct keys that find a bit unset, of ``distinct`` keys in all."""
    if distinct <= 0:
        return 0.0
    n = min(steps, distinct)
    w = distinct / n
    return sum((1 - error(m, k, (x + 0.5) * w)) * w for x in range(n))


@dataclass(frozen=True)
class Stage:
    stage: int
    s: float
    p: float
    m: int
    k: int

    @property
    def limit(self) -> float:
        """Set bits at which the error estimate (set / m) ** k reaches p."""
        return self.m * self.p ** (1 / self.k)


@dataclass(frozen=True)
class Growth:
    """The filters of a list that grows, as many as are asked for.

    geometric: p_i = p0 theta^i; printed: the second filter has the first one's error, then as geometric, one step late.
    Capacities are not rounded.
    """

    s0: float
    p0: float
    theta: float = 0.9
    sigma: float = 2
    tightening: str = "geometric"
    sizing: str = "published"

    def __post_init__(self):
        if not 0 < self.theta < 1 or self.sigma < 1:
            raise ValueError("need 0 < theta < 1 and sigma >= 1")
        if self.tightening not in ("geometric", "printed"):
            raise ValueError("tightening must be geometric or printed")

    def stage(self, i: int) -> Stage:
        p = max(1e-300, self.p0 * self.theta ** (i if self.tightening == "geometric" else max(0, i - 1)))
        s = self.s0 * self.sigma**i
        return Stage(i, s, p, *size(s, p, self.sizing))


def stages(s0: float, p0: float, theta: float = 0.9, sigma: float = 2, tightening: str = "geometric", sizing: str = "published", n: int = 24) -> list[Stage]:
    """The first n filters of a list that grows."""
    growth = Growth(s0, p0, theta, sigma, tightening, sizing)
    return [growth.stage(i) for i in range(n)]


def compound_bound(p0: float, theta: float) -> float:
    """Bound of a list's error; over 1 it says nothing."""
    return p0 / (1 - theta)


def compound(errors: list[float]) -> float:
    """Error of a list whose filters have these errors."""
    return 1 - math.prod(1 - e for e in errors)


def capacity(comparisons: int, squares: int | None = None, distinct: int | None = None, given: float | None = None, how: str = "pairs") -> float:
    """Keys to provide for: the pairs offered, the bound by squared block sizes, an estimate of distinct pairs, or a number."""
    got = {"pairs": comparisons, "squares": squares, "distinct_estimate": distinct, "given": given}[how]
    if got is None:
        raise ValueError(f"no figure for {how}")
    return max(1, got)
