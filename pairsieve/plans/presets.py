"""Recommended settings and their ranges, as sieves."""

from __future__ import annotations

from ..operators import sieves

#: Recommended parameters, their ranges, and the grid of the study.
BLOOM_STAR = {"p_max": 0.5}
SCALABLE_STAR = {"s0_fraction": 0.5, "p0": 0.5, "theta": 0.9, "sigma": 2}
RANGES = {"bloom": {"p_max": (0.5, 0.8)}, "scalable": {"s0_fraction": (0.1, 0.5), "p0": (0.3, 0.5)}}
GRID = {"bloom": [0.1, 0.5, 0.8], "scalable": [(s, p) for s in (0.01, 0.1, 0.5) for p in (0.1, 0.2, 0.3, 0.4, 0.5)]}


def bloom_star(**options) -> sieves.Sieve:
    return sieves.Bloom(**BLOOM_STAR, **options)


def scalable_star(**options) -> sieves.Sieve:
    return sieves.Scalable(**SCALABLE_STAR, **options)


def recommended(kind: str) -> dict[str, tuple[float, float]]:
    return RANGES[kind]
