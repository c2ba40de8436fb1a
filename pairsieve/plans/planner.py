"""Which sieve to run, from block statistics and what the user cares for."""

from __future__ import annotations

from dataclasses import dataclass

from ..functions import bloom as B


@dataclass(frozen=True)
class Choice:
    sieve: str
    why: str
    options: dict


def choose(comparisons: int, distinct: int | None = None, match_us: float = 20.0, need_all: bool = False, task_mb: float = 256, capacity_known: bool = True) -> Choice:
    """need_all: no reachable match may be lost. match_us: cost of one comparison in microseconds."""
    redundancy = None if distinct is None or not comparisons else 1 - distinct / comparisons
    if need_all:
        return Choice("lowest_common_block", "keeps every reachable match and shuffles no pair", {"how": "auto"})
    if redundancy is not None and redundancy < 0.1 and match_us < 1:
        return Choice("none", "hardly any repeat, and a comparison costs no more than a lookup", {})
    shards = shards_for(comparisons, 0.5, task_mb)
    if not capacity_known or (redundancy is not None and redundancy > 0.6):
        return Choice("scalable_bloom", "many repeats or unknown capacity: grow from half of it", {"s0_fraction": 0.5, "p0": 0.5, "shards": shards})
    return Choice("bloom", "one filter for all pairs offered", {"p_max": 0.5, "shards": shards})


#: Pairs that one shard sorts and sieves at most, and shards that even few pairs are dealt to.
SHARD_PAIRS, LEAST_SHARDS = 1 << 22, 16


def shards_for(s: float, p: float, task_mb: float = 256, least: int = LEAST_SHARDS) -> int:
    """Shards such that a shard has at most SHARD_PAIRS of s pairs and its packed bits take at most task_mb.

    A function of the parameters alone, as results depend on the number of shards.
    """
    by_bits = -(-B.bits(max(1, s), p) // int(8 * task_mb * 1e6))
    return int(max(least, by_bits, -(-s // SHARD_PAIRS)))


def check_memory(s: float, p: float, shards: int, task_mb: float) -> None:
    need = B.bits(s / shards, p) / 8e6
    if need > task_mb:
        raise ValueError(f"a shard needs {need:.0f} MB, a task has {task_mb:.0f}; use at least {shards_for(s, p, task_mb)} shards")
