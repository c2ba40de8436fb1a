"""Build, clean, order, sieve, match."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import blocking, cleaning, match, sieves
from ..operators.pairs import Offered, offer
from . import planner
from .scratch import written


def planned(offered: Offered, estimate: bool = True, **wishes) -> sieves.Sieve:
    """The sieve that the planner chooses for these blocks; wishes are those of planner.choose(). estimate: the number of
    distinct pairs is estimated by a sketch first, one pass over the pairs without a shuffle of them."""
    distinct = None
    if estimate and not wishes.get("need_all"):
        distinct = offered.pairs.agg(F.approx_count_distinct(F.xxhash64("i", "j"), 0.02)).first()[0]
    got = planner.choose(offered.total, distinct, **wishes)
    kinds = {"lowest_common_block": sieves.CommonBlock, "none": sieves.Nothing, "scalable_bloom": sieves.Scalable, "bloom": sieves.Bloom}
    return kinds[got.sieve](**got.options)


@dataclass
class Pipeline:
    """Each layer may be replaced. Blocks are built once and written; all from the pairs on is one lazy plan. Where sieve is
    None the planner chooses one."""

    mode: str = "dirty"
    build: Callable[[DataFrame], DataFrame] = blocking.token_blocks
    clean: Callable[[DataFrame], DataFrame] | None = None
    order: str = "asc"
    sieve: sieves.Sieve | None = sieves.Bloom()  # noqa: RUF009 (frozen)
    wishes: dict = field(default_factory=dict)
    fn: str = "jaccard"
    threshold: float = 0.5
    layers: dict[str, DataFrame] = field(default_factory=dict)
    offered: Offered | None = None

    def run(self, profiles: DataFrame) -> DataFrame:
        blocks = written(self.build(profiles), "built")
        cleaned = self.clean(blocks) if self.clean else cleaning.purge(blocks, self.mode)
        self.offered = offer(cleaned, self.mode, self.order)
        accepted = (self.sieve or planned(self.offered, **self.wishes)).select(self.offered)
        matches = match.decide(accepted, profiles, self.fn, self.threshold, mode=self.mode)
        self.layers = {"blocks": blocks, "cleaned": cleaned, "pairs": self.offered.pairs, "accepted": accepted, "matches": matches}
        return matches.where("is_match")

    def explain(self, layer: str = "matches") -> None:
        self.layers[layer].explain("formatted")
