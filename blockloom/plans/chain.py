"""Chains of the three sub-tasks, checked before they start, with defaults per method."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.operators import blocks as B
from blockloom.operators.canopies import canopy_blocks, nearest_canopy_blocks
from blockloom.operators.cleaning import filter_blocks, purge
from blockloom.operators.comparisons import meta_block, propagate
from blockloom.operators.itemsets import itemset_blocks
from blockloom.operators.types import typed_token_blocks
from blockloom.plans.measures import counts_of_propagation, counts_of_wep, effect, token_chain_counts, total_cardinality
from blockloom.scratch import stage
from blockloom.sources.profiles import Profiles


class TooManyComparisons(ValueError):
    pass


@dataclass
class Chain:
    """build: profiles to blocks; clean: blocks (and their profiles) to blocks; compare: blocks to pairs.

    graph: compare weighs edges, so the blocks must be redundancy-positive.
    counts: of blocks and gold what measures need of compare's pairs, without making them; it gives None where making them is cheaper.
    sets: of profiles and gold the same of all stages, from the profiles' token sets; it gives None where these are not at hand.
    Before pairs are made their number is read from the block sizes and refused above max_comparisons.
    """

    build: Callable[[Profiles], B.Blocks]
    clean: Callable[[B.Blocks, Profiles], B.Blocks] | None = None
    compare: Callable[[B.Blocks], DataFrame] | None = None
    graph: bool = False
    max_comparisons: int = 10_000_000_000
    counts: Callable[[B.Blocks, DataFrame], tuple[DataFrame, DataFrame] | None] | None = None
    sets: Callable[[Profiles, DataFrame], dict[str, tuple[DataFrame, DataFrame]] | None] | None = None

    def run(self, profiles: Profiles, upto: str = "compare") -> dict[str, B.Blocks | DataFrame]:
        """The result of each stage up to `upto`."""
        out: dict = {}
        b = self.build(profiles)
        b = B.Blocks(stage(b.members, "built"), b.two_sided, b.redundancy_positive)
        if self.graph and not b.redundancy_positive:
            raise ValueError("graph pruning does not follow windows or canopies")
        out["build"] = b
        if self.clean and upto != "build":
            b = self.clean(b, profiles)
            b = B.Blocks(stage(b.members, "cleaned"), b.two_sided, b.redundancy_positive)
            out["clean"] = b
        if self.compare and upto == "compare":
            out["compare"] = self._compared(b)
        return out

    def _compared(self, b: B.Blocks) -> DataFrame:
        n = total_cardinality(b).first()[0]
        if n > self.max_comparisons:
            raise TooManyComparisons(f"{n} comparisons; at most {self.max_comparisons} are allowed")
        return stage(self.compare(b), "compared")

    def measure(self, profiles: Profiles, gold: DataFrame, method: str = "", workload: str = "") -> DataFrame:
        """One row of measures per stage."""
        rows, out = None, self.sets(profiles, gold) if self.sets else None
        if out is not None:
            profiles = Profiles(stage(profiles.entities(), "entities"), profiles.two_sided)  # measures ask for no more
        else:
            out = self.run(profiles, "clean" if self.counts else "compare")
            if self.counts:
                last = out.get("clean", out["build"])
                out["compare"] = self.counts(last, gold) or self._compared(last)
        for i, (name, found) in enumerate(out.items()):
            r = effect(found, gold, profiles).select(F.lit(workload).alias("workload"), F.lit(method).alias("method"), F.lit(name).alias("stage"), F.lit(i).alias("stage_no"), "*")
            rows = r if rows is None else rows.unionByName(r)
        return rows


def _meta(scheme, algorithm):
    return lambda b: meta_block(b, scheme, algorithm)


def _filter(r):
    return lambda b, _: filter_blocks(b, r)


#: The default configuration of each method.
DEFAULTS: dict[str, Chain] = {
    "token": Chain(B.token_blocks, _filter(0.55), _meta("CBS", "WEP"), True, counts=counts_of_wep, sets=lambda p, gold: token_chain_counts(p, gold, 0.55)),
    "attribute": Chain(lambda p: B.attribute_cluster_blocks(p, "T1GG"), _filter(0.50), _meta("CBS", "WEP"), True, counts=counts_of_wep),
    "keywindow": Chain(lambda p: B.key_window_blocks(p, 2), _filter(0.45), _meta("JS", "WEP"), True),
    "qgram": Chain(lambda p: B.qgram_blocks(p, 6), _filter(0.50), _meta("ECBS", "WEP"), True),
    "qcombo": Chain(lambda p: B.qgram_combination_blocks(p, 6, 0.95), _filter(0.50), _meta("EJS", "WEP"), True),
    "itemset": Chain(lambda p: itemset_blocks(p, 3, (30, 2), 10, 0.0)[0], None, propagate),
    "canopy": Chain(lambda p: canopy_blocks(p, 2, 0.45, 0.60), None, propagate, counts=counts_of_propagation),
    "ncanopy": Chain(lambda p: nearest_canopy_blocks(p, 4, 13, 1), None, propagate, counts=counts_of_propagation),
    "suffix": Chain(lambda p: B.suffix_blocks(p, 6, 53), None, _meta("EJS", "WEP"), True),
    "substring": Chain(lambda p: B.substring_blocks(p, 6, 39), None, _meta("JS", "ReCNP"), True),
    "entitywindow": Chain(lambda p: B.entity_window_blocks(p, 4), None, propagate),
    "typed": Chain(lambda p: typed_token_blocks(p, 0.20, 0.60)[0], None, _meta("CBS", "WEP"), True, counts=counts_of_wep),
}

PURGED = Chain(B.token_blocks, lambda b, p: purge(b, 0.05, profiles=p), propagate)
