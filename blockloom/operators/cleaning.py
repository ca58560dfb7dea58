"""Block cleaning: dropping large blocks, and entities from their largest blocks."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import Window
from pyspark.sql import functions as F

from blockloom.operators.blocks import Blocks
from blockloom.sources.profiles import Profiles


def purge(blocks: Blocks, ratio: float | None = None, max_cardinality: int | None = None, max_size: int | None = None, profiles: Profiles | None = None) -> Blocks:
    """Keep blocks of at most ratio * |E| entities, max_size entities, or max_cardinality comparisons.

    |E| counts all profiles; a ratio needs them.
    """
    s = blocks.stats()
    keep = F.lit(True)
    if ratio is not None:
        if profiles is None:
            raise ValueError("a ratio is of the number of profiles: pass them")
        n = profiles.entities().count()
        keep = keep & (F.col("size") <= int(Decimal(str(ratio)) * n))
    if max_size is not None:
        keep = keep & (F.col("size") <= max_size)
    if max_cardinality is not None:
        keep = keep & (F.col("cardinality") <= max_cardinality)
    return Blocks(blocks.members.join(s.where(keep).select("block_id"), "block_id", "left_semi"), blocks.two_sided, blocks.redundancy_positive)


def filter_blocks(blocks: Blocks, ratio: float = 0.55, at_least: int = 0) -> Blocks:
    """Each entity stays in the floor(ratio * n) smallest of its n blocks (ties by block id)."""
    entity = Window.partitionBy("side", "eid")
    m = blocks.members.join(blocks.stats().select("block_id", "cardinality"), "block_id")
    m = m.withColumn("place", F.row_number().over(entity.orderBy("cardinality", "block_id"))).withColumn("n", F.count(F.lit(1)).over(entity))
    limit = F.greatest(F.floor(F.lit(Decimal(str(ratio))).cast("decimal(6,4)") * F.col("n")), F.lit(at_least))
    return blocks.keep(m.where(F.col("place") <= limit).select("block_id", "side", "eid"))
