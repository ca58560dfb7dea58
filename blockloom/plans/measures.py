"""Measures of blocks and comparisons against known duplicates."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockloom.operators.blocks import Blocks, _sets_of_rows, key_table
from blockloom.operators.comparisons import count_distinct, mean_shared, shared_counts, token_jaccard
from blockloom.operators.components import components
from blockloom.operators.ranked import cardinality, filtered, ranked_sets, shared_histogram
from blockloom.operators.similarity import SENT_IDS, overlaps, similar_classes
from blockloom.scratch import stage
from blockloom.sources.profiles import Profiles

SUFFICIENT = 0.80


def total_cardinality(blocks: Blocks) -> DataFrame:
    """comparisons: of all blocks, repeats included; no pair is made."""
    return blocks.stats().agg(F.coalesce(F.sum("cardinality"), F.lit(0)).cast("long").alias("comparisons"))


def exhaustive_cardinality(profiles: Profiles) -> DataFrame:
    e = profiles.entities()
    a, b = F.count_if(F.col("side") == 0), F.count_if(F.col("side") == 1)
    return e.agg((a * b if profiles.two_sided else F.expr("count(1) * (count(1) - 1) div 2")).alias("exhaustive"))


def all_pairs(profiles: Profiles, at_most: int = 2000) -> DataFrame:
    """Every comparison without blocking; refused for more than at_most entities."""
    e = profiles.entities()
    if e.count() > at_most:
        raise ValueError(f"exhaustive comparison of more than {at_most} entities")
    left = e.where("side = 0").select(F.col("eid").alias("left_id"))
    right = (e.where("side = 1") if profiles.two_sided else e).select(F.col("eid").alias("right_id"))
    p = left.crossJoin(right)
    return p if profiles.two_sided else p.where("left_id < right_id")


def detected(found: Blocks | DataFrame, gold: DataFrame) -> DataFrame:
    """The gold pairs that share a block (or are among pairs); blocks are never expanded."""
    if isinstance(found, DataFrame):
        return gold.join(found.select("left_id", "right_id").distinct(), ["left_id", "right_id"], "left_semi")
    return common_blocks(found.members, gold, found.two_sided).select("left_id", "right_id")


def common_blocks(members: DataFrame, gold: DataFrame, two_sided: bool, value: str | None = None) -> DataFrame:
    """The gold pairs that share a block of members, and how many; with the least of the column `value` of these blocks, if one is named.

    members may be ranked sets (side, eid, codes) too.
    """
    right_side = 1 if two_sided else 0
    # Ends of gold pairs meet by component, so that a member travels once and not with every pair of its entity.
    node = lambda side, eid: F.col(eid) * 2 + F.lit(side)
    gold = stage(gold.select("left_id", "right_id"), "gold")
    comp = components(gold.select(node(0, "left_id").alias("left_id"), node(right_side, "right_id").alias("right_id")), one_task_up_to=2_000_000)
    tiles = max(1, -(-gold.count() // 100_000), -(-comp.count() // 5_000))
    comp = comp.select("node", F.pmod(F.xxhash64("component"), F.lit(tiles)).cast("int").alias("tile"))
    comp = F.broadcast(comp) if comp.count() <= SENT_IDS else comp
    pairs = gold.join(comp, node(0, "left_id") == F.col("node")).select((F.col("tile") + 0).alias("tile"), "left_id", "right_id")  # a column of its own: both sides of the cogroup come from comp
    members = members.withColumn("node", F.col("eid") * 2 + F.col("side")).join(comp, "node")
    if "codes" in members.columns:
        sets = members.select("tile", "side", "eid", F.col("codes").alias("keys"))
    else:
        carried = F.struct("block_id", value) if value else F.struct("block_id")
        sets = members.groupBy("tile", "side", "eid").agg(F.collect_list(carried).alias("all"))
        sets = sets.select("tile", "side", "eid", F.col("all.block_id").alias("keys"), *([F.col(f"all.{value}").cast("array<long>").alias("values")] if value else []))
    return overlaps(pairs, sets, right_side).where("m > 0").select("left_id", "right_id", F.col("m").alias("shared"), *(["least"] if value else []))


def counts_of_wep(blocks: Blocks, gold: DataFrame) -> tuple[DataFrame, DataFrame] | None:
    """comparisons (one row) and the detected gold pairs of CBS weights under WEP, from counts of shared blocks; None where pairs are cheaper."""
    if (counts := shared_counts(blocks)) is None:
        return None
    mean = mean_shared(counts) if counts else 0.0
    kept = sum(n for j, n in counts.items() if j >= mean)
    row = gold.sparkSession.createDataFrame([(kept,)], "comparisons long")
    return row, common_blocks(blocks.members, gold, blocks.two_sided).where(F.col("shared") >= mean).select("left_id", "right_id")


def counts_of_propagation(blocks: Blocks, gold: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The same of the pairs that share a block."""
    return gold.sparkSession.createDataFrame([(count_distinct(blocks),)], "comparisons long"), detected(blocks, gold)


def token_chain_counts(profiles: Profiles, gold: DataFrame, ratio: float) -> dict[str, tuple[DataFrame, DataFrame]] | None:
    """Of each stage of token blocks, filter, CBS weights under WEP: comparisons (one row) and the detected gold pairs, from ranked token sets.

    No member is shuffled and no pair is made. None where an entity's tokens are in several rows, or keys are too many.
    """
    if _sets_of_rows(profiles) is None or (found := ranked_sets(profiles)) is None:
        return None
    (sets, total), two = found, profiles.two_sided
    row = lambda n: gold.sparkSession.createDataFrame([(n,)], "comparisons long")
    met = lambda sets, least: common_blocks(sets, gold, two).where(F.col("shared") >= least).select("left_id", "right_id")
    kept = filtered(sets, ratio)
    counts = shared_histogram(kept, two)
    mean = mean_shared(counts) if counts else 0.0
    return {"build": (row(total), met(sets, 1)), "clean": (row(cardinality(kept, two)), met(kept, 1)), "compare": (row(sum(n for j, n in counts.items() if j >= mean)), met(kept, max(1.0, mean)))}


def counts_of_sets(sets: DataFrame, two_sided: bool, gold: DataFrame) -> tuple[DataFrame, DataFrame, int]:
    """comparisons (one row), the detected gold pairs and the number of unrepeated pairs of ranked token sets; no pair is made."""
    row = gold.sparkSession.createDataFrame([(cardinality(sets, two_sided),)], "comparisons long")
    return row, common_blocks(sets, gold, two_sided).select("left_id", "right_id"), sum(shared_histogram(sets, two_sided).values())


def effect(found: Blocks | DataFrame | tuple, gold: DataFrame, profiles: Profiles, distinct: bool = False) -> DataFrame:
    """One row: n, gold, comparisons, detected, pc (recall), pq (precision), rr, alpha, sufficient; with distinct also those of unrepeated pairs.

    found: blocks, pairs, or comparisons (one row) with the gold pairs detected, and for distinct the number of unrepeated pairs, where pairs were not made.
    """
    hits = None
    if isinstance(found, tuple):
        (count, hits, *more), pairs = found, None
    elif isinstance(found, DataFrame):
        count = found.agg(F.count(F.lit(1)).alias("comparisons"))
        pairs = found
    else:
        count, pairs = total_cardinality(found), None
    row = count.crossJoin(gold.agg(F.count(F.lit(1)).alias("gold"))).crossJoin((detected(found, gold) if hits is None else hits).agg(F.count(F.lit(1)).alias("detected")))
    row = row.crossJoin(profiles.entities().agg(F.count(F.lit(1)).alias("n"))).crossJoin(exhaustive_cardinality(profiles))
    ratio = lambda a, b: F.coalesce(F.try_divide(F.col(a).cast("double"), F.col(b).cast("double")), F.lit(0.0))
    row = row.withColumns({"pc": F.round(ratio("detected", "gold"), 6), "pq": F.round(ratio("detected", "comparisons"), 6), "rr": F.round(1 - ratio("comparisons", "exhaustive"), 6)})
    row = row.withColumns({"alpha": F.round(F.col("rr") * F.col("pc"), 6), "sufficient": F.col("pc") > SUFFICIENT})
    if distinct:
        if pairs is not None:
            unlike = pairs.select("left_id", "right_id").distinct().agg(F.count(F.lit(1)).alias("distinct_comparisons"))
        else:
            unlike = gold.sparkSession.createDataFrame([(more[0] if hits is not None else count_distinct(found),)], "distinct_comparisons long")
        row = row.crossJoin(unlike).withColumn("pq_distinct", F.round(ratio("detected", "distinct_comparisons"), 6))
    return row


def effect_between(before: Blocks, after: Blocks | DataFrame, gold: DataFrame) -> DataFrame:
    """rr, pc and alpha of one stage: the collection before it stands for the exhaustive one."""
    b = total_cardinality(before).withColumnRenamed("comparisons", "before")
    a = after.agg(F.count(F.lit(1)).alias("after")) if isinstance(after, DataFrame) else total_cardinality(after).withColumnRenamed("comparisons", "after")
    d = detected(before, gold).agg(F.count(F.lit(1)).alias("had")).crossJoin(detected(after, gold).agg(F.count(F.lit(1)).alias("has")))
    r = a.crossJoin(b).crossJoin(d)
    r = r.withColumns({"rr": F.round(1 - F.coalesce(F.try_divide(F.col("after").cast("double"), F.col("before").cast("double")), F.lit(0.0)), 6), "pc": F.round(F.coalesce(F.try_divide(F.col("has").cast("double"), F.col("had").cast("double")), F.lit(0.0)), 6)})
    return r.withColumn("alpha", F.round(F.col("rr") * F.col("pc"), 6))


def timed(make: Callable[[], DataFrame], repeat: int = 1) -> float:
    """Mean milliseconds to make and fully materialise a frame."""
    total = 0.0
    for _ in range(repeat):
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        total += time.perf_counter() - t
    return 1000 * total / repeat


def resolve(pairs: DataFrame, profiles: Profiles) -> DataFrame:
    """All comparisons with the unoptimised token Jaccard: what resolution time measures."""
    return token_jaccard(pairs.select("left_id", "right_id"), profiles)


def estimate_exhaustive_time(profiles: Profiles, sample_pairs: int = 10_000, seed: int = 42) -> float:
    """Milliseconds that all comparisons would take: the mean of a hashed sample of pairs, times their number."""
    e = profiles.entities()
    n = max(1, e.count())
    per = -(-sample_pairs // n)
    key = lambda salt: F.pmod(F.xxhash64("eid", F.lit(seed), salt), F.lit(n))
    a = e.select(F.col("eid").alias("left_id"), F.explode(F.sequence(F.lit(1), F.lit(per))).alias("k")).withColumn("slot", F.pmod(F.xxhash64("left_id", "k", F.lit(seed)), F.lit(n)))
    b = e.select(F.col("eid").alias("right_id"), key(F.lit(0)).alias("slot"))
    pairs = a.join(b, "slot").where("left_id <> right_id").select("left_id", "right_id")
    count = pairs.count()
    return timed(lambda: resolve(pairs, profiles)) / max(1, count) * exhaustive_cardinality(profiles).first()[0]


def stage_delta(rows: DataFrame) -> DataFrame:
    """rows (workload, method, stage_no, comparisons, pc, ...) with saved comparisons and lost recall since the stage before."""
    w = Window.partitionBy("workload", "method").orderBy("stage_no")
    return rows.withColumns({"saved": F.lag("comparisons").over(w) - F.col("comparisons"), "lost_pc": F.round(F.lag("pc").over(w) - F.col("pc"), 6)})


def growth(rows: DataFrame, value: str) -> DataFrame:
    """method, factor: value at the largest over value at the smallest n."""
    return rows.groupBy("method").agg((F.max_by(value, "n") / F.min_by(value, "n")).alias("factor"))


def robustness(best: DataFrame, default: DataFrame) -> DataFrame:
    """How near the default configuration comes to the best, per workload and method."""
    b = best.select("workload", "method", F.col("alpha").alias("ba"), F.col("pc").alias("bp"), F.col("comparisons").alias("bc"))
    return default.join(b, ["workload", "method"]).select("workload", "method", F.round(F.col("ba") - F.col("alpha"), 6).alias("alpha_gap"), F.round(F.col("bp") - F.col("pc"), 6).alias("pc_gap"),
                                                          F.round(F.log10(F.greatest("comparisons", F.lit(1))) - F.log10(F.greatest("bc", F.lit(1))), 6).alias("log_ratio"))


def champion(rows: DataFrame, floor: float = SUFFICIENT) -> DataFrame:
    """Per workload the most precise method among those with sufficient recall."""
    return rows.where(F.col("pc") > floor).groupBy("workload").agg(F.max_by("method", F.struct("pq", F.col("method"))).alias("method"), F.max("pq").alias("pq"))


def describe_collection(profiles: Profiles, gold: DataFrame) -> DataFrame:
    """entities, duplicates, names, pairs, mean_pairs, exhaustive and mean_token (characters of an entity's distinct tokens) of a collection."""
    v = profiles.values.agg(F.count_distinct("side", "eid").alias("entities"), F.count_distinct("attr").alias("names"), F.count(F.lit(1)).alias("pairs"))
    v = v.crossJoin(gold.agg(F.count(F.lit(1)).alias("duplicates"))).crossJoin(exhaustive_cardinality(profiles))
    v = v.crossJoin(key_table(profiles).agg(F.round(F.avg(F.length("key")), 6).alias("mean_token")))
    return v.withColumn("mean_pairs", F.round(F.col("pairs") / F.col("entities"), 6))


def closure(pairs: DataFrame) -> DataFrame:
    """All pairs within the components of pairs."""
    c = components(pairs, one_task_up_to=1_000_000)
    a, b = c.select(F.col("node").alias("left_id"), "component"), c.select(F.col("node").alias("right_id"), "component")
    return a.join(b, "component").where("left_id < right_id").select("left_id", "right_id")


def near_links(keys: DataFrame, threshold: float = 0.6) -> DataFrame:
    """Links whose components are the groups of near copies: key-set Jaccard at or above the threshold.

    Equal key sets need no links among all of them: each is linked with its representative.
    """
    classes, pairs = similar_classes(keys, threshold)
    stars = classes.where("eid != rep").select(F.col("rep").alias("left_id"), F.col("eid").alias("right_id"))
    return pairs.select("left_id", "right_id").unionByName(stars)


def near_copies(keys: DataFrame, threshold: float = 0.6) -> DataFrame:
    """Gold pairs of one collection: near links, closed."""
    return closure(near_links(keys, threshold))
