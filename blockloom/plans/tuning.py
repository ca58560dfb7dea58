"""Parameter grids and their evaluation by alpha = reduction * recall, stage by stage."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockloom.operators.blocks import Blocks
from blockloom.operators.comparisons import PRUNINGS, SCHEMES
from blockloom.operators.kinds import pruning_counts
from blockloom.plans.measures import common_blocks
from blockloom.sources.profiles import Profiles

_TWENTIETHS = [round(0.05 * i, 2) for i in range(1, 20)]


def grid(method: str) -> list[dict]:
    """Every configuration of a method."""
    qs = range(2, 7)
    if method in ("token", "propagate", "iterate"):
        return [{}]
    if method == "attribute":
        return [{"model": f"{k}{n}{g}"} for k, ns in (("C", (2, 3, 4)), ("T", (1, 2, 3))) for n in ns for g in ("G", "GG")]
    if method in ("keywindow", "entitywindow"):
        return [{"w": w} for w in range(2, 101)]
    if method == "qgram":
        return [{"q": q} for q in qs]
    if method == "qcombo":
        return [{"q": q, "threshold": t} for q in qs for t in (0.80, 0.85, 0.90, 0.95)]
    if method in ("purge", "filter"):
        return [{"ratio": r} for r in _TWENTIETHS]
    if method == "meta":
        return [{"scheme": s, "algorithm": a} for s in SCHEMES for a in PRUNINGS]
    if method == "itemset":
        return [{"q": q, "threshold": t, "growth": g} for q in qs for t in [round(0.05 * i, 2) for i in range(20)] for g in range(2, 17)]
    if method == "canopy":
        return [{"q": q, "w1": a, "w2": b} for q in qs for a in _TWENTIETHS for b in _TWENTIETHS if b > a]
    if method == "ncanopy":
        return [{"q": q, "n_remove": r, "n_place": p} for q in qs for r in range(1, 11) for p in range(r, 101)]
    if method in ("suffix", "substring"):
        return [{"least": k, "size_max": b} for k in qs for b in range(2, 101)]
    if method == "typed":
        return [{"epsilon": e, "theta": t} for e in _TWENTIETHS for t in _TWENTIETHS]
    raise ValueError(f"no grid for {method}")


def size_curve(blocks: Blocks, gold: DataFrame, limits: list[int]) -> DataFrame:
    """(size_max, comparisons, detected) for every limit of block size, from one pass.

    A gold pair is found from the size of its smallest common block on.
    """
    stats = blocks.stats()
    spark = stats.sparkSession
    at = spark.createDataFrame([(int(x),) for x in limits], "size_max int")
    by_size = stats.groupBy("size").agg(F.sum("cardinality").alias("c"))
    m = blocks.members.join(stats.select("block_id", "size"), "block_id")
    found = common_blocks(m, gold, blocks.two_sided, "size").groupBy(F.col("least").alias("size")).agg(F.count(F.lit(1)).alias("d"))
    # One row per size on one side, the grid on the other.
    both = by_size.join(found, "size", "full_outer").select("size", F.coalesce("c", F.lit(0)).alias("c"), F.coalesce("d", F.lit(0)).alias("d"))
    return F.broadcast(at).join(both, F.col("size") <= F.col("size_max"), "left").groupBy("size_max").agg(F.coalesce(F.sum("c"), F.lit(0)).cast("long").alias("comparisons"), F.coalesce(F.sum("d"), F.lit(0)).cast("long").alias("detected"))


def filter_curve(blocks: Blocks, gold: DataFrame, ratios: list[float] | None = None) -> DataFrame:
    """(ratio, comparisons, detected) for every filter ratio, from one ranking of each entity's blocks."""
    ratios = ratios or _TWENTIETHS
    entity = Window.partitionBy("side", "eid")
    m = blocks.members.join(blocks.stats().select("block_id", "cardinality"), "block_id")
    m = m.withColumn("place", F.row_number().over(entity.orderBy("cardinality", "block_id"))).withColumn("n", F.count(F.lit(1)).over(entity))
    spark = m.sparkSession
    grid_ = spark.createDataFrame([(Decimal(str(r)),) for r in ratios], "ratio decimal(6,4)")
    kept = m.crossJoin(F.broadcast(grid_)).where(F.col("place") <= F.floor(F.col("ratio") * F.col("n"))).select("ratio", "block_id", "side", "eid")
    s = kept.groupBy("ratio", "block_id").agg(F.count_if(F.col("side") == 0).alias("n0"), F.count_if(F.col("side") == 1).alias("n1"))
    card = F.col("n0") * F.col("n1") if blocks.two_sided else F.expr("(n0 + n1) * (n0 + n1 - 1) div 2")
    counts = s.groupBy("ratio").agg(F.sum(card).alias("comparisons"))
    a = gold.join(kept.where("side = 0").select("ratio", F.col("eid").alias("left_id"), "block_id"), "left_id")
    b = kept.where(F.col("side") == int(blocks.two_sided)).select("ratio", F.col("eid").alias("right_id"), "block_id")
    found = a.join(b, ["ratio", "right_id", "block_id"]).select("ratio", "left_id", "right_id").distinct().groupBy("ratio").agg(F.count(F.lit(1)).alias("detected"))
    out = F.broadcast(grid_).join(counts, "ratio", "left").join(found, "ratio", "left")
    return out.select(F.col("ratio").cast("double").alias("ratio"), F.coalesce("comparisons", F.lit(0)).cast("long").alias("comparisons"), F.coalesce("detected", F.lit(0)).cast("long").alias("detected"))


def purge_curve(blocks: Blocks, gold: DataFrame, profiles: Profiles, ratios: list[float] | None = None) -> DataFrame:
    """(ratio, comparisons, detected) for every purge ratio, from the curve of block sizes."""
    n = profiles.entities().count()
    limits = {r: int(Decimal(str(r)) * n) for r in ratios or _TWENTIETHS}
    curve = size_curve(blocks, gold, sorted(set(limits.values())))
    at = curve.sparkSession.createDataFrame([(r, x) for r, x in limits.items()], "ratio double, size_max int")
    return curve.join(F.broadcast(at), "size_max").select("ratio", "comparisons", "detected")


def window_curve(ranked: DataFrame, gold: DataFrame, two_sided: bool, widths: list[int] | None = None) -> DataFrame:
    """(w, comparisons, detected) of windows of every width over ranked (side, eid, rank), from one pass.

    A window has an entity through its first place in it: a place counts for the window starts behind the
    entity's place before. Starts and ends of these stretches give the number of entities of each window.
    A gold pair is found from the least distance of its places on.
    """
    spark = ranked.sparkSession
    grid_ = F.broadcast(spark.createDataFrame([(int(w),) for w in widths or range(2, 101)], "w int"))
    before = F.coalesce(F.lag("rank").over(Window.partitionBy("side", "eid").orderBy("rank")), F.lit(0))
    places = ranked.select("side", "eid", "rank").distinct().withColumn("before", before)
    n = ranked.agg(F.coalesce(F.max("rank"), F.lit(0)).alias("n"))
    e = places.crossJoin(F.broadcast(n)).crossJoin(grid_).withColumn("last", F.greatest(F.lit(1), F.col("n") - F.col("w") + 1))
    e = e.withColumns({"low": F.greatest("before", F.col("rank") - F.col("w")) + 1, "high": F.least("rank", "last")}).where("low <= high")
    ends = F.explode(F.array(F.struct(F.col("low").alias("at"), F.lit(1).alias("d")), F.struct((F.col("high") + 1).alias("at"), F.lit(-1).alias("d")))).alias("x")
    steps = e.select("w", "side", ends).groupBy("w", "x.at").agg(F.sum(F.when(F.col("side") == 0, F.col("x.d")).otherwise(0)).alias("d0"), F.sum(F.when(F.col("side") == 1, F.col("x.d")).otherwise(0)).alias("d1"))
    upto = Window.partitionBy("w").orderBy("at")
    runs = steps.select("w", F.sum("d0").over(upto).alias("n0"), F.sum("d1").over(upto).alias("n1"), (F.lead("at").over(upto) - F.col("at")).alias("times"))
    card = F.col("n0") * F.col("n1") if two_sided else F.expr("n0 * (n0 - 1) div 2")
    counts = runs.where("times is not null").groupBy("w").agg(F.sum(card * F.col("times")).cast("long").alias("comparisons"))
    a = gold.join(ranked.where("side = 0").select(F.col("eid").alias("left_id"), F.col("rank").alias("a")), "left_id")
    b = ranked.where(F.col("side") == int(two_sided)).select(F.col("eid").alias("right_id"), F.col("rank").alias("b"))
    need = a.join(b, "right_id").groupBy("left_id", "right_id").agg(F.min(F.abs(F.col("a") - F.col("b"))).alias("apart")).groupBy("apart").agg(F.count(F.lit(1)).alias("d"))
    found = grid_.join(need, F.col("apart") < F.col("w")).groupBy("w").agg(F.sum("d").alias("detected"))
    return grid_.join(counts, "w", "left").join(found, "w", "left").select("w", F.coalesce("comparisons", F.lit(0)).cast("long").alias("comparisons"), F.coalesce("detected", F.lit(0)).cast("long").alias("detected"))


def pruning_curve(blocks: Blocks, gold: DataFrame) -> DataFrame:
    """(scheme, algorithm, comparisons, detected) of all thirty graph prunings, from one graph of kinds of entities."""
    counts = pruning_counts(blocks, gold)
    return gold.sparkSession.createDataFrame([(*k, *v) for k, v in counts.items()], "scheme string, algorithm string, comparisons long, detected long")


def with_alpha(curve: DataFrame, before: int, found_before: int) -> DataFrame:
    """The curve with rr, pc and alpha against what entered the stage."""
    rr = 1 - F.col("comparisons") / F.lit(float(max(1, before)))
    pc = F.col("detected") / F.lit(float(max(1, found_before)))
    return curve.withColumns({"rr": F.round(rr, 6), "pc": F.round(pc, 6)}).withColumn("alpha", F.round(F.col("rr") * F.col("pc"), 6))


def best(curve: DataFrame, param: str) -> DataFrame:
    """The row of the largest alpha; ties: fewer comparisons, then the smaller parameter."""
    return curve.orderBy(F.desc("alpha"), "comparisons", param).limit(1)


def default(curves: DataFrame, param: str) -> DataFrame:
    """Over workloads, the parameter of the largest mean alpha."""
    return curves.groupBy(param).agg(F.round(F.avg("alpha"), 6).alias("alpha"), F.sum("comparisons").alias("comparisons")).orderBy(F.desc("alpha"), "comparisons", param).limit(1)
