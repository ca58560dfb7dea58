"""Mixing sources to target weights with hash-threshold histograms.

Every document gets a 60-bit hash. Tokens are summed by source and by the top
bits of the hash; the source's budget falls into one bucket, and only that
bucket is refined by the next bits, until single hashes remain. A document is
then taken by comparing its hash with its source's threshold: no sort of the
documents, and a larger budget always takes a superset.

Defined results
    Size: number of [^\\x20\\x09-\\x0D]+ in the text; null text has size 0.
    Sources by code point, null last, take the weights in turn, repeating.
    Targets share `share` of all sizes, stop at `cap` times the source's size,
    and the excess is reshared by weight (water-filling).
    A source whose target is e whole passes and a remainder has every document
    taken e times, and once more those whose hash lies below the threshold.
    The threshold is the prefix of hashes with the nearest sum (ties: the
    shorter prefix). Rows with equal ids share a hash and go together.
    Empty input gives an empty result; all sizes 0 gives all targets 0.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blockloom.scratch import stage

HASH_BITS = 60
STEP_BITS = 12


def word_count(text: Column | str) -> Column:
    """Number of maximal runs of bytes other than space and \\t..\\r."""
    col = F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))
    marked = F.trim(F.regexp_replace(col, r"[\x20\x09-\x0D]+", " "))
    return F.when(marked == "", F.lit(0)).otherwise(F.length(marked) - F.length(F.translate(marked, " ", "")) + 1).cast("long")


def unit_hash(id_col: str) -> Column:
    """60 bits of md5 of the id as text; null hashes as the empty text."""
    return F.conv(F.substring(F.md5(F.coalesce(F.col(id_col).cast("string"), F.lit(""))), 1, 15), 16, 10).cast("long")


def targets(sizes: DataFrame, weights=(5, 2, 1), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, source_size) -> the same with target; sources only, never documents."""
    order = Window.orderBy(F.col("source").asc_nulls_last())
    everything = Window.partitionBy()
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod(F.col("__n") - 1, F.lit(len(weights))) + 1).cast("int"))
    s = sizes.withColumn("__n", F.row_number().over(order)).withColumn("w", w)
    s = s.withColumn("lim", F.col("source_size") * F.lit(float(cap))).withColumn("ratio", F.col("lim") / F.col("w"))
    s = s.withColumn("total", F.sum("source_size").over(everything) * F.lit(float(share)))
    upto = Window.orderBy("ratio", "__n").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    s = s.withColumn("cap_before", F.sum("lim").over(upto) - F.col("lim"))
    s = s.withColumn("w_left", F.sum("w").over(everything) - F.sum("w").over(upto) + F.col("w"))
    s = s.withColumn("level", (F.col("total") - F.col("cap_before")) / F.col("w_left"))
    # The water level is that of the first source, by ratio, that it leaves below its limit.
    s = s.withColumn("level", F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "__n", "level"))).over(everything)["level"])
    full = F.col("level").isNull() | (F.col("ratio") < F.col("level"))
    return s.select("source", "source_size", F.when(full, F.col("lim")).otherwise(F.col("w") * F.col("level")).alias("target"))


def thresholds(rows: DataFrame, goals: DataFrame) -> DataFrame:
    """rows (source, h, size), goals (source, rest) -> (source, bound): take what has h < bound."""
    open_ = goals.select("source", F.col("rest").alias("left_"), F.lit(0).cast("long").alias("base"))
    bits = HASH_BITS
    while bits > 0:
        bits -= STEP_BITS
        span = F.lit(1 << bits).cast("long")
        inside = rows.join(open_, rows["source"].eqNullSafe(open_["source"])).where(
            (F.col("h") >= F.col("base")) & (F.col("h") - F.col("base") < span * (1 << STEP_BITS))
        ).select(rows["source"].alias("source"), "h", "size", "base", "left_")
        slot = F.floor((F.col("h") - F.col("base")) / span).cast("long")
        histogram = inside.groupBy("source", "base", "left_", slot.alias("slot")).agg(F.sum("size").alias("mass"))
        prefix = Window.partitionBy("source").orderBy("slot").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        histogram = histogram.withColumn("upto", F.sum("mass").over(prefix))
        crossed = histogram.where(F.col("upto") > F.col("left_")).groupBy("source").agg(F.min(F.struct("slot", "mass", "upto", "left_", "base")).alias("b"))
        open_ = stage(crossed.select(
            "source", (F.col("b.left_") - (F.col("b.upto") - F.col("b.mass"))).alias("left_"),
            (F.col("b.base") + F.col("b.slot") * span).alias("base"), F.col("b.mass").alias("mass"),
        ), "mix_boundary")
        # Sources without a boundary are taken whole; they are missing from here on.
    last = open_.select("source", F.when(F.col("left_") * 2 > F.col("mass"), F.col("base") + 1).otherwise(F.col("base")).alias("bound"))
    return last


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source",
        weights=(5, 2, 1), share: float = 1.5, cap: float = 2.0, size_col: str | None = None) -> DataFrame:
    """docs' rows with __size, __source_size, __target, __times; times: how often a row is taken.

    size_col: a column that holds the sizes already; else the words of text_col are counted.
    """
    sized = docs.withColumn("__size", F.col(size_col) if size_col else word_count(text_col)).withColumn("__h", unit_hash(id_col))
    slim = sized.select(F.col(source_col).alias("source"), F.col("__h").alias("h"), F.col("__size").alias("size"))
    # One row per source and hash: all that the histograms need, without the texts.
    slim = stage(slim.groupBy("source", "h").agg(F.sum("size").alias("size")), "mix_sizes")
    goals = targets(slim.groupBy("source").agg(F.sum("size").alias("source_size")), weights, share, cap)
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0))
    goals = stage(goals.withColumn("passes", whole.cast("long")).withColumn("rest", F.col("target") - F.col("passes") * F.col("source_size")), "mix_targets")
    bounds = thresholds(slim, goals)
    plan = goals.join(bounds.withColumnRenamed("source", "__s"), F.col("source").eqNullSafe(F.col("__s")), "left").select(
        F.col("source").alias("__s"), F.col("source_size").alias("__source_size"), F.col("target").alias("__target"), "passes",
        F.coalesce("bound", F.lit(1 << HASH_BITS).cast("long")).alias("__bound"),
    )
    joined = sized.join(stage(plan, "mix_plan"), F.col(source_col).eqNullSafe(F.col("__s")))
    times = F.col("passes") + F.when((F.col("__h") < F.col("__bound")) & (F.col("__target") > F.col("passes") * F.col("__source_size")), 1).otherwise(0)
    return joined.withColumn("__times", times.cast("long")).drop("__s", "passes", "__bound", "__h")


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: every row as often as it is taken, with the columns of docs."""
    m = mix(docs, **options).where("__times > 0")
    return m.withColumn("__k", F.explode(F.sequence(F.lit(1).cast("long"), "__times"))).select(*docs.columns)
