"""Total positions without a single-task window."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockloom.scratch import stage


def global_rank(df: DataFrame, cols: list[str], dense: bool = False) -> DataFrame:
    """df with rank (from 1) by cols; dense: equal values of cols share a rank.

    Ranges of the order are dealt to tasks, each numbers its own rows, and the
    sizes of the earlier ranges (one row a range) are added.
    """
    ranged = stage(df.repartitionByRange(*cols).withColumn("__part", F.spark_partition_id()), "ranges")
    w = Window.partitionBy("__part").orderBy(*cols)
    local = ranged.withColumn("__local", F.dense_rank().over(w) if dense else F.row_number().over(w))
    sizes = local.groupBy("__part").agg(F.max("__local").alias("__n"))
    before = sizes.select("__part", (F.sum("__n").over(Window.orderBy("__part")) - F.col("__n")).alias("__before"))
    return local.join(F.broadcast(before), "__part").withColumn("rank", (F.col("__local") + F.col("__before")).cast("long")).drop("__part", "__local", "__before")
