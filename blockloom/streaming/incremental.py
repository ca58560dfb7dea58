"""Blocking of arriving profiles."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def new_pairs(keys: DataFrame, size_max: int = 50) -> DataFrame:
    """(left_id, right_id, key): the comparisons that each arriving (key, eid) adds to its block.

    State is one list of ids per key; a block that outgrows size_max is
    emptied and stays closed, so state is bounded by size_max ids a key.
    """

    def run(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        members, closed = state.get if state.exists else ([], False)
        members, out = list(members), []
        for pdf in batches:
            for eid in pdf["eid"]:
                eid = int(eid)
                if closed or eid in members:
                    continue
                if len(members) >= size_max:
                    members, closed = [], True
                    continue
                out += [(min(m, eid), max(m, eid), key[0]) for m in members]
                members.append(eid)
        state.update((members, closed))
        yield pd.DataFrame(out, columns=["left_id", "right_id", "key"])

    return keys.groupBy("key").applyInPandasWithState(run, "left_id long, right_id long, key string", "members array<long>, closed boolean", "append", "NoTimeout")


def block_windows(events: DataFrame, watermark: str = "2 hours", width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Blocks of events by user and time window; late rows beyond the watermark are dropped."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return timed.groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("size")).select(F.col("w.start").alias("start"), "user_id", "size")


def sessions(events: DataFrame, gap: str = "30 minutes", watermark: str = "2 hours") -> DataFrame:
    """Blocks of events by user and session."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)
    s = timed.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("size"))
    return s.select(F.col("w.start").alias("start"), "user_id", "size")


def first_seen(events: DataFrame, keys: list[str], watermark: str = "2 hours") -> DataFrame:
    """Each key once within the watermark: repeated arrivals go, state is dropped behind it."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark).dropDuplicatesWithinWatermark(keys)


def interval_pairs(left: DataFrame, right: DataFrame, minutes: int, watermark: str = "2 hours") -> DataFrame:
    """(left_id, right_id) of two streams of events of a user at most `minutes` apart; both sides' state ends behind the watermark."""
    a = left.select(F.col("event_id").alias("left_id"), F.col("user_id").alias("u1"), F.col("ts").cast("timestamp").alias("t1")).withWatermark("t1", watermark)
    b = right.select(F.col("event_id").alias("right_id"), F.col("user_id").alias("u2"), F.col("ts").cast("timestamp").alias("t2")).withWatermark("t2", watermark)
    near = F.expr(f"u1 = u2 AND left_id < right_id AND t2 BETWEEN t1 - INTERVAL {minutes} MINUTES AND t1 + INTERVAL {minutes} MINUTES")
    return a.join(b, near).select("left_id", "right_id")


def with_blocks(keys: DataFrame, members: DataFrame) -> DataFrame:
    """(eid, other, block_id): arriving (key, eid) against the members of a finished collection; a stream-static join."""
    known = members.select("block_id", F.col("eid").alias("other"))
    return keys.join(known, F.col("key") == F.col("block_id")).where("eid <> other").select("eid", "other", "block_id")


def store_batches(stream: DataFrame, folder: str, checkpoint: str, keys: list[str]):
    """A query writer that stores each micro-batch, distinct by keys, in a folder of its number: a batch that runs again after a failure replaces itself."""

    def store(batch: DataFrame, number: int) -> None:
        batch.dropDuplicates(keys).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    return stream.writeStream.foreachBatch(store).option("checkpointLocation", checkpoint).trigger(availableNow=True)


def late_rows(query) -> int:
    """Rows that a query's watermark has dropped so far."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)
