"""Streams, run to their end over files, against the same blocking of the whole table."""

import time

import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from blockloom.streaming import incremental as S

LAST = "2100-01-01 00:00:00"  # a late row that closes every window


@pytest.fixture(scope="module")
def arrivals(spark, tmp_path_factory):
    """Events in five files, in the order of their time, and a row that moves the watermark past all."""
    folder = str(tmp_path_factory.mktemp("arrivals"))
    events = spark.read.parquet(f"{SMALL}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")
    low, high = events.agg(F.min(F.unix_seconds("ts")), F.max(F.unix_seconds("ts"))).first()
    part = F.least(F.floor((F.unix_seconds("ts") - low) * 5 / (high - low + 1)), F.lit(4))
    for i in range(5):
        events.where(part == i).coalesce(1).write.mode("append").parquet(folder)
    close = events.limit(1).select(F.lit(-1).cast("long").alias("event_id"), F.lit(LAST).cast("timestamp").alias("ts"), F.lit(-1).cast("long").alias("user_id"), "event_type")
    close.coalesce(1).write.mode("append").parquet(folder)
    return folder, events


def replay(spark, folder, make, name, checkpoint):
    stream = spark.readStream.schema(spark.read.parquet(folder).schema).option("maxFilesPerTrigger", 1).parquet(folder)
    query = make(stream).writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    assert query.awaitTermination(120)
    return spark.table(name)


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_windows_and_sessions_equal_the_batch(spark, arrivals, tmp_path):
    folder, events = arrivals
    for name, make in (("tumbling", S.block_windows), ("sessions", S.sessions)):
        got = replay(spark, folder, make, name, str(tmp_path / name)).where("user_id >= 0")
        assert rows(got) == rows(make(events)) != []


def test_new_pairs_equal_the_blocks(spark, arrivals, tmp_path):
    folder, _ = arrivals
    keys = lambda df: df.where("event_id >= 0").select(F.concat_ws(":", "event_type", F.col("user_id").cast("string")).alias("key"), F.col("event_id").alias("eid"))
    got = replay(spark, folder, lambda s: S.new_pairs(keys(s), 1000), "new_pairs", str(tmp_path / "pairs"))
    k = keys(spark.read.parquet(folder))
    a, b = k.withColumnRenamed("eid", "left_id"), k.withColumnRenamed("eid", "right_id")
    assert rows(got) == rows(a.join(b, "key").where("left_id < right_id").select("left_id", "right_id", "key")) != []


def test_a_block_that_outgrows_its_limit_stays_closed(spark, arrivals, tmp_path):
    folder, _ = arrivals
    got = replay(spark, folder, lambda s: S.new_pairs(s.where("event_id >= 0").select("event_type", F.col("event_id").alias("eid")).withColumnRenamed("event_type", "key"), 2), "closed", str(tmp_path / "closed"))
    per_key = [r["count"] for r in got.groupBy("key").count().collect()]
    assert per_key and max(per_key) == 1


def twice(spark, folder, tmp_path_factory):
    """The arrivals with every row once more."""
    out = str(tmp_path_factory.mktemp("twice"))
    rows_ = spark.read.parquet(folder)
    rows_.unionByName(rows_).coalesce(1).write.mode("overwrite").parquet(out)
    return out


def test_repeats_within_the_watermark_go(spark, arrivals, tmp_path, tmp_path_factory):
    folder, events = arrivals
    out = twice(spark, folder, tmp_path_factory)
    got = replay(spark, out, lambda s: S.first_seen(s, ["event_id"]).select("event_id"), "first_seen", str(tmp_path / "first")).where("event_id >= 0")
    assert got.count() == events.count() == got.distinct().count()


def test_stream_stream_pairs_equal_the_batch(spark, arrivals, tmp_path):
    folder, events = arrivals
    got = replay(spark, folder, lambda s: S.interval_pairs(s, s, 240), "interval_pairs", str(tmp_path / "interval")).where("left_id >= 0")
    a, b = events.alias("a"), events.alias("b")
    want = a.join(b, F.expr("a.user_id = b.user_id AND a.event_id < b.event_id AND abs(unix_micros(a.ts) - unix_micros(b.ts)) <= 240 * 60000000L")).select("a.event_id", "b.event_id")
    assert rows(got) == rows(want) != []


def test_stream_static_and_stored_batches_survive_a_restart(spark, arrivals, tmp_path):
    folder, events = arrivals
    members = events.where("event_id % 10 = 0").select(F.concat_ws(":", "event_type", F.col("user_id").cast("string")).alias("block_id"), F.lit(0).alias("side"), F.col("event_id").alias("eid"))
    keys = lambda df: df.where("event_id >= 0").select(F.concat_ws(":", "event_type", F.col("user_id").cast("string")).alias("key"), F.col("event_id").alias("eid"))
    stream = lambda n: S.with_blocks(keys(spark.readStream.schema(spark.read.parquet(folder).schema).option("maxFilesPerTrigger", n).parquet(folder)), members)
    for _ in range(2):  # the second start finds nothing new
        query = S.store_batches(stream(2), str(tmp_path / "out"), str(tmp_path / "ck"), ["eid", "other"]).start()
        assert query.awaitTermination(120)
        got = rows(spark.read.parquet(str(tmp_path / "out")).select("eid", "other", "block_id"))
        assert got == rows(S.with_blocks(keys(spark.read.parquet(folder)), members).dropDuplicates(["eid", "other"])) != []


def test_late_rows_are_dropped_and_counted(spark, arrivals, tmp_path, tmp_path_factory):
    folder, events = arrivals
    out = str(tmp_path_factory.mktemp("late"))
    for _ in range(2):  # a batch's watermark holds for late rows from the batch after the next
        spark.read.parquet(folder).where("event_id < 0").coalesce(1).write.mode("append").parquet(out)
        time.sleep(1.1)  # files are read by their time
    events.limit(50).coalesce(1).write.mode("append").parquet(out)
    stream = spark.readStream.schema(spark.read.parquet(out).schema).option("maxFilesPerTrigger", 1).parquet(out)
    query = S.block_windows(stream).writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", str(tmp_path / "late")).trigger(availableNow=True).start()
    assert query.awaitTermination(120)
    assert S.late_rows(query) > 0 and spark.table("late").where("user_id >= 0").count() == 0
