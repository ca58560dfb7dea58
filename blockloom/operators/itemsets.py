"""Blocks from maximal frequent itemsets of q-grams, over falling supports.

Choices where the description is open: the score of a block is the share of
its members' q-grams that all of them have; an entity may have at most
support * growth distinct neighbours, and the score threshold rises to the
least value that keeps this.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockloom.functions import keys as K
from blockloom.operators.blocks import Blocks, key_table
from blockloom.scratch import cut
from blockloom.sources.profiles import Profiles


def maximal_itemsets(transactions: list[frozenset], support: int, root: str | None = None) -> Iterator[tuple[frozenset, list[int]]]:
    """Maximal itemsets of at least `support` transactions, with their rows. root: only those whose least item by (support, name) it is."""
    rows: dict[str, set[int]] = {}
    for i, t in enumerate(transactions):
        for item in t:
            rows.setdefault(item, set()).add(i)
    items = sorted((x for x in rows if len(rows[x]) >= support), key=lambda x: (len(rows[x]), x))
    found: list[frozenset] = []

    def grow(chosen: tuple, members: set[int], rest: list[str]):
        closed = [x for x in rest if members <= rows[x]]
        now = frozenset(chosen) | frozenset(closed)
        more = [x for x in rest if x not in now and len(members & rows[x]) >= support]
        whole = now | frozenset(more)
        if any(whole <= f for f in found):
            return
        if not more:
            found.append(now)
            yield now, sorted(members)
            return
        for i, x in enumerate(more):
            yield from grow((*now, x), members & rows[x], more[i + 1 :])

    for i, x in enumerate(items):
        if root is None or x == root:
            yield from grow((x,), rows[x], items[i + 1 :])


def _miner(support: int):
    """Maximal itemsets of one shard that have its root item."""

    def mine(pdf: pd.DataFrame) -> pd.DataFrame:
        root = pdf["root"].iloc[0]
        found = maximal_itemsets([frozenset(x) for x in pdf["items"]], support)
        out = [(sorted(items), sorted((int(pdf["side"].iloc[i]), int(pdf["eid"].iloc[i])) for i in rows)) for items, rows in found if root in items]
        members = [[{"side": a, "eid": b} for a, b in m] for _, m in out]
        return pd.DataFrame({"items": pd.Series([x for x, _ in out], dtype=object), "members": pd.Series(members, dtype=object)})

    return mine


def itemset_blocks(profiles: Profiles, q: int = 3, supports: tuple[int, ...] = (30, 2), growth: float = 10.0, threshold: float = 0.0) -> tuple[Blocks, DataFrame]:
    """Blocks and (left_id, right_id, score) of the pairs they cover with a score of at least the last threshold."""
    keys = cut(key_table(profiles, lambda t: K.qgrams(t, q)))
    spark = keys.sparkSession
    blocks = spark.createDataFrame([], "block_id string, side int, eid long, score double")
    scored = spark.createDataFrame([], "left_id long, right_id long, score double")
    for s in sorted({x for x in supports if x >= 2}, reverse=True):
        left = keys.join(blocks.select("side", "eid").distinct(), ["side", "eid"], "left_anti")
        freq = left.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= s)
        useful = left.join(freq, "key")
        # Each shard mines the itemsets whose rarest item is its own, on the transactions that have it.
        items = useful.groupBy("side", "eid").agg(F.sort_array(F.collect_list(F.struct("n", "key"))).alias("items"))
        shards = items.select("side", "eid", "items", F.explode("items").alias("own")).where(F.size("items") > 0)
        shards = shards.select("side", "eid", F.col("own.key").alias("root"), F.filter("items", lambda x: x >= F.col("own"))["key"].alias("items"))

        sets = cut(shards.groupBy("root").applyInPandas(_miner(s), "items array<string>, members array<struct<side:int,eid:long>>"))
        sets = sets.dropDuplicates(["items"])
        # Maximal among all: no other has the same members and more items, or contains it.
        rare = sets.select("items", "members", F.explode("items").alias("i")).groupBy("i").agg(F.count(F.lit(1)).alias("c"))
        first = sets.select("items", "members", F.explode("items").alias("i")).join(rare, "i").withColumn("r", F.row_number().over(Window.partitionBy("items").orderBy("c", "i"))).where("r = 1")
        wider = sets.select(F.col("items").alias("other"), F.explode("items").alias("i"))
        inside = first.join(wider, "i").where((F.size("other") > F.size("items")) & (F.size(F.array_except("items", "other")) == 0)).select("items").distinct()
        sets = sets.join(inside, "items", "left_anti").where((F.size("members") >= 2) & (F.size("members") < s * growth))
        sized = sets.withColumn("block_id", F.concat_ws("_", F.lit(f"s{s}"), F.md5(F.array_join("items", "\u0001"))))
        if profiles.two_sided:
            sized = sized.where(F.exists("members", lambda m: m["side"] == 0) & F.exists("members", lambda m: m["side"] == 1))
        m = cut(sized.select("block_id", F.explode("members").alias("m")).select("block_id", "m.side", "m.eid"))
        grams = m.join(keys, ["side", "eid"]).groupBy("block_id", "key").agg(F.count(F.lit(1)).alias("have"))
        size = m.groupBy("block_id").agg(F.count(F.lit(1)).alias("size"))
        score = grams.join(size, "block_id").groupBy("block_id").agg(F.round(F.count_if(F.col("have") == F.col("size")) / F.count(F.lit(1)), 9).alias("score"))
        m = cut(m.join(score, "block_id").where(F.col("score") >= threshold))
        pairs = cut(_pairs(m, profiles.two_sided).groupBy("left_id", "right_id").agg(F.max("score").alias("score")))
        threshold = max(threshold, _dense_threshold(pairs, int(s * growth), profiles.two_sided))
        blocks = cut(blocks.union(m.where(F.col("score") >= threshold).select("block_id", "side", "eid", "score")))
        scored = cut(scored.union(pairs.where(F.col("score") >= threshold)))
    kept = scored.groupBy("left_id", "right_id").agg(F.max("score").alias("score")).where(F.col("score") >= threshold)
    return Blocks(blocks.where(F.col("score") >= threshold).select("block_id", "side", "eid"), profiles.two_sided, False), kept


def _pairs(m: DataFrame, two_sided: bool) -> DataFrame:
    a = m.where("side = 0").select("block_id", "score", F.col("eid").alias("left_id"))
    b = (m.where("side = 1") if two_sided else m).select("block_id", F.col("eid").alias("right_id"))
    p = a.join(b, "block_id")
    return p if two_sided else p.where("left_id < right_id")


def _dense_threshold(pairs: DataFrame, limit: int, two_sided: bool) -> float:
    """Least score that leaves every entity at most `limit` neighbours; 0 where none has more."""
    ends = pairs.select(F.lit(0).alias("side"), F.col("left_id").alias("eid"), "score").union(pairs.select(F.lit(int(two_sided)), "right_id", "score"))
    w = Window.partitionBy("side", "eid").orderBy(F.desc("score"))
    over = ends.withColumn("r", F.rank().over(w)).withColumn("r", F.row_number().over(w)).where(F.col("r") == limit + 1)
    top = over.agg(F.max("score")).first()[0]
    return 0.0 if top is None else top + 1e-9
