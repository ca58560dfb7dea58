"""Canopies: blocks around seeds drawn in a fixed hashed order, computed in parallel rounds.

The order of drawing is md5(seed:id). Results equal those of drawing one by one.
"""

from __future__ import annotations

import heapq
from bisect import bisect_left
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockloom.functions import keys as K
from blockloom.operators.blocks import Blocks, key_table
from blockloom.operators.similarity import set_similarity
from blockloom.scratch import cut
from blockloom.sources.profiles import Profiles


#: Keys of all entities that one task holds while it draws seeds.
WALK_KEYS = 5_000_000


def order_of(eid: str, seed: int):
    return F.concat(F.md5(F.concat_ws(":", F.lit(str(seed)), F.col(eid).cast("string"))), F.format_string("%020d", F.col(eid)))


def _similar(profiles: Profiles, q: int, threshold: float, strict: bool) -> DataFrame:
    """(s, e, similarity) both ways (one way where two-sided: s of side 0)."""
    sim = set_similarity(key_table(profiles, lambda t: K.qgrams(t, q)), threshold, profiles.two_sided, strict)
    one = sim.select(F.col("left_id").alias("s"), F.col("right_id").alias("e"), "similarity")
    return cut(one if profiles.two_sided else one.union(sim.select("right_id", "left_id", "similarity")))


class _Pool:
    """Entities of one task by kinds, which are those of equal key sets, and who of them may still be placed.

    similar() looks up the kinds that share a key with one; pairs of entities are never made.
    """

    def __init__(self, rows: pa.Table, two_sided: bool):
        lists = rows["keys"].combine_chunks()
        n = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
        codes = lists.flatten().dictionary_encode().indices.to_numpy()
        eid, side, at = rows["eid"].to_numpy(), rows["side"].to_numpy(), np.cumsum(n) - n
        kinds: dict[bytes, int] = {}
        kind = np.array([kinds.setdefault(np.sort(codes[i : i + k]).tobytes(), len(kinds)) for i, k in zip(at.tolist(), n.tolist(), strict=True)], np.int64)
        self.sets = [np.frombuffer(k, codes.dtype) for k in kinds]
        self.size = np.array([len(k) for k in self.sets], np.int64)
        flat = np.concatenate(self.sets)
        order = np.argsort(flat, kind="stable")
        self.holders = np.repeat(np.arange(len(kinds)), self.size)[order]
        self.starts = np.searchsorted(flat[order], np.arange(int(flat.max()) + 2)).tolist()
        self.alive: list[list[int]] = [[] for _ in kinds]
        for i in np.argsort(eid).tolist():
            if side[i] == int(two_sided):
                self.alive[kind[i]].append(int(eid[i]))
        self.live = np.array([len(x) for x in self.alive], np.int64)
        self.first = np.array([x[0] if x else 0 for x in self.alive], np.int64)
        drawn = np.flatnonzero(side == 0)
        by = np.argsort(rows["p"].to_numpy(zero_copy_only=False)[drawn].astype(str))
        self.drawn = list(zip(eid[drawn[by]].tolist(), kind[drawn[by]].tolist(), strict=True))

    def take(self, kind: int, e: int) -> bool:
        """Whether e was still there; it no longer is."""
        alive = self.alive[kind]
        i = bisect_left(alive, e)
        if i == len(alive) or alive[i] != e:
            return False
        del alive[i]
        self.live[kind] -= 1
        self.first[kind] = alive[0] if alive else 0
        return True

    def empty(self, kind: int) -> None:
        self.alive[kind], self.live[kind] = [], 0

    def similar(self, kind: int) -> tuple[np.ndarray, np.ndarray]:
        """Kinds with a placeable entity that share a key with this one, and their similarity."""
        shared = np.bincount(np.concatenate([self.holders[self.starts[g] : self.starts[g + 1]] for g in self.sets[kind].tolist()]), minlength=len(self.sets))
        near = np.flatnonzero((shared > 0) & (self.live > 0))
        m = shared[near]
        return near, np.round(m / (self.size[kind] + self.size[near] - m), 9)

    def nearest(self, kind: int, k: int) -> list[tuple[int, int]]:
        """(entity, kind) of the k most similar, ties by entity."""
        near, sim = self.similar(kind)
        if len(near) > k:
            least = np.partition(sim, len(sim) - k)[len(sim) - k]
            near, sim = near[sim >= least], sim[sim >= least]
        found: list[tuple[int, int]] = []
        for level in np.unique(sim)[::-1]:
            tied, need = near[sim == level], k - len(found)
            if len(tied) > need:
                tied = tied[np.argpartition(self.first[tied], need - 1)[:need]]
            found += heapq.nsmallest(need, ((e, c) for c in tied.tolist() for e in self.alive[c][:need]))
            if len(found) == k:
                break
        return found


def _walked(profiles: Profiles, q: int, seed: int, up_to: int, place: Callable[[_Pool, int], list[int]]) -> DataFrame | None:
    """Members of the blocks of all seeds, drawn one by one by one task; None for more than up_to keys."""
    sets = key_table(profiles, lambda t: K.qgrams(t, q)).groupBy("side", "eid").agg(F.collect_list("key").alias("keys"))
    sets = cut(sets.select(F.col("side").cast("int").alias("side"), F.col("eid").cast("long").alias("eid"), order_of("eid", seed).alias("p"), "keys"))
    if (sets.agg(F.sum(F.size("keys"))).first()[0] or 0) > up_to:
        return None
    two = profiles.two_sided

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [b for b in batches if b.num_rows]
        if not parts:
            return
        pool = _Pool(pa.Table.from_batches(parts), two)
        for s, kind in pool.drawn:
            if not two and not pool.take(kind, s):
                continue
            if members := place(pool, kind):
                e = np.array([s, *members], np.int64)
                side = np.full(len(e), int(two), np.int32)
                side[0] = 0
                yield pa.RecordBatch.from_arrays([pa.array([str(s)] * len(e)), pa.array(side), pa.array(e)], names=["block_id", "side", "eid"])

    return cut(sets.coalesce(1).mapInArrow(walk, "block_id string, side int, eid long"))


def _draw(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Seeds of one task's close pairs, drawn one by one."""
    near: dict[int, list[int]] = {}
    order: dict[int, str] = {}
    for pdf in batches:
        for s, e, sp in zip(pdf["s"].tolist(), pdf["e"].tolist(), pdf["sp"].tolist(), strict=True):
            near.setdefault(s, []).append(e)
            order[s] = sp
    gone, seeds = set(), []
    for s in sorted(order, key=order.get):
        if s not in gone:
            seeds.append(s)
            gone.update(near[s])
    yield pd.DataFrame({"s": seeds}, dtype="int64")


def _drawn_in_rounds(near: DataFrame, close: DataFrame, seed: int) -> DataFrame:
    """The same seeds, for close graphs of any size: in a round those are drawn that stand before all they are close to."""
    state = cut(near.select(F.col("s").alias("v")).distinct().withColumn("p", order_of("v", seed)).withColumn("state", F.lit(0)))
    while not state.where("state = 0").isEmpty():
        open_ = state.where("state = 0").select("v", "p")
        rival = close.join(open_.select(F.col("v").alias("s")), "s").join(open_.select(F.col("v").alias("e")), "e").groupBy("s").agg(F.min("ep").alias("least"))
        seeds = open_.join(rival, F.col("v") == F.col("s"), "left").where(F.col("least").isNull() | (F.col("p") < F.col("least"))).select("v")
        gone = close.join(seeds.withColumnRenamed("v", "s"), "s").select(F.col("e").alias("v")).distinct()
        fresh = seeds.withColumn("new", F.lit(1)).union(gone.join(seeds, "v", "left_anti").withColumn("new", F.lit(2)))
        state = cut(state.join(fresh.groupBy("v").agg(F.min("new").alias("new")), "v", "left").select("v", "p", F.when(F.col("state") > 0, F.col("state")).otherwise(F.coalesce("new", F.lit(0))).alias("state")))
    return state.where("state = 1").select(F.col("v").alias("s"))


def canopy_blocks(profiles: Profiles, q: int = 2, w1: float = 0.45, w2: float = 0.60, seed: int = 42, one_task_up_to: int = 500_000, walk_up_to: int = WALK_KEYS) -> Blocks:
    """A seed's block: pool members with q-gram Jaccard > w1; those > w2 leave the pool with the seed.

    Of up to walk_up_to keys (counted first) one task draws the seeds and places members by kinds of equal key sets, without
    pairs. Of more, pairs are made; seeds of up to one_task_up_to close ones are drawn by one task, of more in rounds. The result is the same.
    """
    if w2 < w1:
        raise ValueError("w2 must not be below w1")

    def place(pool: _Pool, kind: int) -> list[int]:
        near, sim = pool.similar(kind)
        members = [e for c in near[sim > w1].tolist() for e in pool.alive[c]]
        for c in near[sim > w2].tolist():
            pool.empty(c)
        return members

    if (walked := _walked(profiles, q, seed, walk_up_to, place)) is not None:
        return Blocks(walked, profiles.two_sided, False)
    near = _similar(profiles, q, w1, True).withColumn("sp", order_of("s", seed)).withColumn("ep", order_of("e", seed))
    close = near.where(F.col("similarity") > w2)
    if profiles.two_sided:
        # Only side 0 draws seeds; an entity of side 1 leaves at its earliest close seed.
        leave = close.groupBy("e").agg(F.min("sp").alias("leave"))
        held = near.join(leave, "e", "left").where(F.col("leave").isNull() | (F.col("leave") >= F.col("sp")))
        members = held.select(F.col("s").cast("string").alias("block_id"), F.lit(1).alias("side"), F.col("e").alias("eid"))
        seeds = held.select(F.col("s").cast("string").alias("block_id"), F.lit(0).alias("side"), F.col("s").alias("eid")).distinct()
        return Blocks(members.unionByName(seeds), True, False)
    close = cut(close)
    if close.count() <= one_task_up_to:
        lone = near.select("s").distinct().join(close.select("s").distinct(), "s", "left_anti")
        seeds = cut(close.select("s", "e", "sp").coalesce(1).mapInPandas(_draw, "s long").union(lone))
    else:
        seeds = _drawn_in_rounds(near, close, seed)
    own = seeds.select(F.col("s").alias("e"), order_of("s", seed).alias("leave"))
    leave = close.join(seeds, "s").select("e", F.col("sp").alias("leave")).union(own).groupBy("e").agg(F.min("leave").alias("leave"))
    held = near.join(seeds, "s").join(leave, "e", "left").where(F.col("leave").isNull() | (F.col("leave") >= F.col("sp")))
    members = held.select(F.col("s").cast("string").alias("block_id"), F.lit(0).alias("side"), F.col("e").alias("eid"))
    return Blocks(members.unionByName(held.select(F.col("s").cast("string").alias("block_id"), F.lit(0).alias("side"), F.col("s").alias("eid")).distinct()), False, False)


def nearest_canopy_blocks(profiles: Profiles, q: int = 4, n_place: int = 13, n_remove: int = 1, seed: int = 42, batch: int = 2048, spare: int = 3, walk_up_to: int = WALK_KEYS) -> Blocks:
    """A seed's block: its n_place most similar pool members (similarity > 0); the n_remove most similar leave with it.

    Of up to walk_up_to keys (counted first) one task draws the seeds and places members by kinds of equal key sets, without pairs.
    Of more, with the same result, seeds are tried in batches in drawing order, each with its (1 + spare) * n_place
    most similar members, so that those which earlier seeds of the batch took
    can be passed over. A batch ends before the first seed whose list could run
    short; pools only shrink, so all before it is final. Only the batch (its
    size is a parameter) is walked on the driver.
    """
    if n_remove > n_place:
        raise ValueError("n_remove must not exceed n_place")

    def place(pool: _Pool, kind: int) -> list[int]:
        found = pool.nearest(kind, n_place)
        for e, c in found[:n_remove]:
            pool.take(c, e)
        return [e for e, _ in found]

    if (walked := _walked(profiles, q, seed, walk_up_to, place)) is not None:
        return Blocks(walked, profiles.two_sided, False)
    near = _similar(profiles, q, 0.0, True)
    pool = cut(profiles.entities().where("side = 0").select(F.col("eid").alias("v"), order_of("eid", seed).alias("p")))
    gone = None  # entities that left: (v), of side 1 where two-sided
    placed = []
    rank, fetched = Window.partitionBy("s").orderBy(F.desc("similarity"), "e"), (1 + spare) * n_place
    while not (drawn := pool.orderBy("p").limit(batch)).isEmpty():
        drawn = cut(drawn)
        alive = near if gone is None else near.join(gone.withColumnRenamed("v", "e"), "e", "left_anti")
        top = alive.join(drawn.select(F.col("v").alias("s")), "s").withColumn("r", F.row_number().over(rank)).where(F.col("r") <= fetched)
        lists = top.groupBy("s").agg(F.sort_array(F.collect_list(F.struct("r", "e"))).alias("list"))
        rows = drawn.join(lists, F.col("v") == F.col("s"), "left").orderBy("p").collect()
        left, accepted, seeds = set(), [], []
        for row in rows:
            if not profiles.two_sided and row["v"] in left:
                seeds.append(row["v"])
                continue
            ranked = [x["e"] for x in row["list"] or []]
            members = [e for e in ranked if e not in left][:n_place]
            if len(members) < n_place and len(ranked) == fetched:
                break
            seeds.append(row["v"])
            if members:
                accepted.append((row["v"], members))
            if not profiles.two_sided:
                left.add(row["v"])
            left.update(members[:n_remove])
        spark = pool.sparkSession
        used = spark.createDataFrame([(v,) for v in seeds], "v long")
        out = spark.createDataFrame([(v,) for v in left], "v long")
        pool = pool.join(used, "v", "left_anti")
        if not profiles.two_sided:
            pool = pool.join(out, "v", "left_anti")
        pool = cut(pool)
        gone = cut(out if gone is None else gone.union(out))
        if accepted:
            placed.append(spark.createDataFrame([(str(s), 0, s) for s, _ in accepted] + [(str(s), int(profiles.two_sided), m) for s, ms in accepted for m in ms], "block_id string, side int, eid long"))
    members = pool.sparkSession.createDataFrame([], "block_id string, side int, eid long")
    for p in placed:
        members = members.union(p)
    return Blocks(cut(members), profiles.two_sided, False)
