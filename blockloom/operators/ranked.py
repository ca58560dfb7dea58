"""Token sets as ranks of their keys, filtered row by row, and the pairs of entities in tiles; neither members nor pairs are shuffled one by one."""

from __future__ import annotations

from collections.abc import Iterator
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.operators.blocks import key_sets
from blockloom.scratch import stage
from blockloom.sources.profiles import Profiles

#: Keys whose hashes and ranks every task gets (12 bytes a key); pairs made at once in a tile; members of the entities of a tile; codes of one end of a tile of counts.
SENT_KEYS, SLOTS, TILE_MEMBERS, TILE_CODES = 8_000_000, 1_500_000, 600_000, 4_000_000


def _ranks(hashes: np.ndarray, ranks: np.ndarray, flat: np.ndarray) -> np.ndarray:
    """The rank of each hash, -1 where it has none."""
    if not len(hashes):
        return np.full(len(flat), -1, np.int32)
    at = np.minimum(np.searchsorted(hashes, flat), len(hashes) - 1)
    return np.where(hashes[at] == flat, ranks[at], np.int32(-1))


def _coder(sent, ratio: Decimal | None, at_least: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, ranks = sent.value
        for batch in batches:
            lists = batch.column("hashes")
            row = np.repeat(np.arange(len(lists), dtype=np.int64), np.diff(lists.offsets.to_numpy()))
            rank = _ranks(hashes, ranks, lists.flatten().to_numpy())
            row, rank = row[rank >= 0], rank[rank >= 0]
            both = np.sort(row << 32 | rank)
            row, rank = both >> 32, (both & 0xFFFFFFFF).astype(np.int32)
            n = np.bincount(row, minlength=len(lists))
            if ratio is not None:
                up, down = ratio.as_integer_ratio()
                keep = np.maximum(n * up // down, at_least)
                mine = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) < np.repeat(keep, n)
                rank, n = rank[mine], np.minimum(n, keep)
            offsets = pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32))
            yield pa.RecordBatch.from_arrays([batch.column("side"), batch.column("eid"), pa.ListArray.from_arrays(offsets, pa.array(rank, pa.int32()))], names=["side", "eid", "codes"])

    return run


def ranked_sets(profiles: Profiles, ratio: float | None = None, at_least: int = 0, name: str = "ranked_sets") -> tuple[DataFrame, int] | None:
    """(side, eid, codes), and the comparisons of all token blocks: codes are the ranks of an entity's blocks by cardinality, then key.

    With a ratio only the first floor(ratio * n) of n, as filter_blocks keeps them. None where keys are too many to be sent
    to every task, or two of them have one hash.
    """
    sets = key_sets(profiles).select(F.col("side").cast("int").alias("side"), F.col("eid").cast("long").alias("eid"), "keys")
    s = sets.select("side", F.explode("keys").alias("key")).groupBy("key").agg(F.count_if(F.col("side") == 0).alias("n0"), F.count_if(F.col("side") == 1).alias("n1"))
    card = F.col("n0") * F.col("n1") if profiles.two_sided else F.expr("(n0 + n1) * (n0 + n1 - 1) div 2")
    # Keys without a block are staged by hash only: one that has a block's hash would be taken for it.
    s = s.select(F.when(card > 0, F.col("key")).alias("key"), F.xxhash64("key").alias("h"), card.alias("cardinality"))
    counts = stage(s, "key_counts")
    n, total = counts.where("cardinality > 0").agg(F.count(F.lit(1)), F.sum("cardinality")).first()
    if n > SENT_KEYS:
        return None
    order = counts.where("cardinality > 0").orderBy("cardinality", "key").select("h").toArrow()
    hashes = order.column("h").to_numpy().astype(np.int64)
    at = np.argsort(hashes)
    hashes = hashes[at]
    sent = counts.sparkSession.sparkContext.broadcast((hashes, at.astype(np.int32)))

    def taken(batches):
        for batch in batches:
            h = batch.column("h").to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(h[_ranks(*sent.value, h) >= 0], pa.int64())], names=["h"])

    if (hashes[1:] == hashes[:-1]).any() or not counts.where("cardinality = 0").select("h").mapInArrow(taken, "h long").isEmpty():
        return None
    read = sets.select("side", "eid", F.transform("keys", lambda k: F.xxhash64(k)).alias("hashes"))
    coder = _coder(sent, None if ratio is None else Decimal(str(ratio)), at_least)
    return stage(read.mapInArrow(coder, "side int, eid long, codes array<int>").where(F.size("codes") > 0), name), int(total or 0)


def ranked_blocks(sets: DataFrame, two_sided: bool) -> DataFrame:
    """(code, n0, n1, cardinality) of the blocks of sets that have a comparison."""
    s = sets.select("side", F.explode("codes").alias("code")).groupBy("code").agg(F.count_if(F.col("side") == 0).alias("n0"), F.count_if(F.col("side") == 1).alias("n1"))
    card = F.col("n0") * F.col("n1") if two_sided else F.expr("(n0 + n1) * (n0 + n1 - 1) div 2")
    return s.withColumn("cardinality", card).where("cardinality > 0")


def cardinality(sets: DataFrame, two_sided: bool) -> int:
    """The comparisons of all blocks of sets."""
    return int(ranked_blocks(sets, two_sided).agg(F.sum("cardinality")).first()[0] or 0)


def filtered(sets: DataFrame, ratio: float) -> DataFrame:
    """Ranked sets cut to the first floor(ratio * n) of their n blocks."""
    keep = F.floor(F.lit(Decimal(str(ratio))).cast("decimal(6,4)") * F.size("codes")).cast("int")
    return sets.withColumn("codes", F.slice("codes", F.lit(1), keep)).where(F.size("codes") > 0)


def _histogram(two_sided: bool):
    """Of a tile's pairs: of how many codes shared how many pairs share so many. The right ends of a left end's codes are counted."""

    def run(table: pa.Table) -> pa.Table:
        role = table["role"].to_numpy()
        codes = table["codes"]
        take = lambda k: codes.filter(pa.array(role == k)).combine_chunks()
        left = take(0)
        same = not two_sided and not (role == 1).any()  # a group with itself
        right = left if same else take(1)
        n = right.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
        flat = right.flatten().to_numpy()
        order = np.argsort(flat, kind="stable")
        ends, flat = np.repeat(np.arange(len(n)), n)[order], flat[order]
        del order
        counts = np.zeros(1, np.int64)
        for own in (x.values.to_numpy() for x in left):
            lo, hi = np.searchsorted(flat, own), np.searchsorted(flat, own, "right")
            met = np.concatenate([ends[:0], *[ends[a:b] for a, b in zip(lo.tolist(), hi.tolist(), strict=True) if a < b]])
            if not len(met):
                continue
            # Few of many right ends: sorted; otherwise counted in place.
            got = np.bincount(np.unique(met, return_counts=True)[1]) if len(n) > 16 * len(met) else np.bincount(np.bincount(met))
            if same:
                got[len(own)] -= 1  # with itself
            if len(got) > len(counts):
                counts = np.append(counts, np.zeros(len(got) - len(counts), np.int64))
            counts[: len(got)] += got
        counts[0] = 0
        shared = np.flatnonzero(counts)
        return pa.table({"shared": shared.astype(np.int64), "pairs": counts[shared] // 2 if same else counts[shared]})

    return run


def shared_histogram(sets: DataFrame, two_sided: bool) -> dict[int, int]:
    """Of how many blocks shared (from 1) how many pairs share so many; pairs are counted in tiles of entities and not made.

    A set travels to all tiles of its group. Exact for any size: the tiles grow with the square of the groups, the groups with the codes.
    """
    cores = sets.sparkSession.sparkContext.defaultParallelism
    size = F.size("codes").cast("long")
    n0, n1 = sets.agg(F.sum(F.when(F.col("side") == 0, size)), F.sum(F.when(F.col("side") == 1, size))).first()
    a, b = (max(1, -(-(n or 0) // TILE_CODES)) for n in (n0, n1))
    if two_sided:
        a = max(a, -(-3 * cores // b))
        pairs = [(i, j) for i in range(a) for j in range(b)]
        groups = F.when(F.col("side") == 0, F.lit(a)).otherwise(F.lit(b))
    else:
        while a * (a + 1) < 6 * cores:
            a += 1
        pairs = [(i, j) for i in range(a) for j in range(i, a)]
        groups = F.lit(a)
    to = [(0, i, 0, t) for t, (i, _) in enumerate(pairs)] + [(1 if two_sided else 0, j, 1, t) for t, (i, j) in enumerate(pairs) if two_sided or i != j]
    dealt = F.broadcast(sets.sparkSession.createDataFrame(to, "side int, own int, role int, tile int"))
    mine = sets.withColumn("own", F.pmod(F.xxhash64("eid", "side"), groups).cast("int")).join(dealt, ["side", "own"]).select("tile", "role", "codes")
    made = mine.repartition(2 * len(pairs), "tile").groupBy("tile").applyInArrow(_histogram(two_sided), "shared long, pairs long")
    return {r["shared"]: int(r["n"]) for r in made.groupBy("shared").agg(F.sum("pairs").alias("n")).collect()}


def _tile_of(node, tiles: int):
    """The tile of an entity, of columns and numpy arrays alike."""
    return node % 1_000_003 * 7_919 % 1_000_033 % tiles


def _nearest(scheme: str, k: int, two_sided: bool, tiles: int):
    """The k heaviest edges of each entity of a tile, from the members of its blocks."""

    def run(table: pa.Table) -> pa.Table:
        left, right, weight = [], [], []
        tile = table["tile"][0].as_py()
        lists = table["ids"].combine_chunks()
        n = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
        ids = lists.flatten().to_numpy()
        nodes = np.unique(ids)
        ids, nodes = np.searchsorted(nodes, ids).astype(np.int32), nodes.astype(np.int64)
        cost, side = 1.0 / table["cardinality"].to_numpy(), nodes & 1
        mine = (_tile_of(nodes, tiles) == tile)[ids]
        block = np.repeat(np.arange(len(n), dtype=np.int32), n)
        starts = np.cumsum(n) - n
        at = np.flatnonzero(mine)
        at = at[np.argsort(ids[at], kind="stable")]
        reach = np.cumsum(n[block[at]])
        heads = np.flatnonzero(np.diff(ids[at], prepend=-1))
        ends = np.append(heads[1:], len(at))
        i = 0
        while i < len(heads):  # whole entities, about SLOTS pairs at once
            base = reach[heads[i] - 1] if heads[i] else 0
            j = max(i + 1, int(np.searchsorted(reach[ends - 1], base + SLOTS, "right")))
            part = at[heads[i] : ends[j - 1]]
            size = n[block[part]]
            own = np.repeat(np.arange(len(part)), size)
            slot = np.repeat(starts[block[part]] - (np.cumsum(size) - size), size) + np.arange(len(own))
            e, o, w = ids[part][own], ids[slot], cost[block[part]][own]
            met = side[e] != side[o] if two_sided else e != o
            both, w = e[met].astype(np.int64) << 32 | o[met], w[met]
            sort = np.argsort(both)
            both, w = both[sort], w[sort]
            first = np.flatnonzero(np.diff(both, prepend=-1))
            if len(first):
                both, shared = both[first], np.diff(np.append(first, len(w)))
                # Half up at 9 places, as Spark rounds.
                w = np.floor(np.add.reduceat(w, first) * 1e9 + 0.5) / 1e9 if scheme == "ARCS" else shared.astype(float)
                begin = np.append(np.flatnonzero(np.diff(both >> 32, prepend=-1)), len(both)).tolist()
                # Lighter than the k-th heaviest of the entity: not among its nearest.
                near = np.ones(len(w), bool)
                for lo, hi in zip(begin[:-1], begin[1:], strict=True):
                    if hi - lo > k:
                        near[lo:hi] = w[lo:hi] >= np.partition(w[lo:hi], hi - lo - k)[hi - lo - k]
                both, w = both[near], w[near]
                e, o = both >> 32, both & 0xFFFFFFFF
                sort = np.lexsort((o, -w, e))
                e, o, w = e[sort], o[sort], w[sort]
                begin = np.flatnonzero(np.diff(e, prepend=-1))
                place = np.arange(len(e)) - np.repeat(begin, np.diff(np.append(begin, len(e))))
                e, o, w = nodes[e[place < k]], nodes[o[place < k]], w[place < k]
                swap = (e & 1) == 1 if two_sided else e > o
                left.append(np.where(swap, o, e) >> 1)
                right.append(np.where(swap, e, o) >> 1)
                weight.append(w)
            i = j
        cat = lambda parts, t: np.concatenate([np.empty(0, t), *parts])
        return pa.table({"left_id": cat(left, np.int64), "right_id": cat(right, np.int64), "weight": cat(weight, float)})

    return run


def nearest_edges(sets: DataFrame, two_sided: bool, scheme: str, reciprocal: bool = False) -> DataFrame:
    """(left_id, right_id, weight) that CNP (reciprocal: ReCNP) keeps of ARCS or CBS weights, as meta_block(), entity by entity.

    Entities are dealt to tiles; a block travels once to each tile that has a member of it, so pairs are made and
    weighed where they are ranked, and only the k nearest of an entity leave the tile.
    """
    if scheme not in ("ARCS", "CBS"):
        raise ValueError("ARCS or CBS: other weights need more than the blocks that a pair shares")
    node = F.col("eid") * 2 + F.col("side")  # one column for both
    lists = sets.select(node.alias("node"), F.explode("codes").alias("code")).groupBy("code").agg(F.collect_list("node").alias("ids"))
    ones = F.size(F.filter("ids", lambda x: F.pmod(x, F.lit(2)) == 1)).cast("long") if two_sided else F.lit(0).cast("long")
    lists = lists.withColumn("n1", ones).withColumn("n", F.size("ids").cast("long"))
    card = F.col("n1") * (F.col("n") - F.col("n1")) if two_sided else F.expr("n * (n - 1) div 2")
    lists = stage(lists.withColumn("cardinality", card).where("cardinality > 0").select("ids", "n", "cardinality"), "block_lists")
    each = lists.select(F.explode("ids").alias("node"))
    total, entities, low, high = each.agg(F.count(F.lit(1)), F.count_distinct("node"), F.min("node"), F.max("node")).first()
    k = max(1, (total or 0) // max(1, entities) - 1)
    # A block travels to no more tiles than there are: few tiles, whatever the pairs, which are made in parts.
    tiles = max(2 * sets.sparkSession.sparkContext.defaultParallelism, -(-(total or 0) // TILE_MEMBERS))
    if total and -(1 << 31) <= low and high < 1 << 31:
        lists = lists.withColumn("ids", F.col("ids").cast("array<int>"))
    to = F.array_distinct(F.transform("ids", lambda x: _tile_of(F.pmod(x.cast("long"), F.lit(1_000_003)), tiles).cast("int")))
    dealt = lists.select("ids", "cardinality", F.explode(to).alias("tile")).repartition(2 * tiles, "tile")
    picks = dealt.groupBy("tile").applyInArrow(_nearest(scheme, k, two_sided, tiles), "left_id long, right_id long, weight double")
    kept = picks.groupBy("left_id", "right_id").agg(F.max("weight").alias("weight"), F.count(F.lit(1)).alias("ends"))
    return kept.where(F.col("ends") >= (2 if reciprocal else 1)).select("left_id", "right_id", "weight")
