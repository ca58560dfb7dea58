"""Set-similarity join: by parity sketches in tiles, or with prefix, position and size filters."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.scratch import stage

#: Sets in a block of a tile; thresholds from which sketches tell sets apart; ids of sets that are sent to every task for the last step.
BLOCK, SKETCH_FROM, SENT_IDS = 16_384, 0.3, 2_000_000


def coded(values: DataFrame, order: list[str]) -> DataFrame:
    """values with code: unique numbers that rise with the columns `order`; made without a single-task window."""
    return stage(values.orderBy(*order).withColumn("code", F.monotonically_increasing_id()), "codes")


def _words(n: np.ndarray) -> np.ndarray:
    """64-bit words of the sketch of a set of n keys: the power of two that gives 4 bits a key."""
    return 2 ** np.ceil(np.log2(np.maximum(n, 16) / 16)).astype(np.int64)


def _sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """hashes become bits: bit h mod b of a set is the parity of its keys there."""
    for batch in batches:
        lists = batch.column("hashes")
        n = np.diff(lists.offsets.to_numpy())
        flat = lists.flatten().to_numpy().view(np.uint64)
        words, starts, out = _words(n), np.cumsum(n) - n, [b""] * len(n)
        for w in np.unique(words):
            rows = np.flatnonzero(words == w)
            for part in np.array_split(rows, -(-len(rows) * int(w) // 65_536)):
                own = np.repeat(np.arange(len(part)), n[part])
                at = np.repeat(starts[part] - (np.cumsum(n[part]) - n[part]), n[part]) + np.arange(len(own))
                bit = own * (int(w) * 64) + (flat[at] % np.uint64(w * 64)).astype(np.int64)
                odd = (np.bincount(bit, minlength=len(part) * int(w) * 64) & 1).astype(np.uint8)
                packed = np.packbits(odd.reshape(len(part), -1), axis=1)
                for r, row in zip(part.tolist(), packed, strict=True):
                    out[r] = row.tobytes()
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("side", "eid", "n", "digest")), pa.array(out, pa.binary())], names=["side", "eid", "n", "digest", "bits"])


def _fold(m: np.ndarray, words: int) -> np.ndarray:
    return np.bitwise_xor.reduce(m.reshape(len(m), -1, words), axis=1)


def _by_width(pdf: pd.DataFrame) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(eid, n, sketches) of the rows of each width, by size."""
    pdf = pdf.sort_values(["n", "eid"])
    n = pdf["n"].to_numpy(np.int64)
    words, out = _words(n), []
    for w in np.unique(words):
        rows = np.flatnonzero(words == w)
        bits = np.frombuffer(b"".join(pdf["bits"].iloc[rows]), np.uint64).reshape(len(rows), int(w))
        out.append((pdf["eid"].to_numpy(np.int64)[rows], n[rows], bits))
    return out


def _close(a, b, threshold: float, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids of the pairs whose sketches allow the threshold; first at half the width, then at the whole. same: a is b, each pair once."""
    (ea, na, ma), (eb, nb, mb) = a, b
    wide = min(ma.shape[1], mb.shape[1])
    ma, mb = _fold(ma, wide), _fold(mb, wide)
    half = max(1, wide // 2)
    ha, hb = _fold(ma, half), np.ascontiguousarray(_fold(mb, half).T)
    share = (1 - threshold) / (1 + threshold)  # of n + m may differ
    step = max(1, 65_536 // max(1, len(nb)))
    for i in range(0, len(na), step):
        n = na[i : i + step]
        lo = max(np.searchsorted(nb, n[0] * threshold - 1e-6), i if same else 0)
        hi = np.searchsorted(nb, n[-1] / threshold + 1e-6, "right")
        if lo >= hi:
            continue
        apart = np.zeros((len(n), hi - lo), np.uint16 if half < 1024 else np.uint32)
        for k in range(half):
            apart += np.bitwise_count(ha[i : i + step, k, None] ^ hb[None, k, lo:hi])
        l, r = np.nonzero(apart <= (n * share + 1e-6)[:, None].astype(np.float32) + (nb[lo:hi] * share)[None].astype(np.float32) + np.float32(0.01))
        l, r = l + i, r + lo
        if same:
            l, r = l[l < r], r[l < r]
        for j in range(0, len(l), 100_000):
            x, y = l[j : j + 100_000], r[j : j + 100_000]
            small, large = np.minimum(na[x], nb[y]), np.maximum(na[x], nb[y])
            x, y = x[ok := small >= large * threshold - 1e-6], y[ok]
            left = np.bitwise_count(ma[x] ^ mb[y]).sum(axis=1, dtype=np.int64)
            ok = left <= (na[x] + nb[y]) * share + 1e-6
            yield ea[x[ok]], eb[y[ok]]


def _tile(threshold: float, two_sided: bool):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        first, second = pdf[pdf["role"] == 0], pdf[pdf["role"] == 1]
        lone, found = not len(second), []
        if two_sided:
            for left, right in ((first, first),) if lone else ((first, second), (second, first)):
                for a in _by_width(left[left["side"] == 0]):
                    for b in _by_width(right[right["side"] == 1]):
                        found += _close(a, b, threshold, False)
        else:
            left = _by_width(first)
            right = left if lone else _by_width(second)
            for i, a in enumerate(left):
                for j, b in enumerate(right):
                    if not lone or i <= j:
                        found += [(np.minimum(x, y), np.maximum(x, y)) for x, y in _close(a, b, threshold, lone and i == j)]
        l, r = (np.concatenate([np.empty(0, np.int64), *(f[k] for f in found)]) for k in (0, 1))
        return pd.DataFrame({"tile": pdf["tile"].iloc[0], "left_id": l, "right_id": r})

    return run


def _overlaps(right_side: int):
    """Sizes and overlaps of a tile's pairs: the keys of a left set are marked, and those of its partners counted where marked."""

    def run(pairs: pa.Table, sets: pa.Table) -> pa.Table:
        pairs = pairs.sort_by("left_id")
        lists = sets["keys"].combine_chunks()
        n = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
        coded = lists.flatten().dictionary_encode()
        values = sets["values"].combine_chunks().flatten().to_numpy() if "values" in sets.column_names else None
        codes, marked = coded.indices.to_numpy(), np.zeros(len(coded.dictionary), np.uint8)
        starts, eid, side = np.cumsum(n) - n, sets["eid"].to_numpy(), sets["side"].to_numpy()
        place = []
        for k, end in ((0, "left_id"), (right_side, "right_id")):
            rows = np.flatnonzero(side == k)
            rows = rows[np.argsort(eid[rows])]
            ids = pairs[end].to_numpy()
            at = np.minimum(np.searchsorted(eid[rows], ids), max(0, len(rows) - 1))
            place.append(np.where(eid[rows][at] == ids, rows[at], -1) if len(rows) else np.full(len(ids), -1))
        # An end without a set shares nothing.
        there = (place[0] >= 0) & (place[1] >= 0)
        pairs, (left, right) = pairs.filter(pa.array(there)), (p[there] for p in place)
        m, least, none = np.zeros(len(left), np.int64), np.zeros(len(left), np.int64), np.iinfo(np.int64).max
        ends = np.append(np.flatnonzero(np.diff(left, prepend=-1)), len(left))
        for i, j in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True):
            own = codes[starts[left[i]] : starts[left[i]] + n[left[i]]]
            marked[own] = 1
            for a in range(i, j, 1000):
                y = right[a : min(j, a + 1000)]
                first = np.cumsum(n[y]) - n[y]
                at = np.repeat(starts[y] - first, n[y]) + np.arange(int(n[y].sum()))
                m[a : a + len(y)] = np.add.reduceat(marked[codes[at]], first, dtype=np.int64)
                if values is not None:
                    least[a : a + len(y)] = np.minimum.reduceat(np.where(marked[codes[at]] == 1, values[at], none), first)
            marked[own] = 0
        return pa.table({"left_id": pairs["left_id"], "right_id": pairs["right_id"], "ln": n[left], "rn": n[right], "m": m} | ({"least": least} if values is not None else {}))

    return run


def overlaps(pairs: DataFrame, sets: DataFrame, right_side: int) -> DataFrame:
    """(left_id, right_id, ln, rn, m): sizes and overlap of the sets (tile, side, eid, keys) of pairs (tile, left_id, right_id), one task a tile.

    Where sets have values (one long a key), also least: that of the common keys.
    """
    more = ", least long" if "values" in sets.columns else ""
    return pairs.groupBy("tile").cogroup(sets.groupBy("tile")).applyInArrow(_overlaps(right_side), "left_id long, right_id long, ln long, rn long, m long" + more)


def similar_classes(keys: DataFrame, threshold: float, two_sided: bool = False, strict: bool = False) -> tuple[DataFrame, DataFrame]:
    """Classes (side, eid, rep) of equal key sets, rep their least id, and pairs (left_id, right_id, similarity) of reps with Jaccard >= threshold.

    keys: (side, eid, key), or (side, eid, keys) with one array an entity. Lossless: keys are hashed to bits and a set's
    sketch is the parity of every bit, so two sketches differ in no more bits than the sets in keys. Sets are dealt by size
    to blocks, and pairs of blocks whose sizes fit are compared by one task each; what is left is compared key by key.
    Two-sided pairs of equal sets are among the pairs, since reps are taken on each side.
    """
    sets = keys if "keys" in keys.columns else keys.groupBy("side", "eid").agg(F.collect_list("key").alias("keys"))
    sets = sets.where(F.size("keys") > 0)
    text = F.concat_ws("", F.transform(F.sort_array("keys"), lambda k: F.concat(F.length(k).cast("string"), F.lit(":"), k)))
    read = sets.select(F.col("side").cast("int").alias("side"), F.col("eid").cast("long").alias("eid"), F.size("keys").alias("n"), F.unhex(F.sha2(text, 256)).alias("digest"), F.transform("keys", lambda k: F.xxhash64(k)).alias("hashes"))
    sketches = stage(read.mapInArrow(_sketch, "side int, eid long, n int, digest binary, bits binary"), "sketches")
    reps = sketches.groupBy("side", "digest").agg(F.min("eid").alias("rep"))
    classes = stage(sketches.select("side", "eid", "digest").join(reps, ["side", "digest"]).select("side", "eid", "rep"), "classes")
    lead = sketches.drop("digest").join(classes.where("eid = rep").select("side", "eid"), ["side", "eid"])
    spark, n = keys.sparkSession, classes.where("eid = rep").count()
    lead = stage(lead.repartitionByRange(max(1, -(-n // BLOCK)), "n", "eid").withColumn("block", F.spark_partition_id()), "blocks")
    bounds = lead.groupBy("block").agg(F.min("n").alias("low"), F.max("n").alias("high")).orderBy("low", "block").collect()
    tiles = [(a["block"], b["block"]) for i, a in enumerate(bounds) for b in bounds[i:] if b["low"] * threshold <= a["high"] + 1e-6]
    to = [(x, t, 0) for t, (x, _) in enumerate(tiles)] + [(y, t, 1) for t, (x, y) in enumerate(tiles) if x != y]
    dealt = lead.join(F.broadcast(spark.createDataFrame(to, "block int, tile int, role int")), "block").drop("block")
    # As many tasks as tiles: they are work rather than bytes.
    dealt = dealt.repartition(max(1, len(tiles)), "tile")
    cand = stage(dealt.groupBy("tile").applyInPandas(_tile(threshold, two_sided), "tile int, left_id long, right_id long"), "candidates")
    right_side = 1 if two_sided else 0
    ends = F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("left_id").alias("eid")), F.struct(F.lit(right_side).alias("side"), F.col("right_id").alias("eid")))).alias("end")
    ends = stage(cand.select("tile", ends).select("tile", "end.*").distinct(), "candidate_ends")
    ids = ends.select("side", "eid").distinct()
    some = F.broadcast(ids) if ids.count() <= SENT_IDS else ids
    # A set travels once to each tile that has a candidate with it, not with every pair.
    held = ends.join(stage(sets.join(some, ["side", "eid"], "left_semi").select("side", "eid", "keys"), "key_sets"), ["side", "eid"])
    met = overlaps(cand, held, right_side)
    sim = met.select("left_id", "right_id", F.round(F.col("m") / (F.col("ln") + F.col("rn") - F.col("m")), 9).alias("similarity"))
    return classes, stage(sim.where(F.col("similarity") > threshold if strict else F.col("similarity") >= threshold), "similar")


def set_similarity(keys: DataFrame, threshold: float, two_sided: bool = False, strict: bool = False) -> DataFrame:
    """(left_id, right_id, similarity) of entities whose key sets, see similar_classes, have Jaccard >= threshold (> where strict).

    Lossless. A threshold of 0 asks for any shared key; those below SKETCH_FROM are answered by prefixes.
    """
    if threshold < SKETCH_FROM:
        return _by_prefix(keys, threshold, two_sided, strict)
    classes, pairs = similar_classes(keys, threshold, two_sided, strict)
    a = classes.where("side = 0").select(F.col("rep").alias("left_rep"), F.col("eid").alias("left_id"))
    b = classes.where(F.col("side") == (1 if two_sided else 0)).select(F.col("rep").alias("right_rep"), F.col("eid").alias("right_id"))
    between = pairs.select(F.col("left_id").alias("left_rep"), F.col("right_id").alias("right_rep"), "similarity").join(a, "left_rep").join(b, "right_rep")
    if two_sided:
        return between.select("left_id", "right_id", "similarity")
    between = between.select(F.least("left_id", "right_id").alias("left_id"), F.greatest("left_id", "right_id").alias("right_id"), "similarity")
    if strict and threshold >= 1:
        return between
    within = a.join(b, F.col("left_rep") == F.col("right_rep")).where("left_id < right_id").select("left_id", "right_id", F.lit(1.0).alias("similarity"))
    return between.unionByName(within)


def _by_prefix(keys: DataFrame, threshold: float, two_sided: bool, strict: bool) -> DataFrame:
    """The same by prefixes.

    Keys get numbers, rarest first, and an entity becomes one sorted array of the numbers of its
    shared keys. A pair in question shares one of the first n - ceil(threshold * n) + 1 keys of both; where
    they meet, what is left behind that key must still suffice for the overlap that their sizes ask for.
    Overlaps are counted on the arrays.
    """
    if "keys" in keys.columns:
        keys = keys.select("side", "eid", F.explode("keys").alias("key"))
    df = keys.groupBy("key").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    numbers = coded(df, ["df", "key"]).select("key", "code")
    # Keys of one entity only are the rarest: they fill the front of the prefix without making pairs.
    sets = keys.join(numbers, "key", "left").groupBy("side", "eid").agg(F.count(F.lit(1)).alias("n"), F.sort_array(F.collect_list("code")).alias("codes"))
    sets = stage(sets.where(F.size("codes") > 0).withColumn("alone", F.col("n") - F.size("codes")), "key_sets")
    take = F.greatest(F.col("n") - F.ceil(F.col("n") * threshold - 1e-9) + 1 - F.col("alone"), F.lit(0)).cast("int")
    prefix = sets.select("side", "eid", "n", "alone", F.posexplode(F.slice("codes", 1, take)).alias("at", "code"))
    prefix = prefix.withColumn("behind", F.col("n") - F.col("alone") - F.col("at"))
    right_side = 1 if two_sided else 0
    a = prefix.where("side = 0").select("code", F.col("eid").alias("left_id"), F.col("n").alias("ln"), F.col("behind").alias("lb"))
    b = prefix.where(F.col("side") == right_side).select("code", F.col("eid").alias("right_id"), F.col("n").alias("rn"), F.col("behind").alias("rb"))
    cand = a.join(b, "code")
    if not two_sided:
        cand = cand.where("left_id < right_id")
    need = (F.col("ln") + F.col("rn")) * (threshold / (1 + threshold)) - 1e-9
    cand = cand.where((F.least("ln", "rn") >= F.greatest("ln", "rn") * threshold - 1e-9) & (F.least("lb", "rb") >= need)).select("left_id", "right_id").distinct()
    left = sets.where("side = 0").select(F.col("eid").alias("left_id"), F.col("n").alias("ln"), F.col("codes").alias("lc"))
    right = sets.where(F.col("side") == right_side).select(F.col("eid").alias("right_id"), F.col("n").alias("rn"), F.col("codes").alias("rc"))
    met = cand.join(left, "left_id").join(right, "right_id").withColumn("m", F.size(F.array_intersect("lc", "rc")))
    sim = met.select("left_id", "right_id", F.round(F.col("m") / (F.col("ln") + F.col("rn") - F.col("m")), 9).alias("similarity"))
    return sim.where(F.col("similarity") > threshold if strict else F.col("similarity") >= threshold)
