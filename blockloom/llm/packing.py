"""Packing tokenised documents into sequences of a fixed capacity.

Two operators:

pack_sequences  repacks under a certificate. Pieces are dealt to partitions by
    hash; each is packed best-fit decreasing, and dual feasible functions give
    a lower bound that certifies its number of sequences. A partition at its
    bound is settled but for its emptiest sequence; of one above it the full
    sequences are. While the whole packing is above the bound of all pieces
    together, the pieces of the others are dealt anew to fewer partitions and
    packed again. Only lengths travel, never ids.
packed_rows     writes the ids themselves: every task packs what it reads,
    window by window, best-fit decreasing with a segment tree over capacities,
    into id matrices with cumulative segment lengths and position resets.

Defined results
    null text is empty; an empty text is one piece that holds only the end id.
    Documents longer than the capacity are cut into pieces of full capacity;
    the last may be shorter; nothing is lost. Rows with equal ids are packed
    each by itself (`copy` tells their pieces apart). No rows, no sequences.
"""

from __future__ import annotations

import logging
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.llm.encode import encoder, vocabulary
from blockloom.llm.textbytes import flat, give_back, pieces
from blockloom.scratch import stage

log = logging.getLogger(__name__)

CAPACITY = 2048
END_ID = 0
TEXT_BYTES = 1 << 20
GROUP_PIECES = 20_000


class Capacities:
    """Open bins by free space, in a segment tree: the least free space of at least n is found in log steps."""

    def __init__(self, capacity: int):
        self.leaves = 1 << capacity.bit_length()
        self.count = [0] * (2 * self.leaves)
        self.bins: list[list[int]] = [[] for _ in range(capacity + 1)]

    def add(self, free: int, bin_: int) -> None:
        self.bins[free].append(bin_)
        node = self.leaves + free
        while node and len(self.bins[free]) == 1:
            self.count[node] += 1
            node >>= 1

    def take(self, size: int) -> tuple[int, int] | None:
        """Remove and return (free, bin) with the least free >= size."""
        count, node = self.count, self.leaves + size
        if not count[node]:
            while node > 1 and (node & 1 or not count[node + 1]):
                node >>= 1
            if node <= 1:
                return None
            node += 1
            while node < self.leaves:
                node *= 2
                if not count[node]:
                    node += 1
        free = node - self.leaves
        bin_ = self.bins[free].pop()
        if not self.bins[free]:
            while node:
                count[node] -= 1
                node >>= 1
        return free, bin_


def best_fit_decreasing(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset in it) of every length; ties in input order."""
    bins, offsets = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    open_, n = Capacities(capacity), 0
    sizes = lengths.tolist()
    for i in np.argsort(-lengths, kind="stable").tolist():
        size = sizes[i]
        got = open_.take(size)
        if got is None:
            got, n = (capacity, n), n + 1
        free, b = got
        bins[i], offsets[i] = b, capacity - free
        if free > size:
            open_.add(free - size, b)
    return bins, offsets


def lower_bound(lengths: np.ndarray, capacity: int = CAPACITY, counts: np.ndarray | None = None) -> int:
    """Sequences that any packing needs, by two families of dual feasible functions.

    Threshold functions round sizes above capacity - t up and below t down;
    step functions round to multiples of capacity / k.
    """
    h = np.bincount(np.asarray(lengths, np.int64), weights=counts, minlength=capacity + 1).astype(np.int64)
    if not h.sum():
        return 0
    x = np.arange(capacity + 1)
    number, mass = np.cumsum(h), np.cumsum(h * x)
    t = np.arange(0, capacity // 2 + 1)
    large = number[-1] - number[capacity - t]
    middle = mass[capacity - t] - np.where(t > 0, mass[np.maximum(t - 1, 0)], 0)
    best = int((large + -(-middle // capacity)).max())
    for k in range(1, 40):
        scaled = (k + 1) * x
        value = np.where(scaled % capacity == 0, x * k, scaled // capacity * capacity)  # in units of capacity / k
        best = max(best, -(-int((value * h).sum()) // (capacity * k)))
    return best


def token_batches(batch: pa.RecordBatch, path: str, end_id: int = END_ID):
    """Yields (row, ids of its text and the end id) for the column text."""
    buf, offsets = flat(batch.column("text"))
    enc = encoder(path)
    for lo, hi in pieces(offsets, TEXT_BYTES):
        ids, cut = enc.encode_flat(buf[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
        for r in range(hi - lo):
            yield lo + r, np.append(ids[cut[r] : cut[r + 1]], end_id).astype("<u4")


PIECES = "doc_id long, copy long, piece int, start long, length long, ids_crc32 long"


def token_pieces(docs: DataFrame, id_col="doc_id", text_col="text", capacity=CAPACITY, path: str | None = None) -> DataFrame:
    """The pieces of every document, without their ids."""

    def cut(batches):
        where = path or vocabulary()
        for batch in batches:
            doc, copy = batch.column("doc_id").to_pylist(), batch.column("copy").to_pylist()
            out = []
            for r, ids in token_batches(batch, where):
                raw = ids.tobytes()
                for k, a in enumerate(range(0, len(ids), capacity)):
                    part = raw[4 * a : 4 * (a + capacity)]
                    out.append((doc[r], copy[r], k, a, len(part) // 4, zlib.crc32(part)))
            cols = list(zip(*out, strict=True)) or [()] * 6
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["doc_id", "copy", "piece", "start", "length", "ids_crc32"])
        give_back()

    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("copy"), F.col(text_col).alias("text"))
    return slim.mapInArrow(cut, PIECES)


def _packed(capacity: int):
    """Best-fit decreasing of one partition, with its certificate.

    open tells the sequences to exchange: where the partition needs more sequences than its bound, those
    with a gap; where it meets the bound, only its emptiest one.
    """

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        lengths = pdf["length"].to_numpy()
        bin_, offset = best_fit_decreasing(lengths, capacity)
        fill = np.bincount(bin_, weights=lengths).astype(np.int64)
        bound = lower_bound(lengths, capacity)
        open_ = fill < capacity
        if len(fill) <= bound:
            open_ &= np.arange(len(fill)) == np.argmin(fill)
        return pdf.assign(bin=bin_, offset=offset, bound=bound, bins=len(fill), n_open=int(open_.sum()), open=open_[bin_])

    return pack


def pack_pieces(parts: DataFrame, capacity: int = CAPACITY, rounds: int = 12) -> DataFrame:
    """parts (copy, piece, length, ...) with sequence_id and offset.

    Rounds end when the bound of all pieces is met or one brings nothing (or after `rounds`); the gap left is logged.
    """
    whole = parts.where(F.col("length") == capacity)
    pool = parts.where(F.col("length") < capacity)
    lengths = pool.groupBy("length").agg(F.count(F.lit(1)).alias("n"))  # at most `capacity` rows
    seen = {r["length"]: r["n"] for r in lengths.collect()}
    held, settled = sum(seen.values()), []
    bound = lower_bound(np.array([*seen], np.int64), capacity, np.array([*seen.values()], np.float64)) if seen else 0
    best, total_settled = None, 0
    columns = parts.columns
    for r in range(rounds):
        if not held:
            break
        groups = max(1, -(-held // GROUP_PIECES) >> min(r, 3))
        dealt = pool.withColumn("g", F.pmod(F.xxhash64("copy", "piece", F.lit(r)), F.lit(groups)))
        schema = dealt.withColumns({**{c: F.lit(0).cast("long") for c in ("bin", "offset", "bound", "bins", "n_open")}, "open": F.lit(True)}).schema
        packed = stage(dealt.groupBy("g").applyInPandas(_packed(capacity), schema), f"packed_{r}")
        state = packed.groupBy("g").agg(F.first("bins").alias("bins"), F.first("n_open").alias("open"), F.sum(F.col("open").cast("long")).alias("held"))
        state = state.agg(F.sum("bins").alias("bins"), F.sum("open").alias("open"), F.sum("held").alias("held")).first()
        if best is not None and total_settled + state["bins"] >= best[0]:
            break
        best = (total_settled + state["bins"], packed, r)
        if best[0] <= bound or groups == 1 and r > 0:
            break
        settled.append((packed.where(~F.col("open")), r))
        total_settled += state["bins"] - state["open"]
        pool, held = packed.where("open").select(columns), state["held"]
    if best:
        log.info("%d sequences for parts of sequences, at least %d are needed", best[0], bound)
    out = [whole.withColumn("sequence_id", F.monotonically_increasing_id() * 2 + 1).withColumn("offset", F.lit(0).cast("long"))]
    if best:
        settled = [(f, r) for f, r in settled if r < best[2]] + [(best[1], best[2])]
        for f, r in settled:
            # Even numbers: the round in the top bits, then the partition, then the sequence (of 8 * GROUP_PIECES at most).
            number = F.lit(r << 58).cast("long") + F.col("g") * F.lit(1 << 20).cast("long") + F.col("bin") * 2
            out.append(f.withColumn("sequence_id", number).select(*columns, "sequence_id", "offset"))
    result = out[0]
    for f in out[1:]:
        result = result.unionByName(f)
    return result


def pack_sequences(docs: DataFrame, id_col="doc_id", text_col="text", capacity: int = CAPACITY, path: str | None = None, rounds: int = 12) -> DataFrame:
    """One row per piece: doc_id, copy, piece, start, length, ids_crc32, sequence_id, offset."""
    parts = stage(token_pieces(docs, id_col, text_col, capacity, path), "pieces")
    return pack_pieces(parts, capacity, rounds)


PACKED = "sequence_id long, n_tokens long, doc_ids array<long>, pieces array<int>, cu_seqlens array<int>, ids binary, positions binary"


def packed_rows(docs: DataFrame, id_col="doc_id", text_col="text", capacity: int = CAPACITY, path: str | None = None, window_tokens: int = 4 << 20) -> DataFrame:
    """One row per sequence, PACKED: ids and positions are `capacity` little-endian uint16 (uint32 for larger vocabularies), 0 behind the end.

    cu_seqlens has the place of each segment and the end of the last; positions
    restart at 0 with each segment. doc_ids and pieces name the segments.
    """

    def pack(batches):
        from pyspark import TaskContext

        where = path or vocabulary()
        kind = "<u2" if encoder(where).size <= 1 << 16 else "<u4"
        number = TaskContext.get().partitionId() << 32
        held, tokens = [], 0

        def flush():
            nonlocal number
            lengths = np.array([len(x[2]) for x in held], np.int64)
            bins, offsets = best_fit_decreasing(lengths, capacity)
            order = np.lexsort((offsets, bins))
            cuts = np.flatnonzero(np.diff(bins[order])) + 1
            rows = []
            for members in np.split(order, cuts):
                ids, pos = np.zeros(capacity, kind), np.zeros(capacity, kind)
                for i in members:
                    a, n = offsets[i], lengths[i]
                    ids[a : a + n] = held[i][2]
                    pos[a : a + n] = np.arange(n)
                end = int(offsets[members[-1]] + lengths[members[-1]])
                rows.append((number, end, [held[i][0] for i in members], [held[i][1] for i in members], [*map(int, offsets[members]), end], ids.tobytes(), pos.tobytes()))
                number += 1
                if len(rows) == 512:
                    yield _packed_batch(rows)
                    rows = []
            if rows:
                yield _packed_batch(rows)
            held.clear()

        for batch in batches:
            doc = batch.column("doc_id").to_pylist()
            for r, ids in token_batches(batch, where):
                for k, a in enumerate(range(0, len(ids), capacity)):
                    held.append((doc[r], k, ids[a : a + capacity].astype(kind)))
                    tokens += len(held[-1][2])
                if tokens >= window_tokens:
                    yield from flush()
                    tokens = 0
        if held:
            yield from flush()
        give_back()

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(pack, PACKED)


def _packed_batch(rows) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.binary(), pa.binary())
    names = [x.split()[0] for x in PACKED.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)
