"""Removing lines that many documents share, through sharded minimal perfect hashes.

Distinct line hashes are cut into shards by hash. Each shard gets a minimal
perfect hash (levels of bit arrays: a key settles on the first level where no
other key wants its bit; its slot is the rank of the bit) over compact arrays:
a 64-bit fingerprint, the number of documents, the largest id. Documents probe
these arrays; lines are never joined.

While all arrays together stay under `broadcast_bytes` (measured, not assumed),
they are broadcast and a document is probed where its text is read. Beyond
that, hashes travel to the shards, packed per document, and come back as
verdicts.

Defined results
    null and empty texts are one empty line. Keys are lines stripped of
    [\\x20\\x09-\\x0D] with A-Z lower-cased; only keys of at least `min_chars`
    code points count. Of a key found in at least `min_docs` documents every
    line is dropped but those in the largest id that holds it (within that
    document all stay). Rows with equal ids are one document when counting.
    Empty input gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.llm.textbytes import mixed
from blockloom.scratch import stage

STRIP = " \t\n\x0b\x0c\r"
_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
SHARD_KEYS = 1 << 16
BROADCAST_BYTES = 64 << 20
INDEX_SCHEMA = "shard long, n long, levels array<long>, bits binary, ranks binary, prints binary, docs binary, top binary"


def line_keys(text: str | None, min_chars: int):
    """(lines, {line number: (slot hash, fingerprint)} of the lines that count)."""
    lines = (text or "").split("\n")
    hashed = {}
    for i, line in enumerate(lines):
        if len(line) >= min_chars:
            key = line.strip(STRIP)
            if len(key) >= min_chars:
                raw = key.translate(_LOWER).encode("utf-8", "surrogatepass")
                x = xxhash.xxh3_128_intdigest(raw)
                hashed[i] = (x >> 64, x & 0xFFFFFFFFFFFFFFFF)
    return lines, hashed


class PerfectHash:
    """Minimal perfect hash over distinct 64-bit keys."""

    GAMMA, MAX_LEVELS = 2, 60

    def __init__(self, levels, bits, ranks):
        self.levels, self.bits, self.ranks = levels, bits, ranks
        self.starts = np.concatenate([[0], np.cumsum(levels)]).astype(np.int64)

    @staticmethod
    def spot(keys: np.ndarray, level: int, size: int) -> np.ndarray:
        return (mixed(keys + np.uint64((level * 0x9E3779B97F4A7C15 + 1) & 0xFFFFFFFFFFFFFFFF)) % np.uint64(size)).astype(np.int64)

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        levels, bits, left = [], [], keys
        while len(left):
            if len(levels) >= cls.MAX_LEVELS:
                raise ValueError("keys of a perfect hash must be distinct")
            size = max(64, -(-len(left) * cls.GAMMA // 64) * 64)
            at = cls.spot(left, len(levels), size)
            alone = np.bincount(at, minlength=size) == 1
            levels.append(size)
            bits.append(alone)
            left = left[~alone[at]]
        flags = np.concatenate(bits) if bits else np.zeros(0, bool)
        ranks = np.concatenate([[0], np.cumsum(flags.reshape(-1, 64).sum(1))]).astype(np.uint32) if len(flags) else np.zeros(1, np.uint32)
        return cls(levels, np.packbits(flags, bitorder="little").view(np.uint64), ranks)

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """Slot of each key; -1 for some that are not in the set (others get any slot)."""
        out = np.full(len(keys), -1, np.int64)
        todo = np.arange(len(keys))
        for level, size in enumerate(self.levels):
            if not len(todo):
                break
            at = self.starts[level] + self.spot(keys[todo], level, size)
            word, bit = self.bits[at >> 6], (at & 63).astype(np.uint64)
            hit = (word >> bit) & np.uint64(1) == 1
            below = word[hit] & ((np.uint64(1) << bit[hit]) - np.uint64(1))
            out[todo[hit]] = self.ranks[at[hit] >> 6] + np.bitwise_count(below)
            todo = todo[~hit]
        return out


class Shard:
    def __init__(self, row):
        self.hash = PerfectHash(list(row.levels), np.frombuffer(row.bits, np.uint64), np.frombuffer(row.ranks, np.uint32))
        self.prints = np.frombuffer(row.prints, np.uint64)
        self.docs, self.top = np.frombuffer(row.docs, np.int64), np.frombuffer(row.top, np.int64)

    def probe(self, keys: np.ndarray, prints: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(documents, largest id) of each line; 0 documents where it is not indexed."""
        at = self.hash.slots(keys)
        known = at >= 0
        known[known] = self.prints[at[known]] == prints[known]
        docs, top = np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        docs[known], top[known] = self.docs[at[known]], self.top[at[known]]
        return docs, top


def build_shard(pdf: pd.DataFrame) -> pd.DataFrame:
    keys = pdf["slot"].to_numpy().view(np.uint64)
    ph = PerfectHash.build(keys)
    at = ph.slots(keys)
    place = lambda name: _placed(pdf[name].to_numpy(), at)
    return pd.DataFrame({"shard": [int(pdf["shard"].iloc[0])], "n": [len(keys)], "levels": [[int(x) for x in ph.levels]], "bits": [ph.bits.tobytes()],
                         "ranks": [ph.ranks.tobytes()], "prints": [place("print")], "docs": [place("docs")], "top": [place("top")]})


def _placed(values: np.ndarray, at: np.ndarray) -> bytes:
    out = np.empty(len(values), np.int64)
    out[at] = values
    return out.tobytes()


def _long(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def line_hashes(docs: DataFrame, id_col: str, text_col: str, min_chars: int) -> DataFrame:
    """(slot, print, id): distinct hashed lines of each row."""

    def hashes(batches):
        for pdf in batches:
            ids, slots, prints = [], [], []
            for doc, text in zip(pdf["id"], pdf["text"], strict=True):
                for a, b in set(line_keys(text, min_chars)[1].values()):
                    ids.append(doc)
                    slots.append(_long(a))
                    prints.append(_long(b))
            yield pd.DataFrame({"slot": np.array(slots, np.int64), "print": np.array(prints, np.int64), "id": np.array(ids, np.int64)})

    return docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63))).alias("id"), F.col(text_col).alias("text")).mapInPandas(hashes, "slot long, print long, id long")


def line_index(docs: DataFrame, id_col="doc_id", text_col="text", min_chars=40, min_docs=5) -> DataFrame:
    """One row per shard, INDEX_SCHEMA, of the lines found in at least min_docs documents."""
    lines = line_hashes(docs, id_col, text_col, min_chars)
    # Distinct ids are counted in two aggregations, both combined before their shuffle.
    counted = lines.groupBy("slot", "print", "id").agg(F.lit(1).alias("one")).groupBy("slot", "print").agg(F.count(F.lit(1)).alias("docs"), F.max("id").alias("top"))
    frequent = stage(counted.where(F.col("docs") >= min_docs), "frequent_lines")
    shards = max(1, -(-frequent.count() // SHARD_KEYS))
    sharded = frequent.withColumn("shard", F.pmod(F.shiftrightunsigned("slot", 8), F.lit(shards)))
    return stage(sharded.groupBy("shard").applyInPandas(build_shard, INDEX_SCHEMA), "line_shards")


def shard_of(slots: np.ndarray, shards: int) -> np.ndarray:
    return ((slots >> np.uint64(8)) % np.uint64(shards)).astype(np.int64)


def drop_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 40, min_docs: int = 5,
               broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """One row per input row: id, kept_text, n_lines, n_dropped."""
    index = line_index(docs, id_col, text_col, min_chars, min_docs)
    width = index.agg(F.count(F.lit(1)).alias("shards"), F.sum(F.length("bits") + F.length("ranks") + F.length("prints") * 3).alias("bytes")).first()
    slim = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63))).alias("id"), F.col(text_col).alias("text"))
    schema = "id long, kept_text string, n_lines long, n_dropped long"
    if (width["bytes"] or 0) <= broadcast_bytes:
        held = docs.sparkSession.sparkContext.broadcast(index.toPandas())
        shards = max(1, width["shards"])

        def probe(batches):
            table = {int(r.shard): Shard(r) for r in held.value.itertuples()}
            for pdf in batches:
                split = [line_keys(t, min_chars) for t in pdf["text"]]
                keys = [(r, i, *h) for r, (_, hashed) in enumerate(split) for i, h in hashed.items()]
                drop = _verdicts(keys, pdf["id"].to_numpy(), table, shards, min_docs)
                yield _kept(pdf["id"], split, drop)

        return slim.mapInPandas(probe, schema).withColumnRenamed("id", id_col)
    return _routed(slim, index, width["shards"], min_chars, min_docs, schema).withColumnRenamed("id", id_col)


def _verdicts(keys, ids, table, shards, min_docs) -> dict[int, set[int]]:
    drop: dict[int, set[int]] = {}
    if keys:
        slot = np.array([k[2] for k in keys], np.uint64)
        prints = np.array([k[3] for k in keys], np.uint64)
        where = shard_of(slot, shards)
        for shard in np.unique(where):
            if shard in table:
                mine = np.flatnonzero(where == shard)
                docs, top = table[shard].probe(slot[mine], prints[mine])
                for j, n, t in zip(mine, docs, top, strict=True):
                    if n >= min_docs and t != ids[keys[j][0]]:
                        drop.setdefault(keys[j][0], set()).add(keys[j][1])
    return drop


def _kept(ids, split, drop) -> pd.DataFrame:
    texts = ["\n".join(x for i, x in enumerate(lines) if i not in drop[r]) if r in drop else "\n".join(lines) for r, (lines, _) in enumerate(split)]
    return pd.DataFrame({"id": ids, "kept_text": texts, "n_lines": [len(x) for x, _ in split], "n_dropped": [len(drop.get(r, ())) for r in range(len(split))]})


def _routed(slim: DataFrame, index: DataFrame, shards: int, min_chars: int, min_docs: int, schema: str) -> DataFrame:
    """Hashes go to their shard, one packed row per row, shard and salt; verdicts come back by row."""
    slim = stage(slim.withColumn("row", F.monotonically_increasing_id()), "line_rows")
    salts = 16

    def send(batches):
        for pdf in batches:
            out = []
            for row, doc, text in zip(pdf["row"], pdf["id"], pdf["text"], strict=True):
                hashed = line_keys(text, min_chars)[1]
                if hashed:
                    lines = np.array(list(hashed), np.int32)
                    slot, prints = (np.array(x, np.uint64) for x in zip(*hashed.values(), strict=True))
                    where = shard_of(slot, shards)
                    for s in np.unique(where):
                        m = where == s
                        out.append((int(s), int(row % salts), row, doc, lines[m].tobytes(), slot[m].tobytes(), prints[m].tobytes()))
            yield pd.DataFrame(out, columns=["shard", "salt", "row", "id", "lines", "slots", "prints"])

    def judge(probes: pd.DataFrame, shard: pd.DataFrame) -> pd.DataFrame:
        if probes.empty or shard.empty:
            return pd.DataFrame({"row": np.empty(0, np.int64), "lines": pd.Series([], dtype=object)})
        table = Shard(next(shard.itertuples()))
        found = []
        for p in probes.itertuples():
            docs, top = table.probe(np.frombuffer(p.slots, np.uint64), np.frombuffer(p.prints, np.uint64))
            bad = np.frombuffer(p.lines, np.int32)[(docs >= min_docs) & (top != p.id)]
            if len(bad):
                found.append((p.row, bad.tolist()))
        return pd.DataFrame({"row": np.array([r for r, _ in found], np.int64), "lines": pd.Series([x for _, x in found], dtype=object)})

    sent = slim.mapInPandas(send, "shard long, salt int, row long, id long, lines binary, slots binary, prints binary")
    salted = index.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    bad = sent.groupBy("shard", "salt").cogroup(salted.groupBy("shard", "salt")).applyInPandas(judge, "row long, lines array<int>")
    bad = bad.groupBy("row").agg(F.flatten(F.collect_list("lines")).alias("bad"))

    def cut(batches):
        for pdf in batches:
            split = [line_keys(t, 1 << 60) for t in pdf["text"]]
            drop = {r: set(b) for r, b in enumerate(pdf["bad"]) if b is not None and len(b)}
            yield _kept(pdf["id"], split, drop)

    return slim.join(bad, "row", "left").select("id", "text", "bad").mapInPandas(cut, schema)


def kept_digest(text: str) -> str:
    return hashlib.sha256(text.encode("utf-8", "surrogatepass")).hexdigest()
