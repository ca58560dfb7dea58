"""N-gram graphs of attribute names over long texts: their sizes and the edges that names share, without a shuffle of all edges.

An edge links two grams of n units at most n apart. Its first gram and the k units behind it (k: how far apart)
say all of it, so a place of a text travels as one 64-bit hash and n codes for up to n edges, packed by task.
An edge that a smaller k says too, which repeated units bring about, counts under that k only.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Places that a task holds before it packs them.
HELD = 2_000_000


def _mix(h: np.ndarray, x: np.ndarray) -> np.ndarray:
    h = (h ^ x) * np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def _grams(flat: np.ndarray, starts: np.ndarray, size: np.ndarray, n: int, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, place in flat, gram hash) of the grams of n whole units with at least `least` units behind them."""
    many = np.maximum(size - n - least + 1, 0)
    row = np.repeat(np.arange(len(size)), many)
    at = np.repeat(starts - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
    h = np.full(len(at), 1, np.uint64)
    for j in range(n):
        h = _mix(h, flat[at + j])
    return row, at, h


def _rows(flat: np.ndarray, starts: np.ndarray, size: np.ndarray, names: np.ndarray, n: int) -> dict[str, np.ndarray]:
    """Places as name, gram hash h, places x of the n units behind (-1: none), and which k stand for an edge, as bits of k."""
    row, at, h = _grams(flat, starts, size, n, 1)
    left = (starts + size)[row] - at - n
    x = np.stack([np.where(left > j, at + n + j, -1).astype(np.int32) for j in range(n)])
    bits, more = np.zeros(len(at), np.uint8), []
    for k in range(1, n + 1):
        bits |= np.where(left >= k, 1 << (k - 1), 0).astype(np.uint8)
        free = left >= k
        for j in range(1, k):
            # The second gram's first n - j units are the first one's last: j apart says the same edge.
            same = free & np.logical_and.reduce([flat[at + j + i] == flat[np.where(free, at + k + i, at)] for i in range(n - j)])
            if len(r := np.flatnonzero(same)):
                bits[r] &= np.uint8(255 ^ (1 << (k - 1)))
                ends = np.stack([at[r] + k + n - j + i if i < j else np.full(len(r), -1) for i in range(n)]).astype(np.int32)
                more.append((names[row[r]], h[r], ends, np.full(len(r), 1 << (j - 1), np.uint8)))
            free = free & ~same
    parts = [(names[row], h, x, bits), *more]
    return dict(zip(("name", "h", "x", "bits"), (np.concatenate(c, axis=-1) for c in zip(*parts, strict=True)), strict=True))


def _planes(a: np.ndarray) -> np.ndarray:
    """Bytes of equal weight side by side."""
    return np.ascontiguousarray(a).view(np.uint8).reshape(len(a), -1).T.ravel()


def _unplaned(raw: bytes, kind, m: int) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(-1, m).T).view(kind).ravel()


def _packed(n: int, buckets: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """(side, attr, hashes of units) to (bucket, names, sizes, data): places dealt by their first gram and name, each once a task and pack."""

    def pack(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec, table = pa.Codec("zstd", compression_level=1), pa.Table.from_batches(held)
        lists = table["hashes"].combine_chunks()
        size = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
        flat = lists.flatten().to_numpy().view(np.uint64)
        both = pd.MultiIndex.from_arrays([table["side"].to_numpy(), table["attr"].to_pandas()])
        names, of = both.factorize()
        p = _rows(flat, np.cumsum(size) - size, size, names, n)
        salt = np.array([_name_hash(s, a) for s, a in of], np.uint64)
        h = _mix(p["h"], salt[p["name"]]) if len(p["h"]) else p["h"]
        units, codes = np.unique(flat, return_inverse=True)
        codes = codes.astype(np.int32) + 1
        x = np.stack([np.where(c >= 0, codes[c], 0) for c in p.pop("x")]) if len(codes) else p.pop("x")
        whole = _mix(h, p["bits"].astype(np.uint64))
        known = np.append(np.uint64(0), units)
        for c in x:
            whole = _mix(whole, known[c])
        _, first = np.unique(whole, return_index=True)
        first = first[np.argsort(h[first])]
        h, x, bits, name = h[first], x[:, first], p["bits"][first], p["name"][first]
        bucket = ((h >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)
        ends = np.append(np.flatnonzero(np.diff(bucket.astype(np.int64), prepend=-1)), len(h))
        for i, j in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True):
            used = np.zeros(len(units) + 1, np.int64)
            used[x[:, i:j]] = 1
            used[0] = 1
            own = np.flatnonzero(used)
            used[own] = np.arange(len(own))
            parts = [known[own], h[i:j], *used[x[:, i:j]].astype(np.uint32), bits[i:j], name[i:j].astype(np.uint32)]
            raw = b"".join(_planes(a).tobytes() for a in parts)
            yield pa.RecordBatch.from_pylist([{"bucket": int(bucket[i]), "names": [{"side": int(s), "attr": a} for s, a in of], "units": len(own), "places": j - i, "data": codec.compress(raw, asbytes=True), "bytes": len(raw)}], schema=_PACK)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, places = [], 0
        for batch in batches:
            held.append(batch)
            places += len(batch.column("hashes").flatten())
            if places >= HELD:
                yield from pack(held)
                held, places = [], 0
        if held:
            yield from pack(held)

    return run


_PACK = pa.schema([("bucket", pa.int32()), ("names", pa.list_(pa.struct([("side", pa.int32()), ("attr", pa.string())]))), ("units", pa.int32()), ("places", pa.int32()), ("data", pa.binary()), ("bytes", pa.int64())])


def _name_hash(side: int, attr: str) -> int:
    return int.from_bytes(hashlib.blake2b(f"{side}:{attr}".encode(), digest_size=8).digest(), "little")


def _counted(n: int):
    """The distinct edges of a bucket's names."""

    def run(packs: pa.Table) -> pa.Table:
        ids: dict[tuple[int, str], int] = {}
        keys, whose = [[] for _ in range(n)], [[] for _ in range(n)]
        for r in range(packs.num_rows):
            m, v = packs["places"][r].as_py(), packs["units"][r].as_py()
            names = np.array([ids.setdefault((x["side"], x["attr"]), len(ids)) for x in packs["names"][r].as_py()], np.int32)
            raw = memoryview(pa.Codec("zstd").decompress(packs["data"][r].as_buffer(), decompressed_size=packs["bytes"][r].as_py()))
            spots, parts = [(8, v, np.uint64), (8, m, np.uint64), *[(4, m, np.uint32)] * n, (1, m, np.uint8), (4, m, np.uint32)], []
            for width, many, kind in spots:
                parts.append(_unplaned(raw[: width * many], kind, many) if many else np.empty(0, kind))
                raw = raw[width * many :]
            units, key, *x, bits, name = parts
            for k in range(n):
                key = _mix(key, units[x[k]])
                here = (bits >> k) & 1 == 1
                keys[k].append(key[here])
                whose[k].append(names[name[here]])
        found = np.zeros(len(ids), np.int64)
        for k in range(n):
            _, first = np.unique(np.concatenate(keys[k]), return_index=True)
            found += np.bincount(np.concatenate(whose[k])[first], minlength=len(ids))
            keys[k] = whose[k] = None
        return pa.table({"side": pa.array([s for s, _ in ids], pa.int32()), "attr": pa.array([a for _, a in ids], pa.string()), "n": found})

    return run


def _hashed(base: DataFrame) -> DataFrame:
    return base.select(F.col("side").cast("int").alias("side"), "attr", F.transform("units", lambda u: F.xxhash64(u)).alias("hashes"))


def graph_sizes(base: DataFrame, n: int, buckets: int | None = None) -> DataFrame:
    """(side, attr, n): distinct edges of the graphs of units (side, attr, units), told apart by 64-bit hashes."""
    buckets = buckets or max(8, int(base.sparkSession.conf.get("spark.sql.shuffle.partitions")) * 3 // 4)
    packs = _hashed(base).mapInArrow(_packed(n, buckets), "bucket int, names array<struct<side int, attr string>>, units int, places int, data binary, bytes long")
    dealt = packs.repartition(buckets, "bucket").groupBy("bucket").applyInArrow(_counted(n), "side int, attr string, n long")
    return dealt.groupBy("side", "attr").agg(F.sum("n").alias("n"))


def edges_from(base: DataFrame, n: int, joiner: str, first: np.ndarray | None = None) -> DataFrame:
    """(side, attr, gram): the edges, repeats included, as text; only those whose first gram has a hash in `first` (sorted), if given."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists, units = batch.column("hashes"), batch.column("units")
            size = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
            flat, text = lists.flatten().to_numpy().view(np.uint64), units.flatten()
            row, at, h = _grams(flat, np.cumsum(size) - size, size, n, 1)
            if first is not None and len(h):
                near = np.minimum(np.searchsorted(first, h), max(0, len(first) - 1))
                ok = first[near] == h if len(first) else np.zeros(len(h), bool)
                row, at = row[ok], at[ok]
            end = np.cumsum(size)
            for i in range(0, len(at), 50_000):
                r, a = row[i : i + 50_000], at[i : i + 50_000]
                # Texts of all units that edges of these places may take.
                words = np.array(text.take(pa.array(np.minimum(a[:, None] + np.arange(2 * n), len(flat) - 1).ravel())).to_pylist(), object).reshape(len(a), 2 * n)
                made = [(w, joiner.join(u[:n]) + "\u0001" + joiner.join(u[k : k + n])) for w, u, left in zip(r.tolist(), words.tolist(), (end[r] - a - n).tolist(), strict=True) for k in range(1, min(n, left) + 1)]
                rows = pa.array([w for w, _ in made], pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column("side").take(rows), batch.column("attr").take(rows), pa.array([g for _, g in made], pa.string())], names=["side", "attr", "gram"])

    both = base.select(F.col("side").cast("int").alias("side"), "attr", F.transform("units", lambda u: F.xxhash64(u)).alias("hashes"), "units")
    return both.mapInArrow(run, "side int, attr string, gram string")


def _firsts(n: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("hashes")
            size = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
            _, _, h = _grams(lists.flatten().to_numpy().view(np.uint64), np.cumsum(size) - size, size, n, 1)
            yield pa.RecordBatch.from_arrays([pa.array(np.unique(h).view(np.int64))], names=["h"])

    return run


def first_grams(base: DataFrame, n: int, at_most: int = 1_000_000) -> np.ndarray | None:
    """Sorted hashes of the grams that begin an edge; None if they are more than at_most."""
    found = _hashed(base).mapInArrow(_firsts(n), "h long").distinct().limit(at_most + 1).toPandas()["h"]
    return None if len(found) > at_most else np.sort(found.to_numpy(np.int64).view(np.uint64))
