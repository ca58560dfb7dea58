"""Cutting byte strings that occur more than once: bucket refinement over sampled suffixes.

A full suffix array of all texts is never built. Each window of `length` bytes
is represented by its anchor, the q-gram in it with the least fingerprint
(leftmost of equals): equal windows have equal anchors at equal places.

1. Initial buckets: tasks name the anchors of their texts; an anchor met twice
   anywhere is shared. Hashes travel packed by column block, and one that
   recurs within a task travels once, so a passage of very many documents
   costs one entry per task.
2. Only spans around shared anchors (those bytes whose windows have that
   anchor) are brought together, equal spans of a task once.
3. Within a block of anchors, suffix buckets are refined: suffixes get the
   bucket of their first `step` bytes, and buckets are refined by the bucket
   identifier `step` bytes later, doubling the depth with each round; suffixes
   alone in their bucket drop out. Suffixes that still share a bucket at the
   full depth start a repeated string.
4. Covered bytes are cut from the texts that have any.

Defined results
    null is empty. Texts shorter than `length` bytes lose nothing. Overlapping
    matches count. Strings are judged on the input. Matches never cross rows.
    Fully equal rows repeat each other. Empty input gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.llm.textbytes import CHUNK_BYTES, eights, flat, give_back, pieces, window_prints
from blockloom.scratch import stage

LENGTH, GRAM, STEP = 400, 64, 100
BLOCK_BYTES = 4 << 20
BLOCK_ANCHORS = 2_000_000


def anchored(buf: np.ndarray, offsets: np.ndarray, length: int, gram: int):
    """(row, first window, windows, anchor fingerprint, row's own start) of each run of windows with one anchor."""
    w = length - gram + 1
    empty = (np.empty(0, np.int64),) * 3 + (np.empty(0, np.uint64),)
    if len(buf) < length:
        return empty
    h = window_prints(buf, gram)  # one per byte but the last gram - 1
    n = len(h)
    bits = max(23, int(n).bit_length())
    mask = np.uint64((1 << bits) - 1)
    key = (h & ~mask) | np.arange(n, dtype=np.uint64)
    padded = np.full(-(-n // w) * w, np.uint64(0xFFFFFFFFFFFFFFFF))
    padded[:n] = key
    grid = padded.reshape(-1, w)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    n_windows = len(buf) - length + 1
    least = np.minimum(behind[:n_windows], ahead[w - 1 : w - 1 + n_windows])
    place = (least & mask).astype(np.int64)
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))[:n_windows]
    valid = np.arange(n_windows) + length <= offsets[row + 1]
    at = np.flatnonzero(valid)
    if not len(at):
        return empty
    p = place[at]
    new = np.ones(len(at), bool)
    new[1:] = (p[1:] != p[:-1]) | (at[1:] != at[:-1] + 1)
    first = np.flatnonzero(new)
    return row[at[first]], at[first], np.diff(np.append(first, len(at))), h[p[first]]


def _chunks(batches, length: int):
    """(ids, keys, bytes, offsets, place of each row's first byte in its text, hash lists of the rows) of pieces of text.

    A row longer than a piece is cut into pieces that overlap by length - 1 bytes: each window is in one of them.
    """
    for batch in batches:
        ids, keys = (batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("id", "key"))
        hashes = batch.column("hashes") if "hashes" in batch.schema.names else None
        buf, offsets = flat(batch.column("text"))
        for lo, hi in pieces(offsets):
            a, b = offsets[lo], offsets[hi]
            lists = hashes.slice(lo, hi - lo).to_pylist() if hashes is not None else None
            for at in range(a, max(a + 1, b - length + 1), CHUNK_BYTES) if hi - lo == 1 else (a,):
                end = min(b, at + CHUNK_BYTES + length - 1) if hi - lo == 1 else b
                yield ids[lo:hi], keys[lo:hi], buf[at:end], np.clip(offsets[lo : hi + 1] - at, 0, end - at), at - a, lists
    give_back()


def _anchors(blocks: int, length: int, gram: int):
    """Rows (block, hashes, ids, keys, many) to compare, and (block -1, hashes, id, key) of what recurs within a piece of text."""

    def run(batches):
        for ids, keys, buf, offsets, _, _ in _chunks(batches, length):
            row, _, _, h = anchored(buf, offsets, length, gram)
            if not len(h):
                continue
            u, first, back, times = np.unique(h, return_index=True, return_inverse=True, return_counts=True)
            block = (u % np.uint64(blocks)).astype(np.int32)
            order = np.argsort(block, kind="stable")
            cuts = np.searchsorted(block[order], np.arange(blocks + 1))
            out = []
            for b in range(blocks):
                m = order[cuts[b] : cuts[b + 1]]
                if len(m):
                    one = row[first[m]]
                    out.append((b, u[m].tobytes(), ids[one].tobytes(), keys[one].tobytes(), (times[m] > 1).tobytes()))
            out = [(*x, None, None) for x in out]
            known = times[back] > 1
            out += [(-1, v.tobytes(), None, None, None, int(ids[r]), int(keys[r])) for r, v in _by_row(row[known], h[known])]
            cols = list(zip(*out, strict=True))
            kinds = (pa.int32(), *[pa.binary()] * 4, pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["block", "hashes", "ids", "keys", "many", "id", "key"])

    return run


def _by_row(row, values):
    if len(row):
        order = np.argsort(row, kind="stable")
        r, v = row[order], values[order]
        cuts = np.flatnonzero(np.diff(r)) + 1
        for rr, vv in zip(r[np.concatenate([[0], cuts])], np.split(v, cuts), strict=True):
            yield int(rr), vv


def _compare(pdf: pd.DataFrame) -> pd.DataFrame:
    """Shared anchors by row: (id, key, hashes)."""
    h, ids, keys = (np.concatenate([np.frombuffer(x, t) for x in pdf[c]]) for c, t in (("hashes", np.uint64), ("ids", np.int64), ("keys", np.int64)))
    many = np.concatenate([np.frombuffer(x, bool) for x in pdf["many"]])
    _, back, times = np.unique(h, return_inverse=True, return_counts=True)
    tell = (times[back] > 1) & ~many  # those that recur within their piece know it already
    h, ids, keys = h[tell], ids[tell], keys[tell]
    order = np.lexsort((keys, ids))
    cuts = np.flatnonzero((np.diff(ids[order]) != 0) | (np.diff(keys[order]) != 0)) + 1
    parts = np.split(order, cuts) if len(order) else []
    return pd.DataFrame({"id": np.array([ids[p[0]] for p in parts], np.int64), "key": np.array([keys[p[0]] for p in parts], np.int64), "hashes": pd.Series([h[p].tobytes() for p in parts], dtype=object)})


def _spans(blocks: int, length: int, gram: int):
    """Rows (block, ...) of spans around shared anchors, equal spans of a piece of text once, with all their places."""

    def run(batches):
        for ids, keys, buf, offsets, base, shared in _chunks(batches, length):
            row, first, windows, h = anchored(buf, offsets, length, gram)
            if not len(h):
                continue
            known = np.zeros(len(h), bool)
            edge = np.searchsorted(row, np.arange(len(ids) + 1))
            for r, lists in enumerate(shared):
                a, b = edge[r], edge[r + 1]
                if b > a:
                    known[a:b] = np.isin(h[a:b], np.concatenate([np.frombuffer(x, np.uint64) for x in lists]))
            row, first, windows, h = row[known], first[known], windows[known], h[known]
            if not len(h):
                continue
            raw = buf.tobytes()
            texts = [raw[a : a + n + length - 1] for a, n in zip(first.tolist(), windows.tolist(), strict=True)]
            block = (h % np.uint64(blocks)).astype(np.int32)
            order = np.argsort(block, kind="stable")
            cuts = np.searchsorted(block[order], np.arange(blocks + 1))
            out = []
            for b in range(blocks):
                m = order[cuts[b] : cuts[b + 1]]
                if len(m):
                    distinct: dict[bytes, int] = {}
                    span = np.array([distinct.setdefault(texts[i], len(distinct)) for i in m], np.int32)
                    out.append((b, np.array([len(x) for x in distinct], np.int64).tobytes(), b"".join(distinct), span.tobytes(), ids[row[m]].tobytes(), keys[row[m]].tobytes(), (first[m] - offsets[row[m]] + base).tobytes()))
            cols = list(zip(*out, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int32()), *[pa.array(c, pa.binary()) for c in cols[1:]]], ["block", "sizes", "text", "span", "ids", "keys", "first"])

    return run


def refine(text: np.ndarray, starts: np.ndarray, ends: np.ndarray, length: int, step: int) -> np.ndarray:
    """Which positions of text start a string of `length` bytes that starts at another position too.

    Spans are text[starts:ends]; strings lie within a span.
    """
    n = len(text)
    room = np.zeros(n, np.int64)
    for a, b in zip(starts, ends, strict=True):
        room[a:b] = np.arange(b - a, 0, -1)
    depth = step
    at = np.flatnonzero(room >= depth)
    bucket = np.full(n, -1, np.int64)
    at, ids = _shared(at, window_prints(text, step)[at])
    at, ids = _verified(text, at, ids, step)
    bucket[at] = ids
    while depth < length:
        shift = min(depth, length - depth)
        at = at[room[at] >= depth + shift]
        later = bucket[at + shift]
        at, later = at[later >= 0], later[later >= 0]
        at, ids = _shared(at, bucket[at].astype(np.uint64) << np.uint64(32) | later.astype(np.uint64))
        bucket.fill(-1)
        bucket[at] = ids
        depth += shift
    return at


def _verified(text: np.ndarray, at: np.ndarray, ids: np.ndarray, step: int):
    """The same buckets, after their strings of `step` bytes were compared byte by byte with a neighbour in the bucket."""
    order = np.argsort(ids, kind="stable")
    p, same = at[order], ids[order][1:] == ids[order][:-1]
    here, a, b = eights(text), p[1:][same], p[:-1][same]
    if all((here[a + k] == here[b + k]).all() for k in (*range(0, step - 8, 8), step - 8)):
        return at, ids
    raw, names = text.tobytes(), {}  # two strings of one hash: told apart by their bytes
    return _shared(at, np.array([names.setdefault(raw[i : i + step], len(names)) for i in at.tolist()], np.uint64))


def _shared(at: np.ndarray, names: np.ndarray):
    """The positions whose name others have too, and their buckets."""
    order = np.argsort(names)
    s = names[order]
    new = np.ones(len(s), bool)
    new[1:] = s[1:] != s[:-1]
    bucket = np.cumsum(new) - 1
    alone = new & np.append(new[1:], True)
    keep = order[~alone]
    out = np.empty(len(s), np.int64)
    out[order] = bucket
    keep.sort()
    return at[keep], out[keep]


def _judge(length: int, step: int):
    """Covered runs of one block: (id, key, runs as start and end pairs)."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        cat = lambda c, t: np.concatenate([np.frombuffer(x, t) for x in pdf[c]])
        ids, keys, first = cat("ids", np.int64), cat("keys", np.int64), cat("first", np.int64)
        # Distinct spans only, told apart by their bytes; a span met twice is covered as a whole.
        distinct: dict[bytes, int] = {}
        where = []
        for sizes, raw, span in zip(pdf["sizes"], pdf["text"], pdf["span"], strict=True):
            e = np.cumsum(np.frombuffer(sizes, np.int64)).tolist()
            mine = np.array([distinct.setdefault(raw[a:b], len(distinct)) for a, b in zip([0, *e], e, strict=False)], np.int64)
            where.append(mine[np.frombuffer(span, np.int32)])
        where = np.concatenate(where)
        one = list(distinct)
        times = np.bincount(where, minlength=len(one))
        text = np.frombuffer(b"".join(one), np.uint8)
        size = np.array([len(x) for x in one], np.int64)
        del distinct, one
        e = np.cumsum(size)
        s = e - size
        hit = refine(text, s, e, length, step)
        owner = np.searchsorted(e, hit, "right")
        cuts = np.searchsorted(owner, np.arange(len(size) + 1))
        covered = []
        for i in range(len(size)):
            if times[i] > 1:
                covered.append(np.array([[0, size[i]]], np.int64))
            else:
                covered.append(merged(hit[cuts[i] : cuts[i + 1]] - s[i], length))
        got = np.array([len(c) > 0 for c in covered])[where]
        idx = np.flatnonzero(got)
        idx = idx[np.lexsort((first[idx], keys[idx], ids[idx]))]
        out_id, out_key, out_runs = [], [], []
        if len(idx):
            for part in np.split(idx, np.flatnonzero((np.diff(ids[idx]) != 0) | (np.diff(keys[idx]) != 0)) + 1):
                out_id.append(int(ids[part[0]]))
                out_key.append(int(keys[part[0]]))
                out_runs.append(np.concatenate([covered[where[i]] + first[i] for i in part]).tobytes())
        give_back()
        return pd.DataFrame({"id": np.array(out_id, np.int64), "key": np.array(out_key, np.int64), "runs": pd.Series(out_runs, dtype=object)})

    return run


def merged(starts: np.ndarray, length: int) -> np.ndarray:
    """Sorted starts of strings of `length` bytes as maximal runs."""
    if not len(starts):
        return np.empty((0, 2), np.int64)
    gap = np.flatnonzero(np.diff(starts) > length)
    return np.stack([starts[np.concatenate([[0], gap + 1])], starts[np.concatenate([gap, [len(starts) - 1]])] + length], axis=1)


def union(pairs: np.ndarray) -> np.ndarray:
    """Maximal runs of (start, end) pairs; touching runs are one."""
    pairs = pairs[np.argsort(pairs[:, 0], kind="stable")]
    reach = np.maximum.accumulate(pairs[:, 1])
    new = np.concatenate([[True], pairs[1:, 0] > reach[:-1]])
    at = np.flatnonzero(new)
    return np.stack([pairs[at, 0], np.append(reach[at[1:] - 1], reach[-1])], axis=1)


def _cut(batches):
    for batch in batches:
        buf, offsets = flat(batch.column("text"))
        rows = []
        for r, lists in enumerate(batch.column("runs").to_pylist()):
            whole = union(np.concatenate([np.frombuffer(x, np.int64).reshape(-1, 2) for x in lists]))
            b = buf[offsets[r] : offsets[r + 1]]
            edges = np.concatenate([[0], whole.ravel(), [len(b)]])
            kept = b"".join(b[edges[i] : edges[i + 1]].tobytes() for i in range(0, len(edges), 2))
            rows.append((int((whole[:, 1] - whole[:, 0]).sum()), len(whole), hashlib.sha256(kept).hexdigest(), whole.tobytes()))
        cols = list(zip(*rows, strict=True)) or [()] * 4
        yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("key"), pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.string()), pa.array(cols[3], pa.binary())],
                                         ["id", "key", "n_removed", "n_spans", "kept_sha256", "removed"])
    give_back()


def cut_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int = GRAM, step: int = STEP) -> DataFrame:
    """One row per input row: id, n_bytes, n_removed, n_spans, kept_sha256, removed (start and end pairs, 64 bits each)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    slim = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63))).alias("id"), F.xxhash64(F.col(id_col), text).alias("key"), text.alias("text"))
    total = docs.agg(F.sum(F.octet_length(F.col(text_col)))).first()[0] or 0
    blocks = max(4, int(total // (length - gram) * 2 // BLOCK_ANCHORS) + 1)
    found = stage(slim.mapInArrow(_anchors(blocks, length, gram), "block int, hashes binary, ids binary, keys binary, many binary, id long, key long"), "anchors")
    schema = "id long, key long, hashes binary"
    compared = found.where("block >= 0").groupBy("block").applyInPandas(_compare, schema)
    local = found.where("block < 0").select("id", "key", "hashes")
    shared = stage(compared.unionByName(local).groupBy("id", "key").agg(F.collect_list("hashes").alias("hashes")), "shared_anchors")
    n = shared.agg(F.sum(F.aggregate(F.transform("hashes", lambda x: F.length(x)), F.lit(0), lambda a, x: a + x))).first()[0] or 0
    span_blocks = max(4, int(n // 8 * (length + (length - gram) // 2) // BLOCK_BYTES) + 1)
    held = stage(slim.join(shared, ["id", "key"]).select("id", "key", "text", "hashes"), "texts_with_shared_anchors")
    spans = held.mapInArrow(_spans(span_blocks, length, gram), "block int, sizes binary, text binary, span binary, ids binary, keys binary, first binary")
    judged = spans.groupBy("block").applyInPandas(_judge(length, step), "id long, key long, runs binary")
    covered = judged.groupBy("id", "key").agg(F.collect_list("runs").alias("runs"))
    cut = held.select("id", "key", "text").join(covered, ["id", "key"]).mapInArrow(_cut, "id long, key long, n_removed long, n_spans long, kept_sha256 string, removed binary").dropDuplicates(["id", "key"])
    base = slim.select("id", "key", F.octet_length("text").cast("long").alias("n_bytes"), F.sha2("text", 256).alias("whole"))
    out = base.join(cut, ["id", "key"], "left")
    return out.select(F.col("id").alias(id_col), "n_bytes", F.coalesce("n_removed", F.lit(0).cast("long")).alias("n_removed"), F.coalesce("n_spans", F.lit(0).cast("long")).alias("n_spans"),
                      F.coalesce("kept_sha256", "whole").alias("kept_sha256"), "removed")

