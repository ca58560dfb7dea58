"""Approximate nearest neighbours by inner product: multiprobe p-stable hashing.

Vectors are scaled and given one more coordinate so that the largest inner
product is the least Euclidean distance. `tables` hash tables cut `hashes`
Gaussian projections into cells of `width`. A query visits the cells of each
table in the order of estimated success, which is the squared distance from
its projections to the cell: its own cell, then perturbed ones, as long as the
table has given fewer than `share` of the shard's vectors, and k + 1 at least.
The candidates of all tables are merged and reranked by the exact inner product.
Many projections a table make cells small and the order of visits sharp.

Rows are dealt to shards by a hash of the id, queries to blocks; each pair of
shard and block is one task of bounded size, whatever values recur. Tables of
a shard are built where they are probed; the projections come from the seed,
so nothing is fitted and every row is indexed.

Defined results
    Vectors that are null, zero, hold null or non-finite components, or are
    not of the most frequent length take no part; nor do rows with null ids.
    Rows with a query's own id are no candidates of it. Fully equal rows count
    once. Unlike vectors of one id are candidates each; as queries they have one
    answer, the best k of both. Ties go to the smaller id. Fewer candidates than
    k: all of them. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TABLES, HASHES, WIDTH, SHARE = 3, 48, 1.5, 0.2
SHARD_ROWS, BLOCK_QUERIES, QUERY_SLAB = 1 << 14, 1 << 13, 128


class Tables:
    """The hash tables of one shard."""

    def __init__(self, x: np.ndarray, scale: float, tables=TABLES, hashes=HASHES, width=WIDTH, seed: int = 5):
        self.x, self.k, self.width = x.astype(np.float32) / np.float32(scale), hashes, width
        rng = np.random.Generator(np.random.PCG64(seed))
        self.directions = rng.standard_normal((tables, x.shape[1] + 1, hashes)).astype(np.float32)
        self.shifts = rng.uniform(0, width, (tables, hashes)).astype(np.float32)
        extra = np.sqrt(np.maximum(0, 1 - (self.x.astype(np.float64) ** 2).sum(1))).astype(np.float32)
        wide = np.concatenate([self.x, extra[:, None]], axis=1)
        self.cells = []
        for a, b in zip(self.directions, self.shifts, strict=True):
            slot = np.floor((wide @ a + b) / width).astype(np.int32)
            low = slot.min(axis=0)
            span = slot.max(axis=0) - low + 1
            slot = np.ascontiguousarray(slot - low)
            _, first, back = np.unique(slot.view(f"V{4 * hashes}").ravel(), return_index=True, return_inverse=True)
            size = np.bincount(back)
            slots, base = slot[first], np.concatenate([[0], np.cumsum(span)])
            hot = np.zeros((len(slots), int(base[-1])), np.float32)
            hot[np.arange(len(slots))[:, None], base[:-1] + slots] = 1
            self.cells.append((hot, low, span, size, np.argsort(back, kind="stable")))

    def candidates(self, q: np.ndarray, share: float = SHARE, least: int = 21) -> np.ndarray:
        """Which vectors each query meets: in the visited cells of any table."""
        n = len(self.x)
        out = np.zeros((len(q), n), bool)
        wide = np.concatenate([q, np.zeros((len(q), 1), np.float32)], axis=1)
        for (hot, low, span, size, order), a, b in zip(self.cells, self.directions, self.shifts, strict=True):
            p = wide @ a + b
            gap = []
            for i in range(self.k):
                edge = (low[i] + np.arange(span[i])) * self.width
                gap.append(np.maximum(0, np.maximum(edge - p[:, i, None], p[:, i, None] - edge - self.width)) ** 2)
            # Of each occupied cell the squared distance: the order of visits. A cell has a vector at least, so `limit` cells suffice.
            far = np.concatenate(gap, axis=1).astype(np.float32) @ hot.T
            limit = max(share * n, least)
            first = min(int(np.ceil(limit)), far.shape[1])
            rank = np.argpartition(far, first - 1, axis=1)[:, :first]
            rank = np.take_along_axis(rank, np.argsort(np.take_along_axis(far, rank, axis=1), axis=1), axis=1)
            before = np.cumsum(size[rank], axis=1) - size[rank]
            visit = np.zeros(far.shape, bool)
            np.put_along_axis(visit, rank, before < limit, axis=1)
            out[:, order] |= np.repeat(visit, size, axis=1)
        return out


def search_shard(ids: np.ndarray, x: np.ndarray, query_ids: np.ndarray, queries: np.ndarray, k: int, scale: float, share: float = SHARE, **options):
    """For each query (ids, scores) of its k best candidates in the shard, best first."""
    tables = Tables(x, scale, **options)
    found = []
    for lo in range(0, len(queries), QUERY_SLAB):
        slab = queries[lo : lo + QUERY_SLAB]
        unit = (slab / np.sqrt((slab**2).sum(1))[:, None]).astype(np.float32)
        met = tables.candidates(unit, share, k + 1)  # one more, as the query itself may be among them
        met &= ids[None, :] != query_ids[lo : lo + QUERY_SLAB, None]
        for j in range(len(slab)):
            cand = np.flatnonzero(met[j])
            if len(cand) > k:  # singles first, with room for their error; what is left is ranked by doubles
                rough = tables.x[cand] @ unit[j]
                cand = cand[rough >= np.partition(rough, len(cand) - k)[len(cand) - k] - np.float32(1e-5)]
            exact = (x[cand] * slab[j]).sum(axis=1)
            best = np.lexsort((ids[cand], -exact))[:k]
            found.append((ids[cand[best]], exact[best]))
    return found


def search(vectors: DataFrame, is_query: Column, id_col: str = "vec_id", vec_col: str = "embedding", k: int = 20, share: float = SHARE,
           shard_rows: int = SHARD_ROWS, block_queries: int = BLOCK_QUERIES, **options) -> DataFrame:
    """query_id, rank (from 1), id, score; queries are the rows of vectors where is_query holds."""
    v = F.col("v")
    fit = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("v"), is_query.alias("q"))
    rows = rows.where(F.col("id").isNotNull() & v.isNotNull() & F.coalesce(fit, F.lit(False)))
    norm = F.sqrt(F.aggregate(v, F.lit(0.0), lambda a, x: a + x * x))
    shape = rows.groupBy(F.size(v).alias("d")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("q").cast("long")).alias("nq"), F.max(norm).alias("top")).orderBy(F.desc("n"), "d").first()
    d, n, nq, top = (shape["d"], shape["n"], shape["nq"] or 0, shape["top"]) if shape else (0, 0, 0, 1.0)
    shards, blocks = max(1, -(-n // shard_rows)), max(1, -(-nq // block_queries))
    rows = rows.where(F.size(v) == d)
    data = rows.select("id", "v", F.pmod(F.xxhash64("id"), F.lit(shards)).alias("shard"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
    asked = rows.where("q").select("id", "v", F.pmod(F.xxhash64(F.lit(7), "id"), F.lit(blocks)).cast("int").alias("block"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long"))).alias("shard"))

    def run(part: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        out = {"query_id": np.empty(0, np.int64), "ids": pd.Series([], dtype=object), "scores": pd.Series([], dtype=object)}
        if len(part) and len(queries):
            ids, x = _distinct(part)
            qid, qx = _distinct(queries)
            found = search_shard(ids, x, qid, qx, k, top, share, **options)
            out = {"query_id": qid, "ids": [a.tolist() for a, _ in found], "scores": [s.tolist() for _, s in found]}
        return pd.DataFrame(out)

    hits = data.groupBy("shard", "block").cogroup(asked.groupBy("shard", "block")).applyInPandas(run, "query_id long, ids array<long>, scores array<double>")
    pairs = F.transform(F.arrays_zip("ids", "scores"), lambda p: F.struct((-p["scores"]).alias("below"), p["ids"].alias("id")))
    merged = hits.groupBy("query_id").agg(F.slice(F.array_sort(F.flatten(F.collect_list(pairs))), 1, k).alias("best"))
    out = merged.select("query_id", F.posexplode("best").alias("rank", "hit"))
    return out.select("query_id", (F.col("rank") + 1).alias("rank"), F.col("hit.id").alias(id_col), (-F.col("hit.below")).alias("score"))


def _distinct(pdf: pd.DataFrame):
    """Ids and vectors, fully equal rows once."""
    ids, x = pdf["id"].to_numpy(), np.stack(pdf["v"].to_numpy())
    order = np.lexsort((*x.T[::-1], ids)) if len(np.unique(ids)) < len(ids) else np.argsort(ids, kind="stable")
    ids, x = ids[order], x[order]
    keep = np.ones(len(ids), bool)
    keep[1:] = (ids[1:] != ids[:-1]) | (x[1:] != x[:-1]).any(axis=1)
    return ids[keep], x[keep]
