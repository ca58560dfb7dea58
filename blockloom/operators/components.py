"""Connected components of an edge table, in rounds of shuffles."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.scratch import cut


def _settle(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Components of the edges of one task: labels are hooked to smaller ones and shortened until no edge joins two."""
    parts = [pdf.to_numpy(np.int64) for pdf in batches]
    edges = np.concatenate([np.empty((0, 2), np.int64), *parts])
    nodes, at = np.unique(edges, return_inverse=True)
    a, b = at.reshape(-1, 2).T
    label = np.arange(len(nodes))
    while len(a):
        la, lb = label[a], label[b]
        np.minimum.at(label, np.maximum(la, lb), np.minimum(la, lb))
        while (label[label] != label).any():
            label = label[label]
        apart = label[a] != label[b]
        a, b = a[apart], b[apart]
    yield pd.DataFrame({"node": nodes, "component": nodes[label] if len(nodes) else nodes})


def components(edges: DataFrame, left: str = "left_id", right: str = "right_id", max_rounds: int = 60, one_task_up_to: int = 0) -> DataFrame:
    """(node, component): component is the least node reachable; nodes without edges are absent.

    Every node alternately hands its least neighbour to its larger neighbours
    and to its smaller ones, until the edges are stars around the least nodes;
    that takes a number of rounds logarithmic in the size of the components.
    Minima are combined before they are shuffled, and hubs are split by the
    adaptive skew join. Self-edges are dropped. Up to one_task_up_to edges
    (counted first) are settled by one task instead, with the same result.
    """
    e = edges.select(F.greatest(left, right).cast("long").alias("u"), F.least(left, right).cast("long").alias("v")).where("u != v")
    if one_task_up_to:
        # Each task leaves a star for a component of its own edges.
        e = e.mapInPandas(_settle, "node long, component long").where("node != component").select(F.col("node").alias("u"), F.col("component").alias("v"))
    e = cut(e.distinct())
    if one_task_up_to and e.count() <= one_task_up_to:
        return cut(e.coalesce(1).mapInPandas(_settle, "node long, component long"))
    mark = _mark(e)
    for _ in range(max_rounds):
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        e = cut(large)
        least = e.groupBy("u").agg(F.min("v").alias("m"))
        small = e.join(least, "u").select(F.explode(F.array("u", "v")).alias("u"), "m").where("u != m").select("u", F.col("m").alias("v")).distinct()
        e = cut(small)
        now = _mark(e)
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(e.select(F.col("v"), F.col("v")).distinct())


def _mark(e: DataFrame):
    return tuple(e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
