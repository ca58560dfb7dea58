"""The thirty prunings counted over kinds of entities against prune() on the edges themselves."""

import pytest
from pyspark.sql import functions as F
from test_large import draw, values

from blockloom.operators import blocks as B
from blockloom.operators import comparisons as C
from blockloom.operators import kinds, kindtiles
from blockloom.operators.cleaning import filter_blocks
from blockloom.plans import tuning as T
from blockloom.sources import profiles as P


@pytest.mark.parametrize("two", [False, True])
def test_prunings_over_kinds(spark, two):
    """Every scheme and algorithm, with many equal entities and ties; kinds make fewer edges than entities."""
    p = P.two_collections(values(spark, draw(5, 40, 8)), values(spark, draw(6, 36, 8))) if two else P.one_collection(values(spark, draw(5, 60, 8)))
    gold = spark.createDataFrame([(i, j) for i in range(36) for j in range(36) if (i * j) % 3 == 1 and (two or i < j)], "left_id long, right_id long").cache()
    b = filter_blocks(B.token_blocks(p), 0.6)
    b = B.Blocks(b.members.cache(), two)
    got = {(r["scheme"], r["algorithm"]): (r["comparisons"], r["detected"]) for r in T.pruning_curve(b, gold).collect()}
    for s in C.SCHEMES:
        edges = C.weigh(b, s).cache()
        for a in C.PRUNINGS:
            kept = C.prune(edges, b, a).select("left_id", "right_id").cache()
            assert got[s, a] == (kept.count(), kept.join(gold, ["left_id", "right_id"]).count()), (s, a)
    assert len({v for v in got.values()}) > 8 and all(v[1] for k, v in got.items() if k[1] == "CEP")
    # An edge of two kinds stands for all pairs of their entities.
    graph = kinds.kind_graph(b)
    assert graph.edges.agg(F.sum("pairs")).first()[0] == edges.count() > graph.edges.count()


def test_prunings_of_nothing(spark):
    b = B.token_blocks(P.one_collection(values(spark, {1: "a", 2: "b"})))
    gold = spark.createDataFrame([(1, 2)], "left_id long, right_id long")
    assert {(r["comparisons"], r["detected"]) for r in T.pruning_curve(b, gold).collect()} == {(0, 0)}


@pytest.mark.parametrize("two", [False, True])
def test_prunings_write_no_edges(spark, two, monkeypatch):
    """In tiles, several kinds and parts a tile, the counts equal those of edges as rows, which more members than are sent still take; entities are unlike."""
    unlike = lambda seed, n: {i: f"{t} own{i} own{i + 1}" for i, t in draw(seed, n, 6).items()}
    p = P.two_collections(values(spark, unlike(15, 30)), values(spark, unlike(16, 30))) if two else P.one_collection(values(spark, unlike(15, 40)))
    gold = spark.createDataFrame([(i, j) for i in range(30) for j in range(30) if (i * j) % 3 == 1 and (two or i < j)], "left_id long, right_id long").cache()
    b = filter_blocks(B.token_blocks(p), 0.8)
    b = B.Blocks(b.members.cache(), two)
    made = kinds.kind_graph
    monkeypatch.setattr(kinds, "kind_graph", None)
    monkeypatch.setattr(kindtiles, "SLOTS", 50)
    monkeypatch.setattr(kindtiles, "TILE_SLOTS", 20)
    tiles = kinds.pruning_counts(b, gold)
    monkeypatch.setattr(kinds, "kind_graph", made)
    monkeypatch.setattr(kindtiles, "SENT_MEMBERS", 0)
    monkeypatch.setattr(kinds, "TASK_PAIRS", 100)
    monkeypatch.setattr(kinds, "SMALL_CHUNK", 5)
    assert tiles == kinds.pruning_counts(b, gold) and len(set(tiles.values())) > 8
