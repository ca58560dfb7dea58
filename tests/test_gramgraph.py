"""N-gram graphs packed by task against sets of edges in plain Python."""

import random
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from blockloom.operators import blocks as B
from blockloom.operators import gramgraph as G
from blockloom.sources import profiles as P


def edges(units, n, joiner):
    grams = [joiner.join(units[i : i + n]) for i in range(max(len(units) - n + 1, 1))]
    return [f"{g}\u0001{h}" for i, g in enumerate(grams) for h in grams[i + 1 : i + 1 + n]]


@pytest.mark.parametrize("model", ["T1GG", "T2GG", "T3GG", "C2GG"])
def test_graph_sizes_and_edges(spark, model, monkeypatch):
    """Few words make edges that several distances say; texts shorter than a gram have none."""
    n, joiner, r = int(model[1]), " " if model[0] == "T" else "", random.Random(7)
    rows = [(i % 2, i, f"name{i % 3}", " ".join(r.choice("ab cd x".split()) for _ in range(r.randint(1, 12)))) for i in range(60)]
    p = P.Profiles(spark.createDataFrame(rows, "side int, eid long, attr string, value string").repartition(3), True)
    sets = defaultdict(Counter)
    for side, _, attr, text in rows:
        sets[side, attr].update(edges(text.split() if joiner else list(text), n, joiner))
    want = {k: len(v) for k, v in sets.items() if v}
    base = B._units(p, model)
    for held in (1, 10**6):
        monkeypatch.setattr(G, "HELD", held)
        assert {(x["side"], x["attr"]): x["n"] for x in G.graph_sizes(base, n, 5).collect()} == want
    got = defaultdict(Counter)
    for x in G.edges_from(base, n, joiner).collect():
        got[x["side"], x["attr"]][x["gram"]] += 1
    assert got == {k: v for k, v in sets.items() if v}
    few = B.attribute_similarity(p, model).withColumn("sim", F.round("sim", 6)).collect()
    monkeypatch.setattr(B, "first_grams", lambda *_: None)
    assert sorted(few) == sorted(B.attribute_similarity(p, model).withColumn("sim", F.round("sim", 6)).collect()) and len(few) > 4


def test_edges_that_begin_nothing_are_not_made(spark):
    p = P.Profiles(spark.createDataFrame([(0, 1, "a", "x y z u v w"), (1, 2, "b", "x y z u " + " ".join(f"w{i}" for i in range(500)))], "side int, eid long, attr string, value string"), True)
    f, own = B._graph_features(p, "T3GG")
    assert f.where("side = 1").count() <= 12 and own.where("side = 1").first()["n"] > 1400
