"""Ways that make no pairs, or work on classes of equal entities, against the plain ones."""

import random
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from blockloom.operators import blocks as B
from blockloom.operators import canopies
from blockloom.operators import comparisons as C
from blockloom.operators.cleaning import filter_blocks
from blockloom.plans import measures as M
from blockloom.plans.chain import DEFAULTS
from blockloom.sources import profiles as P


def values(spark, texts, side=0):
    return spark.createDataFrame([(side, i, "a", t) for i, t in texts.items()], "side int, eid long, attr string, value string")


def draw(seed, n, words=12, least=2, most=6):
    """Texts of a few words each, a third of them copies of others."""
    r = random.Random(seed)
    texts = [" ".join(f"word{r.randrange(words)}" for _ in range(r.randint(least, most))) for _ in range(n)]
    return {i: texts[r.randrange(i)] if i % 3 == 2 else texts[i] for i in range(n)}


@pytest.mark.parametrize("two", [False, True])
def test_chain_measures_without_pairs(spark, two):
    """The counts of shared blocks give what the pairs give, also where making pairs would be refused."""
    left = draw(1, 60)
    p = P.two_collections(values(spark, left), values(spark, draw(2, 50))) if two else P.one_collection(values(spark, left))
    right = [(i, j) for i in range(50) for j in range(50) if (i + j) % 3 == 0 and (two or i < j)]
    gold = spark.createDataFrame(right, "left_id long, right_id long")
    b = filter_blocks(B.token_blocks(p), 0.55)
    graph = {r["shared"]: r["n"] for r in C.blocking_graph(b).groupBy("shared").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert C.shared_counts(b) == graph and len(graph) > 1
    assert C.shared_counts(b, longest=1) is None
    plain = M.effect(C.meta_block(b, "CBS", "WEP"), gold, p).first()
    found = replace(DEFAULTS["token"], max_comparisons=1).measure(p, gold).where("stage = 'compare'").first()
    assert {k: found[k] for k in plain.asDict()} == plain.asDict() and plain["comparisons"] and plain["detected"]
    if two:
        return
    none = P.one_collection(values(spark, {1: "a", 2: "b"}))
    assert DEFAULTS["token"].measure(none, gold).where("stage = 'compare'").first()["comparisons"] == 0


@pytest.mark.parametrize("two", [False, True])
def test_canopies_make_no_pairs(spark, two, monkeypatch):
    """Drawn by one task the blocks equal those of pairs, with many equal entities and ties; and no pairs are made."""
    p = P.two_collections(values(spark, draw(3, 40, 6)), values(spark, draw(4, 40, 6))) if two else P.one_collection(values(spark, draw(3, 60, 6)))
    kinds = (lambda **k: canopies.canopy_blocks(p, 2, 0.5, 0.8, **k), lambda **k: canopies.nearest_canopy_blocks(p, 3, 5, 2, **k))
    rows = lambda b: sorted(map(tuple, b.members.select("block_id", "side", "eid").collect()))
    pairs = [rows(f(walk_up_to=0)) for f in kinds]
    monkeypatch.setattr(canopies, "set_similarity", None)
    blocks = [f() for f in kinds]
    assert [rows(b) for b in blocks] == pairs and all(pairs)
    assert [C.count_distinct(b) for b in blocks] == [C.propagate(b, "distinct").count() for b in blocks]


def test_canopies_of_nothing(spark):
    p = P.one_collection(values(spark, {1: "..."}))
    for f in (canopies.canopy_blocks, canopies.nearest_canopy_blocks):
        b = f(p)
        assert b.members.count() == 0 == C.count_distinct(b)
