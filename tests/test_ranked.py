"""Ranked token sets and what is made of them in tiles, against blocks and pairs one by one."""

from dataclasses import replace

import pytest
from pyspark.sql import functions as F
from test_large import draw, values

from blockloom import queries as Q
from blockloom.operators import blocks as B
from blockloom.operators import comparisons as C
from blockloom.operators import ranked as R
from blockloom.operators.cleaning import filter_blocks
from blockloom.plans import measures as M
from blockloom.plans import workloads as W
from blockloom.plans.chain import DEFAULTS
from blockloom.sources import profiles as P

SMALL = "/root/testdata/sf0.001"


def drawn(spark, two):
    if two:
        return P.two_collections(values(spark, draw(7, 60, 14)), values(spark, draw(8, 50, 14)))
    return P.one_collection(values(spark, draw(7, 80, 14)))


def rows(df):
    return sorted(map(tuple, df.select("left_id", "right_id", "weight").collect()))


@pytest.mark.parametrize("two", [False, True])
def test_nearest_edges(spark, two, monkeypatch):
    """The same edges and weights as of pairs, with many ties, equal entities and several tiles and chunks."""
    p = drawn(spark, two)
    monkeypatch.setattr(R, "SLOTS", 100)
    monkeypatch.setattr(R, "TILE_MEMBERS", 10)
    sets, total = R.ranked_sets(p, 0.6)
    b = filter_blocks(B.token_blocks(p), 0.6)
    assert total == B.token_blocks(p).stats().agg(F.sum("cardinality")).first()[0]
    sizes = lambda stats: sorted(r["cardinality"] for r in stats.collect())
    assert sizes(R.ranked_blocks(sets, two)) == sizes(b.stats())
    for scheme in ("ARCS", "CBS"):
        for algorithm in ("CNP", "ReCNP"):
            got = rows(R.nearest_edges(sets, two, scheme, algorithm == "ReCNP"))
            assert got == rows(C.meta_block(b, scheme, algorithm)) and got, (scheme, algorithm)


def test_nearest_edges_make_no_pairs(spark, monkeypatch):
    """The query shuffles neither the members that are filtered nor pairs."""
    for name in ("expand_pairs", "blocking_graph", "prune"):
        monkeypatch.setattr(C, name, None)
    monkeypatch.setattr(Q, "filter_blocks", None)
    assert Q.QUERIES["meta_ARCS_CNP"](spark, "/root/testdata/sf0.001").count() > 0


def test_ranked_sets_of_nothing(spark, monkeypatch):
    p = P.one_collection(values(spark, {1: "a", 2: "b", 3: "..."}))
    sets, total = R.ranked_sets(p, 0.6)
    assert total == 0 == sets.count() == R.nearest_edges(sets, False, "ARCS").count()
    monkeypatch.setattr(R, "SENT_KEYS", 0)
    assert R.ranked_sets(P.one_collection(values(spark, {1: "a", 2: "a"}))) is None


@pytest.mark.parametrize("two", [False, True])
def test_token_chain_from_sets(spark, two, monkeypatch):
    """Counts of shared blocks, and the measures of all stages, as of pairs; entities of more blocks than shared_counts takes, more groups than one."""
    left, right = draw(9, 60, 40, 18, 30), draw(10, 50, 40, 18, 30)
    p = P.two_collections(values(spark, left), values(spark, right)) if two else P.one_collection(values(spark, left))
    gold = spark.createDataFrame([(i, j) for i in range(50) for j in range(50) if (i + j) % 3 == 0 and (two or i < j)], "left_id long, right_id long")
    b = filter_blocks(B.token_blocks(p), 0.55)
    graph = {r["shared"]: r["n"] for r in C.blocking_graph(b).groupBy("shared").agg(F.count(F.lit(1)).alias("n")).collect()}
    sets = R.filtered(R.ranked_sets(p)[0], 0.55)
    for codes in (4_000_000, 200):
        monkeypatch.setattr(R, "TILE_CODES", codes)
        assert R.shared_histogram(sets, two) == graph and len(graph) > 2
    found = lambda chain: sorted(map(tuple, chain.measure(p, gold).collect()))
    assert found(replace(DEFAULTS["token"], max_comparisons=1)) == found(replace(DEFAULTS["token"], sets=None))


def test_sets_of_two_collections(spark):
    """Texts give the token sets that their lines give, and no pair is made where pairs would be refused."""
    p, gold = W.hetero(spark, "/root/testdata/sf0.001")
    sets = lambda df: {(r["side"], r["eid"]): frozenset(r["keys"]) for r in df.collect() if r["keys"]}
    assert sets(p.sets) == sets(B.key_sets(replace(p, sets=None)))
    made = replace(DEFAULTS["token"], max_comparisons=1).measure(p, gold).where("stage = 'compare'").first()
    assert made["detected"] and made["comparisons"]


def test_distinct_comparisons_make_no_pairs(spark, monkeypatch):
    """Unrepeated pairs of filtered documents are counted, also of blocks, as pairs give them."""
    b = Q.filtered_docs(spark, SMALL)
    pairs = C.expand_pairs(b).select("left_id", "right_id")
    plain = M.effect(pairs, Q._doc_gold(spark, SMALL), Q.docs(spark, SMALL), True).first()
    for module, name in ((C, "expand_pairs"), (Q, "filter_blocks")):
        monkeypatch.setattr(module, name, None)
    monkeypatch.setattr(M, "expand_pairs", None, raising=False)
    got = Q.QUERIES["msr_effect_distinct"](spark, SMALL).first()
    of_blocks = M.effect(b, Q._doc_gold(spark, SMALL), Q.docs(spark, SMALL), True).first()
    assert got == of_blocks and got["distinct_comparisons"] == plain["distinct_comparisons"] > 0 and got["detected"] == plain["detected"] > 0
    assert got["comparisons"] == plain["comparisons"] >= got["distinct_comparisons"]
