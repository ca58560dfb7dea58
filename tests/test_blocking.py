"""The worked four-entity example, key extractors, and queries against SQL."""

import itertools

import duckdb
import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from blockloom import queries as Q
from blockloom.functions import keys as K
from blockloom.operators import blocks as B
from blockloom.operators import comparisons as C
from blockloom.operators.canopies import canopy_blocks, nearest_canopy_blocks, order_of
from blockloom.operators.cleaning import filter_blocks, purge
from blockloom.operators.components import components
from blockloom.operators.itemsets import maximal_itemsets
from blockloom.operators.types import maximal_cliques
from blockloom.plans import measures as M
from blockloom.plans import tuning as T
from blockloom.sources import profiles as P

EXAMPLE = {"1413": [1, 3], "14135": [2, 4], "22nd": [1, 3, 4], "brentwood": [1, 3]}


@pytest.fixture(scope="module")
def example(spark):
    rows = [(0, e, "a", k) for k, es in EXAMPLE.items() for e in es]
    return P.one_collection(spark.createDataFrame(rows, "side int, eid long, attr string, value string"))


def pairs(df):
    return sorted((r[0], r[1]) for r in df.select("left_id", "right_id").collect())


def grouped(b):
    out = {}
    for r in b.members.collect():
        out.setdefault(r["block_id"], set()).add(r["eid"])
    return out


def test_example_chain(example):
    b = B.token_blocks(example)
    assert grouped(b) == {k: set(v) for k, v in EXAMPLE.items()}
    assert M.total_cardinality(b).first()[0] == 6 == M.exhaustive_cardinality(example).first()[0]
    assert pairs(C.propagate(b)) == pairs(C.propagate(b, "distinct")) == [(1, 3), (1, 4), (2, 4), (3, 4)]
    assert "22nd" not in grouped(purge(b, 0.5, profiles=example))
    assert grouped(filter_blocks(b, 0.5)) == {"1413": {1, 3}}
    assert pairs(C.meta_block(b, "CBS", "WEP")) == [(1, 3)]
    assert pairs(C.meta_block(b, "JS", "WEP")) == [(1, 3), (2, 4)]
    arcs = {(r["left_id"], r["right_id"]): r["weight"] for r in C.weigh(b, "ARCS").collect()}
    assert arcs == {(1, 3): 2.333333333, (2, 4): 1.0, (1, 4): 0.333333333, (3, 4): 0.333333333}


def test_example_windows(example):
    assert sorted(map(sorted, grouped(B.key_window_blocks(example, 3)).values())) == [[1, 2, 3, 4]] * 2
    w = B.entity_window_blocks(example, 3)
    assert len(grouped(w)) == 7 and M.total_cardinality(w).first()[0] == 21
    with pytest.raises(ValueError):
        C.weigh(w, "CBS")


def test_keys(spark):
    one = spark.range(1).select(F.lit("brentwood").alias("t"))
    get = lambda c: one.select(c).first()[0]
    assert len(get(K.qgrams(F.col("t"), 3))) == 7
    assert len(get(K.qgram_combinations(F.col("t"), 3, 0.9))) == 8
    assert get(K.suffixes(F.col("t"), 6)) == ["brentwood", "rentwood", "entwood", "ntwood"]
    assert len(get(K.substrings(F.col("t"), 6))) == 10
    assert get(K.suffixes(F.lit("ab"), 6)) == ["ab"] == get(K.substrings(F.lit("ab"), 6)) == get(K.qgrams(F.lit("ab"), 6))


def test_empty_and_blank(spark):
    p = P.one_collection(spark.createDataFrame([(0, 1, "a", "..."), (0, 2, "a", None)], "side int, eid long, attr string, value string"))
    b = filter_blocks(B.token_blocks(p), 0.5)
    assert b.members.count() == 0 and C.propagate(b).count() == 0
    gold = spark.createDataFrame([(1, 2)], "left_id long, right_id long")
    row = M.effect(b, gold, p).first()
    assert (row["pc"], row["pq"], row["comparisons"]) == (0.0, 0.0, 0)


def test_components(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 7), (200, 201), (5, 5)], "left_id long, right_id long")
    for bound in (0, 1000):
        got = {r["node"]: r["component"] for r in components(chain, one_task_up_to=bound).collect()}
        assert {got[i] for i in [*range(41), 100]} == {0} and got[201] == 200 == got[200]


def test_canopies_like_one_by_one(spark):
    names = ["anna maria", "anna marie", "ana maria", "bert", "berta", "berti", "carl", "karl", "carla", "annamaria"]
    p = P.one_collection(spark.createDataFrame([(0, i, "n", n) for i, n in enumerate(names)], "side int, eid long, attr string, value string"))
    sets = {r["eid"]: set(r["k"]) for r in B.key_table(p, lambda t: K.qgrams(t, 2)).groupBy("eid").agg(F.collect_list("key").alias("k")).collect()}
    order = [r["eid"] for r in p.entities().select("eid", order_of("eid", 42).alias("o")).orderBy("o").collect()]
    sim = lambda a, b: len(sets[a] & sets[b]) / len(sets[a] | sets[b])
    pool, expected = list(order), {}
    while pool:
        s = pool.pop(0)
        near = {e for e in pool if round(sim(s, e), 9) > 0.3}
        if near:
            expected[str(s)] = near | {s}
        pool = [e for e in pool if round(sim(s, e), 9) <= 0.5]
    assert grouped(canopy_blocks(p, 2, 0.3, 0.5)) == expected == grouped(canopy_blocks(p, 2, 0.3, 0.5, one_task_up_to=0))
    pool, expected = list(order), {}
    while pool:
        s = pool.pop(0)
        near = sorted((e for e in pool if sets[s] & sets[e]), key=lambda e: (-round(sim(s, e), 9), e))[:3]
        if near:
            expected[str(s)] = {*near, s}
        pool = [e for e in pool if e not in near[:2]]
    assert grouped(nearest_canopy_blocks(p, 2, 3, 2)) == expected == grouped(nearest_canopy_blocks(p, 2, 3, 2, batch=4, spare=0))


def test_cliques_and_itemsets_exhaustively():
    graph = {"a": {"b", "c"}, "b": {"a", "c", "d"}, "c": {"a", "b"}, "d": {"b"}, "e": set()}
    assert set(maximal_cliques(graph)) == {frozenset("abc"), frozenset("bd"), frozenset("e")}
    rows = [frozenset(x) for x in ("abc", "abd", "abcd", "ce", "e")]
    every = {frozenset(c) for n in range(1, 6) for c in itertools.combinations("abcde", n) if sum(set(c) <= r for r in rows) >= 2}
    assert {s for s, _ in maximal_itemsets(rows, 2)} == {s for s in every if not any(s < o for o in every)}


def test_grids():
    sizes = {"attribute": 12, "keywindow": 99, "qgram": 5, "qcombo": 20, "filter": 19, "meta": 30, "itemset": 1500, "canopy": 855, "ncanopy": 4775, "suffix": 495, "typed": 361}
    assert {k: len(T.grid(k)) for k in sizes} == sizes


ORACLES = ["blk_token_two", "blk_qcombo_q6_t95", "blk_suffix_l6_b53", "blk_keywin_w2", "attr_sim_T1GG", "cln_filter_r55", "meta_EJS_ReWNP", "meta_ARCS_CEP", "msr_effect_filter", "q_win_rank"]


@pytest.mark.parametrize("name", ORACLES)
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "documents", "benchmark", "labels"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    got = Q.QUERIES[name](spark, SMALL).toPandas()
    want = con.sql(Q.ORACLE_SQL[name]).df()[list(got.columns)]
    cols = list(got.columns)
    norm = lambda d: sorted(map(tuple, d[cols].round(6).astype(str).to_numpy()))
    assert norm(got) == norm(want)


def test_iterate_compares_merged_profiles_anew(spark):
    """Against one-by-one resolution: only the merged {1, 2} matches 3."""
    texts = {1: "a b c d", 2: "a b c e", 3: "a d e", 5: "a x y", 6: "x z"}
    p = P.one_collection(spark.createDataFrame([(0, i, "a", t) for i, t in texts.items()], "side int, eid long, attr string, value string"))
    label, made = C.iterate(B.token_blocks(p), p, C.jaccard_matcher(0.6))
    got = {}
    for r in label.collect():
        got.setdefault(r["cluster_id"], set()).add(r["eid"])
    clusters = [{i} for i in texts]
    union = lambda c: {w for i in c for w in texts[i].split()}
    while True:
        hit = next(((x, y) for x, y in itertools.combinations(clusters, 2) if round(len(union(x) & union(y)) / len(union(x) | union(y)), 9) >= 0.6), None)
        if not hit:
            break
        clusters = [c for c in clusters if c not in hit] + [hit[0] | hit[1]]
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, clusters)) and made >= len(texts) - 1


def test_combinations_of_long_tokens(spark):
    """Tokens of 40 q-grams, alike but for their last letter or for all behind the first 20: keys of all q-grams, two left out at most."""
    base = "".join(chr(97 + (i * i + 3 * i) % 23) + chr(98 + i % 19) for i in range(23))[:45]
    texts = {1: base, 2: base[:-1] + "z", 3: base[:20] + "y" * 25, 4: "short", 5: "short " + base[:-1] + "w"}
    p = P.one_collection(spark.createDataFrame([(0, i, "a", t) for i, t in texts.items()], "side int, eid long, attr string, value string"))
    expected = {}
    for i, t in texts.items():
        for w in t.split():
            grams = [w[k : k + 6] for k in range(max(len(w) - 5, 1))]
            for n in range(max(len(grams) * 95 // 100, 1), len(grams) + 1):
                for c in itertools.combinations(grams, n):
                    expected.setdefault("".join(c), set()).add(i)
    expected = {k: v for k, v in expected.items() if len(v) > 1}
    for long_from in (16, 100):
        assert grouped(B.qgram_combination_blocks(p, 6, 0.95, long_from)) == expected
    assert set().union(*expected.values()) == {1, 2, 4, 5}
