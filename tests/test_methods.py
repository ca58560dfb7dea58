"""Itemset blocks, typed tokens, merging and the experiments against exhaustive references."""

import itertools

import numpy as np
import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from blockloom.operators import blocks as B
from blockloom.operators import comparisons as C
from blockloom.operators.itemsets import itemset_blocks
from blockloom.operators.similarity import set_similarity
from blockloom.operators.types import typed_token_blocks
from blockloom.plans import experiments as X
from blockloom.plans import tuning as T
from blockloom.plans import workloads as W
from blockloom.sources import profiles as P

TEXTS = {1: "anna maria berg", 2: "anna maria berg x", 3: "carl gustav holm", 4: "carl gustav holme", 5: "anna holm", 6: "zed", 7: "maria gustav"}


def collection(spark, texts):
    return P.one_collection(spark.createDataFrame([(0, i, "a", t) for i, t in texts.items()], "side int, eid long, attr string, value string"))


def grouped(b):
    out = {}
    for r in b.members.collect():
        out.setdefault(r["block_id"], set()).add(r["eid"])
    return out


def qgrams(text, q):
    return {w[i : i + q] for w in text.split() for i in range(max(len(w) - q + 1, 1))}


@pytest.mark.parametrize("supports, growth, threshold", [((3, 2), 4.0, 0.0), ((2,), 2.0, 0.3), ((4, 3, 2), 3.0, 0.1)])
def test_itemset_blocks_exhaustively(spark, supports, growth, threshold):
    """Falling supports, blocks below support * growth, scores, the rising threshold and covered entities, from all itemsets."""
    p = collection(spark, TEXTS)
    blocks, kept, scored = set(), {}, []
    covered = set()
    for s in sorted(supports, reverse=True):
        rows = {i: frozenset(qgrams(t, 3)) for i, t in TEXTS.items() if i not in covered}
        items = sorted(set().union(*rows.values())) if rows else []
        closed = {}
        for n in range(s, len(rows) + 1):  # maximal itemsets are intersections of their members' sets
            for c in itertools.combinations(rows, n):
                common = frozenset.intersection(*[rows[i] for i in c])
                if common:
                    closed[common] = frozenset(i for i in rows if common <= rows[i])
        maximal = [x for x in closed if not any(x < y for y in closed)]
        assert items or not maximal
        found = []
        for x in maximal:
            members = closed[x]
            if 2 <= len(members) < s * growth:
                sets = [qgrams(TEXTS[i], 3) for i in members]
                found.append((members, round(len(set.intersection(*sets)) / len(set.union(*sets)), 9)))
        found = [(m, v) for m, v in found if v >= threshold]
        pairs = {}
        for m, v in found:
            for a, b in itertools.combinations(sorted(m), 2):
                pairs[a, b] = max(v, pairs.get((a, b), 0))
        over = [0.0]
        for i in TEXTS:
            near = sorted((v for k, v in pairs.items() if i in k), reverse=True)
            if len(near) > int(s * growth):
                over.append(near[int(s * growth)] + 1e-9)
        threshold = max(threshold, *over)
        fresh = {(m, v) for m, v in found if v >= threshold}
        blocks |= fresh
        covered |= set().union(*[m for m, _ in fresh]) if fresh else set()
        scored += [(k, v) for k, v in pairs.items() if v >= threshold]
    for k, v in scored:
        kept[k] = max(v, kept.get(k, 0))
    got, got_pairs = itemset_blocks(p, 3, supports, growth, {(3, 2): 0.0, (2,): 0.3, (4, 3, 2): 0.1}[supports])
    assert sorted(map(sorted, grouped(got).values())) == sorted(sorted(m) for m, v in blocks if v >= threshold)
    assert {(r["left_id"], r["right_id"]) for r in got_pairs.collect()} == {k for k, v in kept.items() if v >= threshold}


def test_typed_tokens_exhaustively(spark):
    theta, epsilon, share = 0.4, 0.3, 0.6
    p = collection(spark, TEXTS)
    have = {i: set(t.split()) for i, t in TEXTS.items()}
    df = {w: sum(w in x for x in have.values()) for w in set().union(*have.values())}
    words = sorted(w for w in df if df[w] <= share * len(TEXTS))
    have = {i: {w for w in x if w in words} for i, x in have.items()}
    co = lambda a, b: sum(a in x and b in x for x in have.values())
    linked = {frozenset(x) for x in itertools.combinations(words, 2) if co(*x) > theta * max(df[x[0]], df[x[1]])}
    cliques = [frozenset(c) for n in range(1, len(words) + 1) for c in itertools.combinations(words, n) if all(frozenset(x) in linked for x in itertools.combinations(c, 2))]
    types = {c for c in cliques if not any(c < o for o in cliques)}
    while True:
        merge = [(a, b) for a, b in itertools.combinations(sorted(types, key=sorted), 2) if len(a & b) / len(a | b) > epsilon]
        if not merge:
            break
        label = {t: {t} for t in types}
        for a, b in merge:
            both = label[a] | label[b]
            for t in both:
                label[t] = both
        types = {frozenset().union(*x) for x in label.values()}
    blocks = {}
    for k, t in enumerate(types):
        for i, x in have.items():
            if x & t:
                for w in x:
                    blocks.setdefault((k, w), set()).add(i)
    got, got_types = typed_token_blocks(p, theta, epsilon, share)
    found = {}
    for r in got_types.collect():
        found.setdefault(r["type_id"], set()).add(r["token"])
    assert {frozenset(x) for x in found.values()} == types
    assert sorted(map(sorted, grouped(got).values())) == sorted(sorted(m) for m in blocks.values() if len(m) > 1)


def test_similarity_join_is_lossless(spark):
    rng = np.random.default_rng(1)
    sets = {i: {f"k{int(40 * x * x)}" for x in rng.random(rng.integers(1, 14))} | ({f"own{i}"} if i % 3 else set()) for i in range(80)}
    keys = spark.createDataFrame([(i % 2, i, k) for i, x in sets.items() for k in x], "side int, eid long, key string")
    sim = lambda a, b: round(len(sets[a] & sets[b]) / len(sets[a] | sets[b]), 9)
    for t in (0.0, 0.25, 0.5, 0.75, 1.0):
        got = {(r[0], r[1]): r[2] for r in set_similarity(keys.withColumn("side", F.lit(0)), t, strict=t == 0.0).collect()}
        assert got == {(a, b): sim(a, b) for a, b in itertools.combinations(sets, 2) if (sim(a, b) >= t and t) or (not t and sim(a, b) > 0)}
        got = {(r[0], r[1]) for r in set_similarity(keys, t, True, strict=t == 0.0).collect()}
        assert got == {(a, b) for a in sets for b in sets if a % 2 == 0 and b % 2 and ((sim(a, b) >= t and t) or (not t and sim(a, b) > 0))}


def test_heaviest_edges_both_ways(spark):
    rng = np.random.default_rng(2)
    rows = [(i, 1000 + i, float(x)) for i, x in enumerate(rng.integers(0, 6, 500))]
    edges = spark.createDataFrame(rows, "left_id long, right_id long, weight double")
    for k in (0, 1, 70, 250, 499, 500, 900):
        want = sorted(rows, key=lambda r: (-r[2], r[0], r[1]))[:k]
        for limit in (10_000, -1):
            assert sorted(map(tuple, C.top_edges(edges, k, sort_up_to=limit).collect())) == sorted(want), (k, limit)


def test_resolution_in_sequence_and_in_rounds(spark):
    texts = {1: "a b c d", 2: "a b c e", 3: "a d e", 5: "a x y", 6: "x z", 7: "x y a"}
    p = collection(spark, texts)
    b = B.token_blocks(p)
    match = lambda x, y: round(len(x & y) / len(x | y), 9) >= 0.6
    clusters = lambda df: sorted(sorted(r["eids"]) for r in df.groupBy("cluster_id").agg(F.collect_list("eid").alias("eids")).collect())
    one, made = C.iterate_in_sequence(b, p, match)
    many, _ = C.iterate(b, p, C.jaccard_matcher(0.6))
    assert clusters(one) == clusters(many) == [[1, 2, 3], [5, 7], [6]] and made >= len(texts) - 3
    with pytest.raises(ValueError):
        C.iterate_in_sequence(b, p, match, at_most=2)


def test_curves_equal_the_blocks_one_by_one(spark):
    p, gold = W.mirrored(spark, SMALL)
    for method, make in (("keywindow", B.key_window_blocks), ("entitywindow", B.entity_window_blocks)):
        for params, c, d in X.build_points(method, p, gold):
            if params["w"] in (2, 3, 5):
                assert (c, d) == X._point(make(p, params["w"]), gold)
    b = B.token_blocks(p)
    kept = {(x["algorithm"], x["scheme"]): c for x, c, _ in X._built(T.pruning_curve(b, gold), "algorithm", "scheme")}
    for scheme, algorithm in (("CBS", "CEP"), ("EJS", "ReCNP"), ("ARCS", "WNP"), ("JS", "WEP")):
        assert kept.get((algorithm, scheme), 0) == C.meta_block(b, scheme, algorithm).count()


def test_best_is_never_below_default_and_budgets_end_runs(spark):
    p, gold = W.mirrored(spark, SMALL)
    rows = {r[2]: r for r in X.tuned(p, gold, "suffix", "m")}
    assert set(rows) == {"build", "compare", "all"} and rows["build"][8] >= X.by_default(p, gold, "suffix")[0][8]
    assert X.within(spark, 60, lambda: spark.range(10).count()) == 10
    with pytest.raises(X.Exceeded):
        X.within(spark, 0.5, lambda: spark.range(10**12).selectExpr("sum(sqrt(id) * hash(id))").first())
    with pytest.raises(ZeroDivisionError):
        X.within(spark, 10, lambda: 1 / 0)


def test_chains_at_once_give_the_rows_of_one_after_another(spark):
    names = ("token", "suffix", "keywindow")
    one, many = (X.compare(spark, SMALL, ("sparse",), names, at_once=k) for k in (1, 3))
    assert one.count() > 3 and one.columns == many.columns
    rows = lambda df: sorted(map(repr, df.select("workload", "method", "stage", "comparisons", "detected", "pc", "status").collect()))
    assert rows(one) == rows(many)
    late = X.compare(spark, SMALL, ("sparse",), names, budget_s=0.01, at_once=3).collect()
    assert sorted((r["method"], r["status"]) for r in late) == [(n, "exceeded") for n in sorted(names)]


def test_similarity_tiles_against_every_pair(spark, monkeypatch):
    """copies, near copies and sizes from 1 to 300 over many blocks; one and two sides."""
    import random

    from blockloom.operators import similarity as S

    monkeypatch.setattr(S, "BLOCK", 16)
    rnd, sets = random.Random(5), []
    for n in (1, 2, 3, 5, 8, 20, 70, 300):
        for _ in range(4):
            base = rnd.sample(range(600), n)
            sets += [base, base, base[: max(1, n * 2 // 3)], base + [9000 + rnd.randrange(50)], rnd.sample(base, max(1, n * 4 // 5)) + [9999]]
    sets = [frozenset(f"k{x}" for x in s) for s in sets]
    rows = [(i % 2, i, k) for i, s in enumerate(sets) for k in s]
    keys = spark.createDataFrame(rows, "side int, eid long, key string").repartition(5)
    sim = lambda i, j: round(len(sets[i] & sets[j]) / len(sets[i] | sets[j]), 9)
    every = [(i, j) for i in range(len(sets)) for j in range(len(sets))]
    for t, strict in ((0.6, False), (0.45, True), (1.0, False)):
        passes = (lambda x: x > t) if strict else (lambda x: x >= t)  # noqa: B023
        one = sorted(map(tuple, S.set_similarity(keys.withColumn("side", F.lit(0)), t, strict=strict).collect()))
        assert one == [(i, j, sim(i, j)) for i, j in every if i < j and passes(sim(i, j))]
        two = sorted(map(tuple, S.set_similarity(keys, t, True, strict).collect()))
        assert two == [(i, j, sim(i, j)) for i, j in every if i % 2 == 0 and j % 2 == 1 and passes(sim(i, j))]
    classes, pairs = S.similar_classes(keys.withColumn("side", F.lit(0)), 0.6)
    assert pairs.count() < sum(passes for passes in (sim(i, j) >= 0.6 for i, j in every if i < j))
    assert {(r.eid, r.rep) for r in classes.collect()} == {(i, min(j for j in range(len(sets)) if sets[j] == s)) for i, s in enumerate(sets)}


def test_pairs_against_other_blocks(spark):
    """F1, F16, F17: the set operations on pairs of two kinds of blocks, without a shuffle of pairs."""
    from blockloom.operators import blocks as B
    from blockloom.operators import comparisons as C
    from blockloom.operators.cleaning import filter_blocks
    from blockloom.sources.profiles import Profiles

    rows = [(0, i, "a", f"x{i % 3} y{i % 5} z{i % 7} w{i // 4}") for i in range(60)] + [(0, 60, "a", "alone")]
    b = B.token_blocks(Profiles(spark.createDataFrame(rows, "side int, eid long, attr string, value string")))
    few, small = filter_blocks(b, 0.5), B.Blocks(b.members.where("left(block_id, 1) in ('y', 'w')"))
    pairs = lambda df: sorted(map(tuple, df.select("left_id", "right_id").collect()))
    a, s = set(pairs(C.propagate(few, "distinct"))), set(pairs(C.propagate(small, "distinct")))
    assert a & s and a - s and s - a
    assert pairs(C.propagate_against(small, few, True)) == sorted(a & s)
    assert pairs(C.propagate_against(few, small, False)) == sorted(a - s)
    assert pairs(C.propagate(few).unionByName(C.propagate_against(small, few, False))) == sorted(a | s)


def test_common_blocks_against_pairs(spark):
    """F11 to F15, F20, F21: detected gold pairs and their smallest block, ends without blocks included; stats known at once are those counted."""
    from blockloom.operators import blocks as B
    from blockloom.plans import measures as M
    from blockloom.sources.profiles import Profiles

    has = {i: {f"x{i % 3}", f"y{i % 5}", f"w{i // 4}"} for i in range(40)} | {40: {"alone"}, 41: {"lone"}}
    rows = [(0, i, "a", " ".join(sorted(k))) for i, k in has.items()]
    b = B.token_blocks(Profiles(spark.createDataFrame(rows, "side int, eid long, attr string, value string")))
    assert b.sized is not None and sorted(map(tuple, b.stats().collect())) == sorted(map(tuple, B.Blocks(b.members).stats().collect()))
    size = {r.block_id: r.size for r in b.stats().collect()}
    gold = [(i, j) for i in range(42) for j in range(i + 1, 42) if (i * j) % 4 == 1 or j > 39]
    want = {(i, j): min(size[k] for k in has[i] & has[j]) for i, j in gold if has[i] & has[j]}
    g = spark.createDataFrame(gold, "left_id long, right_id long")
    assert sorted(map(tuple, M.detected(b, g).collect())) == sorted(want)
    m = b.members.join(b.stats().select("block_id", "size"), "block_id")
    assert {(r.left_id, r.right_id): r.least for r in M.common_blocks(m, g, False, "size").collect()} == want
