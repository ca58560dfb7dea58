"""Queries of the blocking methods, their measures and experiments, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockloom.operators import blocks as B
from blockloom.operators import comparisons as C
from blockloom.operators.canopies import canopy_blocks, nearest_canopy_blocks
from blockloom.operators.cleaning import filter_blocks, purge
from blockloom.operators.itemsets import itemset_blocks
from blockloom.operators.ranked import nearest_edges, ranked_sets
from blockloom.operators.similarity import set_similarity
from blockloom.operators.types import typed_token_blocks
from blockloom.plans import experiments as X
from blockloom.plans import measures as M
from blockloom.plans import oracle as O
from blockloom.plans import surround as SUR
from blockloom.plans import tuning as T
from blockloom.plans import workloads as W
from blockloom.plans.chain import DEFAULTS
from blockloom.scratch import cut, stage
from blockloom.sources import profiles as P

Query = Callable[[SparkSession, str], DataFrame]
MODELS = [c["model"] for c in T.grid("attribute")]
#: Default chains of which every part has SQL: their keys, cleaning, scheme and pruning there.
MIRROR_CHAINS = {
    "token": (lambda s: s.keys().blocks(), "0.55", "CBS", "WEP"), "attribute": (None, "0.50", "CBS", "WEP"),
    "keywindow": (lambda s: s.keys().blocks().windows("block_id", 2), "0.45", "JS", "WEP"), "qgram": (lambda s: s.keys(lambda t: O.qgrams(t, 6)).blocks(), "0.50", "ECBS", "WEP"),
    "suffix": (lambda s: s.keys(lambda t: O.suffixes(t, 6)).blocks(53), None, "EJS", "WEP"), "substring": (lambda s: s.keys(lambda t: O.substrings(t, 6)).blocks(39), None, "JS", "ReCNP"),
    "entitywindow": (lambda s: s.keys().blocks().windows("block_id, eid, side", 4), None, None, None),
}


def docs(spark, d):
    return P.one_collection(P.from_columns(P.spread(W.table(spark, d, "documents").select("doc_id", "text")), "doc_id", ["text"]))


def customers(spark, d):
    return P.one_collection(P.from_columns(W.customers(spark, d), "c_custkey", W.CUSTOMER_ATTRS))


def suppliers(spark, d):
    s = W.table(spark, d, "supplier").join(W.table(spark, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return P.one_collection(P.from_columns(s, "s_suppkey", ["s_name", "n_name", "s_acctbal"]))


def two(spark, d):
    bench = P.from_columns(W.table(spark, d, "benchmark"), "item_id", ["text"])
    return P.two_collections(bench, P.from_columns(W.table(spark, d, "documents"), "doc_id", ["text"]))


def crossed(spark, d):
    return P.two_collections(customers(spark, d).values, suppliers(spark, d).values)


def members(b: B.Blocks) -> DataFrame:
    return b.members.select("block_id", "side", "eid")


def filtered_docs(spark, d, ratio=0.15) -> B.Blocks:
    b = filter_blocks(B.token_blocks(docs(spark, d)), ratio)
    return B.Blocks(stage(b.members, "filtered"), False)


def _weights(df):
    return df.select("left_id", "right_id", F.round("weight", 6).alias("weight"))


def flagship(spark, d) -> DataFrame:
    """Token blocks, filter, edge pruning: measures of each stage against near copies."""
    p = docs(spark, d)
    gold = cut(M.near_copies(B.key_sets(p)))
    return DEFAULTS["token"].measure(p, gold, "token", "documents")


def _iterate(spark, d):
    p, _ = W.sparse(spark, d)
    label, _ = C.iterate(filter_blocks(B.token_blocks(p), 0.5), p, C.jaccard_matcher(0.6))
    return label.select("eid", "cluster_id")


def _chain(name, workload="sparse"):
    def run(spark, d):
        p, gold = W.mirrored(spark, d) if workload == "mirrored" else W.WORKLOADS[workload](spark, d)
        return DEFAULTS[name].measure(p, gold, name, workload)

    return run


def _union(frames):
    out = None
    for f in frames:
        out = f if out is None else out.unionByName(f)
    return out


def languages(spark, d):
    """Benchmark passages against documents, whose names are languages."""
    bench = P.from_columns(W.table(spark, d, "benchmark"), "item_id", ["text"])
    texts = W.table(spark, d, "documents").select("doc_id", F.coalesce("lang", F.lit("none")).alias("lang"), "text")
    return P.two_collections(bench, P.from_turns(texts, "doc_id", "lang", "text"))


def attribute_input(model: str):
    """Token pairs and triples recur in running text only."""
    return (languages, O.LANGUAGES) if model in ("T2GG", "T3GG") else (crossed, O.CROSSED)


_HELD: dict[tuple, DataFrame] = {}


def held(name: str, make: Query) -> Query:
    """make, run once per session and folder: experiments that show one table from several sides."""

    def run(spark, d):
        key = (spark.sparkContext.applicationId, d, name)
        if key not in _HELD:
            _HELD[key] = make(spark, d)
        return _HELD[key]

    return run


methods = held("methods", lambda s, d: X.compare(s, d, ("sparse",)))
methods_short = held("methods_short", lambda s, d: X.compare(s, d, ("short",), budget_s=45, at_once=6))
methods_heavy = held("methods_heavy", lambda s, d: X.compare(s, d, ("heavy",), budget_s=45, at_once=6))
configurations = held("configurations", lambda s, d: X.configurations(s, d, ("sparse",)))
scales = held("scales", lambda s, d: X.scale(s, d, (1000, 3000), budget_s=15))


def _in_sequence(spark, d):
    p, _ = W.sparse(spark, d)
    match = lambda a, b: len(a | b) > 0 and round(len(a & b) / len(a | b), 9) >= 0.6
    return C.iterate_in_sequence(filter_blocks(B.token_blocks(p), 0.5), p, match)[0]


def _overhead(spark, d):
    """Overhead and resolution milliseconds of all default chains."""
    return X.timing(spark, {"sparse": W.sparse(spark, d)}, budget_s=120).select("workload", "method", "overhead_ms", "resolution_ms", "status")


def _mirror_windows(spark, d):
    p, gold = W.mirrored(spark, d)
    keys = B.token_blocks(p).members.withColumnRenamed("block_id", "key")
    frames = []
    for kind, by in (("key", (["key"], True)), ("entity", (["key", "eid", "side"], False))):
        frames.append(T.window_curve(stage(B.global_rank(keys, *by), "places"), gold, True, list(WIDTHS)).withColumn("kind", F.lit(kind)))
    return frames[0].unionByName(frames[1])


WIDTHS = (2, 3, 4, 7, 10)


def _mirror_prunings(spark, d):
    p, gold = W.mirrored(spark, d)
    return T.pruning_curve(filter_blocks(B.token_blocks(p), 0.6), gold)


def _doc_gold(spark, d):
    return cut(M.near_copies(B.key_sets(docs(spark, d))))


def _effect_distinct(spark, d):
    """Texts are tokenised once: near copies and ranked sets are made of the same staged token sets."""
    p = docs(spark, d)
    p = P.Profiles(p.values, False, stage(B.key_sets(p).where(F.size("keys") > 0), "token_sets"))
    entities = P.Profiles(stage(p.entities(), "entities"))  # measures ask for no more
    gold, found = cut(M.near_copies(B.key_sets(p))), ranked_sets(p, 0.15)
    return M.effect(filtered_docs(spark, d) if found is None else M.counts_of_sets(found[0], False, gold), gold, entities, True)


def _default_filter(spark, d):
    """Over two workloads the filter ratio of the largest mean alpha."""
    frames = []
    for p, gold in (W.mirrored(spark, d), (docs(spark, d), _doc_gold(spark, d))):
        b = B.token_blocks(p)
        frames.append(T.with_alpha(T.filter_curve(b, gold), M.total_cardinality(b).first()[0], M.detected(b, gold).count()))
    return T.default(_union(frames), "ratio")


def _best_filter(spark, d):
    p, gold = W.mirrored(spark, d)
    b = B.token_blocks(p)
    return T.best(T.with_alpha(T.filter_curve(b, gold), M.total_cardinality(b).first()[0], M.detected(b, gold).count()), "ratio")


def _meta_blocks(algorithm):
    """Of filtered documents the K of CEP exceeds the edges; of purged customers it does not."""
    return SUR.purged if algorithm == "CEP" else filtered_docs


def _meta(scheme, algorithm):
    plain = lambda s, d: _weights(C.meta_block(_meta_blocks(algorithm)(s, d), scheme, algorithm))
    if scheme not in ("ARCS", "CBS") or algorithm not in ("CNP", "ReCNP"):
        return plain

    def run(s, d):
        found = ranked_sets(docs(s, d), 0.15)
        return plain(s, d) if found is None else _weights(nearest_edges(found[0], False, scheme, algorithm == "ReCNP"))

    return run


def _meta_sql(scheme, algorithm):
    s = O.Steps(O.CUSTOMERS).keys().blocks().purged("size <= 80") if algorithm == "CEP" else O.Steps(O.DOCS).keys().blocks().filtered("0.15")
    s.weights(scheme)
    select = s.pruned(algorithm)
    return s.sql(f"SELECT left_id, right_id, round(weight, 6) AS weight FROM ({select})")


def _many_edges(spark, d):
    """CEP by the cut between quantiles, which tied weights cross."""
    edges = C.weigh(SUR.purged(spark, d), "CBS").select("left_id", "right_id", "weight")
    return C.top_edges(edges, 3000, sort_up_to=0)


QUERIES: dict[str, Query] = {
    "flagship_token_chain": flagship,
    "blk_token_docs": lambda s, d: members(B.token_blocks(docs(s, d))),
    "blk_token_customers": lambda s, d: members(B.token_blocks(customers(s, d))),
    "blk_token_two": lambda s, d: members(B.token_blocks(two(s, d))),
    "blk_column_key": lambda s, d: members(B.column_key_blocks(customers(s, d), ["n_name", "c_mktsegment"])),
    **{f"blk_qgram_q{q}": (lambda s, d, q=q: members(B.qgram_blocks(customers(s, d), q))) for q in range(2, 7)},
    "blk_qcombo_q6_t95": lambda s, d: members(B.qgram_combination_blocks(customers(s, d), 6, 0.95)),
    "blk_qcombo_q3_t80": lambda s, d: members(B.qgram_combination_blocks(suppliers(s, d), 3, 0.80)),
    "blk_suffix_l6_b53": lambda s, d: members(B.suffix_blocks(docs(s, d), 6, 53)),
    "blk_substr_l6_b39": lambda s, d: members(B.substring_blocks(docs(s, d), 6, 39)),
    **{f"blk_keywin_w{w}": (lambda s, d, w=w: members(B.key_window_blocks(customers(s, d), w))) for w in (2, 3)},
    **{f"blk_entwin_w{w}": (lambda s, d, w=w: members(B.entity_window_blocks(customers(s, d), w))) for w in (3, 4)},
    **{f"attr_sim_{m}": (lambda s, d, m=m: B.attribute_similarity(attribute_input(m)[0](s, d), m).withColumn("sim", F.round("sim", 6))) for m in MODELS},
    **{f"blk_attr_{m}": (lambda s, d, m=m: members(B.attribute_cluster_blocks(crossed(s, d), m))) for m in MODELS},
    "cln_purge_size": lambda s, d: members(purge(B.token_blocks(docs(s, d)), 0.05, profiles=docs(s, d))),
    "cln_purge_card": lambda s, d: members(purge(B.token_blocks(docs(s, d)), max_cardinality=100)),
    "cln_filter_r15": lambda s, d: members(filter_blocks(B.token_blocks(docs(s, d)), 0.15)),
    "cln_filter_r55": lambda s, d: members(filter_blocks(B.token_blocks(docs(s, d)), 0.55)),
    "cmp_expand": lambda s, d: C.expand_pairs(filtered_docs(s, d)),
    "cmp_propagate_least": lambda s, d: C.propagate(filtered_docs(s, d)),
    "cmp_propagate_distinct": lambda s, d: C.propagate(filtered_docs(s, d), "distinct"),
    "cmp_iterate": _iterate,
    "cmp_iterate_sequence": _in_sequence,
    "cmp_top_edges": _many_edges,
    **{f"meta_{w}_{a}": _meta(w, a) for w in C.SCHEMES for a in C.PRUNINGS},
    "blk_canopy_one": lambda s, d: members(canopy_blocks(suppliers(s, d))),
    "blk_canopy_two": lambda s, d: members(canopy_blocks(W.mirrored(s, d)[0])),
    "blk_ncanopy_one": lambda s, d: members(nearest_canopy_blocks(suppliers(s, d))),
    "blk_ncanopy_two": lambda s, d: members(nearest_canopy_blocks(W.mirrored(s, d)[0])),
    "blk_itemset": lambda s, d: members(itemset_blocks(W.sparse(s, d)[0], 3, (4, 2), 4, 0.5)[0]),
    "blk_types": lambda s, d: typed_token_blocks(suppliers(s, d))[1],
    "sim_join_j60": lambda s, d: set_similarity(B.key_sets(docs(s, d)), 0.6).withColumn("similarity", F.round("similarity", 6)),
    "base_exhaustive": lambda s, d: M.exhaustive_cardinality(docs(s, d)),
    "base_all_pairs": lambda s, d: M.all_pairs(suppliers(s, d), 100_000),
    "gold_near_copy": lambda s, d: M.near_copies(B.key_sets(docs(s, d))),
    "msr_effect_token": lambda s, d: M.effect(B.token_blocks(docs(s, d)), cut(M.near_copies(B.key_sets(docs(s, d)))), docs(s, d)),
    "msr_effect_distinct": _effect_distinct,
    "msr_exhaustive_time": lambda s, d: s.createDataFrame([(M.estimate_exhaustive_time(suppliers(s, d)),)], "exhaustive_ms double"),
    "msr_effect_filter": lambda s, d: M.effect(filtered_docs(s, d), cut(M.near_copies(B.key_sets(docs(s, d)))), docs(s, d)),
    "msr_block_stats": lambda s, d: B.token_blocks(docs(s, d)).stats(),
    "msr_between": lambda s, d: M.effect_between(B.token_blocks(docs(s, d)), filtered_docs(s, d), cut(M.near_copies(B.key_sets(docs(s, d))))),
    "msr_profile": lambda s, d: M.describe_collection(docs(s, d), cut(M.near_copies(B.key_sets(docs(s, d))))),
    "exp_methods": methods,
    "exp_methods_short": methods_short,
    "exp_methods_heavy": methods_heavy,
    "exp_stage_delta": lambda s, d: M.stage_delta(methods(s, d).where("status = 'ok'")),
    "exp_champions": lambda s, d: M.champion(methods(s, d).where("stage = 'compare' and status = 'ok'")),
    "exp_configurations": configurations,
    "exp_robustness": lambda s, d: X.robustness(configurations(s, d)),
    "exp_winners": lambda s, d: X.winners(configurations(s, d)),
    "exp_overhead": _overhead,
    "exp_scale": scales,
    "exp_growth": lambda s, d: X.growth(scales(s, d)),
    "tune_filter_curve": lambda s, d: T.filter_curve(B.token_blocks(docs(s, d)), _doc_gold(s, d)),
    "tune_purge_curve": lambda s, d: T.purge_curve(B.token_blocks(docs(s, d)), _doc_gold(s, d), docs(s, d)),
    "tune_suffix_curve": lambda s, d: T.size_curve(B.suffix_blocks(docs(s, d), 6, 1 << 30), _doc_gold(s, d), list(range(2, 101))),
    "tune_window_curves": _mirror_windows,
    "tune_prunings": _mirror_prunings,
    "tune_best_filter": _best_filter,
    "tune_default_filter": _default_filter,
    **{f"chain_mirror_{n}": _chain(n, "mirrored") for n in MIRROR_CHAINS},
    **{f"chain_default_{n}": _chain(n) for n in DEFAULTS},
    **{f"chain_token_{w}": _chain("token", w) for w in ("short", "heavy", "wide", "two", "hetero")},
    **SUR.QUERIES,
}


def _mirror_sql(name: str) -> str:
    make, ratio, scheme, algorithm = MIRROR_CHAINS[name]
    built = lambda: (O.attribute_blocks(O.MIRRORED, "T1GG", True) if make is None else make(O.Steps(O.MIRRORED, True))).mirror_gold()
    cleaned = lambda: built().filtered(ratio) if ratio else built()
    last = cleaned()
    pairs = last.weights(scheme).pruned(algorithm) if scheme else "SELECT DISTINCT left_id, right_id FROM pairs" if last.pairs() else ""
    stages = [("build", O.effect(built())), *([("clean", O.effect(cleaned()))] if ratio else []), ("compare", O.effect_of_pairs(last, pairs))]
    return O.union([f"SELECT 'mirrored' AS workload, '{name}' AS method, '{k}' AS stage, {i} AS stage_no, * FROM ({x})" for i, (k, x) in enumerate(stages)])


def _flagship_sql() -> str:
    st = lambda: O.Steps(O.DOCS).keys().blocks().gold_near()
    last = st().filtered("0.55")
    pairs = last.weights("CBS").pruned("WEP")
    stages = [("build", O.effect(st())), ("clean", O.effect(st().filtered("0.55"))), ("compare", O.effect_of_pairs(last, pairs))]
    return O.union([f"SELECT 'documents' AS workload, 'token' AS method, '{k}' AS stage, {i} AS stage_no, * FROM ({x})" for i, (k, x) in enumerate(stages)])


def _pruning_point(s: O.Steps, scheme: str, algorithm: str) -> str:
    select = s.weights(scheme).pruned(algorithm)
    return s.sql(f"SELECT '{scheme}' AS scheme, '{algorithm}' AS algorithm, count(*) AS comparisons, count(g.left_id) AS detected FROM ({select}) p LEFT JOIN gold g ON g.left_id = p.left_id AND g.right_id = p.right_id")


RATIOS = [f"{x / 100:.2f}" for x in range(5, 100, 5)]


def _filter_sql(make, before: bool = False) -> str:
    """(ratio, comparisons, detected) of the filter grid; before: also what entered."""
    entered = [f"SELECT *, (SELECT comparisons FROM ({O.point(make())})) AS c0, (SELECT detected FROM ({O.point(make())})) AS d0 FROM ("] if before else [""]
    return entered[0] + O.union([O.point(make().filtered(r), ratio=f"{r}::DOUBLE") for r in RATIOS]) + (")" if before else "")


def _alpha_sql(make) -> str:
    return f"SELECT ratio, comparisons, detected, rr, pc, round(rr * pc, 6) AS alpha FROM (SELECT *, round(1 - comparisons::DOUBLE / greatest(1, c0), 6) AS rr, round(detected::DOUBLE / greatest(1, d0), 6) AS pc FROM ({_filter_sql(make, True)}))"


def _oracles() -> dict[str, str]:
    mirror = lambda: O.Steps(O.MIRRORED, True).keys().blocks().mirror_gold()
    near = lambda: O.Steps(O.DOCS).keys().blocks().gold_near()
    st = lambda p, two=False: O.Steps(p, two)
    out = {
        "blk_token_docs": st(O.DOCS).keys().blocks().members(),
        "blk_token_customers": st(O.CUSTOMERS).keys().blocks().members(),
        "blk_token_two": st(O.TWO, True).keys().blocks().members(),
        "blk_column_key": "WITH k AS (SELECT DISTINCT c_custkey AS eid, unnest(['n_name:' || lower(n_name), 'c_mktsegment:' || lower(c_mktsegment)]) AS block_id FROM customer JOIN nation ON c_nationkey = n_nationkey) SELECT block_id, 0 AS side, eid FROM k WHERE block_id IN (SELECT block_id FROM k GROUP BY block_id HAVING count(*) > 1)",
        **{f"blk_qgram_q{q}": st(O.CUSTOMERS).keys(lambda t, q=q: O.qgrams(t, q)).blocks().members() for q in range(2, 7)},
        "blk_qcombo_q6_t95": st(O.CUSTOMERS).keys(O.combinations(6, "0.95")).blocks().members(),
        "blk_qcombo_q3_t80": st(O.SUPPLIERS).keys(O.combinations(3, "0.80")).blocks().members(),
        "blk_suffix_l6_b53": st(O.DOCS).keys(lambda t: O.suffixes(t, 6)).blocks(53).members(),
        "blk_substr_l6_b39": st(O.DOCS).keys(lambda t: O.substrings(t, 6)).blocks(39).members(),
        **{f"blk_keywin_w{w}": st(O.CUSTOMERS).keys().blocks().windows("block_id", w).members() for w in (2, 3)},
        **{f"blk_entwin_w{w}": st(O.CUSTOMERS).keys().blocks().windows("block_id, eid, side", w).members() for w in (3, 4)},
        **{f"attr_sim_{m}": O.attribute_similarity(attribute_input(m)[1], m, True) for m in MODELS},
        "cln_purge_size": st(O.DOCS).keys().blocks().purged("size <= floor(0.05::DECIMAL(6,4) * (SELECT count(*) FROM documents WHERE trim(text) <> ''))").members(),
        "cln_purge_card": st(O.DOCS).keys().blocks().purged("cardinality <= 100").members(),
        "cln_filter_r15": st(O.DOCS).keys().blocks().filtered("0.15").members(),
        "cln_filter_r55": st(O.DOCS).keys().blocks().filtered("0.55").members(),
        "cmp_expand": st(O.DOCS).keys().blocks().filtered("0.15").pairs().sql("SELECT * FROM pairs"),
        **{f"cmp_propagate_{h}": st(O.DOCS).keys().blocks().filtered("0.15").pairs().sql("SELECT DISTINCT left_id, right_id FROM pairs") for h in ("least", "distinct")},
        **{f"meta_{w}_{a}": _meta_sql(w, a) for w in C.SCHEMES for a in C.PRUNINGS},
        **{f"blk_attr_{m}": O.attribute_blocks(O.CROSSED, m, True).members() for m in MODELS},
        "blk_canopy_two": O.canopies(O.MIRRORED, 2, "0.45", "0.60"),
        "cmp_top_edges": SUR._members(SUR._graph("CBS"), "SELECT left_id, right_id, weight FROM w ORDER BY w.weight DESC, left_id, right_id LIMIT 3000"),
        "flagship_token_chain": _flagship_sql(),
        **{f"chain_mirror_{n}": _mirror_sql(n) for n in MIRROR_CHAINS},
        "msr_between": O.between(near().filtered("0.15"), "m1"),
        "msr_effect_distinct": "SELECT *, round(detected::DOUBLE / distinct_comparisons, 6) AS pq_distinct FROM (SELECT e.*, (SELECT count(*) FROM (" + st(O.DOCS).keys().blocks().filtered("0.15").pairs().sql("SELECT DISTINCT left_id, right_id FROM pairs") + ")) AS distinct_comparisons FROM (" + O.effect(near().filtered("0.15")) + ") e)",
        "tune_filter_curve": _filter_sql(near),
        "tune_purge_curve": O.union([O.point(near().purged(f"size <= floor({r}::DECIMAL(6,4) * (SELECT count(*) FROM documents WHERE trim(text) <> ''))"), ratio=f"{r}::DOUBLE") for r in RATIOS]),
        "tune_suffix_curve": O.size_curve(st(O.DOCS).keys().gold_near(), lambda t: O.suffixes(t, 6), 100),
        "tune_window_curves": O.union([O.point(mirror().windows(by, w), w=str(w), kind=f"'{kind}'") for kind, by in (("key", "block_id"), ("entity", "block_id, eid, side")) for w in WIDTHS]),
        "tune_prunings": O.union([_pruning_point(mirror().filtered("0.6"), w, a) for w in C.SCHEMES for a in C.PRUNINGS]),
        "tune_best_filter": f"SELECT * FROM ({_alpha_sql(mirror)}) ORDER BY alpha DESC, comparisons, ratio LIMIT 1",
        "tune_default_filter": f"SELECT ratio, round(avg(alpha), 6) AS alpha, CAST(sum(comparisons) AS BIGINT) AS comparisons FROM (SELECT * FROM ({_alpha_sql(mirror)}) UNION ALL SELECT * FROM ({_alpha_sql(near)})) GROUP BY ratio ORDER BY alpha DESC, comparisons, ratio LIMIT 1",
        "sim_join_j60": st(O.DOCS).keys().sql("SELECT a.eid AS left_id, b.eid AS right_id, round(round(count(*)::DOUBLE / (x.n + y.n - count(*)), 9), 6) AS similarity FROM keys a JOIN keys b ON a.key = b.key AND a.eid < b.eid JOIN (SELECT eid, count(*) AS n FROM keys GROUP BY eid) x ON x.eid = a.eid JOIN (SELECT eid, count(*) AS n FROM keys GROUP BY eid) y ON y.eid = b.eid GROUP BY a.eid, b.eid, x.n, y.n HAVING round(count(*)::DOUBLE / (x.n + y.n - count(*)), 9) >= 0.6"),
        "base_exhaustive": "SELECT count(*) * (count(*) - 1) // 2 AS exhaustive FROM documents WHERE trim(text) <> ''",
        "base_all_pairs": "SELECT a.s_suppkey AS left_id, b.s_suppkey AS right_id FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey",
        "gold_near_copy": st(O.DOCS).keys().gold_near().sql("SELECT left_id, right_id FROM gold"),
        "msr_effect_token": O.effect(st(O.DOCS).keys().blocks().gold_near()),
        "msr_effect_filter": O.effect(st(O.DOCS).keys().blocks().filtered("0.15").gold_near()),
        "msr_block_stats": st(O.DOCS).keys().blocks().stats().sql("SELECT block_id, n0, n1, size, cardinality FROM s1"),
        "msr_profile": st(O.DOCS).keys().gold_near().sql("SELECT count(DISTINCT eid) AS entities, count(DISTINCT attr) AS names, count(*) AS pairs, (SELECT count(*) FROM gold) AS duplicates, count(DISTINCT eid) * (count(DISTINCT eid) - 1) // 2 AS exhaustive, round(count(*)::DOUBLE / count(DISTINCT eid), 6) AS mean_pairs, (SELECT round(avg(length(key)), 6) FROM keys) AS mean_token FROM v"),
    }
    return out


ORACLE_SQL = {**_oracles(), **SUR.SQL}
