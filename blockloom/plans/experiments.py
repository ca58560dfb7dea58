"""Experiments: best and default configurations, all methods against each other, growth with size, under time budgets.

A configuration is tuned stage by stage: each stage on what the best earlier stage left, by
alpha = (1 - comparisons after / before) * (found after / found before); ties go to fewer
comparisons, then to the earlier configuration of the grid. Grids whose points share a pass
(windows, block sizes, purge and filter ratios, the thirty prunings) are evaluated whole, and so are
those of attribute models, q-grams and combinations; of the methods that compare similarities a few
configurations, PARTS, stand for the grid unless others are passed.
"""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark import InheritableThread
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockloom.operators import blocks as B
from blockloom.operators.canopies import canopy_blocks, nearest_canopy_blocks
from blockloom.operators.cleaning import filter_blocks, purge
from blockloom.operators.comparisons import meta_block, propagate
from blockloom.operators.itemsets import itemset_blocks
from blockloom.operators.types import typed_token_blocks
from blockloom.plans import measures as M
from blockloom.plans import tuning as T
from blockloom.plans import workloads as W
from blockloom.plans.chain import DEFAULTS, Chain
from blockloom.scratch import cut, stage
from blockloom.sources.profiles import Profiles

#: Configurations that stand for the grids of the methods that compare similarities.
PARTS: dict[str, list[dict]] = {
    "itemset": [{"q": 3, "threshold": 0.0, "growth": 10}, {"q": 2, "threshold": 0.5, "growth": 4}, {"q": 4, "threshold": 0.5, "growth": 4}],
    "canopy": [{"q": 2, "w1": 0.45, "w2": 0.6}, {"q": 2, "w1": 0.4, "w2": 0.7}, {"q": 2, "w1": 0.45, "w2": 0.75}, {"q": 3, "w1": 0.4, "w2": 0.6}, {"q": 3, "w1": 0.15, "w2": 0.35}],
    "ncanopy": [{"q": 4, "n_remove": 1, "n_place": 13}, {"q": 2, "n_remove": 1, "n_place": 6}, {"q": 6, "n_remove": 1, "n_place": 7}],
    "typed": [{"epsilon": 0.6, "theta": 0.2}, {"epsilon": 0.05, "theta": 0.8}, {"epsilon": 0.7, "theta": 0.3}, {"epsilon": 0.5, "theta": 0.55}],
}
LAZY = ("token", "attribute", "keywindow", "qgram", "qcombo")
#: Methods whose blocks compare similarities of entities instead of equal keys.
BY_SIMILARITY = ("itemset", "canopy", "ncanopy", "typed")

BUILD: dict[str, Callable[..., B.Blocks]] = {
    "token": lambda p: B.token_blocks(p),
    "attribute": lambda p, model: B.attribute_cluster_blocks(p, model),
    "keywindow": lambda p, w: B.key_window_blocks(p, w),
    "qgram": lambda p, q: B.qgram_blocks(p, q),
    "qcombo": lambda p, q, threshold: B.qgram_combination_blocks(p, q, threshold),
    "itemset": lambda p, q, threshold, growth: itemset_blocks(p, q, (30, 2), float(growth), threshold)[0],
    "canopy": lambda p, q, w1, w2: canopy_blocks(p, q, w1, w2),
    "ncanopy": lambda p, q, n_remove, n_place: nearest_canopy_blocks(p, q, n_place, n_remove),
    "suffix": lambda p, least, size_max: B.suffix_blocks(p, least, size_max),
    "substring": lambda p, least, size_max: B.substring_blocks(p, least, size_max),
    "entitywindow": lambda p, w: B.entity_window_blocks(p, w),
    "typed": lambda p, epsilon, theta: typed_token_blocks(p, theta, epsilon)[0],
}
MEASURED = "workload string, method string, stage string, params string, comparisons long, detected long, rr double, pc double, alpha double"


class Exceeded(Exception):
    pass


def within(spark: SparkSession, budget_s: float, make: Callable[[], object]):
    """What make() returns; its jobs are cancelled and Exceeded is raised when it takes longer than budget_s."""
    group, done, said = f"budget-{uuid.uuid4().hex}", threading.Event(), {}

    def run():
        spark.sparkContext.setJobGroup(group, "within a time budget", interruptOnCancel=True)
        try:
            said["value"] = make()
        except Exception as e:
            said["error"] = e
        done.set()

    thread = InheritableThread(target=run, daemon=True)
    thread.start()
    if not done.wait(budget_s):
        while not done.wait(0.5):  # the next job of a method of many jobs is cancelled too
            spark.sparkContext.cancelJobGroup(group)
        if "value" not in said:
            raise Exceeded(f"more than {budget_s:g} s")
    if "error" in said:
        raise said["error"]
    return said["value"]


def _params(p: dict) -> str:
    return ", ".join(f"{k}={v}" for k, v in p.items()) or "-"


def _point(blocks: B.Blocks, gold: DataFrame) -> tuple[int, int]:
    return tuple(M.total_cardinality(blocks).crossJoin(M.detected(blocks, gold).agg(F.count(F.lit(1)).alias("d"))).first())


def _best(points: list[tuple[dict, int, int]], before: int, had: int) -> tuple[dict, int, int, float]:
    """(params, comparisons, detected, alpha) of the best point."""
    scored = [(round((1 - c / max(1, before)) * (d / max(1, had)), 6), -c, -i) for i, (_, c, d) in enumerate(points)]
    alpha, _, at = max(scored)
    return (*points[-at], alpha)


def _built(curve: DataFrame, *params: str) -> list[tuple[dict, int, int]]:
    rows = sorted((tuple(r[x] for x in params), r["comparisons"], r["detected"]) for r in curve.collect())  # a row per point of the grid
    return [(dict(zip(params, v, strict=True)), c, d) for v, c, d in rows]


def build_points(method: str, p: Profiles, gold: DataFrame, grid: list[dict] | None = None) -> list[tuple[dict, int, int]]:
    """(params, comparisons, detected) of every configuration of a method's first stage."""
    if grid is None and method in ("keywindow", "entitywindow"):
        keys = B.token_blocks(p).members.withColumnRenamed("block_id", "key")
        by = (["key"], True) if method == "keywindow" else (["key", "eid", "side"], False)
        places = stage(B.global_rank(keys, *by), "places")
        # Windows over more than a tenth of the order are no blocking.
        n = places.agg(F.max("rank")).first()[0] or 0
        return _built(T.window_curve(places, gold, p.two_sided, list(range(2, max(3, min(101, n // 10 + 1))))), "w")
    if grid is None and method in ("suffix", "substring"):
        make, out = (B.suffix_blocks if method == "suffix" else B.substring_blocks), []
        for least in range(2, 7):
            b = make(p, least, 100)
            b = B.Blocks(stage(b.members, "sized"), p.two_sided)
            out += [({"least": least, **x}, c, d) for x, c, d in _built(T.size_curve(b, gold, list(range(2, 101))), "size_max")]
        return out
    grid = grid or PARTS.get(method) or T.grid(method)
    return [(g, *_point(BUILD[method](p, **g), gold)) for g in grid]


def tuned(p: Profiles, gold: DataFrame, method: str, workload: str = "", grid: list[dict] | None = None) -> list[tuple]:
    """Rows MEASURED: the best configuration of each stage, and of the whole chain (stage "all") against the exhaustive comparison."""
    exhaustive, n_gold = M.exhaustive_cardinality(p).first()[0], gold.count()
    rows = []

    def settle(stage_, points, before, had):
        params, c, d, alpha = _best(points, before, had)
        rows.append((workload, method, stage_, _params(params), c, d, round(1 - c / max(1, before), 6), round(d / max(1, had), 6), alpha))
        return params, c, d

    params, c, d = settle("build", build_points(method, p, gold, grid), exhaustive, n_gold)
    b = BUILD[method](p, **params)
    b = B.Blocks(stage(b.members, "best_build"), b.two_sided, b.redundancy_positive)
    if method in LAZY:
        points = _built(T.filter_curve(b, gold), "ratio") + [({"purge": x["ratio"]}, cc, dd) for x, cc, dd in _built(T.purge_curve(b, gold, p), "ratio")]
        params, c, d = settle("clean", points, c, d)
        after = purge(b, params["purge"], profiles=p) if "purge" in params else filter_blocks(b, params["ratio"])
        b = B.Blocks(stage(after.members, "best_clean"), b.two_sided, b.redundancy_positive)
    points = [({"algorithm": "propagate"}, propagate(b, "distinct").count(), d)]
    if b.redundancy_positive:
        points += _built(T.pruning_curve(b, gold), "algorithm", "scheme")
    params, c, d = settle("compare", points, c, d)
    rr, pc = 1 - c / max(1, exhaustive), d / max(1, n_gold)
    return [*rows, (workload, method, "all", _params(params), c, d, round(rr, 6), round(pc, 6), round(rr * pc, 6))]


def by_default(p: Profiles, gold: DataFrame, method: str, workload: str = "") -> list[tuple]:
    """Rows MEASURED of the default configuration, each stage against the exhaustive comparison."""
    found = DEFAULTS[method].measure(p, gold, method, workload).orderBy("stage_no").collect()
    rows = [(workload, method, r["stage"], "default", r["comparisons"], r["detected"], r["rr"], r["pc"], r["alpha"]) for r in found]
    return [*rows, (workload, method, "all", "default", *rows[-1][4:])]


def configurations(spark: SparkSession, sf_dir: str, workloads=("sparse",), methods=tuple(DEFAULTS), budget_s: float = 600, at_once: int = 4) -> DataFrame:
    """MEASURED and kind (best, default), status (ok, exceeded): every stage of every method on every workload."""
    inputs = {w: W.WORKLOADS[w](spark, sf_dir) for w in workloads}
    jobs = [(w, m, kind, f) for w in workloads for m in methods for kind, f in (("best", tuned), ("default", by_default))]

    def run(job):
        w, m, kind, f = job
        try:
            return [(*r, kind, "ok") for r in within(spark, budget_s, lambda: f(*inputs[w], m, w))]
        except Exceeded:
            return [(w, m, "all", kind, None, None, None, None, None, kind, "exceeded")]

    with ThreadPoolExecutor(at_once) as pool:
        rows = [r for found in pool.map(run, jobs) for r in found]
    return stage(spark.createDataFrame(rows, f"{MEASURED}, kind string, status string"), "configurations")


def robustness(rows: DataFrame) -> DataFrame:
    """Best against default per workload and method, over the whole chain."""
    r = rows.where("stage = 'all' and status = 'ok'")
    return M.robustness(r.where("kind = 'best'"), r.where("kind = 'default'"))


def winners(rows: DataFrame) -> DataFrame:
    """How often each configuration of a cleaning stage won."""
    won = rows.where("kind = 'best' and status = 'ok' and stage in ('clean', 'compare')")
    return won.groupBy("stage", "params").agg(F.count(F.lit(1)).alias("times"))


def best_default(rows: DataFrame, method: str) -> DataFrame:
    """Over the workloads of one method's points (params, alpha, comparisons): the configuration of the largest mean alpha."""
    return T.default(rows.where(F.col("method") == method), "params")


def compare(spark: SparkSession, sf_dir: str, workloads=("sparse",), names=tuple(DEFAULTS), budget_s: float = 600, at_once: int = 1) -> DataFrame:
    """One measure row per workload, method and stage of the default chains; a chain over its budget gives a row without measures.

    at_once chains share the cluster, so a budget is one of time under that load.
    """
    inputs = {w: W.WORKLOADS[w](spark, sf_dir) for w in workloads}

    def run(job):
        w, n = job
        p, gold = inputs[w]
        try:
            return within(spark, budget_s, lambda: cut(DEFAULTS[n].measure(p, gold, n, w))).withColumn("status", F.lit("ok"))
        except Exceeded:
            return spark.createDataFrame([(w, n, "exceeded")], "workload string, method string, status string")

    with ThreadPoolExecutor(at_once) as pool:
        frames = list(pool.map(run, [(w, n) for w in workloads for n in names]))
    return stage(reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), frames), "methods")


def _timed_run(p: Profiles, gold: DataFrame, chain: Chain, resolve: bool = True) -> tuple[int, int, float, float]:
    """(comparisons, detected, overhead and resolution milliseconds) of one chain."""
    t = time.perf_counter()
    found = chain.run(p)["compare"]
    over = 1000 * (time.perf_counter() - t)
    resolution = over + M.timed(lambda: M.resolve(found, p)) if resolve else None
    return found.count(), M.detected(found, gold).count(), over, resolution


TIMED = "workload string, method string, n long, gold long, comparisons long, detected long, pc double, overhead_ms double, resolution_ms double, status string"


def timing(spark: SparkSession, inputs: dict[str, tuple[Profiles, DataFrame]], names=tuple(DEFAULTS), budget_s: float = 600, repeat: int = 1) -> DataFrame:
    """TIMED: mean times of `repeat` runs of default chains; status exceeded for those over their budget."""
    rows = []
    for w, (p, gold) in inputs.items():
        n, n_gold = p.entities().count(), gold.count()
        for name in names:
            try:
                runs = [within(spark, budget_s, lambda p=p, gold=gold, name=name: _timed_run(p, gold, DEFAULTS[name])) for _ in range(repeat)]
                c, d = runs[0][:2]
                over, full = (sum(r[i] for r in runs) / repeat for i in (2, 3))
                rows.append((w, name, n, n_gold, c, d, round(d / max(1, n_gold), 6), over, full, "ok"))
            except Exceeded:
                rows.append((w, name, n, n_gold, None, None, None, None, None, "exceeded"))
    return spark.createDataFrame(rows, TIMED)


def scale(spark: SparkSession, sf_dir: str, sizes=(1000, 5000), names=tuple(DEFAULTS), budget_s: float = 60) -> DataFrame:
    """TIMED over growing collections; what exceeds its budget at one size is not tried on larger ones."""
    rows, out = None, set()
    for n in sizes:
        inputs = {f"scale_{n}": W.scale(spark, sf_dir, n)}
        got = cut(timing(spark, inputs, [m for m in names if m not in out], budget_s))
        out |= {r["method"] for r in got.where("status = 'exceeded'").select("method").collect()}
        skipped = spark.createDataFrame([(f"scale_{n}", m, "exceeded") for m in names if m in out], "workload string, method string, status string")
        skipped = skipped.join(got.select("method"), "method", "left_anti")
        got = got.unionByName(skipped, allowMissingColumns=True)
        rows = got if rows is None else rows.unionByName(got)
    return stage(rows, "scale")


def growth(rows: DataFrame) -> DataFrame:
    """method and how many times n, comparisons and both times grew from the smallest to the largest size that ended."""
    ok = rows.where("status = 'ok'")
    out = ok.groupBy("method").agg(*[F.round(F.try_divide(F.max_by(v, "n").cast("double"), F.min_by(v, "n").cast("double")), 3).alias(f"{v}_factor") for v in ("n", "comparisons", "overhead_ms", "resolution_ms")],
                                   F.max_by("pc", "n").alias("pc_largest"), F.min_by("pc", "n").alias("pc_smallest"))
    return out
