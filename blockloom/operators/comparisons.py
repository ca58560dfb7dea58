"""Comparison cleaning: repeated pairs, iterative resolution, graph pruning."""

from __future__ import annotations

import collections
import itertools
import math
from collections.abc import Callable
from decimal import ROUND_HALF_UP, Decimal

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockloom.functions import keys as K
from blockloom.operators.blocks import Blocks
from blockloom.operators.components import components
from blockloom.operators.rank import global_rank
from blockloom.operators.similarity import coded
from blockloom.scratch import cut, stage
from blockloom.sources.profiles import Profiles

SCHEMES = ("ARCS", "CBS", "ECBS", "JS", "EJS")
PRUNINGS = ("CEP", "CNP", "ReCNP", "WEP", "WNP", "ReWNP")
CHUNK = 2000


def expand_pairs(blocks: Blocks, chunk: int = CHUNK) -> DataFrame:
    """(left_id, right_id, block_id): every comparison of every block, repeats included.

    The join key is a block and two chunks of it, so that a very large block is many tasks' work.
    """
    return _met(blocks.members, blocks, chunk).select("left_id", "right_id", "block_id")


def _met(members: DataFrame, blocks: Blocks, chunk: int, carry: str | None = None, tasks: int = 0) -> DataFrame:
    """The comparisons of members; with the column `carry` of both ends as l and r.

    tasks: at least so many make them, however few bytes the members have.
    """
    m = members.join(blocks.stats().select("block_id", F.ceil(F.col("size") / chunk).cast("int").alias("chunks")), "block_id")
    m = m.withColumn("c", F.pmod(F.xxhash64("eid"), F.col("chunks")).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("o")
    more = lambda name: [F.col(carry).alias(name)] if carry else []
    left = m.where("side = 0").select("block_id", F.col("eid").alias("left_id"), F.col("c").alias("lc"), *more("l"), every).withColumnRenamed("o", "rc")
    right = (m.where("side = 1") if blocks.two_sided else m).select("block_id", F.col("eid").alias("right_id"), F.col("c").alias("rc"), *more("r"), every).withColumnRenamed("o", "lc")
    if tasks:
        left, right = (x.repartition(tasks, "block_id", "lc", "rc") for x in (left, right))
    pairs = left.join(right, ["block_id", "lc", "rc"])
    return pairs if blocks.two_sided else pairs.where("left_id < right_id")


def propagate(blocks: Blocks, how: str = "least_block") -> DataFrame:
    """Each pair once. least_block: only in the least block both share, without a shuffle of pairs; distinct: by aggregation.

    Blocks get numbers; a member carries the numbers of its blocks below the one it stands in, and a pair
    that has one of them in common was met there.
    """
    if how == "distinct":
        return expand_pairs(blocks).select("left_id", "right_id").distinct()
    numbers = coded(blocks.members.select("block_id").distinct(), ["block_id"])
    return _met(_below(blocks, numbers), blocks, CHUNK, "below").where(~F.arrays_overlap("l", "r")).select("left_id", "right_id")


def _below(blocks: Blocks, numbers: DataFrame) -> DataFrame:
    """members with below: the numbers of the entity's blocks before this one."""
    m = blocks.members.join(numbers, "block_id")
    lists = m.groupBy("side", "eid").agg(F.sort_array(F.collect_list("code")).alias("codes"))
    each = lists.select("side", "eid", "codes", F.posexplode("codes").alias("at", "code")).select("side", "eid", "code", F.slice("codes", F.lit(1), F.col("at")).alias("below"))
    return each.join(numbers, "code").select("block_id", "side", "eid", "below")


def propagate_against(blocks: Blocks, other: Blocks, common: bool) -> DataFrame:
    """Each pair of blocks once, of those that also meet in other (common) or of those that don't; pairs are not shuffled.

    A member carries the numbers of its entity's blocks in other, so that where a pair meets it is known whether it does there.
    """
    if blocks.two_sided != other.two_sided:
        raise ValueError("both kinds of blocks must be of one collection or of two")
    numbers = coded(blocks.members.select("block_id").union(other.members.select("block_id")).distinct(), ["block_id"])
    lists = other.members.join(numbers, "block_id").groupBy("side", "eid").agg(F.collect_list("code").alias("others"))
    m = _below(blocks, numbers).join(lists, ["side", "eid"], "inner" if common else "left")
    m = m.select("block_id", "side", "eid", F.struct("below", F.coalesce("others", F.array().cast("array<long>")).alias("others")).alias("carried"))
    meets = F.arrays_overlap("l.others", "r.others")
    met = _met(m, blocks, CHUNK, "carried").where(~F.arrays_overlap("l.below", "r.below"))
    return met.where(meets if common else ~meets).select("left_id", "right_id")


def token_jaccard(pairs: DataFrame, profiles: Profiles) -> DataFrame:
    """pairs with similarity: Jaccard of the token sets of both profiles."""
    sets = profiles.values.groupBy("side", "eid").agg(F.array_distinct(F.flatten(F.collect_list(K.tokens("value")))).alias("t"))
    right_side = 1 if profiles.two_sided else 0
    p = pairs.join(sets.where("side = 0").select(F.col("eid").alias("left_id"), F.col("t").alias("lt")), "left_id")
    p = p.join(sets.where(F.col("side") == right_side).select(F.col("eid").alias("right_id"), F.col("t").alias("rt")), "right_id")
    both = F.size(F.array_intersect("lt", "rt"))
    return p.withColumn("similarity", F.round(both / (F.size("lt") + F.size("rt") - both), 9)).drop("lt", "rt")


def jaccard_matcher(threshold: float) -> Callable[[DataFrame, Profiles], DataFrame]:
    return lambda pairs, profiles: token_jaccard(pairs, profiles).where(F.col("similarity") >= threshold).select("left_id", "right_id")


def gold_matcher(gold: DataFrame) -> Callable[[DataFrame, Profiles], DataFrame]:
    return lambda pairs, profiles: pairs.join(gold, ["left_id", "right_id"], "left_semi")


def iterate(blocks: Blocks, profiles: Profiles, matcher) -> tuple[DataFrame, int]:
    """(eid, cluster_id) and the number of comparisons made; one collection only.

    Matched profiles merge: the merged one stands for both in all their blocks and is compared anew
    with all that share one. Pairs of which neither has changed are not repeated. Ends where no pair
    is left or none matches; each round but the last merges, so that it does end.
    """
    if blocks.two_sided:
        raise ValueError("iterative resolution is for one collection")
    label = cut(profiles.values.select("eid").distinct().withColumn("cluster_id", F.col("eid")))
    changed, made = None, 0
    while True:
        members = blocks.members.join(label, "eid").select("block_id", F.lit(0).alias("side"), F.col("cluster_id").alias("eid")).distinct()
        pairs = propagate(blocks.keep(members), "distinct")
        if changed is not None:
            # All pairs of a round are compared in it, so only those of a cluster it changed are new.
            left, right = changed.select(F.col("cluster_id").alias("left_id"), F.lit(True).alias("l")), changed.select(F.col("cluster_id").alias("right_id"), F.lit(True).alias("r"))
            pairs = pairs.join(left, "left_id", "left").join(right, "right_id", "left").where("l or r").select("left_id", "right_id")
        pairs = cut(pairs)
        n = pairs.count()
        if not n:
            return label, made
        made += n
        merged = profiles.values.join(label, "eid").select("side", F.col("cluster_id").alias("eid"), "attr", "value")
        found = cut(matcher(pairs, Profiles(merged)))
        if found.isEmpty():
            return label, made
        comp = components(found).select(F.col("node").alias("cluster_id"), "component")
        changed = cut(comp.select(F.col("component").alias("cluster_id")).distinct())
        label = cut(label.join(comp, "cluster_id", "left").select("eid", F.coalesce("component", "cluster_id").alias("cluster_id")))


def iterate_in_sequence(blocks: Blocks, profiles: Profiles, match: Callable[[frozenset, frozenset], bool], at_most: int = 100_000) -> tuple[DataFrame, int]:
    """The same resolution one block after another, as a queue: (eid, cluster_id) and the comparisons made; one task's work.

    Blocks are processed by id. A match merges two profiles; the merged one takes their place in all their
    blocks, and those of them that were done return to the end of the queue. Pairs of which neither has
    changed since they met are not compared again. Refused above at_most members.
    """
    if blocks.two_sided:
        raise ValueError("iterative resolution is for one collection")
    if blocks.members.count() > at_most:
        raise ValueError(f"in sequence only up to {at_most} members; iterate() is for more")
    sets = profiles.values.groupBy("eid").agg(F.array_distinct(F.flatten(F.collect_list(K.tokens("value")))).alias("tokens"))
    lists = blocks.members.groupBy("eid").agg(F.collect_list("block_id").alias("blocks"))
    rows = sets.join(lists, "eid", "left").withColumn("one", F.lit(0))

    def resolve(pdf: pd.DataFrame) -> pd.DataFrame:
        tokens = {e: frozenset(t) for e, t in zip(pdf["eid"], pdf["tokens"], strict=True)}
        has = {e: set(b) if b is not None else set() for e, b in zip(pdf["eid"], pdf["blocks"], strict=True)}
        inside: dict[str, set] = {}
        for e, bs in has.items():
            for b in bs:
                inside.setdefault(b, set()).add(e)
        label, version, met, made = {e: e for e in tokens}, dict.fromkeys(tokens, 0), set(), 0
        queue = collections.deque(sorted(inside))
        waiting = set(queue)
        while queue:
            block = queue.popleft()
            waiting.discard(block)
            todo = True
            while todo:
                todo = False
                for x, y in itertools.combinations(sorted(inside[block]), 2):
                    mark = (x, version[x], y, version[y])
                    if mark in met:
                        continue
                    met.add(mark)
                    made += 1
                    if match(tokens[x], tokens[y]):
                        tokens[x] |= tokens.pop(y)
                        version[x] += 1
                        for b in has[y]:
                            inside[b].discard(y)
                            inside[b].add(x)
                        has[x] |= has.pop(y)
                        for e, c in label.items():
                            if c == y:
                                label[e] = x
                        back = sorted(b for b in has[x] if b not in waiting and b != block)
                        queue.extend(back)
                        waiting.update(back)
                        todo = True
                        break
        return pd.DataFrame({"eid": list(label), "cluster_id": list(label.values()), "made": made})

    out = cut(rows.groupBy("one").applyInPandas(resolve, "eid long, cluster_id long, made long"))
    made = out.agg(F.max("made")).first()[0] or 0
    return out.select("eid", "cluster_id"), made


def blocking_graph(blocks: Blocks) -> DataFrame:
    """(left_id, right_id, shared, arcs): an edge for every pair with a common block."""
    pairs = expand_pairs(blocks).join(blocks.stats().select("block_id", "cardinality"), "block_id")
    return pairs.groupBy("left_id", "right_id").agg(F.count(F.lit(1)).alias("shared"), F.round(F.sum(1.0 / F.col("cardinality")), 9).alias("arcs"))


def shared_counts(blocks: Blocks, longest: int = 16) -> dict[int, int] | None:
    """Of how many blocks shared (from 1) how many pairs share so many; no pair is made.

    The pairs of all entities that hold a set of j blocks, added over all such sets, count a pair once for every
    j of the blocks it shares; alternating sums of these give the pairs of exactly j. Entities of equal block
    lists are one row. None where pairs are fewer than sets, or an entity has more than `longest` blocks.
    """
    numbers = coded(blocks.members.select("block_id").distinct(), ["block_id"])
    lists = blocks.members.join(numbers, "block_id").groupBy("side", "eid").agg(F.sort_array(F.collect_list("code")).alias("codes"))
    kinds = stage(lists.groupBy("codes").agg(F.count_if(F.col("side") == 0).alias("n0"), F.count_if(F.col("side") == 1).alias("n1")), "block_lists")
    most, sets = kinds.agg(F.max(F.size("codes")), F.sum(F.pow(F.lit(2.0), F.size("codes")))).first()
    pairs = blocks.stats().agg(F.sum(F.col("cardinality").cast("decimal(38,0)"))).first()[0]
    if most is None:
        return {}
    if most > longest or sets > max(1_000_000, pairs or 0):
        return None
    every = F.aggregate("codes", F.array(F.array().cast("array<long>")), lambda made, c: F.concat(made, F.transform(made, lambda s: F.concat(s, F.array(c)))))
    held = kinds.select("n0", "n1", F.explode(every).alias("held")).where(F.size("held") > 0).groupBy("held").agg(*[F.sum(n).cast("decimal(18,0)").alias(n) for n in ("n0", "n1")])
    met = F.col("n0") * F.col("n1") if blocks.two_sided else F.expr("(n0 + n1) * (n0 + n1 - 1) / 2")
    of = {r["j"]: int(r["met"]) for r in held.groupBy(F.size("held").alias("j")).agg(F.sum(met).alias("met")).collect()}
    exact = {j: sum((-1) ** (i - j) * math.comb(i, j) * n for i, n in of.items() if i >= j) for j in of}
    return {j: n for j, n in exact.items() if n}


def count_distinct(blocks: Blocks) -> int:
    """The number of pairs that share a block. Entities of equal block lists stand for one another, so pairs of unlike lists are met once, without a shuffle of pairs."""
    numbers = coded(blocks.members.select("block_id").distinct(), ["block_id"])
    lists = blocks.members.join(numbers, "block_id").groupBy("side", "eid").agg(F.sort_array(F.collect_list("code")).alias("codes"))
    kinds = coded(lists.groupBy("codes").agg(F.count_if(F.col("side") == 0).alias("n0"), F.count_if(F.col("side") == 1).alias("n1")), ["codes"])
    members = stage(kinds.select(F.explode("codes").alias("block_id"), F.lit(0).alias("side"), F.col("code").alias("eid")), "kinds")
    n = kinds.select(F.col("code").alias("kind"), *[F.col(c).cast("decimal(18,0)").alias(c) for c in ("n0", "n1")])
    same = F.col("n0") * F.col("n1") if blocks.two_sided else F.expr("(n0 + n1) * (n0 + n1 - 1) / 2")
    within = n.agg(F.sum(same)).first()[0] or 0
    pairs = propagate(Blocks(members, False))
    pairs = pairs.join(n.toDF("left_id", "l0", "l1"), "left_id").join(n.toDF("right_id", "r0", "r1"), "right_id")
    met = F.expr("l0 * r1 + l1 * r0" if blocks.two_sided else "(l0 + l1) * (r0 + r1)")
    return int(within) + int(pairs.agg(F.sum(met)).first()[0] or 0)


def mean_shared(counts: dict[int, int]) -> float:
    """The mean number of blocks that a pair shares, rounded as weights are."""
    mean = sum(j * n for j, n in counts.items()) / sum(counts.values())
    return float(Decimal(repr(mean)).quantize(Decimal("1e-9"), ROUND_HALF_UP))


def weigh(blocks: Blocks, scheme: str) -> DataFrame:
    """Edges with weight, rounded to 9 places."""
    if scheme not in SCHEMES:
        raise ValueError(f"scheme must be one of {SCHEMES}")
    if not blocks.redundancy_positive:
        raise ValueError("edge weights need blocks in which more shared blocks mean more similarity")
    edges = blocking_graph(blocks)
    if scheme in ("ARCS", "CBS"):
        return edges.withColumn("weight", F.col("arcs") if scheme == "ARCS" else F.col("shared").cast("double"))
    right_side = 1 if blocks.two_sided else 0
    count = blocks.members.groupBy("side", "eid").agg(F.count(F.lit(1)).alias("b"))
    edges = edges.join(count.where("side = 0").select(F.col("eid").alias("left_id"), F.col("b").alias("lb")), "left_id")
    edges = edges.join(count.where(F.col("side") == right_side).select(F.col("eid").alias("right_id"), F.col("b").alias("rb")), "right_id")
    if scheme == "ECBS":
        n = blocks.members.agg(F.count_distinct("block_id").alias("nb"))
        w = F.col("shared") * F.log(F.col("nb") / F.col("lb")) * F.log(F.col("nb") / F.col("rb"))
        return edges.crossJoin(F.broadcast(n)).withColumn("weight", F.round(w, 9)).drop("lb", "rb", "nb")
    js = F.col("shared") / (F.col("lb") + F.col("rb") - F.col("shared"))
    if scheme == "JS":
        return edges.withColumn("weight", F.round(js, 9)).drop("lb", "rb")
    edges = stage(edges, "edges")
    ends = _ends(edges, blocks.two_sided)
    degree = stage(ends.groupBy("side", "eid").agg(F.count(F.lit(1)).alias("d")), "degrees")
    n = degree.agg(F.count(F.lit(1)).alias("nv"))
    edges = edges.join(degree.where("side = 0").select(F.col("eid").alias("left_id"), F.col("d").alias("ld")), "left_id")
    edges = edges.join(degree.where(F.col("side") == right_side).select(F.col("eid").alias("right_id"), F.col("d").alias("rd")), "right_id")
    w = js * F.log(F.col("nv") / F.col("ld")) * F.log(F.col("nv") / F.col("rd"))
    return edges.crossJoin(F.broadcast(n)).withColumn("weight", F.round(w, 9)).drop("lb", "rb", "ld", "rd", "nv")


def _ends(edges: DataFrame, two_sided: bool) -> DataFrame:
    right = F.lit(1 if two_sided else 0)
    return edges.select("*", F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("left_id").alias("eid")), F.struct(right.alias("side"), F.col("right_id").alias("eid")))).alias("end")).select("*", "end.side", "end.eid").drop("end")


def prune(edges: DataFrame, blocks: Blocks, algorithm: str) -> DataFrame:
    """The edges (left_id, right_id, weight) that an algorithm keeps; ties by weight, then ids."""
    edges = stage(edges.select("left_id", "right_id", "weight"), "weighted_edges")
    if algorithm in ("CEP", "CNP", "ReCNP"):
        total, n = blocks.members.agg(F.count(F.lit(1)), F.count_distinct("side", "eid")).first()
        if algorithm == "CEP":
            return top_edges(edges, (total or 0) // 2)
        k = max(1, (total or 0) // max(1, n) - 1)
        near = _ends(edges, blocks.two_sided)
        rank = F.row_number().over(Window.partitionBy("side", "eid").orderBy(F.desc("weight"), "left_id", "right_id"))
        near = near.withColumn("r", rank).where(F.col("r") <= k).groupBy("left_id", "right_id", "weight").agg(F.count(F.lit(1)).alias("ends"))
        return near.where(F.col("ends") >= (2 if algorithm == "ReCNP" else 1)).drop("ends")
    if algorithm == "WEP":
        mean = edges.agg(F.round(F.avg("weight"), 9).alias("mean"))
        return edges.crossJoin(F.broadcast(mean)).where("weight >= mean").drop("mean")
    if algorithm not in ("WNP", "ReWNP"):
        raise ValueError(f"algorithm must be one of {PRUNINGS}")
    means = _ends(edges, blocks.two_sided).groupBy("side", "eid").agg(F.round(F.avg("weight"), 9).alias("mean"))
    e = edges.join(means.where("side = 0").select(F.col("eid").alias("left_id"), F.col("mean").alias("lm")), "left_id")
    e = e.join(means.where(F.col("side") == (1 if blocks.two_sided else 0)).select(F.col("eid").alias("right_id"), F.col("mean").alias("rm")), "right_id")
    above = (F.col("weight") >= F.col("lm")) & (F.col("weight") >= F.col("rm")) if algorithm == "ReWNP" else (F.col("weight") >= F.col("lm")) | (F.col("weight") >= F.col("rm"))
    return e.where(above).select("left_id", "right_id", "weight")


def top_edges(edges: DataFrame, k: int, sort_up_to: int = 10_000) -> DataFrame:
    """The k heaviest edges. Large k: all above a cut-off; of the edges between two quantiles, ties included, those of the first ranks."""
    n = edges.count()
    if k >= n:
        return edges
    if k <= sort_up_to:
        return edges.orderBy(F.desc("weight"), "left_id", "right_id").limit(k)
    share = 1 - k / n
    low, high = edges.approxQuantile("weight", [max(0.0, share - 0.01), min(1.0, share + 0.01)], 0.002)
    above = edges.where(F.col("weight") > high)
    band = edges.where(F.col("weight") <= high)
    if edges.where(F.col("weight") >= low).count() >= k:
        band = band.where(F.col("weight") >= low)
    rest = k - above.count()
    if rest < 0:
        above, band, rest = edges.limit(0), edges, k
    ranked = global_rank(band.withColumn("fall", -F.col("weight")), ["fall", "left_id", "right_id"]).where(F.col("rank") <= rest)
    return above.unionByName(ranked.select(*edges.columns))


def meta_block(blocks: Blocks, scheme: str = "CBS", algorithm: str = "WEP") -> DataFrame:
    return prune(weigh(blocks, scheme), blocks, algorithm)
