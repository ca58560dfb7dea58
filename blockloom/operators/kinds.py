"""All thirty graph prunings counted over kinds: the entities of one side that are in the same blocks.

Entities of a kind have the same weights to all others, so an edge of two kinds stands for all pairs of
their entities, and edges of entities are never made. What depends on ids (the last edges of CEP among equal
weights, the nearest of CNP) is settled by ids: at one cut-off, and in lists of k neighbours.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockloom.operators import kindtiles
from blockloom.operators.blocks import Blocks
from blockloom.operators.comparisons import CHUNK, PRUNINGS, SCHEMES, _met
from blockloom.operators.kindtiles import Tiles
from blockloom.operators.similarity import coded
from blockloom.scratch import stage

#: Pairs of kinds that one task makes; members of a part of a block where there are more.
TASK_PAIRS, SMALL_CHUNK = 1_000_000, 400


@dataclass
class KindGraph:
    """kinds (side, kind, ids, n, b), of entities (side, eid, kind); edges (l, r, ln, rn, pairs, w): w has a weight for each of SCHEMES.

    One collection: an edge of a kind with itself stands for the pairs within it. With tiles edges are made there and are not a frame.
    """

    kinds: DataFrame
    entities: DataFrame
    edges: DataFrame | None
    two_sided: bool
    tiles: Tiles | None = None

    def ends(self) -> DataFrame:
        """(kind, other, m, w): each edge from both ends, m the neighbours an entity has by it; an edge within a kind once."""
        left = F.struct(F.col("l").alias("kind"), F.col("r").alias("other"), F.when(F.col("l") == F.col("r"), F.col("rn") - 1).otherwise(F.col("rn")).alias("m"))
        right = F.struct(F.col("r").alias("kind"), F.col("l").alias("other"), F.col("ln").alias("m"))
        ends = F.explode(F.when(F.col("l") == F.col("r"), F.array(left)).otherwise(F.array(left, right))).alias("e")
        weights = [c for c in self.edges.columns if c == "w"]  # not there before edges are weighed
        return self.edges.select(ends, *weights).select("e.*", *weights)


def _kinds(blocks: Blocks) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Kinds (side, codes, ids, code), numbers of blocks (block_id, code) and their cost (block_id, arcs), block_id the number."""
    if not blocks.redundancy_positive:
        raise ValueError("edge weights need blocks in which more shared blocks mean more similarity")
    numbers = coded(blocks.members.select("block_id").distinct(), ["block_id"])
    lists = blocks.members.join(numbers, "block_id").groupBy("side", "eid").agg(F.sort_array(F.collect_list("code")).alias("codes"))
    made = coded(lists.groupBy("side", "codes").agg(F.sort_array(F.collect_list("eid")).alias("ids")), ["side", "codes"])
    return made, numbers, blocks.stats().join(numbers, "block_id").select(F.col("code").alias("block_id"), (1.0 / F.col("cardinality")).alias("arcs"))


def _listed(made: DataFrame) -> tuple[DataFrame, DataFrame]:
    """kinds and entities of a KindGraph."""
    kinds = made.select("side", F.col("code").alias("kind"), "ids", F.size("ids").cast("long").alias("n"), F.size("codes").alias("b"))
    return kinds, made.select("side", F.explode("ids").alias("eid"), F.col("code").alias("kind"))


def kind_graph(blocks: Blocks, parts: tuple[DataFrame, DataFrame, DataFrame] | None = None) -> KindGraph:
    two = blocks.two_sided
    made, numbers, cost = parts or _kinds(blocks)
    kinds, entities = _listed(made)
    members = stage(made.select(F.explode("codes").alias("block_id"), "side", F.col("code").alias("eid")), "kinds")
    # A few blocks of few bytes may make most pairs: they are work rather than bytes.
    pairs = Blocks(members, two).stats().agg(F.sum("cardinality")).first()[0] or 0
    tasks = 0 if pairs < TASK_PAIRS else min(2000, max(3 * members.sparkSession.sparkContext.defaultParallelism, pairs // TASK_PAIRS))
    met = _met(members, Blocks(members, two), CHUNK if not tasks else SMALL_CHUNK, tasks=tasks).select(F.col("left_id").alias("l"), F.col("right_id").alias("r"), "block_id")
    if not two:
        within = kinds.where("n > 1").select(F.col("kind").alias("eid"))
        met = met.unionByName(members.join(within, "eid").select(F.col("eid").alias("l"), F.col("eid").alias("r"), "block_id"))
    met = met.join(cost, "block_id")
    edges = (met.repartition(tasks, "l", "r") if tasks else met).groupBy("l", "r").agg(F.count(F.lit(1)).alias("shared"), F.round(F.sum("arcs"), 9).alias("arcs"))
    side = lambda end, *cols: kinds.select(F.col("kind").alias(end), *[F.col(c).alias(end + c) for c in cols])
    pairs = F.when(F.col("l") == F.col("r"), F.expr("ln * (ln - 1) div 2")).otherwise(F.col("ln") * F.col("rn"))
    edges = stage(edges.join(side("l", "n", "b"), "l").join(side("r", "n", "b"), "r").withColumn("pairs", pairs), "kind_edges")
    graph = KindGraph(kinds, entities, edges, two)
    degree = stage(graph.ends().groupBy("kind").agg(F.sum("m").alias("d")), "degrees")
    nv = degree.join(kinds, "kind").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    nb = numbers.count()
    e = edges.join(degree.toDF("l", "ld"), "l").join(degree.toDF("r", "rd"), "r")
    log = lambda of, by: F.log(F.lit(of) / F.col(by))
    js = F.col("shared") / (F.col("lb") + F.col("rb") - F.col("shared"))
    weights = {"ARCS": F.col("arcs"), "CBS": F.col("shared").cast("double"), "JS": F.round(js, 9), "ECBS": F.round(F.col("shared") * log(nb, "lb") * log(nb, "rb"), 9), "EJS": F.round(js * log(nv, "ld") * log(nv, "rd"), 9)}
    graph.edges = stage(e.select("l", "r", "ln", "rn", "pairs", F.array(*[weights[s] for s in SCHEMES]).alias("w")), "weighed_kinds")
    return graph


def _each(df: DataFrame, *cols: str) -> DataFrame:
    """A row per scheme, with its weight as w."""
    named = [F.struct(F.lit(s).alias("scheme"), F.col("w")[i].alias("w"), *[F.col(c)[i].alias(c) for c in cols]) for i, s in enumerate(SCHEMES)]
    return df.select(*[c for c in df.columns if c not in ("w", *cols)], F.explode(F.array(*named)).alias("s")).select("*", "s.*").drop("s")


def pruning_counts(blocks: Blocks, gold: DataFrame) -> dict[tuple[str, str], tuple[int, int]]:
    """(scheme, algorithm) to the edges kept and the gold pairs among them, as prune() keeps them one by one."""
    parts = _kinds(blocks)
    total, n = blocks.members.agg(F.count(F.lit(1)), F.count_distinct("side", "eid")).first()
    k = max(1, (total or 0) // max(1, n) - 1)
    if (parts[0].agg(F.sum(F.size("codes"))).first()[0] or 0) <= kindtiles.SENT_MEMBERS:
        graph = KindGraph(*_listed(parts[0]), None, blocks.two_sided, kindtiles.Tiles(parts[0], parts[2], blocks.two_sided, k))
    else:
        graph = kind_graph(blocks, parts)
    of = lambda end: graph.entities.where(F.col("side") == (int(blocks.two_sided) if end == "right" else 0)).select(F.col("eid").alias(f"{end}_id"), F.col("kind").alias(f"{end}_kind"))
    known = gold.select("left_id", "right_id").join(of("left"), "left_id").join(of("right"), "right_id")
    if not blocks.two_sided:
        known = known.where("left_id < right_id")
    found = known.withColumns({"l": F.least("left_kind", "right_kind"), "r": F.greatest("left_kind", "right_kind")} if not blocks.two_sided else {"l": F.col("left_kind"), "r": F.col("right_kind")})
    found = graph.tiles.weighed(found) if graph.tiles else found.join(graph.edges.select("l", "r", "w"), ["l", "r"]).select("left_id", "right_id", "l", "r", "w")
    found = stage(found, "gold_edges")
    out = {(s, a): (0, 0) for s in SCHEMES for a in PRUNINGS}
    _by_mean(graph, found, out)
    _by_nearest(graph, gold, k, out)
    _heaviest(graph, found, (total or 0) // 2, out)
    return out


def _by_mean(graph: KindGraph, found: DataFrame, out: dict) -> None:
    mean = lambda m: F.array(*[F.round(F.sum(F.col("w")[i] * F.col(m)) / F.sum(m), 9) for i in range(len(SCHEMES))])
    rows = found.select("l", "r", "w", F.lit(0).cast("long").alias("pairs"), F.lit(1).alias("hits"))
    if graph.tiles:
        own, kept = stage(graph.tiles.own_means(), "means"), graph.tiles.kept_by_mean()
        whole = found.sparkSession.createDataFrame([(graph.tiles.graph.whole.tolist(),)], "whole array<double>")
    else:
        own, kept = stage(graph.ends().where("m > 0").groupBy("kind").agg(mean("m").alias("mean")), "means"), {}
        whole = graph.edges.agg(mean("pairs").alias("whole"))
        rows = rows.unionByName(graph.edges.select("l", "r", "w", "pairs", F.lit(0).alias("hits")))
    rows = rows.join(own.toDF("l", "lm"), "l").join(own.toDF("r", "rm"), "r").crossJoin(F.broadcast(whole))
    left, right = F.col("w") >= F.col("lm"), F.col("w") >= F.col("rm")
    above = {"WEP": F.col("w") >= F.col("whole"), "WNP": left | right, "ReWNP": left & right}
    sums = [F.sum(F.when(cond, F.col(c)).otherwise(0)).alias(f"{a}_{c}") for a, cond in above.items() for c in ("pairs", "hits")]
    for r in _each(rows, "lm", "rm", "whole").groupBy("scheme").agg(*sums).collect():
        for a in above:
            out[r["scheme"], a] = (int(r[f"{a}_pairs"]), int(r[f"{a}_hits"]))
    for (i, a), n in kept.items():
        out[SCHEMES[i], a] = (n, out[SCHEMES[i], a][1])


def _by_nearest(graph: KindGraph, gold: DataFrame, k: int, out: dict) -> None:
    """An entity's neighbours in order of weight, then id: its kind's list, without itself."""
    at = Window.partitionBy("scheme", "kind")
    # Kinds behind k + 1 others by weight, then least id, have no entity among the first k + 1: most go before the shuffle.
    if graph.tiles:
        near = graph.tiles.sums.where("what = 1").select(F.element_at(F.array(*map(F.lit, SCHEMES)), F.col("scheme") + 1).alias("scheme"), "kind", "other", "w")
    else:
        first = stage(graph.kinds.select(F.col("kind").alias("other"), F.col("ids")[0].alias("first")), "first_ids")
        ends = _each(graph.ends().select("kind", "other", "w").join(first, "other"))
        near = ends.withColumn("r", F.row_number().over(at.orderBy(F.desc("w"), "first"))).where(F.col("r") <= k + 1)
    firsts = graph.kinds.select(F.col("kind").alias("other"), F.slice("ids", 1, k + 1).alias("ids"))
    near = near.join(firsts, "other").select("scheme", "kind", "w", F.explode("ids").alias("eid"))
    near = near.withColumn("place", F.row_number().over(at.orderBy(F.desc("w"), "eid"))).where(F.col("place") <= k + 1)
    tops = near.groupBy("scheme", "kind").agg(F.sort_array(F.collect_list(F.struct("place", "eid"))).alias("top"))
    mine = graph.entities.join(stage(tops.select("scheme", "kind", F.col("top.eid").alias("top")), "nearest"), "kind")
    other = F.col("top") if graph.two_sided else F.array_remove("top", F.col("eid"))
    picks = mine.select("scheme", "side", "eid", F.explode(F.slice(other, 1, k)).alias("other"))
    first = (F.col("side") == 0) if graph.two_sided else (F.col("eid") < F.col("other"))
    ends_of = [F.when(first, F.col(a)).otherwise(F.col(b)).alias(c) for a, b, c in (("eid", "other", "left_id"), ("other", "eid", "right_id"))]
    pairs = picks.select("scheme", *ends_of).groupBy("scheme", "left_id", "right_id").agg(F.count(F.lit(1)).alias("ends"))
    pairs = pairs.join(gold.select("left_id", "right_id", F.lit(1).alias("g")), ["left_id", "right_id"], "left")
    both, hit = F.col("ends") == 2, F.col("g").isNotNull()
    for r in pairs.groupBy("scheme").agg(F.count(F.lit(1)), F.count_if(hit), F.count_if(both), F.count_if(both & hit)).collect():
        out[r[0], "CNP"], out[r[0], "ReCNP"] = (r[1], r[2]), (r[3], r[4])


def _heaviest(graph: KindGraph, found: DataFrame, k: int, out: dict) -> None:
    """The k heaviest edges; among those of the last weight, the first by ids."""
    upto = Window.partitionBy("scheme").orderBy(F.desc("w"))
    if graph.tiles:
        each = graph.tiles.sums.where("what = 2").select(F.element_at(F.array(*map(F.lit, SCHEMES)), F.col("scheme") + 1).alias("scheme"), "w", "n")
    else:
        each = _each(graph.edges.select(F.col("pairs").alias("n"), "w"))
    sums = stage(each.groupBy("scheme", "w").agg(F.sum("n").alias("n")).withColumn("upto", F.sum("n").over(upto)), "weights")
    last = {r["scheme"]: r for r in sums.where(F.col("upto") >= k).groupBy("scheme").agg(F.max_by(F.struct("w", "n", "upto"), "w").alias("r")).select("scheme", "r.*").collect()}
    most = {r[0]: int(r[1]) for r in sums.groupBy("scheme").agg(F.max("upto")).collect()}
    hits = stage(_each(found), "gold_weights")
    for i, s in enumerate(SCHEMES):
        mine = hits.where(F.col("scheme") == s)
        kept = F.lit(k > 0)
        if k > 0 and s in last:
            w, rest = last[s]["w"], k - (last[s]["upto"] - last[s]["n"])
            kept = F.col("w") >= w
            if rest < last[s]["n"] and not mine.where(F.col("w") == w).isEmpty():
                left, right = _cut(graph, i, w, rest)
                kept = (F.col("w") > w) | ((F.col("w") == w) & ((F.col("left_id") < left) | ((F.col("left_id") == left) & (F.col("right_id") <= right))))
        out[s, "CEP"] = (min(k, most.get(s, 0)), mine.where(kept).count())


def _cut(graph: KindGraph, scheme: int, weight: float, rest: int) -> tuple[int, int]:
    """The pair that is number `rest` by ids of the pairs of all edges of a weight."""
    ids = lambda end: graph.kinds.select(F.col("kind").alias(end), F.col("ids").alias(end + "ids"))
    counted = graph.tiles is not None and graph.two_sided  # of each left entity, without its partners
    e = graph.edges.where(F.col("w")[scheme] == weight).select("l", "r") if graph.tiles is None else graph.tiles.tied(scheme, weight)
    if counted:
        counts = graph.entities.where("side = 0").join(e.toDF("kind", "n"), "kind").select(F.col("eid").alias("left_id"), "n")
        low, rest = _left_of(stage(counts, "tied_lefts"), rest)
        own = graph.entities.where((F.col("side") == 0) & (F.col("eid") == low)).first()["kind"]
        partners = graph.tiles.tied(scheme, weight, own).join(ids("r"), "r").select(F.explode("rids").alias("right_id"))
        return low, partners.orderBy("right_id").limit(int(rest)).agg(F.max("right_id")).first()[0]
    e = e.join(ids("l"), "l").join(ids("r"), "r")
    ways = e.select(F.col("lids").alias("from"), F.col("rids").alias("to"))
    if not graph.two_sided:
        ways = ways.unionByName(e.where("l != r").select(F.col("rids").alias("from"), F.col("lids").alias("to")))
    each = ways.select(F.explode("from").alias("left_id"), "to")
    behind = F.col("to") if graph.two_sided else F.filter("to", lambda x: x > F.col("left_id"))
    counts = stage(each.select("left_id", F.size(behind).cast("long").alias("n")).groupBy("left_id").agg(F.sum("n").alias("n")).where("n > 0"), "tied_lefts")
    low, rest = _left_of(counts, rest)
    partners = each.where(F.col("left_id") == low).select(F.explode(behind).alias("right_id"))
    return low, partners.orderBy("right_id").limit(int(rest)).agg(F.max("right_id")).first()[0]


def _left_of(counts: DataFrame, rest: int) -> tuple[int, int]:
    """The left end of pair number `rest`, and its number among the pairs of that end."""
    low, high = counts.agg(F.min("left_id"), F.max("left_id")).first()
    while low < high:  # 4096 ranges of ids a round
        width = (high - low) // 4096 + 1
        ranges = counts.where(F.col("left_id").between(low, high)).groupBy(F.expr(f"(left_id - {low}) div {width}").alias("at")).agg(F.sum("n").alias("n")).orderBy("at").collect()
        for r in ranges:
            if rest <= r["n"]:
                low, high = low + r["at"] * width, min(high, low + r["at"] * width + width - 1)
                break
            rest -= r["n"]
    return low, rest
