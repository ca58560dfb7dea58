"""Block building: keys become blocks of the entities that share them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blockloom.functions import keys as K
from blockloom.operators.components import components
from blockloom.operators.gramgraph import edges_from, first_grams, graph_sizes
from blockloom.operators.rank import global_rank
from blockloom.scratch import cut, stage
from blockloom.sources.profiles import Profiles


@dataclass
class Blocks:
    """members (block_id, side, eid), distinct; only blocks with at least one comparison.

    redundancy_positive: more shared blocks mean more similar entities, which graph weights rely on.
    sized: stats() of exactly these members, where they are known without counting members.
    """

    members: DataFrame
    two_sided: bool = False
    redundancy_positive: bool = True
    sized: DataFrame | None = None

    def stats(self) -> DataFrame:
        """block_id, n0, n1, size, cardinality; where they came with the blocks, these."""
        if self.sized is not None:
            return self.sized
        s = self.members.groupBy("block_id").agg(F.count_if(F.col("side") == 0).alias("n0"), F.count_if(F.col("side") == 1).alias("n1"))
        return _sized(s, self.two_sided)

    def keep(self, members: DataFrame) -> Blocks:
        """The same kind of blocks with other members; blocks left without a comparison go."""
        b = replace(self, members=members, sized=None)
        good = b.stats().where("cardinality > 0").select("block_id")
        return replace(b, members=members.join(good, "block_id", "left_semi"))


def _sized(s: DataFrame, two_sided: bool) -> DataFrame:
    size = F.col("n0") + F.col("n1")
    card = F.col("n0") * F.col("n1") if two_sided else F.expr("(n0 + n1) * (n0 + n1 - 1) div 2")
    return s.withColumn("size", size).withColumn("cardinality", card)


def key_table(profiles: Profiles, extract: Callable[[Column], Column] | None = None) -> DataFrame:
    """(side, eid, key), distinct. extract: token to array of keys; none takes the tokens themselves."""
    if extract is None and (sets := _sets_of_rows(profiles)) is not None:
        return sets.select("side", "eid", F.explode("keys").alias("key"))
    made = K.tokens("value") if extract is None else K.of_tokens("value", extract)
    return profiles.values.select("side", "eid", F.explode(made).alias("key")).distinct()


def _sets_of_rows(profiles: Profiles) -> DataFrame | None:
    """The token sets row by row if they came with the profiles, or there is one name and no entity has two values; otherwise none."""
    if profiles.sets is not None:
        return profiles.sets
    v = profiles.values
    if v.agg(F.min("attr") != F.max("attr")).first()[0] or not v.groupBy("side", "eid").agg(F.count(F.lit(1)).alias("rows")).where("rows > 1").isEmpty():
        return None
    return v.select("side", "eid", K.tokens("value").alias("keys"))


def key_sets(profiles: Profiles) -> DataFrame:
    """(side, eid, keys): the distinct tokens of each entity; not shuffled where no entity has two values."""
    sets = _sets_of_rows(profiles)
    if sets is not None:
        return sets
    return profiles.values.groupBy("side", "eid").agg(F.array_distinct(F.flatten(F.collect_list(K.tokens("value")))).alias("keys"))


def key_blocks(keys: DataFrame, two_sided: bool, size_max: int | None = None) -> Blocks:
    """A block for every key with a comparison; size_max is applied in the same aggregation."""
    s = keys.groupBy("key").agg(F.count_if(F.col("side") == 0).alias("n0"), F.count_if(F.col("side") == 1).alias("n1"))
    s = _sized(s, two_sided).where("cardinality > 0")
    if size_max is not None:
        s = s.where(F.col("size") <= size_max)
    members = keys.join(s.select("key"), "key", "left_semi")
    return Blocks(members.select(F.col("key").alias("block_id"), "side", "eid"), two_sided, sized=s.withColumnRenamed("key", "block_id"))


def token_blocks(profiles: Profiles) -> Blocks:
    return key_blocks(key_table(profiles), profiles.two_sided)


def qgram_blocks(profiles: Profiles, q: int = 6) -> Blocks:
    return key_blocks(key_table(profiles, lambda t: K.qgrams(t, q)), profiles.two_sided)


def qgram_combination_blocks(profiles: Profiles, q: int = 6, threshold: float = 0.95, long_from: int = 16) -> Blocks:
    """All combinations of every token; those of tokens of long_from or more q-grams are streamed instead of held in arrays."""
    tokens = profiles.values.select("side", "eid", F.explode(K.tokens("value")).alias("token")).distinct()
    grams = F.length("token") - q + 1
    short = tokens.where(grams < long_from).select("side", "eid", F.explode(K.qgram_combinations(F.col("token"), q, threshold)).alias("key"))
    types = {f.name: f.dataType.simpleString() for f in tokens.schema}
    long = tokens.where(grams >= long_from).mapInPandas(K.long_combinations(q, threshold), f"side {types['side']}, eid {types['eid']}, key string")
    # Staged: the keys are read twice, and those of long tokens are many.
    return key_blocks(stage(short.unionByName(long).distinct(), "combinations"), profiles.two_sided)


def suffix_blocks(profiles: Profiles, least: int = 6, size_max: int = 53) -> Blocks:
    return key_blocks(key_table(profiles, lambda t: K.suffixes(t, least)), profiles.two_sided, size_max)


def substring_blocks(profiles: Profiles, least: int = 6, size_max: int = 39) -> Blocks:
    return key_blocks(key_table(profiles, lambda t: K.substrings(t, least)), profiles.two_sided, size_max)


def column_key_blocks(profiles: Profiles, attrs: list[str]) -> Blocks:
    """Contrast: keys from chosen attributes' whole values only."""
    keys = profiles.values.where(F.col("attr").isin(attrs)).select("side", "eid", F.concat_ws(":", "attr", F.lower("value")).alias("key")).distinct()
    return key_blocks(keys, profiles.two_sided)


def key_window_blocks(profiles: Profiles, w: int = 2) -> Blocks:
    """Shared keys in order; every w neighbouring keys are one block of all their entities."""
    b = token_blocks(profiles)
    ranked = global_rank(b.members.withColumnRenamed("block_id", "key"), ["key"], dense=True)
    n = ranked.agg(F.max("rank")).first()[0] or 0
    last = max(1, n - w + 1)
    first = F.greatest(F.col("rank") - (w - 1), F.lit(1))
    windows = ranked.withColumn("window", F.explode(F.sequence(first, F.greatest(first, F.least("rank", F.lit(last))))))
    members = windows.where(F.col("window") <= last).select(F.format_string("%012d", "window").alias("block_id"), "side", "eid").distinct()
    return Blocks(members, profiles.two_sided).keep(members)


def entity_window_blocks(profiles: Profiles, w: int = 4) -> Blocks:
    """Entities in the order of their shared keys; a window of w places is a block."""
    b = token_blocks(profiles)
    ranked = global_rank(b.members.withColumnRenamed("block_id", "key"), ["key", "eid", "side"])
    n = ranked.agg(F.max("rank")).first()[0] or 0
    last = max(1, n - w + 1)
    first = F.greatest(F.col("rank") - (w - 1), F.lit(1))
    windows = ranked.withColumn("window", F.explode(F.sequence(first, F.greatest(first, F.least("rank", F.lit(last))))))
    members = windows.where(F.col("window") <= last).select(F.format_string("%012d", "window").alias("block_id"), "side", "eid").distinct()
    return Blocks(members, profiles.two_sided, False).keep(members)


def _units(profiles: Profiles, model: str) -> DataFrame:
    """(side, attr, units): the characters or tokens of each value that has any."""
    value = F.lower("value")
    units = F.filter(F.split(value, ""), lambda c: c != "") if model[0] == "C" else F.filter(F.split(value, K.SPLIT), lambda t: t != "")
    return profiles.values.withColumn("units", units).where(F.size("units") > 0).select("side", "attr", "units")


def _features(profiles: Profiles, model: str) -> DataFrame:
    """(side, attr, gram, weight) of a model without graphs: C or T, n, G."""
    n, joiner = int(model[1]), "" if model[0] == "C" else " "
    # A value of fewer than n units is one gram.
    grams = F.transform(F.sequence(F.lit(1), F.greatest(F.size("units") - n + 1, F.lit(1))), lambda i: F.array_join(F.slice("units", i, n), joiner))
    return _units(profiles, model).select("side", "attr", F.explode(grams).alias("gram")).groupBy("side", "attr", "gram").agg(F.count(F.lit(1)).cast("double").alias("weight"))


def _graph_features(profiles: Profiles, model: str) -> tuple[DataFrame, DataFrame]:
    """Edges (side, attr, gram, weight) of n-gram graphs, and (side, attr, n): all edges of a name.

    Of two collections, those edges of side 1 are left out whose first gram begins none of side 0, if side 0 has few.
    """
    n, joiner = int(model[1]), "" if model[0] == "C" else " "
    base = _units(profiles, model)
    edges = edges_from(base, n, joiner)
    if profiles.two_sided and (first := first_grams(base.where("side = 0"), n)) is not None:
        edges = edges_from(base.where("side = 0"), n, joiner).unionByName(edges_from(base.where("side = 1"), n, joiner, first))
    counts = base.groupBy("side", "attr").agg(F.count(F.lit(1)).alias("values"))
    got = edges.groupBy("side", "attr", "gram").agg(F.count(F.lit(1)).alias("n"))
    got = got.join(counts, ["side", "attr"]).select("side", "attr", "gram", (F.col("n") / F.col("values")).alias("weight"))
    return stage(got, "graph_edges"), stage(graph_sizes(base, n), "graph_sizes")


def attribute_similarity(profiles: Profiles, model: str = "T1G") -> DataFrame:
    """(side1, attr1, side2, attr2, sim > 0) of attribute names that share a gram; rounded to 9 places.

    CnG: Jaccard of character n-gram sets. TnG: cosine of token n-gram counts.
    CnGG and TnGG: value similarity of n-gram graphs, whose edges link grams at most n apart.
    """
    graph = model.endswith("GG")
    if graph:
        f, own = _graph_features(profiles, model)
    else:
        f = _features(profiles, model)
        own = f.groupBy("side", "attr").agg(F.count(F.lit(1)).alias("n"), F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("norm"))
    a = f.select(*[F.col(c).alias(c + "1") for c in ("side", "attr", "weight")], "gram")
    b = f.select(*[F.col(c).alias(c + "2") for c in ("side", "attr", "weight")], "gram")
    apart = F.col("side1") != F.col("side2") if profiles.two_sided else F.col("attr1") != F.col("attr2")
    both = a.join(b, "gram").where(apart).groupBy("side1", "attr1", "side2", "attr2")
    sums = both.agg(F.count(F.lit(1)).alias("shared"), F.sum(F.col("weight1") * F.col("weight2")).alias("dot"), F.sum(F.least("weight1", "weight2") / F.greatest("weight1", "weight2")).alias("match"))
    o1 = own.select(*[F.col(c).alias(c + "1") for c in own.columns])
    o2 = own.select(*[F.col(c).alias(c + "2") for c in own.columns])
    s = sums.join(o1, ["side1", "attr1"]).join(o2, ["side2", "attr2"])
    if graph:
        sim = F.col("match") / F.greatest("n1", "n2")
    elif model[0] == "C":
        sim = F.col("shared") / (F.col("n1") + F.col("n2") - F.col("shared"))
    else:
        sim = F.col("dot") / (F.col("norm1") * F.col("norm2"))
    return s.select("side1", "attr1", "side2", "attr2", F.round(sim, 9).alias("sim"))


def attribute_clusters(profiles: Profiles, model: str = "T1G") -> DataFrame:
    """(side, attr, cluster): each name is linked with its most similar one; clusters are what links reach.

    Names without a link share one glue cluster, "~". A cluster is named by its least member.
    """
    sim = cut(attribute_similarity(profiles, model))
    best = sim.withColumn("r", F.row_number().over(Window.partitionBy("side1", "attr1").orderBy(F.desc("sim"), "attr2", "side2"))).where("r = 1")
    names = profiles.values.select("side", "attr").distinct()
    ids = cut(names.withColumn("id", F.dense_rank().over(Window.orderBy("attr", "side")).cast("long")))
    link = best.join(ids.select(F.col("side").alias("side1"), F.col("attr").alias("attr1"), F.col("id").alias("left_id")), ["side1", "attr1"]).join(
        ids.select(F.col("side").alias("side2"), F.col("attr").alias("attr2"), F.col("id").alias("right_id")), ["side2", "attr2"])
    comp = components(link.select("left_id", "right_id"), one_task_up_to=200_000)
    named = ids.join(comp, F.col("id") == F.col("node"), "left")
    rep = ids.select(F.col("id").alias("component"), F.concat_ws("#", "attr", F.col("side").cast("string")).alias("name"))
    return named.join(rep, "component", "left").select("side", "attr", F.coalesce("name", F.lit("~")).alias("cluster"))


def attribute_cluster_blocks(profiles: Profiles, model: str = "T1GG") -> Blocks:
    """Token blocks within clusters of attribute names."""
    clusters = attribute_clusters(profiles, model)
    tokens = profiles.values.select("side", "eid", "attr", F.explode(K.tokens("value")).alias("token"))
    keys = tokens.join(clusters, ["side", "attr"]).select("side", "eid", F.concat_ws("|", "cluster", "token").alias("key")).distinct()
    return key_blocks(keys, profiles.two_sided)
