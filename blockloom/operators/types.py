"""Typed token blocks: types are merged cliques of tokens that occur together.

Tokens a and b are linked when both P(a|b) and P(b|a) exceed theta. Maximal
cliques of links are merged while two overlap (Jaccard, or share of the
smaller) by more than epsilon. An entity has a type when it has one of its
tokens; tokens make blocks within types, without stop words.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.operators.blocks import Blocks, key_blocks, key_table
from blockloom.operators.components import components
from blockloom.scratch import cut
from blockloom.sources.profiles import Profiles

ONE_TASK = 200_000  # links of types that one task merges at once


def token_links(keys: DataFrame, theta: float) -> DataFrame:
    """(a, b), a < b, of linked tokens."""
    df = keys.groupBy("key").agg(F.count(F.lit(1)).alias("n"))
    k = keys.join(df, "key")
    a = k.select("side", "eid", F.col("key").alias("a"), F.col("n").alias("na"))
    b = k.select("side", "eid", F.col("key").alias("b"), F.col("n").alias("nb"))
    # Co-occurrence is at most the smaller frequency: tokens of unlike frequency can't be linked.
    met = a.join(b, ["side", "eid"]).where((F.col("a") < F.col("b")) & (F.least("na", "nb") > theta * F.greatest("na", "nb")))
    return met.groupBy("a", "b", "na", "nb").agg(F.count(F.lit(1)).alias("co")).where(F.col("co") > theta * F.greatest("na", "nb")).select("a", "b")


def maximal_cliques(graph: dict[str, set[str]], must: str | None = None):
    """Maximal cliques (with pivoting); must: only those whose least vertex it is."""

    def extend(clique, cand, seen):
        if not cand and not seen:
            yield frozenset(clique)
            return
        pivot = max(sorted(cand | seen), key=lambda v: len(graph[v] & cand))
        for v in sorted(cand - graph[pivot]):
            yield from extend([*clique, v], cand & graph[v], seen & graph[v])
            cand = cand - {v}
            seen = seen | {v}

    if must is None:
        yield from extend([], set(graph), set())
    else:
        near = graph[must]
        yield from extend([must], {v for v in near if v > must}, {v for v in near if v < must})


def token_types(keys: DataFrame, theta: float, epsilon: float, overlap: str = "jaccard") -> DataFrame:
    """(type_id, token); tokens without links are types of their own."""
    links = cut(token_links(keys, theta))
    both = links.union(links.select("b", "a"))
    # A vertex's task has the links among its neighbours.
    near = both.groupBy("a").agg(F.sort_array(F.collect_set("b")).alias("near"))
    among = both.withColumnRenamed("a", "root").join(near.withColumnRenamed("a", "b"), "b").select("root", "b", "near")

    def cliques(pdf: pd.DataFrame) -> pd.DataFrame:
        root = pdf["root"].iloc[0]
        mine = set(pdf["b"])
        graph = {b: (set(n) & mine) | {root} for b, n in zip(pdf["b"], pdf["near"], strict=True)}
        graph[root] = mine
        return pd.DataFrame({"tokens": pd.Series([sorted(c) for c in maximal_cliques(graph, root)], dtype=object)})

    types = cut(among.groupBy("root").applyInPandas(cliques, "tokens array<string>").select(F.array_join("tokens", " ").alias("name"), "tokens"))
    while True:  # every round but the last merges types, so it ends
        each = types.select("name", F.size("tokens").alias("n"), F.explode("tokens").alias("t"))
        met = each.alias("x").join(each.alias("y"), F.col("x.t") == F.col("y.t")).where("x.name < y.name").groupBy(F.col("x.name").alias("p"), F.col("y.name").alias("q"), F.col("x.n").alias("np"), F.col("y.n").alias("nq")).agg(F.count(F.lit(1)).alias("m"))
        share = F.col("m") / (F.least("np", "nq") if overlap == "min" else F.col("np") + F.col("nq") - F.col("m"))
        merge = cut(met.where(share > epsilon).select("p", "q"))
        if merge.isEmpty():
            break
        ids = cut(types.select("name", F.xxhash64("name").alias("id")))
        comp = components(merge.join(ids.select(F.col("name").alias("p"), F.col("id").alias("left_id")), "p").join(ids.select(F.col("name").alias("q"), F.col("id").alias("right_id")), "q").select("left_id", "right_id"), one_task_up_to=ONE_TASK)
        grouped = types.join(ids, "name").join(comp, F.col("id") == F.col("node"), "left").withColumn("g", F.coalesce("component", "id"))
        types = cut(grouped.groupBy("g").agg(F.sort_array(F.array_distinct(F.flatten(F.collect_list("tokens")))).alias("tokens")).select(F.array_join("tokens", " ").alias("name"), "tokens"))
    linked = types.select(F.md5("name").alias("type_id"), F.explode("tokens").alias("token"))
    alone = keys.select(F.col("key").alias("token")).distinct().join(linked.select("token").distinct(), "token", "left_anti")
    return linked.unionByName(alone.select(F.md5("token").alias("type_id"), "token"))


def typed_token_blocks(profiles: Profiles, theta: float = 0.2, epsilon: float = 0.6, max_key_share: float = 0.5, overlap: str = "jaccard") -> tuple[Blocks, DataFrame]:
    """Blocks keyed by type and token, and the types."""
    keys = cut(key_table(profiles))
    n = keys.select("side", "eid").distinct().count()
    df = keys.groupBy("key").agg(F.count(F.lit(1)).alias("df")).where(F.col("df") <= max_key_share * n)
    keys = cut(keys.join(df.select("key"), "key", "left_semi").select("side", "eid", "key"))
    types = cut(token_types(keys, theta, epsilon, overlap))
    has = keys.join(types.withColumnRenamed("token", "key"), "key").select("side", "eid", "type_id").distinct()
    typed = keys.join(has, ["side", "eid"]).select("side", "eid", F.concat_ws("|", "type_id", "key").alias("key"))
    return key_blocks(typed, profiles.two_sided), types
