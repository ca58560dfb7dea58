"""Workloads on the given tables: profiles with known duplicates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from blockloom.operators.blocks import key_sets
from blockloom.operators.components import components
from blockloom.operators.similarity import SENT_IDS
from blockloom.plans.measures import near_copies, near_links
from blockloom.scratch import cut, stage
from blockloom.sources import profiles as P


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").join(table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))


def draw(*parts) -> Column:
    """A 32-bit number from md5 of the parts; any engine can compute it."""
    text = F.concat_ws("|", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def _edited(value: Column, d: Column) -> Column:
    """One edit of a value: a character dropped, doubled or replaced, neighbours swapped, or the first word dropped."""
    at = (d % F.greatest(F.length(value), F.lit(1)) + 1).cast("int")
    kind = F.shiftright(d, 8) % 5
    head, tail = F.substr(value, F.lit(1), at - 1), F.substr(value, at + 1)
    char = F.substr(value, at, F.lit(1))
    return (F.when(kind == 0, F.concat(head, tail)).when(kind == 1, F.concat(head, char, char, tail)).when(kind == 2, F.concat(head, F.lit("x"), tail))
            .when(kind == 3, F.concat(head, F.substr(tail, F.lit(1), F.lit(1)), char, F.substr(tail, F.lit(2)))).otherwise(F.regexp_replace(value, r"^\S+\s+", "")))


def noisy_copies(values: DataFrame, copies: Column, seed: int = 42, edits_per_value: int = 3, edits_per_entity: int = 10, stride: int = 64) -> tuple[DataFrame, DataFrame]:
    """(values, gold): each entity with its noisy copies under new ids eid * stride + copy; copies (of eid) gives their number.

    A value gets up to edits_per_value edits, an entity at most edits_per_entity (later attributes by name get none).
    """
    v = values.withColumn("copy", F.explode(F.sequence(F.lit(0), F.least(copies, F.lit(stride - 1)).cast("int"))))
    n = F.when(F.col("copy") == 0, 0).otherwise(draw(F.col("eid"), F.col("copy"), F.col("attr"), "n", seed) % (edits_per_value + 1))
    spent = F.sum("__n").over(Window.partitionBy("side", "eid", "copy").orderBy("attr", "value").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    v = v.withColumn("__n", n)
    v = v.withColumn("__n", F.when(spent <= edits_per_entity, F.col("__n")).otherwise(0))
    # A fold over the edits: nested column expressions would repeat the value at every level.
    edits = F.filter(F.sequence(F.lit(0), F.lit(edits_per_value - 1)), lambda k: k < F.col("__n"))
    out = F.aggregate(edits, F.col("value"), lambda text, k: _edited(text, draw(F.col("eid"), F.col("copy"), F.col("attr"), k, seed)))
    made = v.select("side", F.col("eid").alias("__base"), (F.col("eid") * stride + F.col("copy")).alias("eid"), "attr", out.alias("value"))
    ids = made.select("__base", "eid").distinct()
    gold = ids.select("__base", F.col("eid").alias("left_id")).join(ids.select("__base", F.col("eid").alias("right_id")), "__base").where("left_id < right_id").select("left_id", "right_id")
    return made.drop("__base").where(F.trim("value") != ""), gold


CUSTOMER_ATTRS = ["c_name", "c_mktsegment", "n_name", "c_acctbal"]


def short(spark: SparkSession, sf_dir: str):
    """Customers, two in three with one noisy copy: few pairs per entity."""
    v = P.from_columns(customers(spark, sf_dir), "c_custkey", CUSTOMER_ATTRS)
    v, gold = noisy_copies(v, F.when(draw(F.col("eid"), "copies", 1) % 3 < 2, 1).otherwise(0))
    return P.one_collection(cut(v)), cut(gold)


def sparse(spark: SparkSession, sf_dir: str):
    """Suppliers, one in seven with a noisy copy: few duplicates."""
    s = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    v, gold = noisy_copies(P.from_columns(s, "s_suppkey", ["s_name", "n_name", "r_name", "s_acctbal"]), F.when(draw(F.col("eid"), "copies", 2) % 7 == 0, 1).otherwise(0))
    return P.one_collection(cut(v)), cut(gold)


def heavy(spark: SparkSession, sf_dir: str):
    """Parts in large clusters: every fortieth part's draw gives up to 25 copies."""
    v = P.from_columns(table(spark, sf_dir, "part"), "p_partkey", ["p_name", "p_brand", "p_type", "p_size", "p_retailprice"])
    v, gold = noisy_copies(v, F.when(draw(F.col("eid"), "big", 3) % 40 == 0, draw(F.col("eid"), "copies", 3) % 26).otherwise(0))
    return P.one_collection(cut(v)), cut(gold)


def wide(spark: SparkSession, sf_dir: str):
    """Documents, one attribute per line; gold: near copies by token Jaccard."""
    docs = table(spark, sf_dir, "documents")
    p = P.one_collection(P.from_lines(docs, "doc_id", "text"))
    return p, cut(near_copies(key_sets(p)))


def two(spark: SparkSession, sf_dir: str):
    """Benchmark passages against documents; gold: the passage stands in the text."""
    docs, bench = table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")
    p = P.two_collections(P.from_columns(bench, "item_id", ["text"]), P.from_lines(docs, "doc_id", "text"))
    # The benchmark is a small fixed set of passages.
    gold = bench.select(F.col("item_id").alias("left_id"), F.col("text").alias("passage")).join(docs.select(F.col("doc_id").alias("right_id"), "text"), F.contains("text", "passage")).select("left_id", "right_id")
    return p, cut(gold)


def hetero(spark: SparkSession, sf_dir: str):
    """Two collections of documents: first and last of each near-copy group, names by language and line."""
    docs = table(spark, sf_dir, "documents")
    # The tokens of a text are those of its lines.
    sets = key_sets(P.one_collection(P.from_columns(P.spread(docs.select("doc_id", "text")), "doc_id", ["text"])))
    groups = components(near_links(sets), one_task_up_to=1_000_000).groupBy("component").agg(F.min("node").alias("left_id"), F.max("node").alias("right_id"))
    gold = cut(groups.select("left_id", "right_id"))
    ends = gold.select(F.explode(F.array(F.struct(F.col("left_id").alias("eid"), F.lit(0).alias("side")), F.struct(F.col("right_id").alias("eid"), F.lit(1).alias("side")))).alias("e")).select("e.*")
    lone = docs.select(F.col("doc_id").cast("long").alias("eid")).distinct().join(ends.select("eid"), "eid", "left_anti").where("eid % 2 in (0, 1)")
    ends = stage(ends.unionByName(lone.select("eid", (F.col("eid") % 2).cast("int").alias("side"))), "sides")
    # Ids travel to the texts, not texts to the ids.
    side = F.broadcast(ends) if ends.count() <= SENT_IDS else ends
    lines = P.from_lines(docs, "doc_id", "text", led_by="lang").drop("side").join(side, "eid").select("side", "eid", "attr", "value")
    return P.Profiles(lines, True, sets.drop("side").join(side, "eid").select("side", "eid", "keys")), gold


def mirrored(spark: SparkSession, sf_dir: str):
    """Two collections of suppliers, the second under other ids and without balances; gold: the same supplier."""
    s = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).withColumn("other", F.col("s_suppkey") + 1_000_000)
    p = P.two_collections(P.from_columns(s, "s_suppkey", ["s_name", "n_name", "s_acctbal"]), P.from_columns(s, "other", ["s_name", "n_name"]))
    return p, s.select(F.col("s_suppkey").alias("left_id"), F.col("other").alias("right_id"))


def scale(spark: SparkSession, sf_dir: str, n: int):
    """About n profiles of twelve attributes, 40 % of them noisy copies, at most 9 per original."""
    c = customers(spark, sf_dir).join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    o = table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.min_by(F.struct("o_orderkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"), "o_orderkey").alias("o")).select("o_custkey", "o.*")
    i = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.min_by(F.struct("l_shipdate", "l_quantity", "l_extendedprice"), "l_linenumber").alias("i")).select("l_orderkey", "i.*")
    base = c.join(o, F.col("c_custkey") == F.col("o_custkey"), "left").join(i, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    have, originals = max(1, base.count()), int(n * 0.6)
    times = -(-originals // have)
    base = base.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).withColumn("id", F.col("c_custkey") * times + F.col("k")).withColumn("c_name", F.concat_ws(" ", "c_name", F.col("k").cast("string")))
    base = base.where(draw(F.col("id"), "in", n) % (have * times) < originals)
    v = P.from_columns(base, "id", ["c_name", "c_mktsegment", "c_acctbal", "n_name", "r_name", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority", "l_shipdate", "l_quantity", "l_extendedprice"])
    # A truncated geometric number of copies, two thirds of an entity's number on average.
    d = draw(F.col("eid"), "copies", 9) % 10000
    copies = sum((F.when(d < int(10000 * 0.39 * 0.42**k), 1).otherwise(0) for k in range(9)), F.lit(0))
    v, gold = noisy_copies(v, copies)
    return P.one_collection(cut(v)), cut(gold)


WORKLOADS = {"short": short, "sparse": sparse, "heavy": heavy, "wide": wide, "two": two, "hetero": hetero}
