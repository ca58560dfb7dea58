"""Exact deduplication through a persistent digest index.

The index is a table of one row per distinct text digest, bucketed and sorted
by digest. A batch is reduced to one row per digest, sort-merge anti-joined
with the index, and what is new is appended.

Defined results
    null text counts as empty; empty texts are equal to each other.
    Texts are equal when identical after lower-casing A-Z.
    Of equal texts in one batch the row with the largest id stays (null is
    smallest); of fully repeated rows (same id, same text) one stays.
    A digest that an earlier batch indexed stays with that batch's row.
    Empty input gives an empty result. Other columns are carried, never read.
"""

from __future__ import annotations

import string
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from blockloom.scratch import remove, scratch_dir, stage

HOT_MOST = 4096


def normalised(text: Column | str) -> Column:
    """A-Z lower-cased, null as empty."""
    col = F.col(text) if isinstance(text, str) else text
    return F.translate(F.coalesce(col, F.lit("")), string.ascii_uppercase, string.ascii_lowercase)


def digest(text: Column | str) -> Column:
    return F.sha2(normalised(text), 256)


class DigestIndex:
    """One row per digest ever seen: (digest, keep_id, n_top, batch), in a table bucketed and sorted by digest."""

    def __init__(self, spark: SparkSession, table: str | None = None, buckets: int | None = None):
        self.spark = spark
        self.table = table or f"digest_index_{uuid.uuid4().hex}"
        self.buckets = buckets or max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))

    @property
    def exists(self) -> bool:
        return self.spark.catalog.tableExists(self.table)

    def read(self) -> DataFrame:
        return self.spark.table(self.table)

    def append(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", batch: int = 0) -> DataFrame:
        """Index the digests of docs that are new; returns the index."""
        return self.append_digests(digests(docs, id_col, text_col), batch)

    def append_digests(self, rows: DataFrame, batch: int = 0) -> DataFrame:
        """The same for rows (id, digest)."""
        counted = rows.groupBy("digest", "id").agg(F.count(F.lit(1)).alias("n"))
        groups = counted.groupBy("digest").agg(F.max(F.struct("id", "n")).alias("top")).select("digest", F.col("top.id").alias("keep_id"), F.col("top.n").alias("n_top"), F.lit(batch).alias("batch"))
        if self.exists:
            groups = groups.join(self.read().select("digest").hint("merge"), "digest", "left_anti")
        out = groups.write.bucketBy(self.buckets, "digest").sortBy("digest").format("parquet").mode("append")
        if not self.exists:
            out = out.option("path", f"{scratch_dir(self.spark)}/{self.table}")
        out.saveAsTable(self.table)
        return self.read()

    def drop(self) -> None:
        """Drop the table and its files in the shared folder."""
        if self.exists:
            self.spark.sql(f"DROP TABLE IF EXISTS {self.table}")
            remove(self.spark, f"{scratch_dir(self.spark)}/{self.table}")


def digests(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).alias("id"), digest(text_col).alias("digest"))


def _indexed(rows: DataFrame, index: DigestIndex | None, batches: int) -> DataFrame:
    """(digest, keep_id, n_top) of the digests of rows, after appending rows to the index.

    Batches go from the largest ids down, as the first to bring a digest keeps it. An index of our own is dropped.
    """
    own, index = index is None, index or DigestIndex(rows.sparkSession)
    cuts = rows.approxQuantile("id", [i / batches for i in range(1, batches)], 0.01) if batches > 1 else []
    edges = [None, *sorted({int(c) for c in cuts}, reverse=True), None]
    start = (index.read().agg(F.max("batch")).first()[0] or 0) + 1 if index.exists else 0
    for i, (high, low) in enumerate(zip(edges, edges[1:], strict=False)):
        part = rows if high is None else rows.where(F.col("id").isNull() | (F.col("id") < high)) if low is None else rows.where(F.col("id") < high)
        index.append_digests(part if low is None else part.where(F.col("id") >= low), start + i)
    seen = index.read().select("digest", "keep_id", "n_top")
    known = stage(seen if own else seen.join(rows.select("digest").distinct(), "digest", "left_semi"), "known_digests")
    if own:
        index.drop()
    return known


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", index: DigestIndex | None = None, batches: int = 1) -> DataFrame:
    """One row per input row: id, keep_id, group_size, kept, text_sha256.

    Digests of more than 1 / HOT_MOST of all rows (fewer than HOT_MOST, so bounded) are broadcast: their
    rows are not brought together.
    """
    rows = stage(digests(docs, id_col, text_col), "digests")
    known = _indexed(rows, index, batches)
    sizes = stage(known.join(rows.groupBy("digest").agg(F.count(F.lit(1)).alias("group_size")), "digest"), "digest_groups")
    least = (sizes.agg(F.sum("group_size")).first()[0] or 0) // HOT_MOST
    hot = sizes.where((F.col("group_size") > least) & (F.col("group_size") > 1)) if least else sizes.where("group_size > 1").orderBy(F.desc("group_size"), "digest").limit(HOT_MOST)
    hot = F.broadcast(hot.drop("n_top"))
    counted = rows.groupBy("digest", "id").agg(F.count(F.lit(1)).alias("n"))
    rest = counted.join(hot.select("digest"), "digest", "left_anti").join(sizes.drop("n_top"), "digest")
    each = counted.join(hot, "digest").unionByName(rest).select("*", F.explode(F.sequence(F.lit(1).cast("long"), "n")).alias("k"))
    return each.select(
        F.col("id").alias(id_col), "keep_id", "group_size",
        (F.col("id").eqNullSafe(F.col("keep_id")) & (F.col("k") == 1)).alias("kept"),
        F.col("digest").alias("text_sha256"),
    )


def drop_exact_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", index: DigestIndex | None = None, batches: int = 1) -> DataFrame:
    """docs without the copies, all columns kept. Rows meet their digest's entry by digest and id, so copies are spread."""
    known = _indexed(stage(digests(docs, id_col, text_col), "digests"), index, batches)
    keys = known.select(F.col("digest").alias("__digest"), F.col("keep_id").alias("__keep"), F.col("n_top").alias("__n"))
    held = docs.withColumn("__own", digest(text_col))
    held = held.join(keys, (F.col("__own") == F.col("__digest")) & F.col(id_col).eqNullSafe(F.col("__keep")))
    once = held.where("__n = 1").select(*docs.columns)
    repeated = held.where("__n > 1").dropDuplicates(["__digest"]).select(*docs.columns)
    return once.unionByName(repeated)
