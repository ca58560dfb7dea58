"""Readers and writers around the operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def read_any(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, bad_column: str = "bad_row") -> DataFrame:
    """Parquet, CSV (with header), JSON lines or text; malformed rows keep their text in bad_column."""
    reader = spark.read
    if schema:
        reader = reader.schema(f"{schema}, {bad_column} string" if kind in ("csv", "json") else schema)
    if kind in ("csv", "json"):
        reader = reader.option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", bad_column)
    if kind == "csv":
        reader = reader.option("header", True)
    return reader.format(kind).load(path)


def write_keys(keys: DataFrame, table: str, buckets: int, path: str) -> None:
    """A key table bucketed and sorted by key: later joins on the key need no shuffle of it."""
    keys.write.bucketBy(buckets, "key").sortBy("key").format("parquet").option("path", path).mode("overwrite").saveAsTable(table)
