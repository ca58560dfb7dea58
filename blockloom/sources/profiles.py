"""Entity profiles: (side, eid, attr, value), one row per name-value pair."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass
class Profiles:
    """values (side, eid, attr, value); two_sided: side 0 is compared with side 1 only.

    sets: (side, eid, keys), the distinct tokens of each entity that has any, a row each, where they come without the values.
    """

    values: DataFrame
    two_sided: bool = False
    sets: DataFrame | None = None

    def entities(self) -> DataFrame:
        return self.values.select("side", "eid").distinct()


def spread(df: DataFrame) -> DataFrame:
    """df dealt over the cores where its files give fewer tasks than there are cores; otherwise as it is.

    A table of few row groups would be tokenised by few tasks.
    """
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def _tidy(df: DataFrame) -> DataFrame:
    return df.where(F.col("value").isNotNull() & (F.trim("value") != ""))


def from_columns(df: DataFrame, id_col: str, attrs: list[str], side: int = 0) -> DataFrame:
    """One pair per non-blank column; doubles are rendered with two decimals."""
    kinds = dict(df.dtypes)

    def text(c):
        if kinds[c] in ("double", "float"):
            return F.col(c).cast("decimal(18,2)").cast("string")
        if kinds[c].startswith("timestamp"):
            return F.date_format(c, "yyyy-MM-dd")
        return F.col(c).cast("string")

    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("attr"), text(c).alias("value")) for c in attrs])).alias("p")
    return _tidy(df.select(F.lit(side).alias("side"), F.col(id_col).cast("long").alias("eid"), pairs).select("side", "eid", "p.attr", "p.value"))


def from_lines(df: DataFrame, id_col: str, text_col: str, side: int = 0, prefix: str = "line", led_by: str | None = None) -> DataFrame:
    """One attribute per line of text; names begin with the value of the column led_by, if one is named."""
    led = F.col(led_by).alias("led") if led_by else F.lit(None).cast("string").alias("led")
    lines = df.select(F.lit(side).alias("side"), F.col(id_col).cast("long").alias("eid"), led, F.posexplode(F.split(text_col, "\n")).alias("k", "value"))
    return _tidy(lines.select("side", "eid", F.concat_ws("_", "led", F.lit(prefix), F.col("k").cast("string")).alias("attr"), "value"))


def from_json(df: DataFrame, id_col: str, json_col: str, side: int = 0) -> DataFrame:
    """One attribute per key of a flat JSON object."""
    m = F.from_json(json_col, "map<string,string>")
    return _tidy(df.select(F.lit(side).alias("side"), F.col(id_col).cast("long").alias("eid"), F.explode(m).alias("attr", "value")))


def from_html(df: DataFrame, id_col: str, html_col: str, url_col: str, side: int = 0) -> DataFrame:
    """Title, host and path of web pages."""
    wide = df.select(id_col, F.regexp_extract(html_col, "(?is)<title>(.*?)</title>", 1).alias("title"), F.parse_url(F.col(url_col), F.lit("HOST")).alias("host"), F.parse_url(F.col(url_col), F.lit("PATH")).alias("path"))
    return from_columns(wide, id_col, ["title", "host", "path"], side)


def from_turns(df: DataFrame, id_col: str, role_col: str, text_col: str, side: int = 0) -> DataFrame:
    """One attribute per role, as many values as turns."""
    return _tidy(df.select(F.lit(side).alias("side"), F.col(id_col).cast("long").alias("eid"), F.col(role_col).alias("attr"), F.col(text_col).alias("value")))


def one_collection(values: DataFrame) -> Profiles:
    return Profiles(values, False)


def two_collections(left: DataFrame, right: DataFrame) -> Profiles:
    return Profiles(left.withColumn("side", F.lit(0)).unionByName(right.withColumn("side", F.lit(1))), True)
