"""The training-text pipeline: five stages, each an operator of blockloom.llm.

Each stage takes (spark, docs, sf_dir) and works on all that the one before
kept; all but the last return the columns of documents.

1 quality   the classifier drops what it scores below 0.3
2 exact     of equal texts the largest doc_id stays
3 near      of documents linked by word shingles the smallest doc_id stays
4 mix       sources are brought to their target weights; a document taken
            twice stands twice, one not taken goes
5 pack      best-fit packing into sequences of 2048 tokens

Defined results
    null texts are empty ones: scored by the model's bias, equal to each other
    (one stays), linked with nothing, of size 0 (the mix neither needs nor
    drops them by weight; they follow their source's threshold), packed as the
    end id alone. Texts of any length go through whole. Of fully repeated rows
    one stays after stage 2. Null ids are the smallest. An empty table stays
    empty through all stages. Further columns of documents are carried as they
    are, whatever their names, up to stage 4.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockloom.llm import exact_dedup, ngram_join, packing, quality, queries, source_mix
from blockloom.scratch import stage


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = queries.quality_model(docs, queries.table(spark, sf_dir, "labels"))
    return quality.score(docs, model, docs.columns).where(F.col("score") >= queries.KEEP_FROM).select(*docs.columns)


def drop_exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_exact_copies(docs)


def drop_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    groups = ngram_join.near_groups(docs)
    gone = groups.where("component_id <> doc_id").select(F.col("doc_id").alias("__gone"))
    return docs.join(gone, F.col("doc_id") == F.col("__gone"), "left_anti")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return source_mix.mixed_documents(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_sequences(docs)


STAGES = [("quality", keep_quality), ("exact", drop_exact), ("near", drop_near), ("mix", mix_sources), ("pack", pack)]

#: The learned classifier and the packing are beyond SQL; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = queries.table(spark, sf_dir, "documents")
    for name, function in STAGES[:-1]:
        docs = stage(function(spark, docs, sf_dir), f"pipeline_{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
