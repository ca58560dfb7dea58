"""The queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from blockloom.llm import exact_dedup, line_dedup, neighbours, ngram_join, packing, ppm, quality, repeat_cut, source_mix
from blockloom.scratch import stage

KEEP_FROM = 0.3


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def remainder(id_col: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 5; a null id has that of the empty text."""
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % 5


def op1_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = neighbours.search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)
    return found.select("query_id", "rank", "vec_id", "score")


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_sequences(table(spark, sf_dir, "documents")).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", "copy")


def op3_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ppm.score_corpus(table(spark, sf_dir, "documents"), remainder() == 1)


def op4_packed_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed_rows(table(spark, sf_dir, "documents"))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = line_dedup.drop_lines(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256"))


def quality_model(docs: DataFrame, labels: DataFrame) -> quality.Model:
    return quality.train(docs, labels.where(remainder() != 0))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = quality.score(docs, quality_model(docs, table(spark, sf_dir, "labels")), ["doc_id"])
    return scored.select("doc_id", (remainder() == 0).alias("held_out"), "score", (F.col("score") >= KEEP_FROM).cast("int").alias("predicted"))


def op7_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.near_groups(table(spark, sf_dir, "documents"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(table(spark, sf_dir, "documents"), batches=2)


def op9_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    sized = stage(docs.select("doc_id", "source", source_mix.word_count("text").alias("size")), "document_sizes")
    m = source_mix.mix(sized, size_col="size")
    return m.select("doc_id", "size", F.col("__source_size").alias("source_size"), F.col("__target").alias("target"), (F.col("__times") * F.col("size")).alias("taken"))


def op10_repeat_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeat_cut.cut_repeats(table(spark, sf_dir, "documents")).drop("removed").withColumn("cut", F.col("n_removed") > 0)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_nearest_vectors, op2_best_fit_packing, op3_language_model, op4_packed_ids, op5_line_dedup, op6_quality, op7_near_duplicates, op8_exact_dedup, op9_source_mix, op10_repeat_cut)
}

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WHITE = "chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"

ORACLE_SQL: dict[str, str] = {
    "op5_line_dedup": f"""
        WITH rows AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i FROM documents),
        keyed AS (SELECT doc_id, i, line, translate(trim(line, {_WHITE}), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM rows),
        frequent AS (SELECT key, max(doc_id) AS top FROM keyed WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
        judged AS (SELECT k.doc_id, i, line, f.key IS NOT NULL AND k.doc_id <> f.top AS gone FROM keyed k LEFT JOIN frequent f ON k.key = f.key)
        SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
               sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT gone), '')) AS kept_sha256
        FROM judged GROUP BY doc_id""",
    "op7_near_duplicates": f"""
        WITH RECURSIVE w AS (SELECT doc_id, list_filter(string_split_regex({_LOWER}, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS ws FROM documents),
        s AS (
            SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
                ELSE list_distinct(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))) END AS sh FROM w
        ), e AS (SELECT doc_id, len(sh) AS n, md5(unnest(sh)) AS g FROM s),
        linked AS (
            SELECT a.doc_id AS a, b.doc_id AS b FROM e a JOIN e b ON a.g = b.g AND a.doc_id <> b.doc_id
            GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 75 * (a.n + b.n - count(*))
        ), reach AS (
            SELECT doc_id AS a, doc_id AS b FROM documents
            UNION SELECT reach.a, linked.b FROM reach JOIN linked ON reach.b = linked.a
        )
        SELECT s.doc_id, CAST(len(sh) AS BIGINT) AS n_shingles, min(reach.b) AS component_id FROM s JOIN reach ON reach.a = s.doc_id GROUP BY s.doc_id, len(sh)""",
    "op8_exact_dedup": f"""
        SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256({_LOWER}) AS text_sha256
        FROM documents WINDOW w AS (PARTITION BY {_LOWER})""",
    "op9_source_mix": """
        WITH RECURSIVE d AS (
            SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS size,
                   CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 15) AS BIGINT) AS h FROM documents
        ), s AS (
            SELECT source, CAST(sum(size) AS DOUBLE) AS size, row_number() OVER (ORDER BY encode(source) NULLS LAST) AS n FROM d GROUP BY source
        ), w AS (SELECT *, CASE n % 3 WHEN 1 THEN 5.0::DOUBLE WHEN 2 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS w FROM s),
        o AS (
            SELECT *, 2 * size / w AS ratio, 1.5 * sum(size) OVER () AS total, sum(w) OVER () AS all_w,
                   coalesce(sum(2 * size) OVER f, 0) AS cap_before, coalesce(sum(w) OVER f, 0) AS w_before
            FROM w WINDOW f AS (ORDER BY 2 * size / w, n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
        ), l AS (SELECT first((total - cap_before) / (all_w - w_before) ORDER BY ratio, n) FILTER (WHERE (total - cap_before) / (all_w - w_before) <= ratio) AS level FROM o),
        t AS (SELECT source, size, CASE WHEN level IS NULL OR ratio < level THEN 2 * size ELSE w * level END AS target FROM o, l),
        p AS (SELECT *, CASE WHEN size > 0 THEN floor(target / size) ELSE 0 END AS passes FROM t),
        c AS (
            SELECT d.*, p.size AS source_size, target, passes, target - passes * p.size AS rest,
                   sum(d.size) OVER (PARTITION BY d.source ORDER BY h) AS upto
            FROM d JOIN p ON d.source IS NOT DISTINCT FROM p.source
        ), b AS (SELECT source, min(upto) FILTER (WHERE upto > rest) AS over_, max(upto) FILTER (WHERE upto <= rest) AS under_ FROM c GROUP BY source)
        SELECT doc_id, c.size, CAST(source_size AS BIGINT) AS source_size, target,
               CAST(c.size * (passes + CASE WHEN rest > 0 AND upto <= CASE WHEN over_ - rest < rest - coalesce(under_, 0) THEN over_ ELSE coalesce(under_, 0) END THEN 1 ELSE 0 END) AS BIGINT) AS taken
        FROM c JOIN b ON c.source IS NOT DISTINCT FROM b.source""",
}
