"""Relational operators around the methods, applied to profiles, members, edges and measures; each with SQL of its own."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from blockloom.functions import keys as K
from blockloom.operators import blocks as B
from blockloom.operators import comparisons as C
from blockloom.operators.cleaning import filter_blocks, purge
from blockloom.operators.rank import global_rank
from blockloom.plans import measures as M
from blockloom.plans import oracle as O
from blockloom.plans import workloads as W
from blockloom.scratch import stage
from blockloom.sources import profiles as P
from blockloom.streaming import incremental as S

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(sql: str):
    """Registers a function under its name with its SQL answer."""

    def add(f: Query) -> Query:
        QUERIES[f.__name__], SQL[f.__name__] = f, sql
        return f

    return add


def customers(spark, d) -> P.Profiles:
    return P.one_collection(P.from_columns(W.customers(spark, d), "c_custkey", W.CUSTOMER_ATTRS))


def token_members(spark, d) -> B.Blocks:
    return B.token_blocks(customers(spark, d))


def purged(spark, d) -> B.Blocks:
    """Blocks of at most 80 customers, small enough for their graph."""
    b = purge(token_members(spark, d), max_size=80)
    return B.Blocks(stage(b.members, "purged"), False)


def _steps() -> O.Steps:
    return O.Steps(O.CUSTOMERS).keys().blocks()


def _graph(scheme: str = "JS") -> O.Steps:
    return _steps().purged("size <= 80").weights(scheme)


def _members(s: O.Steps, tail: str) -> str:
    return s.sql(tail.replace("{m}", s.m))


_ALL = _steps()
_SMALL = _steps().purged("size <= 80")
_FILTERED = _steps().filtered("0.5")


# Scans and projections


@query(f"SELECT CAST(side AS INTEGER) AS side, eid, attr, value FROM ({O.CUSTOMERS}) WHERE value IS NOT NULL AND trim(value) <> ''")
def q_scan_profiles(spark, d):
    return customers(spark, d).values


@query("SELECT 0 AS side, event_id AS eid, k AS attr, json_extract_string(props, '$.' || k) AS value FROM (SELECT event_id, props, unnest(json_keys(props)) AS k FROM events)")
def q_json_profiles(spark, d):
    return P.from_json(W.table(spark, d, "events"), "event_id", "props")


@query("""SELECT * FROM (SELECT 0 AS side, page_id AS eid, unnest(['title', 'host', 'path']) AS attr,
    unnest([regexp_extract(html, '(?is)<title>(.*?)</title>', 1), regexp_extract(url, '^[a-z]+://([^/?#]+)', 1), regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1)]) AS value FROM pages) WHERE trim(value) <> ''""")
def q_page_profiles(spark, d):
    return P.from_html(W.table(spark, d, "pages"), "page_id", "html", "url")


@query("SELECT c_custkey AS eid, attr, value FROM (UNPIVOT (SELECT c_custkey, c_name, c_mktsegment FROM customer) ON c_name, c_mktsegment INTO NAME attr VALUE value)")
def q_unpivot(spark, d):
    return W.table(spark, d, "customer").select(F.col("c_custkey").alias("eid"), "c_name", "c_mktsegment").unpivot("eid", ["c_name", "c_mktsegment"], "attr", "value")


@query("SELECT doc_id AS eid, lang FROM documents WHERE text IS NOT NULL AND length(trim(text)) > 100 AND lang IN ('en', 'de') AND regexp_matches(text, '[0-9]')")
def q_filter_values(spark, d):
    docs = W.table(spark, d, "documents")
    return docs.where(F.col("text").isNotNull() & (F.length(F.trim("text")) > 100) & F.col("lang").isin("en", "de") & F.regexp_like("text", F.lit("[0-9]"))).select(F.col("doc_id").alias("eid"), "lang")


@query(_members(_ALL, "SELECT block_id, count(*) AS size FROM {m} GROUP BY block_id HAVING count(*) > 0.04 * (SELECT count(DISTINCT eid) FROM v)"))
def q_stop_keys(spark, d):
    p = customers(spark, d)
    n = p.entities().agg(F.count(F.lit(1)).alias("n"))
    return B.token_blocks(p).stats().crossJoin(F.broadcast(n)).where(F.col("size") > 0.04 * F.col("n")).select("block_id", "size")


# Joins


@query(_SMALL.pairs().sql("SELECT left_id, right_id, block_id FROM pairs"))
def q_join_expand(spark, d):
    return C.expand_pairs(purged(spark, d))


@query(_members(_steps(), "SELECT m.block_id, m.eid, s.n AS size FROM {m} m JOIN (SELECT block_id, count(*) AS n FROM {m} GROUP BY block_id) s ON m.block_id = s.block_id"))
def q_join_merge(spark, d):
    b = token_members(spark, d)
    return b.members.join(b.stats().select("block_id", "size").hint("merge"), "block_id").select("block_id", "eid", "size")


@query("SELECT c_custkey AS eid, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def q_join_broadcast(spark, d):
    nation, region = F.broadcast(W.table(spark, d, "nation")), F.broadcast(W.table(spark, d, "region"))  # 25 and 5 rows at every size
    joined = W.table(spark, d, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.select(F.col("c_custkey").alias("eid"), "n_name", "r_name")


@query("SELECT a.s_suppkey AS left_id, b.s_suppkey AS right_id FROM supplier a, supplier b WHERE a.s_suppkey < b.s_suppkey")
def q_join_exhaustive(spark, d):
    return M.all_pairs(P.one_collection(P.from_columns(W.table(spark, d, "supplier"), "s_suppkey", ["s_name"])), 100_000)


@query(_members(_graph("JS"), "SELECT left_id, right_id, round(weight, 6) AS weight FROM w WHERE weight >= 0.5"))
def q_join_threshold(spark, d):
    return C.weigh(purged(spark, d), "JS").where("weight >= 0.5").select("left_id", "right_id", F.round("weight", 6).alias("weight"))


@query("WITH p AS (SELECT s_suppkey, row_number() OVER (ORDER BY s_name, s_suppkey) AS pos FROM supplier) SELECT a.s_suppkey AS left_id, b.s_suppkey AS right_id FROM p a JOIN p b ON b.pos - a.pos BETWEEN 1 AND 3")
def q_join_band(spark, d):
    """Neighbours in an order: equal or next stretches of four places, then the exact distance."""
    p = global_rank(W.table(spark, d, "supplier").select("s_name", "s_suppkey"), ["s_name", "s_suppkey"])
    a = p.select(F.col("s_suppkey").alias("left_id"), F.col("rank").alias("a"), F.explode(F.array(F.floor(F.col("rank") / 4), F.floor(F.col("rank") / 4) + 1)).alias("stretch"))
    b = p.select(F.col("s_suppkey").alias("right_id"), F.col("rank").alias("b"), F.floor(F.col("rank") / 4).alias("stretch"))
    return a.join(b, "stretch").where("b - a between 1 and 3").select("left_id", "right_id")


_MINUTES = 240


@query(f"SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch(a.ts) - epoch(b.ts)) <= {60 * _MINUTES}")
def q_join_interval(spark, d):
    """Events of a user within some hours: equal or next stretch of time, then the exact distance."""
    e = W.table(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    width = _MINUTES * 60_000_000
    a = e.select(F.col("event_id").alias("a"), "user_id", F.col("t").alias("ta"), F.explode(F.transform(F.array(F.lit(-1), F.lit(0), F.lit(1)), lambda k: F.floor(F.col("t") / width) + k)).alias("stretch"))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("t").alias("tb"), F.floor(F.col("t") / width).alias("stretch"))
    return a.join(b, ["user_id", "stretch"]).where((F.col("a") < F.col("b")) & (F.abs(F.col("ta") - F.col("tb")) <= width)).select(F.col("a").alias("left_id"), F.col("b").alias("right_id"))


@query("SELECT e.event_id, (SELECT max_by(o.o_orderkey, (o.o_orderdate, o.o_orderkey)) FROM orders o WHERE o.o_custkey = e.user_id AND o.o_orderdate <= e.ts) AS o_orderkey FROM events e")
def q_join_asof(spark, d):
    """The latest order before each event: one sorted stream of both and the last order so far."""
    e = W.table(spark, d, "events").select(F.col("user_id").alias("who"), F.col("ts").alias("at"), F.lit(1).alias("kind"), F.col("event_id").alias("id"), F.lit(None).cast("long").alias("o_orderkey"))
    o = W.table(spark, d, "orders").select(F.col("o_custkey").alias("who"), F.col("o_orderdate").alias("at"), F.lit(0).alias("kind"), F.col("o_orderkey").alias("id"), "o_orderkey")
    upto = Window.partitionBy("who").orderBy("at", "kind", "id").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("o_orderkey", F.last("o_orderkey", ignorenulls=True).over(upto)).where("kind = 1").select(F.col("id").alias("event_id"), "o_orderkey")


@query(_members(_steps().filtered("0.5"), "SELECT DISTINCT m1.eid FROM m1 WHERE EXISTS (SELECT 1 FROM {m} f WHERE f.eid = m1.eid)"))
def q_join_semi(spark, d):
    b = token_members(spark, d)
    return b.members.select("eid").distinct().join(filter_blocks(b, 0.5).members.select("eid"), "eid", "left_semi")


@query(_members(_steps().filtered("0.5"), "SELECT block_id, count(*) AS size FROM m1 WHERE NOT EXISTS (SELECT 1 FROM {m} f WHERE f.block_id = m1.block_id) GROUP BY block_id"))
def q_join_anti(spark, d):
    b = token_members(spark, d)
    return b.stats().select("block_id", "size").join(filter_blocks(b, 0.5).members.select("block_id"), "block_id", "left_anti")


@query(_members(_steps().filtered("0.5"), "SELECT coalesce(a.block_id, b.block_id) AS block_id, a.n AS before, b.n AS after FROM (SELECT block_id, count(*) AS n FROM m1 GROUP BY block_id) a FULL OUTER JOIN (SELECT block_id, count(*) AS n FROM {m} GROUP BY block_id) b ON a.block_id = b.block_id"))
def q_join_full(spark, d):
    b = token_members(spark, d)
    before, after = b.stats().select("block_id", F.col("size").alias("before")), filter_blocks(b, 0.5).stats().select("block_id", F.col("size").alias("after"))
    return before.join(after, "block_id", "full_outer")


@query("SELECT d.doc_id AS eid, x.n FROM documents d JOIN (SELECT source, count(*) AS n FROM documents GROUP BY source) x ON d.source IS NOT DISTINCT FROM x.source")
def q_join_nullsafe(spark, d):
    docs = W.table(spark, d, "documents")
    n = docs.groupBy(F.col("source").alias("s")).agg(F.count(F.lit(1)).alias("n"))
    return docs.join(n, F.col("source").eqNullSafe(F.col("s"))).select(F.col("doc_id").alias("eid"), "n")


# Aggregates


@query(_members(_steps(), "SELECT block_id, count(*) AS size, count(*) * (count(*) - 1) // 2 AS cardinality FROM {m} GROUP BY block_id"))
def q_block_stats(spark, d):
    return token_members(spark, d).stats().select("block_id", "size", "cardinality")


@query(O.Steps(O.CUSTOMERS).sql(f"SELECT attr, count(DISTINCT eid) AS entities, count(DISTINCT key) AS keys FROM (SELECT attr, eid, unnest({O.tokens('value')}) AS key FROM v) GROUP BY attr"))
def q_distinct_keys(spark, d):
    return customers(spark, d).values.select("attr", "eid", F.explode(K.tokens("value")).alias("key")).groupBy("attr").agg(F.count_distinct("eid").alias("entities"), F.count_distinct("key").alias("keys"))


@query(_members(_steps(), "SELECT CAST(floor(log2(n)) AS BIGINT) AS bin, count(*) AS blocks, CAST(sum(n) AS BIGINT) AS members FROM (SELECT count(*) AS n FROM {m} GROUP BY block_id) GROUP BY 1"))
def q_size_histogram(spark, d):
    return token_members(spark, d).stats().groupBy(F.floor(F.log2("size")).alias("bin")).agg(F.count(F.lit(1)).alias("blocks"), F.sum("size").alias("members"))


_STAGES = {"token": lambda p: B.token_blocks(p), "qgram": lambda p: B.qgram_blocks(p, 6)}


def measure_rows(spark, d) -> DataFrame:
    """(method, stage, comparisons, members) of two methods before and after purging and filtering."""
    p, out = customers(spark, d), None
    for method, make in _STAGES.items():
        b = make(p)
        for name, x in (("build", b), ("purge", purge(b, max_size=80)), ("filter", filter_blocks(b, 0.5))):
            row = x.stats().agg(F.coalesce(F.sum("cardinality"), F.lit(0)).alias("comparisons"), F.coalesce(F.sum("size"), F.lit(0)).alias("members"))
            row = row.select(F.lit(method).alias("method"), F.lit(name).alias("stage"), "comparisons", "members")
            out = row if out is None else out.unionByName(row)
    return out


def _measure_sql() -> str:
    parts = []
    for method, extract in (("token", None), ("qgram", lambda t: O.qgrams(t, 6))):
        for name in ("build", "purge", "filter"):
            s = O.Steps(O.CUSTOMERS).keys(extract).blocks()
            s = s.purged("size <= 80") if name == "purge" else s.filtered("0.5") if name == "filter" else s
            s.stats()
            parts.append(f"SELECT '{method}' AS method, '{name}' AS stage, * FROM ({s.sql(f'SELECT CAST(coalesce(sum(cardinality), 0) AS BIGINT) AS comparisons, CAST(coalesce(sum(size), 0) AS BIGINT) AS members FROM s{s.n}')})")
    return "(" + " UNION ALL ".join(parts) + ")"


_ROWS = _measure_sql()
_SUMS = "CAST(sum(comparisons) AS BIGINT) AS comparisons, CAST(min(members) AS BIGINT) AS least"


def _sums(grouped) -> DataFrame:
    return grouped.agg(F.sum("comparisons").alias("comparisons"), F.min("members").alias("least"))


@query(f"SELECT method, stage, {_SUMS} FROM {_ROWS} GROUP BY ROLLUP (method, stage)")
def q_measure_rollup(spark, d):
    return _sums(measure_rows(spark, d).rollup("method", "stage"))


@query(f"SELECT method, stage, {_SUMS} FROM {_ROWS} GROUP BY CUBE (method, stage)")
def q_measure_cube(spark, d):
    return _sums(measure_rows(spark, d).cube("method", "stage"))


@query(f"SELECT method, stage, {_SUMS} FROM {_ROWS} GROUP BY GROUPING SETS ((method), (stage))")
def q_measure_sets(spark, d):
    return _sums(measure_rows(spark, d).groupingSets([["method"], ["stage"]], "method", "stage"))


@query(f"SELECT method, CAST(sum(comparisons) FILTER (WHERE stage = 'build') AS BIGINT) AS build, CAST(sum(comparisons) FILTER (WHERE stage = 'filter') AS BIGINT) AS filter FROM {_ROWS} GROUP BY method")
def q_pivot_config(spark, d):
    return measure_rows(spark, d).groupBy("method").pivot("stage", ["build", "filter"]).agg(F.sum("comparisons"))


@query(f"SELECT stage, max_by(method, comparisons) AS largest, min_by(method, comparisons) AS smallest, bool_and(comparisons > 0) AS some FROM {_ROWS} GROUP BY stage")
def q_max_by(spark, d):
    return measure_rows(spark, d).groupBy("stage").agg(F.max_by("method", "comparisons").alias("largest"), F.min_by("method", "comparisons").alias("smallest"), F.bool_and(F.col("comparisons") > 0).alias("some"))


# Windows, order, sets


_RANKED = _steps().stats()


@query(_RANKED.sql(f"""SELECT eid, block_id, row_number() OVER e AS place, rank() OVER (PARTITION BY eid ORDER BY cardinality) AS rk, dense_rank() OVER (PARTITION BY eid ORDER BY cardinality) AS dr,
    CAST(ntile(4) OVER e AS BIGINT) AS quarter, round(percent_rank() OVER (PARTITION BY eid ORDER BY cardinality), 6) AS pr, round(cume_dist() OVER (PARTITION BY eid ORDER BY cardinality), 6) AS cd
    FROM {_RANKED.m} JOIN s{_RANKED.n} USING (block_id) WINDOW e AS (PARTITION BY eid ORDER BY cardinality, block_id)"""))
def q_win_rank(spark, d):
    """The ranks of each entity's blocks by cardinality, which filtering goes by."""
    b = token_members(spark, d)
    m = b.members.join(b.stats().select("block_id", "cardinality"), "block_id")
    e, tied = Window.partitionBy("eid").orderBy("cardinality", "block_id"), Window.partitionBy("eid").orderBy("cardinality")
    return m.select("eid", "block_id", F.row_number().over(e).alias("place"), F.rank().over(tied).alias("rk"), F.dense_rank().over(tied).alias("dr"), F.ntile(4).over(e).cast("long").alias("quarter"),
                    F.round(F.percent_rank().over(tied), 6).alias("pr"), F.round(F.cume_dist().over(tied), 6).alias("cd"))


@query(f"SELECT method, stage, lag(comparisons) OVER w - comparisons AS saved, lead(stage) OVER w AS next FROM {_ROWS} WINDOW w AS (PARTITION BY method ORDER BY comparisons DESC, stage)")
def q_win_lag(spark, d):
    w = Window.partitionBy("method").orderBy(F.desc("comparisons"), "stage")
    return measure_rows(spark, d).select("method", "stage", (F.lag("comparisons").over(w) - F.col("comparisons")).alias("saved"), F.lead("stage").over(w).alias("next"))


@query(_members(_steps(), "SELECT block_id, eid, count(*) OVER (PARTITION BY block_id ORDER BY eid ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS in_window, count(*) OVER (PARTITION BY block_id ORDER BY eid RANGE BETWEEN 10 PRECEDING AND CURRENT ROW) AS in_range FROM {m}"))
def q_win_frame(spark, d):
    w = Window.partitionBy("block_id").orderBy("eid")
    return token_members(spark, d).members.select("block_id", "eid", F.count(F.lit(1)).over(w.rowsBetween(-3, 0)).alias("in_window"), F.count(F.lit(1)).over(w.rangeBetween(-10, 0)).alias("in_range"))


@query(_members(_graph("ARCS"), "SELECT left_id, right_id, round(weight, 6) AS weight FROM w ORDER BY w.weight DESC, left_id, right_id LIMIT 100"))
def q_topk_edges(spark, d):
    return C.top_edges(C.weigh(purged(spark, d), "ARCS").select("left_id", "right_id", "weight"), 100).withColumn("weight", F.round("weight", 6))


@query(_members(_graph("ARCS"), "SELECT eid, left_id, right_id FROM (SELECT *, row_number() OVER (PARTITION BY eid ORDER BY weight DESC, left_id, right_id) AS r FROM (SELECT *, left_id AS eid FROM w UNION ALL SELECT *, right_id AS eid FROM w)) WHERE r <= 2"))
def q_topk_node(spark, d):
    ends = C._ends(C.weigh(purged(spark, d), "ARCS"), False)
    r = F.row_number().over(Window.partitionBy("eid").orderBy(F.desc("weight"), "left_id", "right_id"))
    return ends.withColumn("r", r).where("r <= 2").select("eid", "left_id", "right_id")


_TWO_PAIRS = _steps().filtered("0.5").pairs().sql("SELECT DISTINCT left_id, right_id FROM pairs"), _steps().purged("size <= 80").pairs().sql("SELECT DISTINCT left_id, right_id FROM pairs")


def _two_blocks(spark, d) -> tuple[B.Blocks, B.Blocks]:
    """Filtered and purged blocks."""
    b = filter_blocks(token_members(spark, d), 0.5)
    return B.Blocks(stage(b.members, "filtered"), False), purged(spark, d)


@query(f"SELECT * FROM ({_TWO_PAIRS[0]}) UNION SELECT * FROM ({_TWO_PAIRS[1]})")
def q_set_union(spark, d):
    a, b = _two_blocks(spark, d)
    return C.propagate(a).unionByName(C.propagate_against(b, a, False))


@query(f"SELECT * FROM ({_TWO_PAIRS[0]}) INTERSECT SELECT * FROM ({_TWO_PAIRS[1]})")
def q_set_intersect(spark, d):
    a, b = _two_blocks(spark, d)
    return C.propagate_against(b, a, True)


@query(f"SELECT * FROM ({_TWO_PAIRS[0]}) EXCEPT SELECT * FROM ({_TWO_PAIRS[1]})")
def q_set_except(spark, d):
    a, b = _two_blocks(spark, d)
    return C.propagate_against(a, b, False)


@query(_SMALL.sql("SELECT DISTINCT left_id, right_id FROM pairs"))
def q_distinct_pairs(spark, d):
    return C.expand_pairs(purged(spark, d)).dropDuplicates(["left_id", "right_id"]).select("left_id", "right_id")


@query(_SMALL.sql("SELECT left_id, right_id, block_id FROM pairs WHERE CAST('0x' || substr(md5(left_id || '|' || right_id || '|' || '42'), 1, 8) AS BIGINT) % 100 < 7"))
def q_hash_sample(spark, d):
    """A sample of comparisons that any engine can draw again."""
    return C.expand_pairs(purged(spark, d)).where(W.draw(F.col("left_id"), F.col("right_id"), 42) % 100 < 7)


# Functions


@query("""SELECT s_suppkey, lower(trim(s_name)) AS low, regexp_replace(s_name, '[^0-9]+', '', 'g') AS digits, substr(s_name, 1, 4) AS head, concat_ws('-', s_name, 'x') AS joined, length(s_name) AS n,
    translate(s_name, 'abc', 'xyz') AS moved, reverse(s_name) AS back, levenshtein(s_name, 'Supplier#000000001') AS edits FROM supplier""")
def q_fn_string(spark, d):
    s = W.table(spark, d, "supplier")
    return s.select("s_suppkey", F.lower(F.trim("s_name")).alias("low"), F.regexp_replace("s_name", "[^0-9]+", "").alias("digits"), F.substring("s_name", 1, 4).alias("head"), F.concat_ws("-", "s_name", F.lit("x")).alias("joined"),
                    F.length("s_name").alias("n"), F.translate("s_name", "abc", "xyz").alias("moved"), F.reverse("s_name").alias("back"), F.levenshtein("s_name", F.lit("Supplier#000000001")).alias("edits"))


@query("SELECT o_orderkey AS eid, strftime(o_orderdate, '%Y-%m-%d') AS day, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(month(o_orderdate) AS BIGINT) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month_start, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def q_fn_date(spark, d):
    o = W.table(spark, d, "orders")
    return o.select(F.col("o_orderkey").alias("eid"), F.date_format("o_orderdate", "yyyy-MM-dd").alias("day"), F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"),
                    F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month_start"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).cast("long").alias("days"))


@query(_members(_steps().stats(), "SELECT block_id, round(ln(size), 6) AS l, CAST(floor(size * CAST(0.55 AS DECIMAL(4,2))) AS BIGINT) AS kept, size // 3 AS third, round(sqrt(cardinality), 6) AS root, greatest(size, 10) AS most, CAST(pow(size, 2) AS DOUBLE) AS square FROM s1"))
def q_fn_math(spark, d):
    s = token_members(spark, d).stats()
    return s.select("block_id", F.round(F.log("size"), 6).alias("l"), F.floor(F.col("size") * F.lit(0.55).cast("decimal(4,2)")).cast("long").alias("kept"), F.expr("size div 3").alias("third"),
                    F.round(F.sqrt("cardinality"), 6).alias("root"), F.greatest("size", F.lit(10)).cast("long").alias("most"), F.pow("size", F.lit(2)).alias("square"))


@query("""WITH t AS (SELECT doc_id AS eid, list_distinct(list_filter(string_split_regex(lower(text), '[^\\p{L}\\p{N}]+'), lambda x: x <> '')) AS ts FROM documents WHERE text IS NOT NULL)
    SELECT eid, len(ts) AS n, len(list_intersect(ts, ['the', 'and', 'of'])) AS common, array_to_string(list_sort(ts)[1:3], ' ') AS head, list_contains(ts, 'the') AS has, coalesce(list_sum(list_transform(ts, lambda x: length(x))), 0)::BIGINT AS chars,
           len(list_filter(ts, lambda x: length(x) > 6)) AS long FROM t""")
def q_fn_array(spark, d):
    t = W.table(spark, d, "documents").where("text is not null").select(F.col("doc_id").alias("eid"), K.tokens("text").alias("ts"))
    return t.select("eid", F.size("ts").cast("long").alias("n"), F.size(F.array_intersect("ts", F.array(F.lit("the"), F.lit("and"), F.lit("of")))).cast("long").alias("common"), F.array_join(F.slice(F.sort_array("ts"), 1, 3), " ").alias("head"),
                    F.array_contains("ts", "the").alias("has"), F.aggregate("ts", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("chars"), F.size(F.filter("ts", lambda x: F.length(x) > 6)).cast("long").alias("long"))


@query("SELECT c_custkey AS eid, 2 AS names, c_name AS name, upper(c_mktsegment) AS segment FROM customer")
def q_fn_map(spark, d):
    pairs = customers(spark, d).values.where(F.col("attr").isin("c_name", "c_mktsegment")).groupBy("eid").agg(F.map_from_entries(F.collect_list(F.struct("attr", "value"))).alias("m"))
    up = F.transform_values(F.map_filter("m", lambda k, _: k == "c_mktsegment"), lambda _, v: F.upper(v))
    return pairs.select("eid", F.size(F.map_keys("m")).alias("names"), F.element_at("m", "c_name").alias("name"), F.element_at(up, "c_mktsegment").alias("segment"))


@query("SELECT event_id AS eid, json_extract_string(props, '$.' || json_keys(props)[1]) AS first, len(json_keys(props)) AS n FROM events")
def q_fn_json(spark, d):
    e = W.table(spark, d, "events").withColumn("m", F.from_json("props", "map<string,string>"))
    return e.select(F.col("event_id").alias("eid"), F.element_at(F.map_values("m"), 1).alias("first"), F.size("m").cast("long").alias("n"))


@query("SELECT c_custkey AS eid, md5(c_name) AS h, CAST('0x' || substr(md5(c_custkey || '|n|42'), 1, 8) AS BIGINT) AS draw, sha256(c_name) AS s FROM customer")
def q_fn_hash(spark, d):
    return W.table(spark, d, "customer").select(F.col("c_custkey").alias("eid"), F.md5("c_name").alias("h"), W.draw(F.col("c_custkey"), "n", 42).alias("draw"), F.sha2("c_name", 256).alias("s"))


@query(f"SELECT method, stage, coalesce(nullif(stage, 'build'), 'none') AS cleaned, CASE WHEN comparisons > 10000 THEN 'many' ELSE 'few' END AS kind, round(members / nullif(comparisons, 0)::DOUBLE, 6) AS each FROM {_ROWS}")
def q_fn_cond(spark, d):
    return measure_rows(spark, d).select("method", "stage", F.coalesce(F.nullif("stage", F.lit("build")), F.lit("none")).alias("cleaned"), F.when(F.col("comparisons") > 10000, "many").otherwise("few").alias("kind"),
                                         F.round(F.try_divide(F.col("members").cast("double"), F.col("comparisons").cast("double")), 6).alias("each"))


@query("""SELECT a.vec_id AS left_id, b.vec_id AS right_id, round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 5) AS cosine
    FROM embeddings a JOIN embeddings b ON a.label = b.label AND b.vec_id = a.vec_id + 1""")
def q_vector_cosine(spark, d):
    e = W.table(spark, d, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("v"))
    add = lambda xs: F.aggregate(xs, F.lit(0.0), lambda s, x: s + x)
    dot = lambda x, y: add(F.zip_with(x, y, lambda p, q: p * q))
    a, b = e.select(F.col("vec_id").alias("left_id"), "label", F.col("v").alias("x")), e.select((F.col("vec_id") - 1).alias("left_id"), "label", F.col("vec_id").alias("right_id"), F.col("v").alias("y"))
    return a.join(b, ["left_id", "label"]).select("left_id", "right_id", F.round(dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y")), 5).alias("cosine"))


@udtf(returnType="key: string")
class SubstringKeys:
    """The substrings of a token of at least `least` characters, as rows."""

    def eval(self, token: str, least: int):
        if token is not None:
            n = len(token)
            for key in dict.fromkeys(token[i:j] for i in range(max(1, n - least + 1)) for j in range(min(n, i + least), n + 1)):
                yield (key,)


@query(O.Steps(O.SUPPLIERS).keys(lambda t: O.substrings(t, 6)).sql("SELECT side, eid, key FROM keys"))
def q_udtf_keys(spark, d):
    """Substring keys by a table function used laterally in SQL."""
    s = W.table(spark, d, "supplier").join(W.table(spark, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    p = P.from_columns(s, "s_suppkey", ["s_name", "n_name", "s_acctbal"])
    spark.udtf.register("substring_keys", SubstringKeys)
    p.select("side", "eid", F.explode(K.tokens("value")).alias("token")).distinct().createOrReplaceTempView("profile_tokens")
    return spark.sql("SELECT DISTINCT side, eid, key FROM profile_tokens, LATERAL substring_keys(token, 6)")


@query(f"""WITH r AS {_ROWS}, b AS (SELECT method, comparisons AS before FROM r WHERE stage = 'build')
    SELECT method, stage, round((1 - comparisons::DOUBLE / before) * members::DOUBLE / (SELECT max(members) FROM r x WHERE x.method = r.method), 6) AS alpha FROM r JOIN b USING (method)""")
def q_sql_alpha(spark, d):
    """alpha of each stage, its share of members standing for recall, by a temporary SQL function over a view of measure rows."""
    measure_rows(spark, d).createOrReplaceTempView("measure_rows")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION alpha(after DOUBLE, before DOUBLE, has DOUBLE, had DOUBLE) RETURNS DOUBLE RETURN round((1 - after / before) * has / had, 6)")
    return spark.sql("""SELECT r.method, r.stage, alpha(CAST(r.comparisons AS DOUBLE), CAST(b.comparisons AS DOUBLE), CAST(r.members AS DOUBLE), CAST(t.most AS DOUBLE)) AS alpha
        FROM measure_rows r JOIN measure_rows b ON r.method = b.method AND b.stage = 'build' JOIN (SELECT method, max(members) AS most FROM measure_rows GROUP BY method) t ON t.method = r.method""")


@query(_members(_graph("CBS"), "SELECT left_id, right_id, weight FROM w WHERE weight >= (SELECT round(avg(weight), 9) FROM w)"))
def q_sql_wep(spark, d):
    """Pruning by the mean weight as a scalar subquery, in SQL over a view of edges."""
    C.weigh(purged(spark, d), "CBS").createOrReplaceTempView("edges")
    return spark.sql("SELECT left_id, right_id, weight FROM edges WHERE weight >= (SELECT round(avg(weight), 9) FROM edges)")


# The batch answers of the streams


@query("SELECT time_bucket(INTERVAL '1 hour', ts) AS start, user_id, count(*) AS size FROM events GROUP BY 1, 2")
def q_win_tumbling(spark, d):
    return S.block_windows(W.table(spark, d, "events")).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("SELECT start, user_id, count(*) AS size FROM (SELECT user_id, unnest([time_bucket(INTERVAL '15 minutes', ts) - k * INTERVAL '15 minutes' FOR k IN range(4)]) AS start FROM events) GROUP BY start, user_id")
def q_win_sliding(spark, d):
    return S.block_windows(W.table(spark, d, "events"), slide="15 minutes").withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("""WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT min(ts) AS start, user_id, count(*) AS size FROM s GROUP BY user_id, k""")
def q_win_session(spark, d):
    return S.sessions(W.table(spark, d, "events")).withColumn("start", F.col("start").cast("timestamp_ntz"))
