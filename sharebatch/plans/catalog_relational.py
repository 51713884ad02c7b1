"""Queries of the operators around the methods: filters, joins, aggregates, windows, functions, user functions."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import Window as Wn
from pyspark.sql import functions as F

from sharebatch.functions.text import TOKENS_SQL, token_positions
from sharebatch.operators import relational as R
from sharebatch.operators import sharing as S
from sharebatch.plans import workloads as W
from sharebatch.plans.registry import query
from sharebatch.sources.sinks import scratch_path
from sharebatch.sources.tables import read, schema_of, table, views

CENTS = W.CENTS
_DOCS = TOKENS_SQL.format(table="documents")


# Filters.


@query(
    "op_filter_mix",
    """SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('R', 'A')
       AND l_linestatus IS NOT DISTINCT FROM 'F' AND l_linenumber <> 4""",
)
def _(spark, sf):
    df = table(spark, sf, "lineitem")
    kept = df.where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("R", "A") & F.col("l_linestatus").eqNullSafe("F") & (F.col("l_linenumber") != 4))
    return kept.select("l_orderkey", "l_linenumber", "l_partkey")


@query("op_or_pushdown", "SELECT l_linenumber AS key, count(*) AS n FROM lineitem WHERE l_quantity > 45 OR l_discount = 0.1 OR l_linenumber = 7 GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "lineitem").where("l_quantity > 45 OR l_discount = 0.1 OR l_linenumber = 7").groupBy(F.col("l_linenumber").alias("key")).agg(F.count("*").alias("n"))


@query("op_like_regex", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%a%' AND regexp_matches(p_type, '^[A-S]')")
def _(spark, sf):
    return table(spark, sf, "part").where(F.col("p_name").like("%a%") & F.col("p_type").rlike("^[A-S]")).select("p_partkey", "p_name")


@query(
    "op_null_mask",
    """SELECT CAST((CASE WHEN q > 20 THEN 1 ELSE 0 END) + (CASE WHEN r = 'R' THEN 2 ELSE 0 END) AS BIGINT) AS mask, count(*) AS n FROM
       (SELECT CASE WHEN l_linenumber <> 2 THEN l_quantity END AS q, nullif(l_returnflag, 'N') AS r FROM lineitem) GROUP BY 1""",
)
def _(spark, sf):
    rows = table(spark, sf, "lineitem").select(F.when(F.col("l_linenumber") != 2, F.col("l_quantity")).alias("q"), F.nullif("l_returnflag", F.lit("N")).alias("r"))
    bit = lambda c, n: F.when(F.coalesce(F.expr(c), F.lit(False)), F.lit(n).cast("bigint")).otherwise(F.lit(0).cast("bigint"))
    return rows.groupBy((bit("q > 20", 1) + bit("r = 'R'", 2)).alias("mask")).agg(F.count("*").alias("n"))


# Joins.

_BY_REGION = f"""SELECT r_name AS key, CAST(sum({CENTS}) AS BIGINT) AS agg FROM lineitem JOIN supplier ON l_suppkey = s_suppkey
    JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"""


@query("op_join_broadcast", _BY_REGION)
def _(spark, sf):
    li = table(spark, sf, "lineitem").select("l_suppkey", "l_extendedprice")
    joined = R.join_dimension(li, table(spark, sf, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    joined = R.join_dimension(joined, table(spark, sf, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    joined = R.join_dimension(joined, table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy(F.col("r_name").alias("key")).agg(F.sum(F.expr(CENTS)).alias("agg"))


@query(
    "op_join_shared_agg",
    f"""SELECT 1 AS job_id, p_brand AS key, CAST(CAST(sum({CENTS}) AS BIGINT) AS DOUBLE) AS agg FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_quantity > 10 GROUP BY p_brand
    UNION ALL SELECT 2, p_brand, CAST(count(*) AS DOUBLE) FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_quantity < 30 GROUP BY p_brand""",
)
def _(spark, sf):
    """Join once, then share the aggregation."""
    from sharebatch.plans.jobs import JobSpec, MapSpec, ReduceSpec

    joined = R.join_dimension(table(spark, sf, "lineitem"), table(spark, sf, "part"), F.col("l_partkey") == F.col("p_partkey"))
    jobs = [
        JobSpec(1, "sum", MapSpec("p_brand", CENTS, ("l_quantity > 10",)), ReduceSpec("sum")),
        JobSpec(2, "count", MapSpec("p_brand", CENTS, ("l_quantity < 30",)), ReduceSpec("count")),
    ]
    return S.share_filtered_agg(joined, jobs)


_BY_PRIORITY = f"SELECT o_orderpriority AS key, CAST(sum({CENTS}) AS BIGINT) AS agg FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


@query("op_join_smj", _BY_PRIORITY)
def _(spark, sf):
    joined = table(spark, sf, "lineitem").hint("merge").join(table(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy(F.col("o_orderpriority").alias("key")).agg(F.sum(F.expr(CENTS)).alias("agg"))


@query("op_join_shuffle_hash", _BY_PRIORITY)
def _(spark, sf):
    joined = table(spark, sf, "lineitem").join(table(spark, sf, "orders").hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy(F.col("o_orderpriority").alias("key")).agg(F.sum(F.expr(CENTS)).alias("agg"))


_PREDICATES = [(1, 0.0, 10.0), (2, 5.0, 25.0), (3, 20.0, 20.0), (4, 40.0, 60.0)]
_PRED_SQL = "(VALUES (1, 0.0, 10.0), (2, 5.0, 25.0), (3, 20.0, 20.0), (4, 40.0, 60.0)) p(job_id, lo, hi)"
_THETA_SQL = f"SELECT job_id, l_linenumber AS key, count(*) AS agg FROM lineitem JOIN {_PRED_SQL} ON l_quantity BETWEEN lo AND hi GROUP BY 1, 2"


@query("op_join_theta", _THETA_SQL)
def _(spark, sf):
    jobs = spark.createDataFrame(_PREDICATES, "job_id int, lo double, hi double")
    met = R.theta_tags(table(spark, sf, "lineitem"), jobs, F.col("l_quantity").between(F.col("lo"), F.col("hi")))
    return met.groupBy("job_id", F.col("l_linenumber").alias("key")).agg(F.count("*").alias("agg"))


@query("op_join_range", _THETA_SQL)
def _(spark, sf):
    jobs = spark.createDataFrame(_PREDICATES, "job_id int, lo double, hi double")
    met = R.interval_join(table(spark, sf, "lineitem"), "l_quantity", jobs, "lo", "hi", 8.0)
    return met.groupBy("job_id", F.col("l_linenumber").alias("key")).agg(F.count("*").alias("agg"))


@query(
    "op_join_asof",
    """SELECT event_id, last_value FROM (
      SELECT event_id, event_type, last_value(CASE WHEN event_type = 'purchase' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, side, event_id ROWS UNBOUNDED PRECEDING) AS last_value, side
      FROM (SELECT event_id, event_type, user_id, ts, value, CASE WHEN event_type = 'purchase' THEN 0 ELSE 1 END AS side FROM events)) WHERE side = 1""",
)
def _(spark, sf):
    ev = table(spark, sf, "events")
    runs = ev.where("event_type <> 'purchase'").select("event_id", "user_id", "ts")
    stats = ev.where("event_type = 'purchase'").select("event_id", "user_id", "ts", "value")
    # ties at one instant go by event id on both sides
    marked = runs.withColumn("_side", F.lit(1)).withColumn("value", F.lit(None).cast("double")).unionByName(stats.withColumn("_side", F.lit(0)))
    w = Wn.partitionBy("user_id").orderBy("ts", "_side", "event_id").rowsBetween(Wn.unboundedPreceding, 0)
    return marked.withColumn("last_value", F.last("value", ignorenulls=True).over(w)).where("_side = 1").select("event_id", "last_value")


@query("op_join_semi", "SELECT doc_id, n_chars FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def _(spark, sf):
    return table(spark, sf, "documents").join(table(spark, sf, "labels").where("quality = 1"), "doc_id", "left_semi").select("doc_id", "n_chars")


@query("op_join_anti", "SELECT doc_id, n_chars FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def _(spark, sf):
    return table(spark, sf, "documents").join(table(spark, sf, "labels"), "doc_id", "left_anti").select("doc_id", "n_chars")


_E2A, _E2B = (j.to_sql("lineitem") for j in W.example_pair("E2"))


@query("op_join_full", f"SELECT coalesce(a.key, b.key) AS key, a.agg AS first, b.agg AS second FROM ({_E2A}) a FULL JOIN ({_E2B}) b ON a.key = b.key")
def _(spark, sf):
    df = table(spark, sf, "lineitem")
    one, two = (S.run_one(df, j) for j in W.example_pair("E2"))
    return one.select("key", F.col("agg").alias("first")).join(two.select("key", F.col("agg").alias("second")), "key", "full")


# Aggregates.


@query(
    "op_agg_basic",
    f"""SELECT l_returnflag AS key, CAST(sum({CENTS}) AS BIGINT) AS s, CAST(sum({CENTS}) AS DOUBLE) / count(*) AS a, count(*) AS n, min(l_quantity) AS lo, max(l_quantity) AS hi,
    round(stddev_samp(l_quantity), 6) AS sd FROM lineitem GROUP BY 1""",
)
def _(spark, sf):
    v = F.expr(CENTS)
    return (
        table(spark, sf, "lineitem")
        .groupBy(F.col("l_returnflag").alias("key"))
        .agg(
            F.sum(v).alias("s"), (F.sum(v).cast("double") / F.count("*")).alias("a"), F.count("*").alias("n"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.round(F.stddev("l_quantity"), 6).alias("sd"),
        )
    )


@query("op_agg_filter", "SELECT l_linenumber AS key, count(*) FILTER (WHERE l_quantity > 25) AS big, count(*) FILTER (WHERE l_returnflag = 'R') AS returned FROM lineitem GROUP BY 1")
def _(spark, sf):
    table(spark, sf, "lineitem").createOrReplaceTempView("lineitem")
    return spark.sql("SELECT l_linenumber AS key, count(*) FILTER (WHERE l_quantity > 25) AS big, count(*) FILTER (WHERE l_returnflag = 'R') AS returned FROM lineitem GROUP BY 1")


@query("op_agg_distinct", f"SELECT substr(word, 1, 1) AS key, count(DISTINCT word) AS words, count(*) AS n FROM {_DOCS} GROUP BY 1")
def _(spark, sf):
    return W.input_of(spark, sf, "tokens").groupBy(F.substring("word", 1, 1).alias("key")).agg(F.count_distinct("word").alias("words"), F.count("*").alias("n"))


def _register_sets() -> None:
    for name, sql in (
        ("op_grouping_sets", "GROUPING SETS ((l_returnflag), (l_linestatus, l_linenumber), ())"),
        ("op_cube", "CUBE (l_returnflag, l_linestatus, l_linenumber)"),
        ("op_rollup", "ROLLUP (l_returnflag, l_linestatus, l_linenumber)"),
    ):
        text = f"SELECT l_returnflag, l_linestatus, l_linenumber, CAST(grouping(l_returnflag) AS INTEGER) AS g, count(*) AS n FROM lineitem GROUP BY {sql}"

        def run(spark, sf, text=text, name=name):
            df = table(spark, sf, "lineitem")
            if name == "op_cube":
                grouped = df.cube("l_returnflag", "l_linestatus", "l_linenumber")
            elif name == "op_rollup":
                grouped = df.rollup("l_returnflag", "l_linestatus", "l_linenumber")
            else:
                flag, status, line = (F.col(c) for c in ("l_returnflag", "l_linestatus", "l_linenumber"))
                grouped = df.groupingSets([[flag], [status, line], []], flag, status, line)
            return grouped.agg(F.grouping("l_returnflag").cast("int").alias("g"), F.count("*").alias("n"))

        query(name, text)(run)


_register_sets()


@query("op_bit_agg", "SELECT l_returnflag AS key, bit_or(l_linenumber) AS some, bit_and(l_linenumber) AS every, CAST(bit_count(bit_or(l_linenumber)) AS INTEGER) AS bits FROM lineitem GROUP BY 1")
def _(spark, sf):
    out = table(spark, sf, "lineitem").groupBy(F.col("l_returnflag").alias("key")).agg(F.bit_or("l_linenumber").alias("some"), F.bit_and("l_linenumber").alias("every"))
    return out.withColumn("bits", F.bit_count("some"))


@query("op_max_by", "SELECT user_id AS key, arg_max(event_type, (ts, event_id)) AS latest, arg_min(event_id, (ts, event_id)) AS first_id FROM events GROUP BY 1")
def _(spark, sf):
    at = F.struct("ts", "event_id")
    return table(spark, sf, "events").groupBy(F.col("user_id").alias("key")).agg(F.max_by("event_type", at).alias("latest"), F.min_by("event_id", at).alias("first_id"))


@query("op_collect_set", "SELECT event_type AS key, array_to_string(list_sort(list_distinct(list(user_id % 7))), ',') AS users FROM events GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "events").groupBy(F.col("event_type").alias("key")).agg(F.array_join(F.sort_array(F.collect_set(F.col("user_id") % 7)).cast("array<string>"), ",").alias("users"))


@query("op_pivot", f"SELECT key, max(CASE WHEN job_id = 1 THEN agg END) AS job_1, max(CASE WHEN job_id = 2 THEN agg END) AS job_2 FROM ({_E2A} UNION ALL {_E2B}) GROUP BY key")
def _(spark, sf):
    wide = S.share_filtered_agg(table(spark, sf, "lineitem"), W.example_pair("E2")).groupBy("key").pivot("job_id", [1, 2]).agg(F.max("agg"))
    return wide.select("key", F.col("1").alias("job_1"), F.col("2").alias("job_2"))


@query("op_salted_count", f"SELECT word AS key, count(*) AS n FROM {_DOCS} GROUP BY 1")
def _(spark, sf):
    return R.salted_count(W.input_of(spark, sf, "tokens"), "word").select(F.col("word").alias("key"), "n")


# Windows, sorting, sets.


@query(
    "op_win_rank",
    "SELECT s_suppkey AS key, row_number() OVER w AS rn, rank() OVER (PARTITION BY s_nationkey ORDER BY floor(s_acctbal / 1000)) AS rk, dense_rank() OVER (PARTITION BY s_nationkey ORDER BY floor(s_acctbal / 1000)) AS dr, ntile(3) OVER w AS nt FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)",
)
def _(spark, sf):
    w = Wn.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
    coarse = Wn.partitionBy("s_nationkey").orderBy(F.floor(F.col("s_acctbal") / 1000))
    columns = {"rn": F.row_number().over(w), "rk": F.rank().over(coarse), "dr": F.dense_rank().over(coarse), "nt": F.ntile(3).over(w)}
    return table(spark, sf, "supplier").select(F.col("s_suppkey").alias("key"), *[c.cast("long").alias(n) for n, c in columns.items()])


@query(
    "op_win_lag",
    "SELECT event_id AS key, lag(event_type) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
)
def _(spark, sf):
    w = Wn.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf, "events").select(
        F.col("event_id").alias("key"), F.lag("event_type").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first")
    )


@query(
    "op_win_running",
    "SELECT o_orderkey AS key, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM orders",
)
def _(spark, sf):
    w = Wn.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Wn.unboundedPreceding, 0)
    return table(spark, sf, "orders").select(F.col("o_orderkey").alias("key"), F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).over(w).alias("running"))


@query(
    "op_win_range",
    "SELECT p_partkey AS key, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS near FROM part",
)
def _(spark, sf):
    w = Wn.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 5)
    return table(spark, sf, "part").select(F.col("p_partkey").alias("key"), F.count("*").over(w).alias("near"))


_G3 = list(W.ratio_series("G3"))[:4]
_G3_SQL = " UNION ALL ".join(f"({j.to_sql(_DOCS)})" for j in _G3)


@query(
    "op_topk_per_job",
    f"SELECT job_id, key, CAST(agg AS BIGINT) AS cnt FROM ({_G3_SQL}) QUALIFY row_number() OVER (PARTITION BY job_id ORDER BY agg DESC, encode(key)) <= 5",
)
def _(spark, sf):
    counts = S.build_group(W.input_of(spark, sf, "tokens"), _G3)
    best = R.top_k(counts, "job_id", [F.col("agg").desc(), F.col("key")], 5)
    return best.select("job_id", "key", F.col("agg").cast("bigint").alias("cnt"))


@query("op_sort_limit", "SELECT o_orderkey AS key, o_totalprice AS value FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def _(spark, sf):
    return table(spark, sf, "orders").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(20).select(F.col("o_orderkey").alias("key"), F.col("o_totalprice").alias("value"))


def _words_of(spark, sf, name):
    from sharebatch.functions.text import tokens

    return tokens(table(spark, sf, name))


_BW, _CW = (TOKENS_SQL.format(table=f"(SELECT text FROM {t})") for t in ("benchmark", "conversations"))


@query("op_union", f"SELECT word, count(*) AS n FROM (SELECT * FROM {_BW} UNION ALL SELECT * FROM {_CW}) GROUP BY word")
def _(spark, sf):
    return _words_of(spark, sf, "benchmark").unionByName(_words_of(spark, sf, "conversations")).groupBy("word").agg(F.count("*").alias("n"))


@query("op_intersect_all", f"SELECT word, count(*) AS n FROM (SELECT * FROM {_BW} INTERSECT ALL SELECT * FROM {_CW}) GROUP BY word")
def _(spark, sf):
    return _words_of(spark, sf, "benchmark").intersectAll(_words_of(spark, sf, "conversations")).groupBy("word").agg(F.count("*").alias("n"))


@query("op_except_all", f"SELECT word, count(*) AS n FROM (SELECT * FROM {_BW} EXCEPT ALL SELECT * FROM {_CW}) GROUP BY word")
def _(spark, sf):
    return _words_of(spark, sf, "benchmark").exceptAll(_words_of(spark, sf, "conversations")).groupBy("word").agg(F.count("*").alias("n"))


@query("op_distinct", "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
def _(spark, sf):
    return table(spark, sf, "lineitem").select("l_returnflag", "l_linestatus").distinct()


# Functions.


@query(
    "op_string",
    "SELECT doc_id AS id, length(text) AS chars, strlen(text) AS bytes, upper(lang) AS up, concat_ws('-', lang, source) AS joined, translate(source, 'src', 'abc') AS moved, regexp_extract(source, '([0-9]+)', 1) AS digits, replace(lang, 'e', 'E') AS rep FROM documents",
)
def _(spark, sf):
    return table(spark, sf, "documents").select(
        F.col("doc_id").alias("id"), F.length("text").cast("long").alias("chars"), F.octet_length("text").cast("long").alias("bytes"), F.upper("lang").alias("up"), F.concat_ws("-", "lang", "source").alias("joined"),
        F.translate("source", "src", "abc").alias("moved"), F.regexp_extract("source", "([0-9]+)", 1).alias("digits"), F.replace(F.col("lang"), F.lit("e"), F.lit("E")).alias("rep"),
    )


@query(
    "op_math",
    "SELECT p_partkey AS id, CAST(ceil(p_retailprice / 7) AS BIGINT) AS up, CAST(floor(p_retailprice / 7) AS BIGINT) AS down, greatest(p_size, 20) AS most, least(p_size, 20) AS few, CAST(1 << (p_size % 8) AS INTEGER) AS bit, p_size & 12 AS masked, p_size | 3 AS filled, abs(p_size - 25) AS apart, p_size % 7 AS rest FROM part",
)
def _(spark, sf):
    size = F.col("p_size")
    return table(spark, sf, "part").select(
        F.col("p_partkey").alias("id"), F.ceil(F.col("p_retailprice") / 7).alias("up"), F.floor(F.col("p_retailprice") / 7).alias("down"), F.greatest(size, F.lit(20)).alias("most"), F.least(size, F.lit(20)).alias("few"),
        F.call_function("shiftleft", F.lit(1), size % 8).alias("bit"), size.bitwiseAND(F.lit(12)).alias("masked"), size.bitwiseOR(F.lit(3)).alias("filled"), F.abs(size - 25).alias("apart"), (size % 7).alias("rest"),
    )


@query(
    "op_date",
    "SELECT o_orderkey AS id, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS m, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 30 DAY AS DATE) AS VARCHAR) AS later FROM orders",
)
def _(spark, sf):
    at = F.col("o_orderdate")
    return table(spark, sf, "orders").select(
        F.col("o_orderkey").alias("id"), F.year(at).alias("y"), F.date_trunc("month", at.cast("timestamp")).cast("date").cast("string").alias("m"), F.datediff(at.cast("date"), F.lit("1995-01-01").cast("date")).alias("days"), F.date_add(at.cast("date"), 30).cast("string").alias("later")
    )


@query(
    "op_array",
    """SELECT doc_id AS id, CAST(len(w) AS INTEGER) AS n, CAST(len(list_distinct(w)) AS INTEGER) AS d, w[1] AS first, CAST(len(list_filter(w, lambda x: length(x) > 5)) AS INTEGER) AS long, list_sum(list_transform(w, lambda x: length(x)))::BIGINT AS chars
    FROM (SELECT doc_id, list_filter(string_split_regex(text, '[ \\t\\r\\n]+'), lambda x: x <> '') AS w FROM documents)""",
)
def _(spark, sf):
    from sharebatch.functions.text import words

    w = F.col("w")
    return table(spark, sf, "documents").select("doc_id", words(F.col("text")).alias("w")).select(
        F.col("doc_id").alias("id"), F.size(w).alias("n"), F.size(F.array_distinct(w)).alias("d"), F.get(w, F.lit(0)).alias("first"), F.size(F.filter(w, lambda x: F.length(x) > 5)).alias("long"),
        F.aggregate(F.transform(w, lambda x: F.length(x).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x).alias("chars"),
    )


@query("op_array_explode", "SELECT label AS key, CAST(i AS INTEGER) AS pos, count(*) AS n, round(max(x), 5) AS top FROM (SELECT label, unnest(embedding)::DOUBLE AS x, unnest(range(len(embedding))) AS i FROM embeddings) GROUP BY 1, 2")
def _(spark, sf):
    each = table(spark, sf, "embeddings").select("label", F.posexplode("embedding").alias("pos", "x"))
    return each.groupBy(F.col("label").alias("key"), "pos").agg(F.count("*").alias("n"), F.round(F.max(F.col("x").cast("double")), 5).alias("top"))


@query("op_map", f"SELECT key, CAST(count(*) AS INTEGER) AS jobs, CAST(sum(CAST(round(agg) AS BIGINT)) AS BIGINT) AS total FROM ({_E2A} UNION ALL {_E2B}) GROUP BY key")
def _(spark, sf):
    """Per-key map of job to aggregate."""
    rows = S.share_filtered_agg(table(spark, sf, "lineitem"), W.example_pair("E2"))
    maps = rows.groupBy("key").agg(F.map_from_entries(F.collect_list(F.struct("job_id", "agg"))).alias("m"))
    each = maps.select("key", F.size(F.map_keys("m")).alias("jobs"), F.explode("m").alias("job", "agg"))
    return each.groupBy("key", "jobs").agg(F.sum(F.round("agg").cast("bigint")).alias("total"))


@query("op_json", "SELECT CAST(json_extract(props, '$.k') AS INTEGER) AS key, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "events").groupBy(F.from_json("props", "k int")["k"].alias("key")).agg(F.count("*").alias("n"))


@query("op_json_out", "SELECT n_nationkey AS id, '{\"n\":\"' || n_name || '\",\"r\":' || n_regionkey || '}' AS js FROM nation")
def _(spark, sf):
    return table(spark, sf, "nation").select(F.col("n_nationkey").alias("id"), F.to_json(F.struct(F.col("n_name").alias("n"), F.col("n_regionkey").alias("r"))).alias("js"))


@query("op_struct", "SELECT l_linenumber AS k_int, l_returnflag AS k_str, count(*) AS n FROM lineitem GROUP BY 1, 2")
def _(spark, sf):
    keyed = table(spark, sf, "lineitem").select(F.struct(F.col("l_linenumber").alias("k_int"), F.col("l_returnflag").alias("k_str")).alias("k"))
    return keyed.groupBy("k").agg(F.count("*").alias("n")).select("k.k_int", "k.k_str", "n")


@query("op_sample_mod", "SELECT count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents WHERE doc_id % 10 = 0")
def _(spark, sf):
    from sharebatch.plans.stats import sample_by_id

    return sample_by_id(table(spark, sf, "documents"), "doc_id", 10).agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query("op_sample_kinds", "SELECT 'source' AS stratum, count(DISTINCT source) AS strata, TRUE AS within FROM documents")
def _(spark, sf):
    """Bernoulli and stratified samples: every stratum sampled whole is kept whole, and chance stays within its bounds."""
    docs = table(spark, sf, "documents")
    names = [r["source"] for r in docs.select("source").distinct().collect()]  # a few sources
    whole = docs.sampleBy("source", dict.fromkeys(names, 1.0), seed=3).agg(F.count("*").alias("w"))
    some = docs.sample(fraction=0.3, seed=5).agg(F.count("*").alias("s"))
    total = docs.agg(F.count("*").alias("n"), F.count_distinct("source").alias("strata"), F.count("source").alias("named"))
    within = (F.col("w") == F.col("named")) & (F.abs(F.col("s") - 0.3 * F.col("n")) < 6 * F.sqrt(F.col("n")))
    return total.join(whole).join(some).select(F.lit("source").alias("stratum"), "strata", within.alias("within"))


@query("op_percentile", "SELECT l_linenumber AS key, round(quantile_cont(l_quantity, 0.5), 6) AS median, round(quantile_cont(l_extendedprice, 0.9), 4) AS p90 FROM lineitem GROUP BY 1")
def _(spark, sf):
    grouped = table(spark, sf, "lineitem").groupBy(F.col("l_linenumber").alias("key"))
    return grouped.agg(F.round(F.percentile("l_quantity", 0.5), 6).alias("median"), F.round(F.percentile("l_extendedprice", 0.9), 4).alias("p90"))


@query("op_approx_distinct", "SELECT count(DISTINCT l_partkey) AS exact, TRUE AS near FROM lineitem")
def _(spark, sf):
    """The sketch beside the exact count: within five standard errors."""
    both = table(spark, sf, "lineitem").agg(F.count_distinct("l_partkey").alias("exact"), F.approx_count_distinct("l_partkey", 0.02).alias("about"))
    return both.select("exact", (F.abs(F.col("about") - F.col("exact")) <= 0.1 * F.col("exact") + 1).alias("near"))


_MERGED_TWICE = f"""SELECT how, l_linenumber AS key, CAST(sum({CENTS}) AS BIGINT) AS agg FROM lineitem, (VALUES ('computed again'), ('persisted'), ('checkpointed')) h(how)
WHERE l_quantity > 10 GROUP BY how, l_linenumber"""


@query("op_persist_contrast", _MERGED_TWICE)
def _(spark, sf):
    """A merged intermediate read several times: computed again, persisted, cut by a written checkpoint."""
    merged = table(spark, sf, "lineitem").where("l_quantity > 10").select(F.col("l_linenumber").alias("key"), F.expr(CENTS).alias("v"))
    path = scratch_path(spark, "merged")
    merged.write.parquet(path)
    forms = {"computed again": merged, "persisted": merged.persist(StorageLevel.DISK_ONLY), "checkpointed": spark.read.schema(merged.schema).parquet(path)}
    outs = [df.groupBy("key").agg(F.sum("v").alias("agg")).select(F.lit(how).alias("how"), "key", "agg") for how, df in forms.items()]
    return outs[0].unionByName(outs[1]).unionByName(outs[2])


@query("op_sort_aggregate", "SELECT l_linenumber AS key, min(l_returnflag) AS low, max(l_linestatus) AS high, count(*) AS n FROM lineitem GROUP BY 1")
def _(spark, sf):
    """Aggregates of strings do not fit a hash aggregate's buffer: rows are sorted on the key instead."""
    return table(spark, sf, "lineitem").groupBy(F.col("l_linenumber").alias("key")).agg(F.min("l_returnflag").alias("low"), F.max("l_linestatus").alias("high"), F.count("*").alias("n"))


@query("op_catalog_table", "SELECT s_nationkey AS key, count(*) AS n FROM supplier WHERE s_acctbal > 0 GROUP BY 1")
def _(spark, sf):
    """An input of the catalog, bucketed on the key of its job: the aggregate needs no exchange."""
    name = f"sharebatch_supplier_{uuid.uuid4().hex[:8]}"
    rows = table(spark, sf, "supplier").repartition(4, "s_nationkey")
    rows.write.bucketBy(4, "s_nationkey").option("path", scratch_path(spark, name)).format("parquet").saveAsTable(name)
    return spark.table(name).where("s_acctbal > 0").groupBy(F.col("s_nationkey").alias("key")).agg(F.count("*").alias("n"))


@query("op_token_positions", f"SELECT count(*) AS n, count(DISTINCT word) AS words FROM {_DOCS}")
def _(spark, sf):
    return token_positions(table(spark, sf, "documents")).agg(F.count("pos").alias("n"), F.count_distinct("word").alias("words"))


@query("op_views", "SELECT c_mktsegment AS key, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE n_name >= 'M' GROUP BY 1")
def _(spark, sf):
    views(spark, sf, ("customer", "nation"))
    return spark.sql("SELECT c_mktsegment AS key, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE n_name >= 'M' GROUP BY 1")


def _register_formats() -> None:
    for fmt in ("orc", "json", "csv", "parquet"):

        def run(spark, sf, fmt=fmt):
            path = scratch_path(spark, f"nation-{fmt}")
            table(spark, sf, "nation").write.format(fmt).save(path)
            back = read(spark, path, fmt, schema_of("nation"))
            return back.groupBy(F.col("n_regionkey").alias("key")).agg(F.count("*").alias("n"), F.min("n_name").alias("name"))

        query(f"op_format_{fmt}", "SELECT n_regionkey AS key, count(*) AS n, min(n_name) AS name FROM nation GROUP BY 1")(run)


_register_formats()


@query("op_text_source", f"SELECT word, count(*) AS n FROM {_BW} GROUP BY word")
def _(spark, sf):
    path = scratch_path(spark, "text")
    table(spark, sf, "benchmark").select("text").write.text(path)
    return W.wordcount(read(spark, path, "text").select(F.col("value").alias("text"))).select("word", F.col("cnt").alias("n"))


# User functions.


@query("op_udf", f"SELECT length(word) AS key, count(*) AS agg FROM {_BW} GROUP BY 1")
def _(spark, sf):
    @F.pandas_udf("long")
    def chars(s: pd.Series) -> pd.Series:
        return s.str.len()

    return _words_of(spark, sf, "benchmark").groupBy(chars("word").alias("key")).agg(F.count("*").alias("agg"))


@query("op_udaf", "SELECT l_returnflag AS key, max(l_quantity) - min(l_quantity) AS agg FROM lineitem GROUP BY 1")
def _(spark, sf):
    @F.pandas_udf("double")
    def spread(s: pd.Series) -> float:
        return float(s.max() - s.min())

    return table(spark, sf, "lineitem").groupBy(F.col("l_returnflag").alias("key")).agg(spread("l_quantity").alias("agg"))


@query("op_udtf", f"SELECT word AS key, count(*) AS agg FROM {_BW} GROUP BY 1")
def _(spark, sf):
    @F.udtf(returnType="word string")
    class Words:
        def eval(self, text: str):
            for w in (text or "").split():
                yield (w,)

    spark.udtf.register("emit_words", Words)
    table(spark, sf, "benchmark").createOrReplaceTempView("benchmark_texts")
    return spark.sql("SELECT word AS key, count(*) AS agg FROM benchmark_texts, LATERAL emit_words(text) GROUP BY word")


@query("op_map_pandas", f"SELECT word AS key, count(*) AS agg FROM {_BW} GROUP BY 1")
def _(spark, sf):
    def emit(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            yield pd.DataFrame({"key": frame["text"].str.split().explode().dropna()})

    return table(spark, sf, "benchmark").select("text").mapInPandas(emit, "key string").groupBy("key").agg(F.count("*").alias("agg"))
