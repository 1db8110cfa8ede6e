"""The relational operators around the engine, as registered queries with their SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import relational as R
from ..operators.tid import with_tid
from ..sources.generator import power_law_key
from ..sources.tables import round_trip, table
from ..storage import scratch
from .workloads import SKEW_SQL

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def both(name: str, sql: str, spark_sql: str | None = None) -> None:
    """A statement that both engines read alike (or a Spark variant of it); tables are named in braces."""

    def f(spark, d):
        text = spark_sql or sql
        used = [t for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "labels", "conversations") if "{" + t + "}" in text]
        return spark.sql(text, **{t: table(spark, d, t) for t in used})

    query(name, sql.replace("{", "").replace("}", ""))(f)


T = lambda n: lambda s, d: table(s, d, n)

# -- projections, filters ---------------------------------------------------------------
both("proj_arith", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, round(l_extendedprice * (1 - l_discount), 4) AS net FROM {lineitem}")
both("proj_casts", "SELECT p_partkey, CAST(p_size AS DOUBLE) AS size_d, CAST(p_partkey AS STRING) AS key_s FROM {part}")
both("proj_distinct", "SELECT DISTINCT p_brand, p_type FROM {part}")
both("filter_category", "SELECT p_partkey, p_size FROM {part} WHERE p_type = 'PROMO' AND p_size BETWEEN 10 AND 30")
both("filter_in_like", "SELECT p_partkey, p_name FROM {part} WHERE p_brand IN ('Brand#11', 'Brand#22', 'Brand#33') OR p_name LIKE '%a%'")
both("filter_null_safe", "SELECT o_orderkey FROM {orders} WHERE nullif(o_orderstatus, 'F') IS NOT DISTINCT FROM NULL")
both("filter_pushdown_left", "SELECT p_partkey FROM {part} WHERE p_size <= 5")
both("case_when_bucket", "SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'mid' ELSE 'large' END AS bucket, count(*) AS n FROM {part} GROUP BY 1")

# -- joins ----------------------------------------------------------------------------
_INNER = "SELECT p_partkey, l_orderkey, l_linenumber, l_quantity FROM part JOIN lineitem ON p_partkey = l_partkey"
for _hint in ("hash", "merge", "broadcast"):
    query(f"join_inner_{_hint}", _INNER)(
        lambda s, d, h={"hash": "shuffle_hash"}.get(_hint, _hint): table(s, d, "lineitem").select("l_partkey", "l_orderkey", "l_linenumber", "l_quantity").join(table(s, d, "part").select("p_partkey").hint(h), F.col("p_partkey") == F.col("l_partkey")).select("p_partkey", "l_orderkey", "l_linenumber", "l_quantity")
    )
for _how, _sql in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    both(f"join_{_how}", f"SELECT doc_id, event_id, user_id FROM {{labels}} {_sql} JOIN {{events}} ON doc_id = user_id")
both("join_semi", "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {events} WHERE user_id = c_custkey)")
both("join_anti", "SELECT c_custkey FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {events} WHERE user_id = c_custkey)")
both("join_cross", "SELECT r_regionkey, n_nationkey FROM {region} CROSS JOIN {nation}")
both("join_theta", "SELECT p_partkey, s_suppkey FROM {part} JOIN {supplier} ON p_size * 100 <= s_acctbal")
both("join_many_to_many", "SELECT c_custkey, s_suppkey FROM {customer} JOIN {supplier} ON c_nationkey = s_nationkey")
both("join_self", "SELECT a.o_orderkey AS a, b.o_orderkey AS b FROM {orders} a JOIN {orders} b ON a.o_custkey = b.o_custkey AND a.o_orderdate = b.o_orderdate AND a.o_orderkey < b.o_orderkey")
both("join_composite", "SELECT a.l_orderkey, a.l_linenumber, count(*) AS n FROM {lineitem} a JOIN {lineitem} b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber = b.l_linenumber GROUP BY 1, 2")
both("join_null_keys", "SELECT count(*) AS n FROM (SELECT nullif(o_custkey, 3) AS k FROM {orders}) a JOIN (SELECT nullif(c_custkey, 3) AS k FROM {customer}) b ON a.k = b.k")
both("join_star", "SELECT n_name, count(*) AS n, sum(l_quantity) AS q FROM {lineitem} JOIN {supplier} ON l_suppkey = s_suppkey JOIN {nation} ON s_nationkey = n_nationkey GROUP BY 1")
both("join_lateral", "SELECT c_custkey, o.o_orderkey FROM {customer} c, LATERAL (SELECT o_orderkey FROM {orders} WHERE o_custkey = c.c_custkey ORDER BY o_orderkey DESC LIMIT 2) o")


@query("join_band", "SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a, part b WHERE abs(CAST(round(a.p_retailprice * 10) AS BIGINT) - CAST(round(b.p_retailprice * 10) AS BIGINT)) <= 1 AND a.p_partkey < b.p_partkey")
def join_band(s, d):
    p = table(s, d, "part").select("p_partkey", F.round(F.col("p_retailprice") * 10).cast("bigint").alias("x"))
    q = p.select(F.col("p_partkey").alias("b"), F.col("x").alias("y"))
    return R.band_join(p.withColumnRenamed("p_partkey", "a"), q, "x", "y", 1).filter("a < b").select("a", "b")


@query("join_interval", "SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a, part b WHERE a.p_size * 10 <= b.p_size * 10 + 12 AND b.p_size * 10 <= a.p_size * 10 + 25")
def join_interval(s, d):
    p = table(s, d, "part").select("p_partkey", (F.col("p_size") * 10).cast("bigint").alias("x"))
    l = p.select(F.col("p_partkey").alias("a"), F.col("x").alias("f"), (F.col("x") + 25).alias("t"))
    r = p.select(F.col("p_partkey").alias("b"), F.col("x").alias("g"), (F.col("x") + 12).alias("u"))
    return R.interval_join(l, r, "f", "t", "g", "u", 50).select("a", "b")


@query("join_asof", "SELECT e.event_id, o.last_order FROM (SELECT event_id, user_id AS k, event_id * 7 % 5000 AS t FROM events) e ASOF LEFT JOIN (SELECT o_custkey AS k, o_orderkey % 5000 AS t, max(o_orderkey) AS last_order FROM orders GROUP BY 1, 2) o ON e.k = o.k AND e.t >= o.t")
def join_asof(s, d):
    e = table(s, d, "events").select("event_id", F.col("user_id").alias("k"), (F.col("event_id") * 7 % 5000).alias("t"))
    o = table(s, d, "orders").groupBy(F.col("o_custkey").alias("k"), (F.col("o_orderkey") % 5000).alias("t")).agg(F.max("o_orderkey").alias("last_order"))
    return R.as_of_join(e, o, ["k"], "t", "t", ["last_order"]).select("event_id", "last_order")


@query("join_salted", f"SELECT c_custkey, count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS s FROM customer JOIN (SELECT {SKEW_SQL} AS k, o_orderkey FROM orders) ON k = c_custkey GROUP BY 1")
def join_salted(s, d):
    n = table(s, d, "customer").count()
    o = table(s, d, "orders").select("o_orderkey", power_law_key(F.col("o_orderkey"), n).alias("c_custkey"))
    return R.salted_join(o, table(s, d, "customer").select("c_custkey"), "c_custkey", 8, F.col("o_orderkey")).groupBy("c_custkey").agg(F.count("*").alias("n"), F.sum("o_orderkey").alias("s"))


@query("join_tid", "SELECT p_partkey, p_name FROM part WHERE p_size = 7")
def join_tid(s, d):
    p = with_tid(table(s, d, "part"), "file")
    return R.tid_join(p.filter("p_size = 7").select("tid"), p.select("tid", "p_partkey", "p_name")).select("p_partkey", "p_name")


# -- aggregates ----------------------------------------------------------------------
both("agg_fanout_histogram", "SELECT n, count(*) AS keys FROM (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY 1) t GROUP BY 1")
both("agg_join_size_estimate", "SELECT CAST(sum(a * b) AS BIGINT) AS n FROM (SELECT c_nationkey AS k, count(*) AS a FROM {customer} GROUP BY 1) x JOIN (SELECT s_nationkey AS k, count(*) AS b FROM {supplier} GROUP BY 1) y ON x.k = y.k")
both("agg_cube_flags", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS q FROM {lineitem} GROUP BY CUBE (l_returnflag, l_linestatus)")
both("agg_rollup_brand", "SELECT p_brand, p_type, count(*) AS n FROM {part} GROUP BY ROLLUP (p_brand, p_type)")
both("agg_grouping_sets", "SELECT p_brand, p_type, count(*) AS n, max(p_size) AS m FROM {part} GROUP BY GROUPING SETS ((p_brand), (p_type), ())")
both("agg_distinct", "SELECT o_orderstatus, count(DISTINCT o_custkey) AS n FROM {orders} GROUP BY 1")
both("agg_stats", "SELECT p_type, count(*) AS n, min(p_size) AS lo, max(p_size) AS hi, round(avg(p_size), 6) AS mean, round(stddev_samp(p_size), 6) AS sd FROM {part} GROUP BY 1")
both("agg_max_by", "SELECT o_custkey, max_by(o_orderkey, o_orderkey * 7 % 1009 * 100000 + o_orderkey) AS k FROM {orders} GROUP BY 1")
both("agg_percentile", "SELECT p_type, percentile_cont(0.5) WITHIN GROUP (ORDER BY p_size) AS med FROM {part} GROUP BY 1")
both("agg_pivot_status", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o, count(*) FILTER (WHERE o_orderstatus = 'P') AS p FROM {orders} GROUP BY 1")
QUERIES["agg_pivot_status"] = lambda s, d: table(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().select("o_orderpriority", *[F.coalesce(c, F.lit(0)).cast("bigint").alias(c.lower()) for c in ("F", "O", "P")])
both("agg_regression_sums", "SELECT round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(corr(l_extendedprice, l_quantity), 6) AS c FROM {lineitem}")
both("agg_listagg", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM {nation} GROUP BY 1", "SELECT n_regionkey, listagg(n_name, ',') WITHIN GROUP (ORDER BY n_name) AS names FROM {nation} GROUP BY 1")
query("agg_approx_distinct")(lambda s, d: table(s, d, "orders").groupBy("o_orderstatus").agg(F.approx_count_distinct("o_custkey").alias("n")))
query("agg_sketches")(lambda s, d: table(s, d, "orders").agg(F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("hll"), F.percentile_approx("o_totalprice", 0.5).alias("median"), F.size(F.histogram_numeric("o_totalprice", F.lit(5))).alias("bins")))

# -- windows ---------------------------------------------------------------------------
both("win_row_index", "SELECT p_partkey, p_brand, CAST(row_number() OVER (PARTITION BY p_brand ORDER BY p_partkey) - 1 AS BIGINT) AS i FROM {part}")
both("win_rank_in_key", "SELECT o_orderkey, CAST(rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS BIGINT) AS r, CAST(dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS BIGINT) AS dr FROM {orders}")
both("win_prefix_base", "SELECT o_custkey, o_orderkey, CAST(coalesce(sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS base FROM {orders}")
both("win_moving_avg", "SELECT o_orderkey, round(avg(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS a FROM {orders}")
both("win_lag_lead", "SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS p, lead(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS n FROM {orders}")
both("win_ntile", "SELECT p_partkey, CAST(ntile(4) OVER (PARTITION BY p_type ORDER BY p_partkey) AS BIGINT) AS t FROM {part}")
both("win_percent_rank", "SELECT p_partkey, round(percent_rank() OVER (PARTITION BY p_type ORDER BY p_size), 9) AS pr, round(cume_dist() OVER (PARTITION BY p_type ORDER BY p_size), 9) AS cd FROM {part}")
both("win_range_7d", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY k RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS n FROM (SELECT o_orderkey, o_custkey, o_orderkey % 1000 AS k FROM {orders}) t")
both("win_first_last", "SELECT o_orderkey, first_value(o_orderstatus) OVER w AS f, last_value(o_orderstatus) OVER w AS l FROM {orders} WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
both("win_dense_author", "SELECT doc_id, dense_rank() OVER (ORDER BY source) - 1 AS author FROM {documents}")


@query("win_dense_author", "SELECT doc_id, dense_rank() OVER (ORDER BY source) - 1 AS author FROM documents")
def win_dense_author(s, d):
    from ..operators.prefix import row_numbers

    docs = table(s, d, "documents").select("doc_id", "source")
    ids, _ = row_numbers(docs.select("source").distinct(), ["source"], "author")
    return docs.join(ids, "source").select("doc_id", F.col("author").cast("bigint").alias("author"))


# -- sorts, limits, sets -----------------------------------------------------------------
both("sort_limit_offset", "SELECT o_orderkey, o_custkey FROM {orders} ORDER BY o_custkey DESC, o_orderkey LIMIT 50 OFFSET 20")
both("topk_fanout", "SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY 1 ORDER BY n DESC, o_custkey LIMIT 10")
query("topk_per_brand", "SELECT p_brand, p_partkey, rank FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS rank FROM part) WHERE rank <= 3")(
    lambda s, d: R.top_k_per_key(table(s, d, "part"), "p_brand", [F.desc("p_retailprice"), "p_partkey"], 3).select("p_brand", "p_partkey", F.col("rank").cast("bigint").alias("rank"))
)
query("sort_within_partitions", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1")(lambda s, d: table(s, d, "orders").repartitionByRange("o_custkey").sortWithinPartitions("o_custkey").groupBy("o_custkey").agg(F.count("*").alias("n")))
both("set_union_cells", "SELECT c_nationkey AS k FROM {customer} UNION ALL SELECT s_nationkey FROM {supplier}")
both("set_union_distinct", "SELECT c_nationkey AS k FROM {customer} UNION SELECT s_nationkey FROM {supplier}")
both("set_intersect_keys", "SELECT c_custkey AS k FROM {customer} INTERSECT SELECT user_id FROM {events}")
both("set_except_keys", "SELECT c_custkey AS k FROM {customer} EXCEPT SELECT user_id FROM {events}")

both("set_intersect_all", "SELECT c_nationkey AS k FROM {customer} INTERSECT ALL SELECT s_nationkey FROM {supplier}")
both("set_except_all", "SELECT c_nationkey AS k FROM {customer} EXCEPT ALL SELECT s_nationkey FROM {supplier}")


@query("set_matrix_equality", "SELECT CAST(0 AS BIGINT) AS differing")
def matrix_equality(s, d):
    """Late and early matrices of one join differ in no cell."""
    from ..operators import blocks
    from . import workloads as W
    from .planner import many

    late, early = many(W.scaled(8, 8).join(s, d), [{"options": {"strategy": x}} for x in ("late", "early")])
    return blocks.differing(late.df, early.df, late.meta)


# -- scalar functions ------------------------------------------------------------------------
both("fn_string", "SELECT p_partkey, upper(p_type) AS u, CAST(length(p_name) AS BIGINT) AS n, substr(p_name, 1, 3) AS s3, replace(p_brand, '#', '-') AS r, concat_ws('|', p_brand, p_type) AS c, md5(p_name) AS h, CAST(levenshtein(p_type, 'PROMO') AS BIGINT) AS lev, translate(p_type, 'AEIOU', 'aeiou') AS tr FROM {part}")
both("fn_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(month(o_orderdate) AS BIGINT) AS m, CAST(quarter(o_orderdate) AS BIGINT) AS q, CAST(day(o_orderdate) AS BIGINT) AS dd, CAST(date_trunc('month', o_orderdate) AS DATE) AS t FROM {orders}")
both("fn_math", "SELECT p_partkey, abs(p_size - 25) AS a, ceil(p_retailprice) AS c, floor(p_retailprice) AS f, round(sqrt(p_size), 9) AS s, round(ln(1 + p_size), 9) AS l, greatest(p_size, 20) AS g, p_size % 7 AS m, pow(2, p_size % 10) AS p FROM {part}", "SELECT p_partkey, abs(p_size - 25) AS a, double(ceil(p_retailprice)) AS c, double(floor(p_retailprice)) AS f, round(sqrt(p_size), 9) AS s, round(ln(1 + p_size), 9) AS l, greatest(p_size, 20) AS g, p_size % 7 AS m, pow(2, p_size % 10) AS p FROM {part}")
both("fn_array", "SELECT vec_id, len(embedding) AS n, round(list_sum(list_transform(embedding[1:8], lambda x: floor(x::DOUBLE * 64))), 6) AS s FROM {embeddings}", "SELECT vec_id, bigint(size(embedding)) AS n, round(aggregate(slice(embedding, 1, 8), 0D, (a, x) -> a + floor(double(x) * 64)), 6) AS s FROM {embeddings}")
both("fn_map", "SELECT o_orderstatus AS k, count(*) AS n FROM {orders} GROUP BY 1", "SELECT k, sum(v) AS n FROM (SELECT explode(map(o_orderstatus, 1)) AS (k, v) FROM {orders}) GROUP BY 1")
both("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM {events}", "SELECT event_id, bigint(get_json_object(props, '$.k')) AS k FROM {events}")
both("fn_hash", "SELECT p_partkey, md5(CAST(p_partkey AS VARCHAR)) AS m, sha256(p_name) AS s FROM {part}", "SELECT p_partkey, md5(string(p_partkey)) AS m, sha2(p_name, 256) AS s FROM {part}")

# -- formats -----------------------------------------------------------------------------------
for _fmt in ("csv", "json", "orc"):
    query(f"src_{_fmt}_roundtrip", "SELECT p_partkey, p_name, p_brand, p_type, p_size, p_retailprice FROM part")(lambda s, d, f=_fmt: round_trip(table(s, d, "part").select("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"), scratch(s, f), f))


@query("src_text_cells", "SELECT count(*) AS n FROM (SELECT 1 FROM orders JOIN customer ON c_custkey = o_custkey, (SELECT unnest(range(8)) AS c) WHERE ((c_custkey*31 + c*17) % 64 - 32) <> 0 UNION ALL SELECT 1 FROM orders JOIN customer ON c_custkey = o_custkey, (SELECT unnest(range(8)) AS c) WHERE (((o_orderkey + 1000003)*31 + c*17) % 64 - 32) <> 0)")
def text_cells(s, d):
    from ..sources.matrix import write_cells
    from . import workloads as W

    path = scratch(s, "cells")
    write_cells(W.scaled(8, 8).matrix(s, d, strategy="late"), path)
    return s.read.text(path).agg(F.count("*").alias("n"))


# -- bounded twins of the streaming operators --------------------------------------------------
_TS = "CAST(floor(epoch(ts)) AS BIGINT)"
both("ev_tumbling", f"SELECT {_TS} // 3600 AS w, event_type, count(*) AS n, round(sum(value), 4) AS v FROM {{events}} GROUP BY 1, 2", "SELECT unix_timestamp(timestamp(ts)) div 3600 AS w, event_type, count(*) AS n, round(sum(value), 4) AS v FROM {events} GROUP BY 1, 2")
both("ev_sliding", f"SELECT CAST(({_TS} // 1800 - o) AS BIGINT) AS w, count(*) AS n FROM {{events}}, (SELECT unnest([0, 1]) AS o) GROUP BY 1", "SELECT unix_timestamp(timestamp(window.start)) div 1800 AS w, count(*) AS n FROM (SELECT window(ts, '1 hour', '30 minutes') AS window FROM {events}) GROUP BY 1")
both("ev_session", f"""SELECT user_id, min(t) AS first_t, max(t) AS last_t, count(*) AS n FROM (SELECT user_id, t, sum(CASE WHEN e - p < 1800 THEN 0 ELSE 1 END) OVER (PARTITION BY user_id ORDER BY e, event_id) AS g FROM
(SELECT user_id, event_id, {_TS} AS t, epoch(ts) AS e, lag(epoch(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM {{events}})) GROUP BY user_id, g""", "SELECT user_id, unix_timestamp(timestamp(min(ts))) AS first_t, unix_timestamp(timestamp(max(ts))) AS last_t, count(*) AS n FROM {events} GROUP BY user_id, session_window(ts, '30 minutes')")
both("ev_dedup", "SELECT DISTINCT user_id, event_type FROM {events}")
both("ev_stream_static", "SELECT event_id, c_mktsegment FROM {events} JOIN {customer} ON user_id = c_custkey")
both("ev_interval_join", f"SELECT a.event_id AS a, b.event_id AS b FROM (SELECT event_id, user_id, {_TS} AS t FROM {{events}}) a JOIN (SELECT event_id, user_id, {_TS} AS t FROM {{events}}) b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.t BETWEEN a.t AND a.t + 3600", "SELECT a.event_id AS a, b.event_id AS b FROM (SELECT event_id, user_id, unix_timestamp(timestamp(ts)) AS t FROM {events}) a JOIN (SELECT event_id, user_id, unix_timestamp(timestamp(ts)) AS t FROM {events}) b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.t BETWEEN a.t AND a.t + 3600")
