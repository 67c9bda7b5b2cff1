"""Relational operators around the methods: one named query each, with the same result as SQL."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from slabsweep.functions import udtf
from slabsweep.sources import files
from slabsweep.sources.tables import table

col = F.col
Q: dict = {}
SQL: dict[str, str] = {}


def add(name: str, query, sql: str | None = None) -> None:
    Q[name] = query
    if sql:
        SQL[name] = sql


def T(name: str):
    return lambda s, d: table(s, d, name)


LI, O, C, E, N, R, S, DOCS, EMB = (T(x) for x in "lineitem orders customer events nation region supplier documents embeddings".split())

# sources and sinks
add("scan_parquet_pruned", lambda s, d: LI(s, d).where("l_quantity > 45").select("l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45")
for _kind in ("csv", "json", "orc", "parquet"):
    add(f"scan_{_kind}_roundtrip", lambda s, d, k=_kind: files.round_trip(N(s, d), k), "SELECT n_nationkey, n_name, n_regionkey FROM nation")
add("scan_text_lines", lambda s, d: files.text_lines(N(s, d).select("n_name")), "SELECT n_name AS value FROM nation")
add("sink_partitioned", lambda s, d: files.round_trip(O(s, d).select("o_orderkey", "o_orderstatus"), "parquet", "o_orderstatus"), "SELECT o_orderkey, o_orderstatus FROM orders")
add("sink_bucketed_sorted", lambda s, d: files.bucketed(C(s, d).select("c_custkey", "c_nationkey"), "c_nationkey", 4), "SELECT c_custkey, c_nationkey FROM customer")
add("source_in_memory", lambda s, d: s.createDataFrame([(1, "a"), (2, None)], "i long, x string"), "SELECT * FROM (VALUES (1::BIGINT, 'a'), (2::BIGINT, NULL)) t(i, x)")
add("source_segments", lambda s, d: files.segment_source(s, 50), "SELECT i::BIGINT AS hid, (i * 7 % 13)::DOUBLE AS y, i::DOUBLE AS x1, (i + i % 5)::DOUBLE AS x2 FROM range(50) t(i)")

# filters and projections
add("filter_compound", lambda s, d: O(s, d).where((col("o_totalprice").between(1e5, 2e5)) & ((col("o_orderstatus") == "F") | ~col("o_orderpriority").isin("1-URGENT", "5-LOW"))).select("o_orderkey"),
    "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1e5 AND 2e5 AND (o_orderstatus = 'F' OR o_orderpriority NOT IN ('1-URGENT', '5-LOW'))")
add("filter_like", lambda s, d: O(s, d).where(col("o_orderpriority").like("1%") | col("o_orderpriority").rlike("LOW$")).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderpriority LIKE '1%' OR regexp_matches(o_orderpriority, 'LOW$')")
add("filter_in_null", lambda s, d: C(s, d).select("c_custkey", F.nullif("c_mktsegment", F.lit("BUILDING")).alias("seg")).where("seg IS NULL"), "SELECT c_custkey, nullif(c_mktsegment, 'BUILDING') AS seg FROM customer WHERE nullif(c_mktsegment, 'BUILDING') IS NULL")
add("project_struct_cast", lambda s, d: C(s, d).select(F.struct("c_custkey", "c_nationkey").alias("k"), col("c_acctbal").cast("long").alias("b")).select("k.c_custkey", "k.c_nationkey"), "SELECT c_custkey, c_nationkey FROM customer")
# joins
_CN = "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey"
for _hint in ("broadcast", "merge", "shuffle_hash"):
    _label = {"broadcast": "join_broadcast", "merge": "join_sort_merge", "shuffle_hash": "join_shuffle_hash"}[_hint]
    add(_label, lambda s, d, h=_hint: C(s, d).join(N(s, d).hint(h), col("c_nationkey") == col("n_nationkey")).select("c_custkey", "n_name"), _CN)
_HIGH = "(SELECT * FROM supplier WHERE s_acctbal > 5000)"
add("join_left", lambda s, d: N(s, d).join(S(s, d).where("s_acctbal > 5000"), col("n_nationkey") == col("s_nationkey"), "left").select("n_name", "s_suppkey"), f"SELECT n_name, s_suppkey FROM nation LEFT JOIN {_HIGH} ON n_nationkey = s_nationkey")
add("join_full", lambda s, d: N(s, d).where("n_nationkey < 12").join(S(s, d), col("n_nationkey") == col("s_nationkey"), "full").select("n_name", "s_suppkey"), "SELECT n_name, s_suppkey FROM (SELECT * FROM nation WHERE n_nationkey < 12) FULL JOIN supplier ON n_nationkey = s_nationkey")
add("join_semi", lambda s, d: C(s, d).join(O(s, d).where("o_totalprice > 300000"), col("c_custkey") == col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
add("join_anti", lambda s, d: C(s, d).join(O(s, d), col("c_custkey") == col("o_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
add("join_cross_small", lambda s, d: R(s, d).select(col("r_name").alias("a")).crossJoin(R(s, d).select(col("r_name").alias("b"))), "SELECT a.r_name AS a, b.r_name AS b FROM region a, region b")
add("join_theta_small", lambda s, d: N(s, d).select(col("n_nationkey").alias("a")).join(R(s, d).select(col("r_regionkey").alias("b")), col("a") < col("b")), "SELECT n_nationkey AS a, r_regionkey AS b FROM nation, region WHERE n_nationkey < r_regionkey")


def join_asof(s: SparkSession, d: str) -> DataFrame:
    """Last error of the same user at or before each purchase: one union and one window."""
    e = E(s, d).where("event_type IN ('error', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", F.when(col("event_type") == "error", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(col("event_type") == "error", col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("err", last).where("event_type = 'purchase'").select("event_id", "err")


add("join_asof_last_error", join_asof, "SELECT p.event_id, e.event_id AS err FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'error') e ON p.user_id = e.user_id AND p.ts >= e.ts")


add("join_lateral", lambda s, d: s.sql("SELECT c_custkey, best FROM {c}, LATERAL (SELECT max(o_totalprice) AS best FROM {o} WHERE o_custkey = c_custkey)", c=C(s, d), o=O(s, d)), "SELECT c_custkey, (SELECT max(o_totalprice) FROM orders WHERE o_custkey = c_custkey) AS best FROM customer")
# aggregation
add("agg_group", lambda s, d: LI(s, d).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.sum(col("l_quantity").cast("long")).alias("q")),
    "SELECT l_returnflag, l_linestatus, count(*) AS n, min(l_quantity) AS lo, max(l_quantity) AS hi, sum(l_quantity::BIGINT)::BIGINT AS q FROM lineitem GROUP BY ALL")
add("agg_distinct", lambda s, d: LI(s, d).groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")
add("agg_filter_clause", lambda s, d: O(s, d).groupBy("o_orderstatus").agg(F.count_if(col("o_totalprice") > 2e5).alias("big")), "SELECT o_orderstatus, count(*) FILTER (WHERE o_totalprice > 2e5) AS big FROM orders GROUP BY 1")
_G = "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {}"
add("agg_rollup", lambda s, d: O(s, d).rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), _G.format("ROLLUP (o_orderstatus, o_orderpriority)"))
add("agg_cube", lambda s, d: O(s, d).cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), _G.format("CUBE (o_orderstatus, o_orderpriority)"))
add("agg_grouping_sets", lambda s, d: O(s, d).groupingSets([[col("o_orderstatus")], [col("o_orderpriority")]], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), _G.format("GROUPING SETS ((o_orderstatus), (o_orderpriority))"))
add("agg_pivot", lambda s, d: O(s, d).groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey")).na.fill(0),
    "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS \"F\", count(*) FILTER (WHERE o_orderstatus = 'O') AS \"O\", count(*) FILTER (WHERE o_orderstatus = 'P') AS \"P\" FROM orders GROUP BY 1")
add(
    "agg_approx_distinct",
    lambda s, d: LI(s, d).agg(F.count_distinct("l_orderkey").alias("n"), F.approx_count_distinct("l_orderkey", 0.02).alias("a")).select("n", (F.abs(col("a") - col("n")) <= 0.1 * col("n")).alias("near")),
    "SELECT count(DISTINCT l_orderkey)::BIGINT AS n, true AS near FROM lineitem",
)
add(
    "stat_describe",
    lambda s, d: LI(s, d).describe("l_quantity").where("summary IN ('count', 'min', 'max')").select("summary", col("l_quantity").cast("double").alias("value")),
    "SELECT unnest(['count', 'min', 'max']) AS summary, unnest([count(l_quantity)::DOUBLE, min(l_quantity)::DOUBLE, max(l_quantity)::DOUBLE]) AS value FROM lineitem",
)
add(
    "sample_by_digest",
    lambda s, d: O(s, d).where(F.substring(F.md5(col("o_orderkey").cast("string")), 1, 1) == "0").select("o_orderkey"),
    "SELECT o_orderkey FROM orders WHERE substr(md5(o_orderkey::VARCHAR), 1, 1) = '0'",
)
add("agg_percentile", lambda s, d: LI(s, d).groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("med")), "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS med FROM lineitem GROUP BY 1")
add("agg_max_by", lambda s, d: O(s, d).groupBy("o_orderstatus").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("k")), "SELECT o_orderstatus, max_by(o_orderkey, (o_totalprice, o_orderkey)) AS k FROM orders GROUP BY 1")
add("agg_histogram_slabs", lambda s, d: C(s, d).groupBy(F.width_bucket(col("c_acctbal"), F.lit(-1000.0), F.lit(10000.0), F.lit(11)).alias("slab")).agg(F.count("*").alias("n")), "SELECT floor((c_acctbal + 1000) / 1000)::BIGINT + 1 AS slab, count(*) AS n FROM customer GROUP BY 1")
# windows
def _win():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")



add("win_rank_family", lambda s, d: O(s, d).select("o_orderkey", F.row_number().over(_win()).alias("rn"), F.rank().over(Window.partitionBy("o_orderstatus").orderBy("o_orderdate")).alias("rk"), F.dense_rank().over(Window.partitionBy("o_orderstatus").orderBy("o_orderdate")).alias("dr")),
    "SELECT o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS rn, rank() OVER (PARTITION BY o_orderstatus ORDER BY o_orderdate) AS rk, dense_rank() OVER (PARTITION BY o_orderstatus ORDER BY o_orderdate) AS dr FROM orders")
add("win_ntile", lambda s, d: O(s, d).select("o_orderkey", F.ntile(4).over(Window.partitionBy("o_orderstatus").orderBy("o_orderkey")).alias("q")), "SELECT o_orderkey, ntile(4) OVER (PARTITION BY o_orderstatus ORDER BY o_orderkey) AS q FROM orders")
add("win_lag_lead", lambda s, d: O(s, d).select("o_orderkey", F.lag("o_orderkey").over(_win()).alias("p"), F.lead("o_orderkey").over(_win()).alias("n")), "SELECT o_orderkey, lag(o_orderkey) OVER w AS p, lead(o_orderkey) OVER w AS n FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
add("win_rows_frame", lambda s, d: O(s, d).select("o_orderkey", F.max("o_totalprice").over(_win().rowsBetween(-2, 0)).alias("m")), "SELECT o_orderkey, max(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS m FROM orders")
add("win_range_frame", lambda s, d: C(s, d).select("c_custkey", F.count("*").over(Window.partitionBy("c_nationkey").orderBy("c_acctbal").rangeBetween(0, 500)).alias("k")), "SELECT c_custkey, count(*) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal RANGE BETWEEN CURRENT ROW AND 500 FOLLOWING) AS k FROM customer")
add("win_first_last", lambda s, d: O(s, d).select("o_orderkey", F.first("o_orderkey").over(_win()).alias("f"), F.nth_value("o_orderkey", 2).over(_win().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("s")),
    "SELECT o_orderkey, first_value(o_orderkey) OVER w AS f, nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS s FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
# sort, limit, sets
add("sort_multi", lambda s, d: N(s, d).orderBy(col("n_regionkey").desc(), "n_name").select("n_name"), "SELECT n_name FROM nation ORDER BY n_regionkey DESC, n_name")
add("limit_offset", lambda s, d: O(s, d).orderBy("o_orderkey").offset(10).limit(5).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 5 OFFSET 10")
add("topk_per_group", lambda s, d: O(s, d).withColumn("r", F.row_number().over(Window.partitionBy("o_orderstatus").orderBy(col("o_totalprice").desc(), "o_orderkey"))).where("r <= 3").select("o_orderstatus", "o_orderkey"), "SELECT o_orderstatus, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) <= 3")
_A, _B = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier WHERE s_acctbal > 0"
_a = lambda s, d: C(s, d).select(col("c_nationkey").alias("k"))
_b = lambda s, d: S(s, d).where("s_acctbal > 0").select(col("s_nationkey").alias("k"))
add("set_union", lambda s, d: _a(s, d).unionByName(_b(s, d)), f"{_A} UNION ALL {_B}")
add("set_intersect", lambda s, d: _a(s, d).intersect(_b(s, d)), f"{_A} INTERSECT {_B}")
add("set_except", lambda s, d: _a(s, d).exceptAll(_b(s, d)), f"{_A} EXCEPT ALL {_B}")
add("set_distinct", lambda s, d: _a(s, d).dropDuplicates(["k"]), f"SELECT DISTINCT k FROM ({_A})")
# functions
add("fn_string", lambda s, d: N(s, d).select("n_nationkey", F.lower("n_name").alias("l"), F.substring("n_name", 2, 3).alias("s"), F.char_length("n_name").alias("n"), F.concat_ws("-", "n_name", F.lit("x")).alias("c"), F.instr("n_name", "A").alias("i")),
    "SELECT n_nationkey, lower(n_name) AS l, substr(n_name, 2, 3) AS s, length(n_name) AS n, concat_ws('-', n_name, 'x') AS c, strpos(n_name, 'A') AS i FROM nation")
add("fn_regex_pages", lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", "://([^/]+)", 1).alias("host")), "SELECT page_id, regexp_extract(url, '://([^/]+)', 1) AS host FROM pages")
add("fn_date", lambda s, d: O(s, d).select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.date_add("o_orderdate", 10), F.to_date("o_orderdate")).alias("dd")), "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, 10 AS dd FROM orders")
add("fn_math", lambda s, d: C(s, d).select("c_custkey", F.floor("c_acctbal").alias("f"), F.greatest(F.least(F.floor("c_acctbal"), F.lit(100)), F.lit(-100)).alias("g"), (col("c_custkey") % 7).alias("m"), F.abs("c_acctbal").alias("a")),
    "SELECT c_custkey, floor(c_acctbal)::BIGINT AS f, greatest(least(floor(c_acctbal)::BIGINT, 100), -100)::BIGINT AS g, c_custkey % 7 AS m, abs(c_acctbal) AS a FROM customer")
add("fn_array_embedding", lambda s, d: EMB(s, d).select("vec_id", F.size("embedding").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"), F.element_at("embedding", 1).cast("double").alias("first")), "SELECT vec_id, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS pos, embedding[1]::DOUBLE AS first FROM embeddings")
add("fn_map", lambda s, d: N(s, d).select("n_nationkey", F.map_from_arrays(F.array(F.lit("k")), F.array("n_regionkey"))["k"].alias("v")), "SELECT n_nationkey, n_regionkey AS v FROM nation")
add("fn_json_props", lambda s, d: E(s, d).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events")
add("fn_conditional", lambda s, d: C(s, d).select("c_custkey", F.when(col("c_acctbal") < 0, "debt").when(col("c_acctbal") < 5000, "low").otherwise("high").alias("b")), "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS b FROM customer")


# subqueries and SQL surface
def _sql(text: str, *names: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        # argument DataFrames: no view stays behind in the session
        return s.sql(text, **{n: table(s, d, n) for n in names})

    return run


add("subq_scalar", _sql("SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM {orders})", "orders"), "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)")
add("subq_exists", _sql("SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')", "customer", "orders"), "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
add("cte_levels", lambda s, d: s.sql("WITH RECURSIVE l(height, width) AS (SELECT 0, 1 UNION ALL SELECT height + 1, width * 4 FROM l WHERE height < 5) SELECT height, width FROM l"), "WITH RECURSIVE l(height, width) AS (SELECT 0, 1 UNION ALL SELECT height + 1, width * 4 FROM l WHERE height < 5) SELECT height, width FROM l")
add("sql_surface", _sql("SELECT n_regionkey, count(*) AS n FROM {nation} GROUP BY n_regionkey HAVING count(*) > 1", "nation"), "SELECT n_regionkey, count(*) AS n FROM nation GROUP BY n_regionkey HAVING count(*) > 1")

# user functions
add("udf_scalar", lambda s, d: N(s, d).select("n_nationkey", F.udf(lambda x: x[::-1], "string")("n_name").alias("r")), "SELECT n_nationkey, reverse(n_name) AS r FROM nation")


def udf_arrow_bucket(s: SparkSession, d: str) -> DataFrame:
    cuts = [float(x) for x in range(0, 10000, 50)]

    @F.arrow_udf("int")
    def find(x: pa.Array) -> pa.Array:
        import numpy as np

        return pa.array(np.searchsorted(cuts, x.to_numpy(zero_copy_only=False), "right"), pa.int32())

    return C(s, d).select("c_custkey", find("c_acctbal").alias("b"))


add("udf_arrow_bucket", udf_arrow_bucket, "SELECT c_custkey, greatest(0, least(200, floor(c_acctbal / 50)::INTEGER + 1)) AS b FROM customer")


def udaf_pandas(s: SparkSession, d: str) -> DataFrame:
    @F.pandas_udf("double")
    def spread(x: pd.Series) -> float:
        return float(x.max() - x.min())

    return C(s, d).groupBy("c_nationkey").agg(spread("c_acctbal").alias("w"))


add("udaf_pandas", udaf_pandas, "SELECT c_nationkey, max(c_acctbal) - min(c_acctbal) AS w FROM customer GROUP BY 1")
add("udtf_canonical_slabs", lambda s, d: udtf.slabs_of(s, N(s, d).select(col("n_nationkey").cast("long").alias("a"), (col("n_nationkey") + 9).cast("long").alias("z")), 4, 3).groupBy("a").agg(F.sum("leaves").alias("n")), "SELECT n_nationkey::BIGINT AS a, 9::BIGINT AS n FROM nation")
add("udtf_left_index_table_arg", lambda s, d: udtf.left_index(s, E(s, d)), "SELECT e.event_id, (SELECT count(*) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'error' AND p.ts < e.ts)::BIGINT AS ix FROM events e WHERE event_type = 'purchase'")
