"""The workloads: points, ranges and segments made from the given tables, and their queries with SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from slabsweep.model import horizontals_of, intervals_of, micros, points_of, verticals_of
from slabsweep.operators import balance, baselines, cover, rangecount, report, scan, split, sweep
from slabsweep.plans import cost, planner
from slabsweep.sources.files import settled
from slabsweep.sources.tables import table

WEEK = 7 * 86_400_000_000
col = F.col
Q: dict = {}
SQL: dict[str, str] = {}


def ship_week(s, d):
    li, o = table(s, d, "lineitem"), table(s, d, "orders")
    pts = points_of(li, micros("l_shipdate"), F.xxhash64(*[col(c) for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate")]))
    lo = micros("o_orderdate")
    return pts, intervals_of(o, lo, lo + WEEK, col("o_orderkey"))


def _gaps(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(s, d, "events")
    return e.withColumn("t", micros("ts")).withColumn("nt", F.lead(micros("ts")).over(w)).where("nt IS NOT NULL")


def event_gaps(s, d):
    e = table(s, d, "events").where("event_type = 'error'")
    return points_of(e, micros("ts"), col("event_id")), intervals_of(_gaps(s, d), col("t"), col("nt"), col("event_id"))


def acct_by_nation(s, d):
    c, p = table(s, d, "customer"), table(s, d, "supplier")
    return (
        points_of(c, col("c_acctbal"), col("c_custkey"), col("c_nationkey").cast("long")),
        intervals_of(p, col("s_acctbal") - 500, col("s_acctbal") + 500, col("s_suppkey"), col("s_nationkey").cast("long")),
    )


def doc_len_by_lang(s, d):
    # a language is its 60-bit code of the whole string; one without language is in no instance
    docs = table(s, d, "documents").withColumn("l", F.conv(F.substring(F.md5("lang"), 1, 15), 16, 10).cast("long"))
    labelled = docs.join(table(s, d, "labels").select("doc_id"), "doc_id", "left_semi")
    n = col("n_chars").cast("double")
    return points_of(docs, n, col("doc_id"), col("l")), intervals_of(labelled, n, n * 1.1, col("doc_id"), col("l"))


def price_user_inst(s, d):
    e = table(s, d, "events")
    buys = e.where("event_type = 'purchase'")
    return points_of(e, col("value"), col("event_id"), col("user_id")), intervals_of(buys, col("value"), col("value") * 1.2, col("event_id"), col("user_id"))


def embedding_dim(s, d):
    e = table(s, d, "embeddings").withColumn("c", col("embedding")[0].cast("double"))
    return points_of(e, col("c"), col("vec_id")), intervals_of(e, col("c") - 0.02, col("c") + 0.02, col("vec_id"))


def doc_lines(s, d):
    docs = table(s, d, "documents").select("doc_id", "text", "n_chars")
    lines = docs.select("doc_id", F.posexplode(F.split("text", "\n", -1)).alias("i", "line"))
    w = Window.partitionBy("doc_id").orderBy("i").rowsBetween(Window.unboundedPreceding, -1)
    starts = lines.withColumn("at", F.coalesce(F.sum(F.char_length("line") + 1).over(w), F.lit(0)).cast("long"))
    pts = points_of(starts, col("at"), col("i").cast("long"), col("doc_id"))
    wins = docs.select("doc_id", F.explode(F.sequence(F.lit(0).cast("long"), F.floor(col("n_chars") / 1000))).alias("w"))
    return pts, intervals_of(wins, col("w") * 1000, col("w") * 1000 + 999, col("w"), col("doc_id"))


def conv_turns(s, d):
    c = table(s, d, "conversations")
    return points_of(c, col("turn"), col("turn"), col("conv_id")), intervals_of(c, col("turn"), col("turn") + 2, col("turn"), col("conv_id"))


def empty(s, d):
    pts, iv = event_gaps(s, d)
    return pts, iv.select("inst", "qid", (col("hi") + 1).alias("lo"), col("lo").alias("hi"))


def degenerate(s, d):
    pts, _ = ship_week(s, d)
    o = table(s, d, "orders")
    return pts, intervals_of(o, micros("o_orderdate"), micros("o_orderdate"), col("o_orderkey"))


_LANG = "('0x' || substr(md5(lang), 1, 15))::BIGINT"
_GAPS = "(SELECT *, epoch_us(ts) AS t, epoch_us(lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS nt FROM events)"
_LINES = "(SELECT doc_id, i, coalesce(sum(length(line) + 1) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS pos0 FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM documents))"
# workload -> points (inst, c), ranges (inst, qid, lo, hi) as SQL
TEXT = {
    "rc_ship_week": ("SELECT 0 AS inst, epoch_us(l_shipdate) AS c FROM lineitem", f"SELECT 0 AS inst, o_orderkey AS qid, epoch_us(o_orderdate) AS lo, epoch_us(o_orderdate) + {WEEK} AS hi FROM orders"),
    "rc_event_gaps": ("SELECT 0 AS inst, epoch_us(ts) AS c FROM events WHERE event_type = 'error'", f"SELECT 0 AS inst, event_id AS qid, t AS lo, nt AS hi FROM {_GAPS} WHERE nt IS NOT NULL"),
    "rc_acct_by_nation": ("SELECT c_nationkey::BIGINT AS inst, c_acctbal AS c FROM customer", "SELECT s_nationkey::BIGINT AS inst, s_suppkey AS qid, s_acctbal - 500 AS lo, s_acctbal + 500 AS hi FROM supplier"),
    "rc_doc_len_by_lang": (f"SELECT {_LANG} AS inst, n_chars::DOUBLE AS c FROM documents", f"SELECT {_LANG} AS inst, doc_id AS qid, n_chars::DOUBLE AS lo, n_chars::DOUBLE * 1.1::DOUBLE AS hi FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)"),
    "rc_price_user_inst": ("SELECT user_id AS inst, value AS c FROM events", "SELECT user_id AS inst, event_id AS qid, value AS lo, value * 1.2::DOUBLE AS hi FROM events WHERE event_type = 'purchase'"),
    "rc_embedding_dim": ("SELECT 0 AS inst, embedding[1]::DOUBLE AS c FROM embeddings", "SELECT 0 AS inst, vec_id AS qid, embedding[1]::DOUBLE - 0.02::DOUBLE AS lo, embedding[1]::DOUBLE + 0.02::DOUBLE AS hi FROM embeddings"),
    "rc_doc_lines": (f"SELECT doc_id AS inst, pos0 AS c FROM {_LINES}", "SELECT doc_id AS inst, w AS qid, w * 1000 AS lo, w * 1000 + 999 AS hi FROM (SELECT doc_id, unnest(range(0, n_chars // 1000 + 1)) AS w FROM documents)"),
    "rc_conv_turns": ("SELECT conv_id AS inst, turn AS c FROM conversations", "SELECT conv_id AS inst, turn AS qid, turn AS lo, turn + 2 AS hi FROM conversations"),
    "rc_empty": ("SELECT 0 AS inst, epoch_us(ts) AS c FROM events WHERE event_type = 'error'", f"SELECT 0 AS inst, event_id AS qid, nt + 1 AS lo, t AS hi FROM {_GAPS} WHERE nt IS NOT NULL"),
    "rc_degenerate": ("SELECT 0 AS inst, epoch_us(l_shipdate) AS c FROM lineitem", "SELECT 0 AS inst, o_orderkey AS qid, epoch_us(o_orderdate) AS lo, epoch_us(o_orderdate) AS hi FROM orders"),
}
MAKE = {
    "rc_ship_week": ship_week, "rc_event_gaps": event_gaps, "rc_acct_by_nation": acct_by_nation, "rc_doc_len_by_lang": doc_len_by_lang,
    "rc_price_user_inst": price_user_inst, "rc_embedding_dim": embedding_dim, "rc_doc_lines": doc_lines, "rc_conv_turns": conv_turns,
    "rc_empty": empty, "rc_degenerate": degenerate,
}


def counted_sql(name: str) -> str:
    pts, iv = TEXT[name]
    # points are grouped by value first, so that ties do not multiply the join
    return f"""WITH p AS (SELECT inst, c, count(*) AS m FROM ({pts}) GROUP BY inst, c), q AS ({iv})
SELECT q.inst::BIGINT AS inst, q.qid::BIGINT AS qid, coalesce(sum(p.m), 0)::BIGINT AS k FROM q LEFT JOIN p ON p.inst = q.inst AND p.c >= q.lo AND p.c <= q.hi GROUP BY q.inst, q.qid"""


def _counter(name: str, strategy: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        pts, iv = MAKE[name](s, d)
        return rangecount.count(pts, iv, strategy).select(col("inst").cast("long").alias("inst"), col("qid").cast("long").alias("qid"), "k")

    return run


for _name in MAKE:
    Q[_name] = _counter(_name, "lookahead")
    SQL[_name] = counted_sql(_name)
for _strategy in rangecount.STRATEGIES[1:]:  # the plain names look ahead
    for _name in ("rc_ship_week", "rc_event_gaps", "rc_price_user_inst"):
        if _strategy == "enumerate" and _name == "rc_ship_week":
            continue  # the enumerating baseline multiplies to K rows; it runs on the workloads with a smaller K
        Q[f"{_name}__{_strategy}"] = _counter(_name, _strategy)
        SQL[f"{_name}__{_strategy}"] = counted_sql(_name)


def stab_open_windows(s, d):
    """Order windows that hold each shipping day."""
    pts, iv = ship_week(s, d)
    days = pts.select("inst", "c").distinct().select("inst", col("c").alias("pid"), "c")
    return rangecount.stab(days, iv).select(col("pid").alias("day_us"), "k")


def exists_error_in_gap(s, d):
    return rangecount.exists(*event_gaps(s, d)).where("hit").select("qid")


def anti_gap_without_error(s, d):
    return rangecount.exists(*event_gaps(s, d)).where("NOT hit").select("qid")


def _range_agg(fn: str):
    def run(s, d):
        pts, iv = ship_week(s, d)
        li = table(s, d, "lineitem")
        key = F.xxhash64(*[col(c) for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate")])
        pts = li.select(F.lit(0).cast("long").alias("inst"), key.alias("pid"), micros("l_shipdate").alias("c"), col("l_extendedprice").cast("decimal(18,2)").alias("v"))
        got = rangecount.aggregate(pts, iv, "v", fn)
        value = col("agg").cast("double")
        return got.select("qid", "k", (F.round(value, 4) if fn == "avg" else value).alias("agg"))

    return run


def _range_agg_sql(fn: str) -> str:
    inner = {"sum": "sum(v)::DECIMAL(38,2)::DOUBLE", "avg": "round((sum(v)::DECIMAL(38,2) / sum(m))::DOUBLE, 4)", "min": "min(a)::DOUBLE", "max": "max(z)::DOUBLE"}[fn]
    return f"""WITH p AS (SELECT epoch_us(l_shipdate) AS c, count(*) AS m, sum(l_extendedprice::DECIMAL(18,2)) AS v, min(l_extendedprice::DECIMAL(18,2)) AS a, max(l_extendedprice::DECIMAL(18,2)) AS z FROM lineitem GROUP BY 1),
q AS ({TEXT['rc_ship_week'][1]}) SELECT q.qid, coalesce(sum(m), 0)::BIGINT AS k, {inner} AS agg FROM q LEFT JOIN p ON c >= lo AND c <= hi GROUP BY q.qid"""


def topk_busiest_weeks(s, d):
    return rangecount.count(*ship_week(s, d)).orderBy(col("k").desc(), "qid").limit(10).select("qid", "k")


def rc_left_index(s, d):
    marks = rangecount.left_index(*event_gaps(s, d))
    return marks.where("kind = 0").select(col("id").alias("qid"), col("ix").cast("long").alias("ix"))


def _phase(heavy: bool):
    """Ranges that the look ahead settles (light), or that go on to the rounds (heavy)."""

    def run(s, d):
        return rangecount.phases(*event_gaps(s, d), rangecount.Tuning(16, 16, 4))[heavy].select("qid", "k")

    return run


def _tuned(block: int, fan_out: int):
    def run(s, d):
        got = rangecount.count(*event_gaps(s, d), tuning=rangecount.Tuning(16, block, fan_out, "window"))
        return got.select("inst", "qid", "k")

    return run


def rc_heavy_rounds(s, d, block=8, fan_out=4):
    """Heavy list of every round beside the most it may hold, ``K / (d^h B)``, for all rounds there may be."""
    trace: list = []
    pts, iv = event_gaps(s, d)
    light, heavy = rangecount.phases(pts, iv, rangecount.Tuning(16, block, fan_out), trace)
    k = light.unionByName(heavy).agg(F.sum("k")).first()[0] or 0
    lists = {t["round"]: t["heavy"] for t in trace}
    most = cover.levels(-(-pts.count() // block), fan_out)
    rows = [(h, k // (fan_out**h * block), lists.get(h, 0) <= k // (fan_out**h * block)) for h in range(1, most + 1)]
    return s.createDataFrame(rows, "round int, bound long, within boolean")


def rc_search_limits(s, d, block=8, fan_out=4):
    """Whether the rounds end in time and the look-ahead weights add up to no more than the list."""
    trace: list = []
    pts, iv = event_gaps(s, d)
    rangecount.phases(pts, iv, rangecount.Tuning(16, block, fan_out), trace)
    tuning = rangecount.Tuning(16, block, fan_out)
    marks = settled(rangecount.left_index(pts, iv, tuning))
    _, lefts = rangecount.extract(marks)
    weight = rangecount.lookahead_weight(lefts, pts.count(), tuning).agg(F.sum("weight")).first()[0] or 0
    rounds = max([t["round"] for t in trace if t["heavy"]], default=0)
    row = (marks.count(), rounds <= cover.levels(-(-pts.count() // block), fan_out), weight <= marks.count())
    return s.createDataFrame([row], "list long, rounds_within boolean, weight_within boolean")


def rc_presorted(s, d):
    """The list is stored in order once; counting from it neither sorts nor shuffles it."""
    return rangecount.count_presorted(rangecount.Presorted(*event_gaps(s, d))).select("inst", "qid", "k")


def cost_observed(s, d):
    """Rows that every method sorts, and whether it moves fewer of them a second time than the pairing sort does."""
    pts, iv = (scan.steady(x) for x in event_gaps(s, d))
    n, m = pts.count(), iv.count()
    found = rangecount.Ranked(pts, iv, rangecount.DEFAULT)
    beyond = found.ends.where("ix_r IS NULL").count()
    k = rangecount.count(pts, iv).agg(F.sum("k")).first()[0] or 0
    moved = {"lookahead": (n + m, beyond), "pairing_sort": (n + 2 * m, 2 * m), "enumerate": (n + m, k), "full_search": (n + m, m)}
    rows = [(name, a, b < 2 * m) for name, (a, b) in moved.items()]
    return s.createDataFrame(rows, "method string, rows_sorted long, moves_less boolean")


def rc_planned(s, d):
    return planner.range_join(*event_gaps(s, d)).select(col("inst").cast("long").alias("inst"), "qid", "k")


Q |= {
    "stab_open_windows": stab_open_windows, "exists_error_in_gap": exists_error_in_gap, "anti_gap_without_error": anti_gap_without_error,
    "rsum_price_week": _range_agg("sum"), "rmin_price_week": _range_agg("min"), "rmax_price_week": _range_agg("max"), "ravg_price_week": _range_agg("avg"),
    "topk_busiest_weeks": topk_busiest_weeks, "rc_left_index": rc_left_index, "rc_light_only": _phase(False), "rc_heavy_only": _phase(True),
    "rc_heavy_rounds": rc_heavy_rounds, "rc_search_limits": rc_search_limits, "rc_planned": rc_planned, "rc_event_gaps__presorted": rc_presorted,
    "cost_observed": cost_observed,
}
for _block, _d in ((16, 2), (16, 4), (16, 16), (256, 4), (4096, 8)):
    Q[f"rc_event_gaps__b{_block}_d{_d}"], SQL[f"rc_event_gaps__b{_block}_d{_d}"] = _tuned(_block, _d), counted_sql("rc_event_gaps")
_GAP_COUNTS = counted_sql("rc_event_gaps")
SQL |= {
    "stab_open_windows": f"WITH q AS ({TEXT['rc_ship_week'][1]}), p AS (SELECT DISTINCT epoch_us(l_shipdate) AS c FROM lineitem) SELECT c AS day_us, count(q.qid)::BIGINT AS k FROM p LEFT JOIN q ON c >= lo AND c <= hi GROUP BY c",
    "exists_error_in_gap": f"SELECT qid FROM ({_GAP_COUNTS}) WHERE k > 0",
    "anti_gap_without_error": f"SELECT qid FROM ({_GAP_COUNTS}) WHERE k = 0",
    "topk_busiest_weeks": f"SELECT qid, k FROM ({counted_sql('rc_ship_week')}) ORDER BY k DESC, qid LIMIT 10",
    "rc_left_index": f"SELECT q.qid, count(p.c)::BIGINT AS ix FROM ({TEXT['rc_event_gaps'][1]}) q LEFT JOIN ({TEXT['rc_event_gaps'][0]}) p ON p.c < q.lo GROUP BY q.qid",
    "rc_light_only": f"SELECT qid, k FROM ({_GAP_COUNTS}) WHERE k < 64",
    "rc_heavy_only": f"SELECT qid, k FROM ({_GAP_COUNTS}) WHERE k >= 64",
    "rc_planned": _GAP_COUNTS,
    "rc_event_gaps__presorted": _GAP_COUNTS,
    "rc_heavy_rounds": f"WITH t AS (SELECT sum(k)::BIGINT AS k, (SELECT count(*) FROM events WHERE event_type = 'error') AS n FROM ({_GAP_COUNTS})), h AS (SELECT unnest(range(1, 40)) AS round, k, n FROM t) SELECT round::INTEGER AS round, (k // (pow(4, round)::BIGINT * 8))::BIGINT AS bound, true AS within FROM h WHERE pow(4, round - 1) < ceil(n / 8.0)",
    "rc_search_limits": f"SELECT ((SELECT count(*) FROM ({TEXT['rc_event_gaps'][0]})) + (SELECT count(*) FROM ({TEXT['rc_event_gaps'][1]})))::BIGINT AS list, true AS rounds_within, true AS weight_within",
    "cost_observed": f"WITH n AS (SELECT count(*) AS n FROM ({TEXT['rc_event_gaps'][0]})), m AS (SELECT count(*) AS m FROM ({TEXT['rc_event_gaps'][1]})), k AS (SELECT sum(k) AS k FROM ({_GAP_COUNTS})) SELECT unnest(['lookahead', 'pairing_sort', 'enumerate', 'full_search']) AS method, unnest([n + m, n + 2 * m, n + m, n + m])::BIGINT AS rows_sorted, unnest([true, false, k < 2 * m, true]) AS moves_less FROM n, m, k",
} | {f"r{fn}_price_week": _range_agg_sql(fn) for fn in ("sum", "min", "max", "avg")}


# segments
def customer_span(s, d):
    o, c = table(s, d, "orders").withColumn("t", micros("o_orderdate")), table(s, d, "customer")
    per = o.groupBy("o_custkey").agg(F.min("t").alias("a"), F.max("t").alias("z")).join(c, col("o_custkey") == col("c_custkey"))
    urgent = o.where("o_orderpriority LIKE '1%'").join(c, col("o_custkey") == col("c_custkey"))
    return (
        horizontals_of(per, col("c_custkey"), col("c_acctbal"), col("a"), col("z")),
        verticals_of(urgent, col("o_orderkey"), col("t"), col("c_acctbal") - 50, col("c_acctbal") + 50),
    )


def event_band(s, d):
    buys = table(s, d, "events").where("event_type = 'purchase'").withColumn("t", micros("ts"))
    return (
        horizontals_of(_gaps(s, d), col("event_id"), col("value"), col("t"), col("nt")),
        verticals_of(buys, col("event_id"), col("t"), col("value"), col("value") * 1.2),
    )


def event_skew(s, d):
    h, _ = event_band(s, d)
    buys = table(s, d, "events").where("event_type = 'purchase'").withColumn("t", micros("ts"))
    wide = col("event_id") % 50 == 0
    return h, verticals_of(buys, col("event_id"), col("t"), F.when(wide, 0.0).otherwise(col("value")), F.when(wide, 1000.0).otherwise(col("value") * 1.05))


_SPAN_H = "SELECT c_custkey AS hid, c_acctbal AS y, epoch_us(min(o_orderdate)) AS x1, epoch_us(max(o_orderdate)) AS x2 FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_custkey, c_acctbal"
_SPAN_V = "SELECT o_orderkey AS vid, epoch_us(o_orderdate) AS x, c_acctbal - 50 AS y1, c_acctbal + 50 AS y2 FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderpriority LIKE '1%'"
_GAP_H = f"SELECT event_id AS hid, value AS y, t AS x1, nt AS x2 FROM {_GAPS} WHERE nt IS NOT NULL"
_BAND_V = "SELECT event_id AS vid, epoch_us(ts) AS x, value AS y1, value * 1.2::DOUBLE AS y2 FROM events WHERE event_type = 'purchase'"
_SKEW_V = "SELECT event_id AS vid, epoch_us(ts) AS x, CASE WHEN event_id % 50 = 0 THEN 0 ELSE value END AS y1, CASE WHEN event_id % 50 = 0 THEN 1000 ELSE value * 1.05::DOUBLE END AS y2 FROM events WHERE event_type = 'purchase'"


def pairs_sql(h: str, v: str) -> str:
    return f"SELECT hid, vid FROM ({h}) h JOIN ({v}) v ON x >= x1 AND x <= x2 AND y >= y1 AND y <= y2"


SEG = {"seg_customer_span": (customer_span, _SPAN_H, _SPAN_V), "seg_event_band": (event_band, _GAP_H, _BAND_V), "seg_event_skew": (event_skew, _GAP_H, _SKEW_V)}


def _segments(make, **how):
    return lambda s, d: report.segments(*make(s, d), **how).select(col("hid").cast("long").alias("hid"), col("vid").cast("long").alias("vid"))


for _name, (_make, _h, _v) in SEG.items():
    Q[_name], SQL[_name] = _segments(_make), pairs_sql(_h, _v)
_MODES = {
    "per_level": {"lists": "per_level"}, "leaf_sweep": {"leaf_mode": "sweep"}, "full_tree": {"leaves": 512}, "no_filter": {"filtered": False},
    "balanced": {"workers": 8}, "pairing_sort": {"strategy": "pairing_sort"}, "one_slab": {"leaves": 1},
}
for _mode, _how in _MODES.items():
    Q[f"seg_customer_span__{_mode}"], SQL[f"seg_customer_span__{_mode}"] = _segments(customer_span, **_how), pairs_sql(_SPAN_H, _SPAN_V)
for _mode, _how in {
    "split": {"split": True}, "split_per_level": {"split": True, "lists": "per_level"}, "split_balanced": {"split": True, "workers": 8},
    "split_small": {"split": True, "k_prime": 5, "leaves": 16}, "no_split_per_level": {"lists": "per_level", "leaves": 16}, "no_balancing": {"leaves": 16},
}.items():
    Q[f"seg_event_skew__{_mode}"], SQL[f"seg_event_skew__{_mode}"] = _segments(event_skew, **_how), pairs_sql(_GAP_H, _SKEW_V)
Q["seg_event_skew__old_framework"] = lambda s, d: baselines.old_framework(*event_skew(s, d), leaves=16)
Q["seg_event_skew__old_no_split"] = lambda s, d: baselines.old_framework(*event_skew(s, d), leaves=16, splitting=False)
SQL["seg_event_skew__old_framework"] = SQL["seg_event_skew__old_no_split"] = pairs_sql(_GAP_H, _SKEW_V)
Q["seg_customer_span__old_framework"] = lambda s, d: baselines.old_framework(*customer_span(s, d), leaves=16)
Q["seg_customer_span__brute"] = lambda s, d: baselines.brute_segments(*customer_span(s, d))
SQL["seg_customer_span__old_framework"] = SQL["seg_customer_span__brute"] = pairs_sql(_SPAN_H, _SPAN_V)
Q["seg_count_by_vertical"] = lambda s, d: report.count_segments(*customer_span(s, d), by="vid")
SQL["seg_count_by_vertical"] = f"SELECT v.vid, count(h.hid)::BIGINT AS k FROM ({_SPAN_V}) v LEFT JOIN ({_SPAN_H}) h ON x >= x1 AND x <= x2 AND y >= y1 AND y <= y2 GROUP BY v.vid"
Q["seg_count_by_horizontal"] = lambda s, d: report.count_segments(*customer_span(s, d), by="hid")
SQL["seg_count_by_horizontal"] = f"SELECT h.hid, count(v.vid)::BIGINT AS k FROM ({_SPAN_H}) h LEFT JOIN ({_SPAN_V}) v ON x >= x1 AND x <= x2 AND y >= y1 AND y <= y2 GROUP BY h.hid"
Q["seg_total"] = lambda s, d: report.count_segments(*event_band(s, d)).agg(F.coalesce(F.sum("k"), F.lit(0)).cast("long").alias("k_total"))
SQL["seg_total"] = f"SELECT count(*)::BIGINT AS k_total FROM ({pairs_sql(_GAP_H, _BAND_V)})"


def seg_filtered(s, d):
    """Payload joined after reporting: meetings of high-balance customers."""
    c = table(s, d, "customer").select(col("c_custkey").alias("hid"), "c_mktsegment")
    return report.segments(*customer_span(s, d)).join(c, "hid").where("c_mktsegment = 'BUILDING'").select("hid", "vid")


Q["seg_filtered"] = seg_filtered
SQL["seg_filtered"] = f"SELECT hid, vid FROM ({pairs_sql(_SPAN_H, _SPAN_V)}) JOIN customer ON hid = c_custkey WHERE c_mktsegment = 'BUILDING'"


def seg_level_profile(s, d):
    """Meetings over all heights, and whether every filtered list keeps within the input and the meetings reported from it."""
    got = report.level_profile(*customer_span(s, d))
    tall = [p for p in got if p["height"] >= 0]
    k, n = sum(p["k"] for p in got), got[0]["n"]
    row = (n, k, all(p["list"] <= n + p["k"] for p in tall), sum(p["list"] for p in tall) <= n * len(tall) + k)
    return s.createDataFrame([row], "n long, k_total long, lists_within boolean, space_within boolean")


def sweep_generic(s, d):
    """The general sweep with a counter for the slabs and one for the leaves: all meetings."""
    high = lambda span, stack: rangecount.count(span, stack).select("k")
    low = lambda ends, v: report.leaf_counts(report._boxes(ends), report._bars(v), 1).select("k")
    a, b = sweep.run(*(settled(x) for x in customer_span(s, d)), 16, high, low)
    return a.unionByName(b).agg(F.coalesce(F.sum("k"), F.lit(0)).cast("long").alias("k_total"))


Q["sweep_generic"] = sweep_generic
SQL["sweep_generic"] = f"SELECT count(*)::BIGINT AS k_total FROM ({pairs_sql(_SPAN_H, _SPAN_V)})"
SQL["seg_level_profile"] = f"SELECT ((SELECT count(*) FROM ({_SPAN_H})) + (SELECT count(*) FROM ({_SPAN_V})))::BIGINT AS n, (SELECT count(*) FROM ({pairs_sql(_SPAN_H, _SPAN_V)}))::BIGINT AS k_total, true AS lists_within, true AS space_within"
Q["seg_level_profile"] = seg_level_profile
Q["split_customer_heavy"] = lambda s, d: split.heavy(*customer_span(s, d), leaves=64, k_prime=8).groupBy("hid").agg(F.sum("k").cast("long").alias("k"))
SQL["split_customer_heavy"] = SQL["seg_count_by_horizontal"]
Q["split_event_skew_vertical"] = lambda s, d: split.heavy(*event_skew(s, d), leaves=64, axis="v", k_prime=40).groupBy(col("hid").alias("vid")).agg(F.sum("k").cast("long").alias("k"))
SQL["split_event_skew_vertical"] = f"SELECT v.vid, count(h.hid)::BIGINT AS k FROM ({_SKEW_V}) v LEFT JOIN ({_GAP_H}) h ON x >= x1 AND x <= x2 AND y >= y1 AND y <= y2 GROUP BY v.vid"
Q["split_exact_reference"] = lambda s, d: split.exact(*customer_span(s, d), k_prime=8).groupBy("hid").agg(F.sum("k").cast("long").alias("k"))
SQL["split_exact_reference"] = f"SELECT hid, count(*)::BIGINT AS k FROM ({pairs_sql(_SPAN_H, _SPAN_V)}) GROUP BY hid"
def _bounds(make, leaves, axis, k_prime=None):
    def run(s, d):
        h, v = (settled(x) for x in make(s, d))
        pieces = settled(split.heavy(h, v, leaves, axis=axis, k_prime=k_prime))
        return split.verify(pieces, h, v, leaves, axis).select("k", "within", "few_enough")

    return run


Q["split_piece_bound"] = _bounds(customer_span, 64, "h", 8)
Q["split_default_threshold"] = _bounds(event_skew, 128, "v")
for _name, _h, _v in (("split_piece_bound", _SPAN_H, _SPAN_V), ("split_default_threshold", _GAP_H, _SKEW_V)):
    SQL[_name] = f"SELECT count(*)::BIGINT AS k, true AS within, true AS few_enough FROM ({pairs_sql(_h, _v)})"


def split_pieces_meet(s, d):
    """The pieces themselves: each meets what its part of the vertical meets, so together they meet the same pairs."""
    h, v = (settled(x) for x in event_skew(s, d))
    light = split.light_verticals(h, v, 64, 20)
    return baselines.brute_segments(h, light)


Q["split_pieces_meet"], SQL["split_pieces_meet"] = split_pieces_meet, pairs_sql(_GAP_H, _SKEW_V)


def split_anchor(s, d):
    """Anchors of leaf pairs in a tree of 64 leaves with fan-out 4."""
    o = table(s, d, "orders").select("o_orderkey", F.least(col("o_custkey") % 64, col("o_orderkey") % 64).alias("a"), F.greatest(col("o_custkey") % 64, col("o_orderkey") % 64).alias("z"))
    return o.select("o_orderkey", split.anchor(col("a"), col("z"), 4, 3).cast("long").alias("anchor"))


Q["split_anchor"] = split_anchor
SQL["split_anchor"] = """WITH o AS (SELECT o_orderkey, least(o_custkey % 64, o_orderkey % 64) AS a, greatest(o_custkey % 64, o_orderkey % 64) AS z FROM orders)
SELECT o_orderkey, (CASE WHEN a // 16 <> z // 16 THEN (a // 16 + 1) * 16 WHEN a // 4 <> z // 4 THEN (a // 4 + 1) * 4 WHEN a <> z THEN a + 1 END)::BIGINT AS anchor FROM o"""


# rectangles and overlaps
def ship_price(s, d):
    li, o = table(s, d, "lineitem"), table(s, d, "orders")
    key = F.xxhash64(*[col(c) for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate")])
    pts = li.select(key.alias("pid"), micros("l_shipdate").alias("x"), col("l_extendedprice").alias("y"))
    t, p = micros("o_orderdate"), col("o_totalprice") / 5
    return pts, o.select(col("o_orderkey").alias("rid"), t.alias("x1"), (t + WEEK).alias("x2"), (p - 500).alias("y1"), (p + 500).alias("y2"))


def embedding_boxes(s, d):
    e = table(s, d, "embeddings").select(col("vec_id"), col("embedding")[0].cast("double").alias("x"), col("embedding")[1].cast("double").alias("y"))
    pts = e.select(col("vec_id").alias("pid"), "x", "y")
    return pts, e.select(col("vec_id").alias("rid"), (col("x") - 0.02).alias("x1"), (col("x") + 0.02).alias("x2"), (col("y") - 0.02).alias("y1"), (col("y") + 0.02).alias("y2"))


_BOX = "SELECT vec_id AS rid, embedding[1]::DOUBLE - 0.02::DOUBLE AS x1, embedding[1]::DOUBLE + 0.02::DOUBLE AS x2, embedding[2]::DOUBLE - 0.02::DOUBLE AS y1, embedding[2]::DOUBLE + 0.02::DOUBLE AS y2 FROM embeddings"
Q["rect_ship_price_count"] = lambda s, d: report.count_in_rects(*ship_price(s, d))
SQL["rect_ship_price_count"] = f"""WITH r AS (SELECT o_orderkey AS rid, epoch_us(o_orderdate) AS x1, epoch_us(o_orderdate) + {WEEK} AS x2, o_totalprice / 5 - 500 AS y1, o_totalprice / 5 + 500 AS y2 FROM orders),
p AS (SELECT epoch_us(l_shipdate) AS x, l_extendedprice AS y, floor(l_extendedprice / 1000)::BIGINT AS b FROM lineitem),
rb AS (SELECT *, unnest(range(floor(y1 / 1000)::BIGINT, floor(y2 / 1000)::BIGINT + 1)) AS b FROM r)
SELECT r.rid, coalesce(c.k, 0)::BIGINT AS k FROM r LEFT JOIN (SELECT rb.rid, count(*) AS k FROM rb JOIN p ON rb.b = p.b AND x >= x1 AND x <= x2 AND y >= y1 AND y <= y2 GROUP BY rb.rid) c ON c.rid = r.rid"""
Q["rect_ship_price"] = lambda s, d: report.points_in_rects(*ship_price(s, d)).groupBy("rid").agg(F.count("*").alias("k"))
SQL["rect_ship_price"] = f"SELECT rid, k FROM ({SQL['rect_ship_price_count']}) WHERE k > 0"
Q["rect_embedding"] = lambda s, d: report.points_in_rects(*embedding_boxes(s, d))
SQL["rect_embedding"] = f"SELECT r.rid, e.vec_id AS pid FROM ({_BOX}) r JOIN embeddings e ON embedding[1]::DOUBLE >= x1 AND embedding[1]::DOUBLE <= x2 AND embedding[2]::DOUBLE >= y1 AND embedding[2]::DOUBLE <= y2"
Q["rect_overlap_pairs"] = lambda s, d: report.rect_overlaps(embedding_boxes(s, d)[1])
SQL["rect_overlap_pairs"] = f"WITH r AS ({_BOX}) SELECT a.rid AS a, b.rid AS b FROM r a JOIN r b ON a.rid < b.rid AND a.x1 <= b.x2 AND b.x1 <= a.x2 AND a.y1 <= b.y2 AND b.y1 <= a.y2"
Q["interval_point_pairs"] = lambda s, d: report.intervals(*event_gaps(s, d)).select("qid", "pid")
SQL["interval_point_pairs"] = f"SELECT q.qid, e.event_id AS pid FROM ({TEXT['rc_event_gaps'][1]}) q JOIN events e ON event_type = 'error' AND epoch_us(e.ts) >= lo AND epoch_us(e.ts) <= hi"


def overlap_user_gaps(s, d):
    g = _gaps(s, d).withColumn("i", F.ascii("event_type").cast("long"))
    return report.overlaps(intervals_of(g, col("t"), col("nt"), col("event_id"), col("i"))).select("a", "b")


Q["overlap_user_gaps"] = overlap_user_gaps
SQL["overlap_user_gaps"] = f"WITH g AS (SELECT *, ascii(event_type) AS i FROM {_GAPS} WHERE nt IS NOT NULL) SELECT least(a.event_id, b.event_id) AS a, greatest(a.event_id, b.event_id) AS b FROM g a JOIN g b ON a.i = b.i AND a.event_id < b.event_id AND a.t <= b.nt AND b.t <= a.nt"


# primitives
def prefix_sum_orders_by_date(s, d, exclusive=False):
    o = table(s, d, "orders").select("o_orderkey", micros("o_orderdate").alias("t"), col("o_totalprice").cast("decimal(18,2)").alias("v"))
    cuts = scan.splitters(o, ["t", "o_orderkey"], 16)
    return scan.prefix_sum(o, "v", ["t", "o_orderkey"], cuts, "running", exclusive).select("o_orderkey", col("running").cast("double").alias("running"))


def prefix_seg_user_events(s, d):
    e = table(s, d, "events").select("user_id", "event_id", micros("ts").alias("t"), F.lit(1).cast("long").alias("one"))
    keys = ["user_id", "t", "event_id"]
    return scan.prefix_sum(e, "one", keys, scan.splitters(e, keys, 16), "n", seg=["user_id"]).select("event_id", "n")


def compact_dense_pos(s, d):
    o = table(s, d, "orders").select("o_orderkey", "o_orderpriority", micros("o_orderdate").alias("t"))
    keys = ["t", "o_orderkey"]
    return scan.compact(o, col("o_orderpriority").like("1%"), keys, scan.splitters(o, keys, 16)).select("o_orderkey", "pos")


def sort_lineitem_price(s, d):
    li = table(s, d, "lineitem").select("l_extendedprice", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    keys = ["l_extendedprice", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    return scan.rank(li, keys, scan.splitters(li, keys, 16)).select("l_orderkey", "l_linenumber", "l_extendedprice", "rank")


def balance_orders_pieces(s, d):
    o = table(s, d, "orders").select(F.ascii("o_orderpriority").cast("long").alias("arr"), "o_orderkey", (F.floor("o_totalprice") + 1).cast("long").alias("w"))
    got = balance.assign(o, 8, ["arr"], ["o_orderkey"], "w")
    return got.groupBy("piece", "worker").agg(F.count("*").alias("n"), F.sum("w").alias("load")).select(col("piece").cast("long").alias("piece"), col("worker").cast("long").alias("worker"), "n", "load")


_PIECES = """WITH o AS (SELECT ascii(o_orderpriority) AS arr, o_orderkey, floor(o_totalprice)::BIGINT + 1 AS w FROM orders),
t AS (SELECT sum(w) AS total FROM o),
p AS (SELECT arr, w, floor((sum(w) OVER (PARTITION BY arr ORDER BY o_orderkey) - w) * 8 // (SELECT total FROM t))::BIGINT AS part FROM o),
n AS (SELECT arr, part, row_number() OVER (ORDER BY arr, part) - 1 AS piece, count(*) AS n, sum(w) AS load FROM p GROUP BY arr, part)
SELECT piece::BIGINT AS piece, (piece % 8)::BIGINT AS worker, n::BIGINT AS n, load::BIGINT AS load FROM n"""


def balance_report(s, d):
    o = table(s, d, "orders").select(F.ascii("o_orderpriority").cast("long").alias("arr"), "o_orderkey", (F.floor("o_totalprice") + 1).cast("long").alias("w"))
    return balance.report(balance.assign(o, 8, ["arr"], ["o_orderkey"], "w"), 8, "w")


def balance_multi_nation(s, d):
    """Customers of every nation as an array of its own, over eight workers."""
    c = table(s, d, "customer").select(col("c_nationkey").cast("long").alias("arr"), "c_custkey", (F.floor(F.abs("c_acctbal")) + 1).cast("long").alias("w"))
    got = balance.assign(c, 8, ["arr"], ["c_custkey"], "w")
    return got.groupBy("arr", "piece", "worker").agg(F.count("*").alias("n"), F.sum("w").alias("load")).select("arr", col("piece").cast("long").alias("piece"), col("worker").cast("long").alias("worker"), "n", "load")


def slab_lookup(s, d):
    """Slab of every order among 128 exact slabs of prices, by binary search of whole columns."""
    o = table(s, d, "orders").select("o_totalprice", "o_orderkey")
    cuts = scan.splitters(o, ["o_totalprice", "o_orderkey"], 128, exact=True)
    return scan.bucket(o, ["o_totalprice", "o_orderkey"], cuts).select("o_orderkey", col("bucket").cast("long").alias("slab"))


def sort_global(s, d):
    """Rows of the global sort, and whether every row is in place: buckets ascend and rows ascend inside them."""
    li = table(s, d, "lineitem").select("l_extendedprice", "l_orderkey", "l_linenumber")
    rows = scan.global_sort(li, ["l_extendedprice", "l_orderkey", "l_linenumber"], 16).withColumn("part", F.spark_partition_id()).withColumn("at", F.monotonically_increasing_id())
    key = F.struct("l_extendedprice", "l_orderkey", "l_linenumber")
    rows = settled(rows.select("bucket", "part", "at", key.alias("key")))
    before = F.lag("key").over(Window.partitionBy("part").orderBy("at"))
    inside = rows.withColumn("ok", F.coalesce(before <= col("key"), F.lit(True))).groupBy("bucket").agg(F.min("key").alias("a"), F.max("key").alias("z"), F.min("ok").alias("ok"), F.count("*").alias("n"))
    follow = inside.withColumn("next", F.lead("a").over(Window.partitionBy(F.lit(0)).orderBy("bucket")))
    return follow.agg(F.sum("n").alias("n"), F.min(col("ok") & F.coalesce(col("z") <= col("next"), F.lit(True))).alias("ordered"))


def slabs_equi_depth_counts(s, d):
    """Rows of each of eight exact slabs of the shipping days."""
    li = table(s, d, "lineitem").select(micros("l_shipdate").alias("c"), F.xxhash64(*[col(c) for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")]).alias("id"))
    cuts = scan.splitters(li, ["c", "id"], 8, exact=True)
    return scan.bucket(li, ["c", "id"], cuts).groupBy(col("bucket").cast("long").alias("slab")).agg(F.count("*").alias("n"))


def cost_regime(s, d):
    """Which bound holds for rising numbers of workers, by blocks of 16 rows."""
    n = table(s, d, "lineitem").count()
    return s.createDataFrame([(p, cost.regime(n, p, 16)) for p in (1, 4, 16, 64, 256, 1024)], "workers long, regime string")


Q |= {
    "prefix_sum_orders_by_date": prefix_sum_orders_by_date, "prefix_sum_exclusive": lambda s, d: prefix_sum_orders_by_date(s, d, True),
    "prefix_seg_user_events": prefix_seg_user_events,
    "compact_urgent_orders": lambda s, d: scan.compact(table(s, d, "orders"), col("o_orderpriority").like("1%")).select("o_orderkey"),
    "compact_dense_pos": compact_dense_pos, "sort_lineitem_price": sort_lineitem_price, "balance_orders_pieces": balance_orders_pieces,
    "cost_balance_report": balance_report, "slabs_equi_depth_counts": slabs_equi_depth_counts,
    "cost_model_terms": lambda s, d: cost.terms(s, table(s, d, "lineitem").count(), 10**6, 64, 256, 1 << 20, 8).select("method", F.round("transfers", 4).alias("transfers")),
    "cost_preconditions": lambda s, d: cost.conditions(s, table(s, d, "lineitem").count(), 64, 256, 1 << 20, 8, 25),
    "cost_regime": cost_regime, "planner_decision": lambda s, d: planner.decision(*event_gaps(s, d)),
    "balance_multi_nation": balance_multi_nation, "slab_lookup": slab_lookup, "sort_global": sort_global,
}
_RUN = "SELECT o_orderkey, (sum(o_totalprice::DECIMAL(18,2)) OVER (ORDER BY o_orderdate, o_orderkey){minus})::DECIMAL(38,2)::DOUBLE AS running FROM orders"
SQL |= {
    "prefix_sum_orders_by_date": _RUN.format(minus=""),
    "prefix_sum_exclusive": _RUN.format(minus=" - o_totalprice::DECIMAL(18,2)"),
    "prefix_seg_user_events": "SELECT event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS n FROM events",
    "compact_urgent_orders": "SELECT o_orderkey FROM orders WHERE o_orderpriority LIKE '1%'",
    "compact_dense_pos": "SELECT o_orderkey, row_number() OVER (ORDER BY o_orderdate, o_orderkey) - 1 AS pos FROM orders WHERE o_orderpriority LIKE '1%'",
    "sort_lineitem_price": "SELECT l_orderkey, l_linenumber, l_extendedprice, row_number() OVER (ORDER BY l_extendedprice, l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1 AS rank FROM lineitem",
    "balance_orders_pieces": _PIECES,
    "sort_global": "SELECT count(*)::BIGINT AS n, true AS ordered FROM lineitem",
    "slab_lookup": "SELECT o_orderkey, ((rn - 1) // step)::BIGINT AS slab FROM (SELECT o_orderkey, row_number() OVER (ORDER BY o_totalprice, o_orderkey) AS rn, ceil((SELECT count(*) FROM orders) / 128.0)::BIGINT AS step FROM orders)",
    "balance_multi_nation": _PIECES.replace("ascii(o_orderpriority) AS arr, o_orderkey, floor(o_totalprice)::BIGINT + 1 AS w FROM orders", "c_nationkey::BIGINT AS arr, c_custkey AS o_orderkey, floor(abs(c_acctbal))::BIGINT + 1 AS w FROM customer").replace("n AS (SELECT arr,", "n AS (SELECT arr AS a, arr,").replace("SELECT piece::BIGINT AS piece", "SELECT a AS arr, piece::BIGINT AS piece"),
    "cost_balance_report": _PIECES[: _PIECES.index("SELECT piece::BIGINT")].rstrip() + """,
m AS (SELECT max(w) AS w_max FROM o), b AS (SELECT piece % 8 AS worker, sum(load) AS load, count(*) AS c, max(load) AS p FROM n GROUP BY 1)
SELECT sum(load)::BIGINT AS total, max(p)::BIGINT AS max_piece, max(load)::BIGINT AS max_load, sum(c)::BIGINT AS pieces, max(c)::BIGINT AS max_pieces, (SELECT w_max FROM m)::BIGINT AS w_max, (sum(load) / 8 + (SELECT w_max FROM m))::DOUBLE AS piece_bound FROM b""",
    "planner_decision": f"WITH t AS (SELECT (SELECT count(*) FROM ({TEXT['rc_event_gaps'][0]})) AS n, (SELECT count(*) FROM ({TEXT['rc_event_gaps'][1]})) AS m) SELECT n::BIGINT AS n_points, m::BIGINT AS n_intervals, CASE WHEN n <= 200000 THEN 'broadcast_search' WHEN m * 100 < n THEN 'pairing_sort' ELSE 'lookahead' END AS strategy FROM t",
    "cost_regime": "WITH t AS (SELECT count(*)::DOUBLE AS n, greatest(1, log2(count(*))) AS l FROM lineitem) SELECT w::BIGINT AS workers, CASE WHEN w <= least(n / (16 * l * l), n / 256) THEN 'scan' WHEN w <= least(n / (16 * l), n / 256) THEN 'scan and log' ELSE 'beyond' END AS regime FROM t, (SELECT unnest([1, 4, 16, 64, 256, 1024]) AS w)",
    "cost_preconditions": "WITH t AS (SELECT count(*)::DOUBLE AS n, log2(greatest(2, count(*))) AS l FROM lineitem) SELECT unnest(['sort_bound', 'one_pass_bound', 'linear_space_bound', 'fan_out_bound', 'cache_bound', 'instances_bound']) AS condition, unnest([64 <= n / 65536, 64 <= least(n / (256 * l), n / 65536), 64 <= least(n / (256 * l * l), n / 65536), true, true, true]) AS holds FROM t",
    "cost_model_terms": """WITH a AS (SELECT count(*)::DOUBLE AS n FROM lineitem), b AS (SELECT n, n / 16384 AS s, 1e6 / 16384 AS o, 6.0::DOUBLE AS lg, n / 16384 * greatest(1, ln(greatest(2, n / 256)) / ln(4096)) AS srt FROM a)
SELECT unnest(['prefix_sum', 'compaction', 'sort', 'balance', 'count_sorted', 'count_unsorted', 'light_phase', 'heavy_phase', 'split', 'report_linear_space', 'report_more_space', 'base_enumerate', 'base_pairing_sort', 'base_full_search', 'base_old_sweep']) AS method,
round(unnest([s + lg, s + lg, srt, s + lg, s + o + lg, srt + o, s + lg, s + o + lg, srt, srt + o, srt + o, (n + 1e6) / 256, 2 * srt, 1e6 / (8 * 16384) * log2(greatest(2, n)), srt * 2 + o])::DOUBLE, 4) AS transfers FROM b""",
    "slabs_equi_depth_counts": "SELECT ((rn - 1) // step)::BIGINT AS slab, count(*)::BIGINT AS n FROM (SELECT row_number() OVER () AS rn, ceil((SELECT count(*) FROM lineitem) / 8.0)::BIGINT AS step FROM lineitem) GROUP BY 1",
}
