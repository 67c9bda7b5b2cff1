"""Worked examples and brute force for the counting and segment operators."""

import random
import threading

import numpy as np
import pytest
from pyspark.sql import functions as F

from slabsweep.operators import baselines, cover, leaf, rangecount, report, scan, split, sweep
from slabsweep.plans import cost, planner

SMALL = rangecount.Tuning(2, 2, 2)


def make(spark, points, ranges):
    return (
        spark.createDataFrame(points or [(0, 0, 0.0)], "inst long, pid long, c double").where(F.lit(bool(points))),
        spark.createDataFrame(ranges or [(0, 0, 0.0, 0.0)], "inst long, qid long, lo double, hi double").where(F.lit(bool(ranges))),
    )


def expected(points, ranges):
    return {(i, q): sum(1 for j, _, c in points if i == j and lo <= c <= hi) for i, q, lo, hi in ranges}


def counted(df):
    return {(r["inst"], r["qid"]): r["k"] for r in df.collect()}


@pytest.mark.parametrize("strategy", rangecount.STRATEGIES)
def test_sixteen_points(spark, strategy):
    points = [(0, i, float(i)) for i in range(1, 17)]
    ranges = [(0, 0, 1.0, 16.0), (0, 1, 2.5, 4.5), (0, 2, 3.0, 8.0), (0, 3, 5.5, 15.5), (0, 4, 7.0, 7.0), (0, 5, 20.0, 30.0)]
    got = counted(rangecount.count(*make(spark, points, ranges), strategy, SMALL))
    assert [got[0, q] for q in range(6)] == [16, 2, 6, 10, 1, 0]


@pytest.mark.parametrize("most", [5, 2_000_000])
def test_broadcast_search_of_any_number_of_points(spark, monkeypatch, most):
    monkeypatch.setattr(rangecount, "BROADCAST_POINTS", most)
    rnd = random.Random(11)
    points = [(rnd.randint(0, 2), i, float(rnd.randint(-5, 5))) for i in range(80)]
    ranges = [(rnd.randint(0, 3), i, a := float(rnd.randint(-6, 6)), a + rnd.randint(-2, 6)) for i in range(40)]
    assert counted(rangecount.count(*make(spark, points, ranges), "broadcast_search", SMALL)) == expected(points, ranges)


def test_enumeration_of_a_large_instance(spark):
    n, m = 1_000_000, 10_001  # more than 1e10 pairs in one instance
    pts = spark.range(n).selectExpr("0L inst", "id pid", "id div 5 c")
    iv = spark.range(m).selectExpr("0L inst", "id qid", "id * 17 lo", "id * 17 + id % 7 - 1 hi")
    got = rangecount.count(pts, iv, "enumerate").selectExpr("count(*) n", "sum(k) k", "max(k) most").first()
    held = [5 * max(0, min(199_999, 17 * i + i % 7 - 1) - 17 * i + 1) for i in range(m)]
    assert tuple(got) == (m, sum(held), max(held))


def test_grid_compares_points_in_the_bins_of_ends_only(spark):
    """5e10 pairs, which are not looked at one by one: the jobs end well before a minute."""
    n, m = 1_000_000, 50_000
    pts = spark.range(n).selectExpr("0L inst", "id pid", "id c")
    iv = spark.range(m).selectExpr("0L inst", "id qid", "id - 7 lo", f"{n} - 3 * id hi")
    late = threading.Timer(60, spark.sparkContext.cancelAllJobs)
    late.start()
    try:
        got = rangecount.count(pts, iv, "grid_bins").selectExpr("count(*) n", "sum(k) k", "max(k) most").first()
    finally:
        late.cancel()
    held = [min(n - 1, n - 3 * i) - max(0, i - 7) + 1 for i in range(m)]
    assert tuple(got) == (m, sum(held), max(held))


def test_lookahead_weights_and_rounds(spark):
    points = [(0, i, float(i)) for i in range(1, 17)]
    ranges = [(0, 0, 1.0, 16.0), (0, 1, 2.5, 4.5), (0, 2, 3.0, 8.0), (0, 3, 5.5, 15.5), (0, 4, 7.0, 7.0), (0, 5, 20.0, 30.0)]
    pts, iv = make(spark, points, ranges)
    _, lefts = rangecount.extract(rangecount.left_index(pts, iv, SMALL))
    weights = {r["qid"]: r["weight"] for r in rangecount.lookahead_weight(lefts, 16, SMALL).collect()}
    assert [weights[q] for q in range(6)] == [2, 1, 3, 1, 4, 1]
    assert sum(weights.values()) <= len(points) + len(ranges)
    trace = []
    rangecount.count(pts, iv, tuning=SMALL, trace=trace)
    assert trace[-1]["heavy"] == 0 and len(trace) <= 5


def test_ties_instances_and_edges(spark):
    rnd = random.Random(4)
    points = [(rnd.randint(0, 2), i, float(rnd.randint(-5, 5))) for i in range(80)]
    ranges = [(rnd.randint(0, 3), i, a := float(rnd.randint(-6, 6)), a + rnd.randint(-2, 6)) for i in range(40)]
    pts, iv = make(spark, points, ranges)
    want = expected(points, ranges)
    for strategy in ("lookahead", "bucket_local"):
        assert counted(rangecount.count(pts, iv, strategy, SMALL)) == want
    hits = {(r["inst"], r["qid"]): r["hit"] for r in rangecount.exists(pts, iv, SMALL).collect()}
    assert hits == {k: v > 0 for k, v in want.items()}
    stab = {(r["inst"], r["pid"]): r["k"] for r in rangecount.stab(pts, iv, SMALL).collect()}
    assert stab == {(i, p): sum(1 for j, _, lo, hi in ranges if i == j and lo <= c <= hi) for i, p, c in points}


def test_null_instances_and_repeated_rows_agree(spark):
    points = [(0, 1, 1.0), (0, 1, 1.0), (None, 2, 1.0), (1, 3, 2.0), (1, 3, 5.0)]
    ranges = [(0, 7, 0.0, 2.0), (0, 7, 0.0, 2.0), (None, 8, 0.0, 9.0), (1, 9, 0.0, 9.0), (1, 9, 3.0, 9.0)]
    want = sorted([(0, 7, 2), (0, 7, 2), (1, 9, 2), (1, 9, 1)] + [(-1, 8, 0)])
    for strategy in rangecount.STRATEGIES:
        got = rangecount.count(*make(spark, points, ranges), strategy, SMALL).collect()
        assert sorted((-1 if r["inst"] is None else r["inst"], r["qid"], r["k"]) for r in got) == want, strategy


@pytest.mark.parametrize("fn", ["sum", "min", "max", "avg"])
def test_aggregates_equal_brute_force(spark, fn):
    rnd = random.Random(7)
    points = [(rnd.randint(0, 1), rnd.randint(0, 5), float(rnd.randint(0, 30)), rnd.randint(-50, 50)) for _ in range(90)]
    points += points[:10]  # repeated rows
    ranges = [(rnd.randint(0, 1), i, a := float(rnd.randint(0, 30)), a + rnd.randint(0, 25)) for i in range(40)]
    pts = spark.createDataFrame(points, "inst long, pid long, c double, v long")
    _, iv = make(spark, [], ranges)
    work = {"sum": sum, "min": min, "max": max, "avg": lambda x: sum(x) / len(x)}[fn]
    for tuning in (SMALL, rangecount.Tuning(1, 4, 3)):
        for r in rangecount.aggregate(pts, iv, "v", fn, tuning).collect():
            i, q, lo, hi = ranges[r["qid"]]
            held = [v for j, _, c, v in points if j == i and lo <= c <= hi]
            assert r["k"] == len(held) and (r["agg"] is None if not held else abs(float(r["agg"]) - work(held)) < 1e-9)


def test_presorted_list_is_not_shuffled(spark):
    rnd = random.Random(2)
    points = [(0, i, float(rnd.randint(0, 99))) for i in range(300)]
    ranges = [(0, i, a := float(rnd.randint(0, 99)), a + rnd.randint(0, 9)) for i in range(50)]
    stored = rangecount.Presorted(*make(spark, points, ranges), rangecount.Tuning(4, 8, 2))
    plan = rangecount.count_presorted(stored, rangecount.Tuning(4, 8, 2), plan=True)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    assert counted(rangecount.count_presorted(stored, rangecount.Tuning(4, 8, 2))) == expected(points, ranges)


def test_borders_in_the_driver_are_bounded(spark):
    assert report.leaves_for(10**12) == scan.MAX_BUCKETS and scan.buckets_for(10**13, 4000) == scan.MAX_BUCKETS
    assert len(scan.splitters(spark.range(200_000), ["id"], 5000)) <= 5000
    many = scan.bucket(spark.range(20_000), ["id"], [(k,) for k in range(100, 20_000, 100)])
    assert many.where("bucket <> id div 100").count() == 0


def test_no_points_and_no_ranges(spark):
    assert counted(rangecount.count(*make(spark, [], [(0, 1, 0.0, 1.0)]), tuning=SMALL)) == {(0, 1): 0}
    assert counted(rangecount.count(*make(spark, [(0, 1, 0.0)], []), tuning=SMALL)) == {}


def test_cover_is_disjoint_and_exact(spark):
    rows = [(a, z) for a in range(0, 28) for z in range(a, 28)]
    got = spark.createDataFrame(rows, "a long, z long").withColumn("c", cover.cover(F.col("a"), F.col("z"), 3, 3)).collect()
    for r in got:
        assert sorted(x for c in r["c"] for x in range(c["node"] * 3 ** c["height"], (c["node"] + 1) * 3 ** c["height"])) == list(range(r["a"], r["z"]))


def segments(spark, seed=1, n=40, m=30, size=20):
    rnd = random.Random(seed)
    h = [(i, rnd.randint(0, size), a := rnd.randint(0, size), rnd.randint(a, size)) for i in range(n)]
    v = [(i, rnd.randint(0, size), a := rnd.randint(0, size), rnd.randint(a, size)) for i in range(m)]
    want = sorted((i, j) for i, y, a, b in h for j, x, c, d in v if a <= x <= b and c <= y <= d)
    return spark.createDataFrame(h, "hid long, y long, x1 long, x2 long"), spark.createDataFrame(v, "vid long, x long, y1 long, y2 long"), want


@pytest.mark.parametrize("lists, leaf_mode, more", [("all_levels", "join", {}), ("per_level", "sweep", {}), ("all_levels", "sweep", {"split": True, "split_workers": 8, "k_prime": 3}), ("per_level", "sweep", {"cap": 2})])
def test_segments_equal_brute_force(spark, lists, leaf_mode, more):
    h, v, want = segments(spark)
    got = report.segments(h, v, 8, lists, leaf_mode, rangecount.Tuning(2, 4, 2), **more)
    assert sorted((r["hid"], r["vid"]) for r in got.collect()) == want


@pytest.mark.parametrize("flat", [True, False])
def test_leaf_kernel_equals_brute_force(flat):
    rng = np.random.default_rng(3)
    for n, m in ((0, 5), (5, 0), (1, 1), (60, 45), (200, 7)):
        x1, y1, x, b1 = (rng.integers(0, 15, k) for k in (n, n, m, m))
        a = (x1, x1 + rng.integers(0, 9, n), y1, y1 if flat else y1 + rng.integers(0, 6, n))
        b = (x, b1, b1 + rng.integers(0, 6, m) if flat else b1)
        want = sorted((i, j) for i in range(n) for j in range(m) if a[0][i] <= x[j] <= a[1][i] and a[2][i] <= b[2][j] and b[1][j] <= a[3][i])
        assert sorted((int(i), int(j)) for p, q in leaf.pairs(a, b) for i, j in zip(p, q)) == want
        of_a, of_b = leaf.counts(a, b)
        assert of_a.tolist() == [sum(p == i for p, _ in want) for i in range(n)] and of_b.tolist() == [sum(q == j for _, q in want) for j in range(m)]


def test_overlaps_are_found_once_and_pairs_do_not_move(spark):
    rnd = random.Random(8)
    rows = [(rnd.randint(0, 2), i, a := rnd.randint(0, 30), a + rnd.randint(-1, 9)) for i in range(120)] + [(None, 900, 0, 9), (None, 901, 0, 9)]
    iv = spark.createDataFrame(rows, "inst long, qid long, lo long, hi long")
    for tuning in (rangecount.Tuning(3, 4, 2), report.TUNING):
        got = report.overlaps(iv, tuning)
        want = sorted((i, q, p) for i, q, lo, hi in rows for j, p, a, z in rows if i is not None and i == j and q < p and lo <= hi and a <= z and lo <= z and a <= hi)
        assert sorted((r["inst"], r["a"], r["b"]) for r in got.collect()) == want
        plan = got._jdf.queryExecution().optimizedPlan().toString()
        assert "Join" not in plan[: plan.index("Generate explode(slice")]  # none above the pairs


def test_wide_blocks_hold_the_same_pairs(spark, monkeypatch):
    monkeypatch.setattr(report, "BLOCKS_PER_CORE", 1)
    pts = spark.range(1000).selectExpr("id % 2 inst", "id pid", "id div 3 c")
    iv = spark.range(100).selectExpr("id % 2 inst", "id qid", "id lo", "id + 150 hi")
    got = report.rank_join(pts, iv, rangecount.Tuning(3, 4, 2))
    want = sorted((q, p) for q in range(100) for p in range(1000) if p % 2 == q % 2 and q <= p // 3 <= q + 150)
    assert sorted((r["qid"], r["pid"]) for r in got.collect()) == want


def test_brute_force_of_many_pairs(spark):
    n = 120_000  # 1.4e10 pairs
    h = spark.range(n).selectExpr("id hid", "id % 1000 y", "id div 1000 * 10 x1", "id div 1000 * 10 + 15 x2")
    v = spark.range(n).selectExpr("id vid", "id div 100 x", "id % 100 * 10 y1", "id % 100 * 10 + 2 y2")
    got = baselines.brute_segments(h, v).selectExpr("count(*) k", "sum(hid * 7 + vid) s").first()
    pairs = [(i, x * 100 + y // 10) for i in range(n) for y in [i % 1000] if y % 10 <= 2 for x in range(i // 1000 * 10, min(1200, i // 1000 * 10 + 16))]
    assert tuple(got) == (len(pairs), sum(i * 7 + j for i, j in pairs))


@pytest.mark.parametrize("most", [0, 10**8])
def test_brute_force_in_cells_equals_all_pairs(spark, monkeypatch, most):
    monkeypatch.setattr(baselines, "BRUTE_PAIRS", most)
    h, v, want = segments(spark, 9, 60, 50)
    assert sorted((r["hid"], r["vid"]) for r in baselines.brute_segments(h, v).collect()) == want


def test_split_pieces_are_light(spark):
    h, v, want = segments(spark, 5, 60, 20)
    light = split.light_verticals(h, v, 16, 4).collect()
    ys = {r["hid"]: (r["y"], r["x1"], r["x2"]) for r in h.collect()}
    met = [(i, p["vid"]) for p in light for i, (y, a, b) in ys.items() if a <= p["x"] <= b and p["y1"] <= y <= p["y2"]]
    assert sorted(met) == want and len(light) > 20


def test_split_pieces_meet_in_cells(spark, monkeypatch):
    monkeypatch.setattr(baselines, "BRUTE_PAIRS", 0)
    h, v, want = segments(spark, 5, 60, 20)
    got = baselines.brute_segments(h, split.light_verticals(h, v, 16, 4))
    assert sorted((r["hid"], r["vid"]) for r in got.collect()) == want


def test_segment_plan_has_no_inequality_join(spark):
    h, v, _ = segments(spark)
    plan = report.segments(h, v, 8)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_split_keeps_meetings_and_bound(spark):
    h = spark.createDataFrame([(1, 5, 0, 40)], "hid long, y long, x1 long, x2 long")
    xs = [2, 5, 8, 12, 14, 16, 21, 25, 33, 37, 39]
    v = spark.createDataFrame([(i, x, 0, 9) for i, x in enumerate(xs)], "vid long, x long, y1 long, y2 long")
    pieces = split.heavy(h, v, 4, 2, k_prime=4, tuning=SMALL).collect()
    leaves = sweep.locate(h, v, 4)[1].groupBy("leaf").count().agg(F.max("count")).first()[0]
    assert sum(p["k"] for p in pieces) == len(xs)
    assert len(pieces) > 1 and max(p["k"] for p in pieces) <= 4 + leaves


def test_anchor(spark):
    got = spark.createDataFrame([(0, 3), (1, 1), (2, 3)], "a long, z long").select(split.anchor(F.col("a"), F.col("z"), 2, 2).alias("x"))
    assert [r["x"] for r in got.collect()] == [2, None, 3]


def test_cost_model():
    assert [round(cost.heavy_constant(d), 2) for d in (2, 4, 16)] == [3.0, 1.56, 0.55]
    terms = cost.io_model(10**9, 10**12, 100, 1000, 10**7, 16)
    assert terms["count_sorted"] < terms["base_enumerate"] and terms["report_linear_space"] <= terms["base_old_sweep"]
    assert cost.check(10**12, 10**5, 1024, 10**8, 16)["sort_bound"]
    assert planner.choose(10, 10) == "broadcast_search" and planner.choose(10**9, 10**9) == "lookahead"
