"""Reporting of all meetings, with work in proportion to input and output.

Inside a slab list the meetings of a vertical are consecutive ranks ``[ix, ix_r)`` of the y-ordered spanning
horizontals. Horizontals are kept in blocks of ``B`` ranks, a vertical asks for the blocks its ranks touch,
and the join of both is an equi-join on the block number: no inequality join, no pair met in vain.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slabsweep.sources.files import settled

from . import balance, cover, leaf, rangecount, scan, sweep
from .rangecount import Tuning

TUNING = Tuning(None, 128, 8)
LEAF_ROWS = 250_000  # rows of a leaf on large inputs; small inputs get smaller leaves, to use all cores
WIDEST = 64  # blocks that are joined into one at most
BLOCKS_PER_CORE = 32  # joined blocks that are left for a core at least
NARROW = 4  # fan-out of lists that are not filtered


def rank_join(
    points: DataFrame, intervals: DataFrame, tuning: Tuning = TUNING, workers: int | None = None, strategy: str = "lookahead", cap: int | None = None,
    stats: dict | None = None, own: bool = False,
) -> DataFrame:
    """Pairs ``(inst, qid, pid)`` of every interval with every point it holds.

    With ``workers`` the verticals are dealt in contiguous pieces of even output; with ``cap`` an interval with more points is
    cut into pieces of ``cap`` points before they are reported. With ``own`` the points are the starts of the intervals, and
    only those after an interval's own start are reported. Blocks are joined into wider ones where intervals hold many points, so that
    fewer requests move.
    """
    ranked = rangecount.Ranked(points, intervals, tuning, ids=True, own=own)
    got = rangecount._heavy(ranked, None) if strategy == "lookahead" else rangecount.ranks(points, intervals, strategy, tuning)
    need = got.where("ix_r > ix")
    wider = min(WIDEST, ranked.n_blocks // (BLOCKS_PER_CORE * points.sparkSession.sparkContext.defaultParallelism)) if strategy == "lookahead" else 1
    if wider > 1:
        k, m = need.agg(F.sum(F.col("ix_r") - F.col("ix")), F.count("*")).first()
        wider = max(1, min(wider, (k or 0) // max(1, m * tuning.block)))
    if cap:
        starts = need.withColumn("ix", F.explode(F.sequence("ix", F.col("ix_r") - 1, F.lit(cap).cast("long"))))
        need = starts.withColumn("ix_r", F.least(F.col("ix_r"), F.col("ix") + cap))
    if stats is not None:
        row = need.agg(F.sum(F.col("ix_r") - F.col("ix")).alias("k"), F.count("*").alias("rows"), F.max(F.col("ix_r") - F.col("ix")).alias("most")).first()
        stats |= {"k": row["k"] or 0, "askers": row["rows"], "most": row["most"] or 0}
    if workers:
        need = need.withColumn("weight", F.col("ix_r") - F.col("ix") + 1)
        need = balance.assign(need, workers, ["inst"], ["ix", "qid"], "weight", tuning.buckets).repartitionById(workers, F.col("worker"))
    wider = max(1, wider)
    held, size = ranked.blk.select("blk", "ids"), tuning.block * wider
    if wider > 1:
        rows = held.groupBy(F.floor(F.col("blk") / wider).alias("wide")).agg(F.sort_array(F.collect_list(F.struct("blk", "ids"))).alias("rows"))
        held = settled(rows.select(F.col("wide").alias("blk"), F.flatten(F.col("rows.ids")).alias("ids")))
    first, last = F.floor(F.col("ix") / size), F.floor((F.col("ix_r") - 1) / size)
    asked = need.withColumn("blk", F.explode(F.sequence(first, last)))
    start = F.greatest(F.col("ix") - F.col("blk") * size, F.lit(0)).cast("int")
    end = F.least(F.col("ix_r") - F.col("blk") * size, F.lit(size)).cast("int")
    asked = asked.select("inst", "qid", "blk", start.alias("start"), end.alias("end"))
    return asked.join(held, "blk").select("inst", "qid", F.explode(F.slice("ids", F.col("start") + 1, F.col("end") - F.col("start"))).alias("pid"))


def _leaf_join(ends: DataFrame, v: DataFrame) -> DataFrame:
    """Leaf pairs by an equi-join on the leaf; for small leaves."""
    inside = (F.col("x") >= F.col("x1")) & (F.col("x") <= F.col("x2")) & (F.col("y") >= F.col("y1")) & (F.col("y") <= F.col("y2"))
    e = ends.withColumnRenamed("leaf", "leaf_h")
    return e.join(v, (F.col("leaf_h") == F.col("leaf")) & inside).select("hid", "vid")


def _by_leaf(a: DataFrame, b: DataFrame, kernel, out: str) -> DataFrame:
    """Runs ``kernel(ids of a, a, ids of b, b)``, which yields record batches, on every leaf.

    ``a`` has leaf, id, x1, x2, y1, y2 and ``b`` leaf, id, x1, y1, y2. A task holds one leaf at a time.
    """
    num = lambda df, c: F.col(c).cast("long" if dict(df.dtypes)[c] in ("bigint", "int") else "double")
    xs = "double" if "double" in {dict(d.select(num(d, c)).dtypes).popitem()[1] for d, c in ((a, "x1"), (a, "x2"), (b, "x1"))} else "long"
    ys = "double" if "double" in {dict(d.select(num(d, c)).dtypes).popitem()[1] for d in (a, b) for c in ("y1", "y2")} else "long"
    side = lambda df, k, right: df.select("leaf", F.lit(k).alias("side"), F.col("id").cast("long").alias("id"), F.col("x1").cast(xs).alias("x1"), right.cast(xs).alias("x2"), F.col("y1").cast(ys).alias("y1"), F.col("y2").cast(ys).alias("y2"))
    rows = side(a, 0, F.col("x2")).unionByName(side(b, 1, F.lit(None)))

    def one(held: list[pa.RecordBatch]):
        t = pa.Table.from_batches(held)
        sides = t.column("side").to_numpy()
        part = [t.take(pa.array(np.flatnonzero(sides == k))) for k in (0, 1)]
        if part[0].num_rows and part[1].num_rows:
            col = lambda k, c: part[k].column(c).to_numpy()
            yield from kernel(col(0, "id"), tuple(col(0, c) for c in ("x1", "x2", "y1", "y2")), col(1, "id"), tuple(col(1, c) for c in ("x1", "y1", "y2")))

    def run(batches):
        held, at = [], None
        for batch in batches:
            leaves = batch.column("leaf").to_numpy()
            cuts = np.append(np.flatnonzero(np.diff(leaves)) + 1, len(leaves))
            start = 0
            for stop in cuts.tolist():
                if stop > start:
                    if at is not None and leaves[start] != at:
                        yield from one(held)
                        held = []
                    at = leaves[start]
                    held.append(batch.slice(start, stop - start))
                    start = stop
        if held:
            yield from one(held)

    return rows.repartition("leaf").sortWithinPartitions("leaf").mapInArrow(run, out)


def _boxes(ends: DataFrame) -> DataFrame:
    return ends.select("leaf", F.col("hid").alias("id"), "x1", "x2", F.col("y").alias("y1"), F.col("y").alias("y2"))


def _bars(v: DataFrame) -> DataFrame:
    return v.select("leaf", F.col("vid").alias("id"), F.col("x").alias("x1"), "y1", "y2")


def _leaf_sweep(ends: DataFrame, v: DataFrame) -> DataFrame:
    def kernel(a_id, a, b_id, b):
        for i, j in leaf.pairs(a, b):
            yield pa.RecordBatch.from_arrays([pa.array(a_id[i]), pa.array(b_id[j])], names=["hid", "vid"])

    return _by_leaf(_boxes(ends), _bars(v), kernel, "hid long, vid long")


def leaf_counts(a: DataFrame, b: DataFrame, of: int) -> DataFrame:
    """Rows ``(id, k)``: meetings inside the leaves of the rows of ``a`` (of = 0) or ``b`` (of = 1), not enumerated."""

    def kernel(a_id, a, b_id, b):
        k = leaf.counts(a, b)[of]
        hit = np.flatnonzero(k)
        yield pa.RecordBatch.from_arrays([pa.array((a_id, b_id)[of][hit]), pa.array(k[hit])], names=["id", "k"])

    return _by_leaf(a, b, kernel, "id long, k long")


def leaves_for(n: int) -> int:
    """Leaf slabs: of ``LEAF_ROWS`` rows, smaller as long as there are no more than 64; ``scan.MAX_BUCKETS`` at most,
    beyond which leaves grow (their task sorts them in memory)."""
    return max(1, min(n // 4096, max(64, n // LEAF_ROWS), scan.MAX_BUCKETS))


def segments(
    h: DataFrame, v: DataFrame, leaves: int | None = None, lists: str = "all_levels", leaf_mode: str = "sweep", tuning: Tuning = TUNING,
    strategy: str = "lookahead", workers: int | None = None, filtered: bool | None = None, profile: list | None = None,
    split: bool = False, split_workers: int = 128, k_prime: int | None = None, cap: int | None = None,
) -> DataFrame:
    """All pairs ``(hid, vid)`` of meeting segments, closed at both ends.

    ``all_levels`` makes the lists of all heights at once and counts them together (more space, one
    pass); ``per_level`` goes height by height, with lists of horizontals that meet something (linear space, one pass for
    each). ``filtered`` overrides which lists are filtered so. ``split`` first cuts verticals with more meetings than
    ``k_prime`` (by default the threshold for ``split_workers``) into light pieces; their pairs carry the vertical's id.
    """
    if split:
        from . import split as cutting

        v = cutting.light_verticals(h, v, split_workers, k_prime, tuning)
    h, v = scan.steady(h), scan.steady(v)
    n = h.count() + v.count()
    leaves = leaves or leaves_for(n)
    filtered = lists == "per_level" if filtered is None else filtered
    h, v, _ = sweep.locate(h, v, leaves, n)
    h, v = settled(h), settled(v)
    at = sweep.shape(n, leaves, d=None if filtered else NARROW)
    groups = [None] if lists == "all_levels" else [[k] for k in range(at.height + 1)]
    parts = []
    for heights in groups if leaves > 1 else []:
        span, stack = sweep.spans(h, at, heights), sweep.stacks(v, at, heights)
        if filtered:
            span = settled(sweep.used_spans(span, stack, tuning))
        stats = None
        if profile is not None:
            stats = {"heights": heights, "spans": span.count(), "stacks": stack.count()}
            profile.append(stats)
        parts.append(rank_join(span, stack, tuning, workers, strategy, cap, stats).select(F.col("pid").alias("hid"), F.col("qid").alias("vid")))
    ends, low = sweep.leaf_rows(h, v)
    parts.append(_leaf_sweep(ends, low) if leaf_mode == "sweep" else _leaf_join(ends, low).select(F.col("hid").cast("long").alias("hid"), F.col("vid").cast("long").alias("vid")))
    out = parts[0]
    for more in parts[1:]:
        out = out.unionByName(more)
    return out


def _added(parts: list[DataFrame], every: DataFrame, name: str) -> DataFrame:
    """Counts of several parts, summed; ids without any count 0. Ids that repeat are one row each."""
    total = parts[0]
    for more in parts[1:]:
        total = total.unionByName(more)
    total = total.groupBy("id").agg(F.sum("k").alias("k")).withColumnRenamed("id", "__id")
    return every.join(total, every[name] == F.col("__id"), "left").select(name, F.coalesce("k", F.lit(0)).cast("long").alias("k"))


def count_segments(h: DataFrame, v: DataFrame, by: str = "vid", leaves: int | None = None, tuning: Tuning = TUNING, strategy: str = "lookahead") -> DataFrame:
    """Meetings per vertical (``by='vid'``) or per horizontal (``by='hid'``), enumerated nowhere."""
    h, v = scan.steady(h), scan.steady(v)
    n = h.count() + v.count()
    leaves = leaves or leaves_for(n)
    hl, vl, _ = sweep.locate(h, v, leaves, n)
    hl, vl = settled(hl), settled(vl)
    at = sweep.shape(n, leaves, d=NARROW)
    ends, low = sweep.leaf_rows(hl, vl)
    parts = [leaf_counts(_boxes(ends), _bars(low), 0 if by == "hid" else 1)]
    if leaves > 1:
        span, stack = sweep.spans(hl, at), sweep.stacks(vl, at)
        if by == "vid":
            parts.append(rangecount.count(span, stack, strategy, tuning).select(F.col("qid").alias("id"), "k"))
        else:
            parts.append(rangecount.stab(span, stack, tuning).select(F.col("pid").alias("id"), "k"))
    return _added(parts, (h if by == "hid" else v).select(by), by)


def level_profile(h: DataFrame, v: DataFrame, leaves: int = 64, tuning: Tuning = TUNING) -> list[dict]:
    """One entry a height: rows of the filtered lists, verticals, and the meetings ``k`` reported there; height -1 holds the leaves."""
    h, v = scan.steady(h), scan.steady(v)
    n = h.count() + v.count()
    hl, vl, _ = sweep.locate(h, v, leaves, n)
    hl, vl = settled(hl), settled(vl)
    at = sweep.shape(n, leaves)
    out = []
    for height in range(at.height + 1):
        span, stack = sweep.spans(hl, at, [height]), sweep.stacks(vl, at, [height])
        used = settled(sweep.used_spans(span, stack, tuning))
        k = rangecount.count(used, stack, "lookahead", tuning).agg(F.sum("k")).first()[0] or 0
        out.append({"height": height, "n": n, "spans": span.count(), "list": used.count() + stack.count(), "k": k})
    ends, low = sweep.leaf_rows(hl, vl)
    k = leaf_counts(_boxes(ends), _bars(low), 1).agg(F.sum("k")).first()[0] or 0
    return [{"height": -1, "n": n, "spans": ends.count(), "list": ends.count() + low.count(), "k": k}, *out]


def _rect_lists(points: DataFrame, rects: DataFrame, leaves: int | None):
    points, rects = scan.steady(points), scan.steady(rects)
    n = points.count() + rects.count()
    leaves = leaves or leaves_for(n)
    h = rects.select(F.col("rid").alias("hid"), F.col("y1").alias("y"), "x1", "x2", "y1", "y2").where("y1 <= y2")
    v = points.select(F.col("pid").alias("vid"), "x", F.col("y").alias("y1"), F.col("y").alias("y2"))
    h, v, _ = sweep.locate(h, v, leaves, n)
    h, v = settled(h), settled(v)
    at = sweep.shape(n, leaves, d=NARROW)
    lists = None
    if leaves > 1:
        nodes = cover.cover(F.col("leaf1") + 1, F.col("leaf2"), at.d, at.height)
        asked = h.select("hid", "y1", "y2", F.explode(nodes).alias("n"))
        stack = asked.select((F.col("n.height") * sweep.STRIDE + F.col("n.node")).alias("inst"), F.col("hid").alias("qid"), F.col("y1").alias("lo"), F.col("y2").alias("hi"))
        lists = sweep.stacks(v, at).select("inst", F.col("qid").alias("pid"), F.col("lo").alias("c")), stack
    ends = h.withColumn("leaf", F.explode(F.array_distinct(F.array("leaf1", "leaf2")))).select("leaf", F.col("hid").alias("id"), "x1", "x2", "y1", "y2")
    return lists, ends, _bars(v)


def points_in_rects(points: DataFrame, rects: DataFrame, leaves: int | None = None, tuning: Tuning = TUNING) -> DataFrame:
    """Pairs ``(rid, pid)``: rectangles cover slabs, points stand in all their slabs by y."""
    lists, ends, low = _rect_lists(points, rects, leaves)

    def kernel(a_id, a, b_id, b):
        for i, j in leaf.pairs(a, b):
            yield pa.RecordBatch.from_arrays([pa.array(a_id[i]), pa.array(b_id[j])], names=["rid", "pid"])

    out = _by_leaf(ends, low, kernel, "rid long, pid long")
    return out if lists is None else out.unionByName(rank_join(*lists, tuning).select(F.col("qid").alias("rid"), "pid"))


def count_in_rects(points: DataFrame, rects: DataFrame, leaves: int | None = None, tuning: Tuning = TUNING) -> DataFrame:
    """Points per rectangle, counted in the slabs and in the leaves."""
    lists, ends, low = _rect_lists(points, rects, leaves)
    parts = [leaf_counts(ends, low, 0)]
    if lists is not None:
        parts.append(rangecount.count(*lists, "lookahead", tuning).select(F.col("qid").alias("id"), "k"))
    return _added(parts, rects.select("rid"), "rid")


def intervals(points: DataFrame, ranges: DataFrame, tuning: Tuning = TUNING) -> DataFrame:
    """Pairs ``(inst, qid, pid)`` of ranges and the points in them."""
    return rank_join(points, ranges, tuning)


def overlaps(ranges: DataFrame, tuning: Tuning = TUNING) -> DataFrame:
    """Unordered pairs ``(inst, a, b)``, a < b, of overlapping closed ranges of one instance.

    A pair overlaps where the later start lies in the other range; equal starts count for the smaller id. So a range
    asks for the starts that come after its own in the order of start and id, and every pair is found once, by ranks alone.
    """
    ok = scan.steady(ranges.where("lo <= hi"))
    starts = ok.select("inst", F.col("qid").alias("pid"), F.col("lo").alias("c"))
    got = rank_join(starts, ok, tuning, own=True).where("qid <> pid")
    return got.select("inst", F.least("qid", "pid").alias("a"), F.greatest("qid", "pid").alias("b"))


def rect_overlaps(rects: DataFrame, tuning: Tuning = TUNING) -> DataFrame:
    """Unordered pairs ``(a, b)`` of overlapping rectangles: crossing edges, or a corner inside."""
    ok = rects.where("x1 <= x2 AND y1 <= y2")
    h = ok.select((F.col("rid") * 2).alias("hid"), F.col("y1").alias("y"), "x1", "x2").unionByName(ok.select((F.col("rid") * 2 + 1).alias("hid"), F.col("y2").alias("y"), "x1", "x2"))
    v = ok.select((F.col("rid") * 2).alias("vid"), F.col("x1").alias("x"), "y1", "y2").unionByName(ok.select((F.col("rid") * 2 + 1).alias("vid"), F.col("x2").alias("x"), "y1", "y2"))
    half = lambda c: F.floor(F.col(c) / 2).cast("long")
    edges = segments(h, v, tuning=tuning).select(half("hid").alias("p"), half("vid").alias("q"))
    corner = ok.select(F.col("rid").alias("pid"), F.col("x1").alias("x"), F.col("y1").alias("y"))
    inside = points_in_rects(corner, ok, tuning=tuning).select(F.col("rid").alias("p"), F.col("pid").alias("q"))
    return edges.unionByName(inside).where("p <> q").select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b")).distinct()
