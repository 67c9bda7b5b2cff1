"""Cutting of segments that meet far too many others into pieces of bounded output.

A heavy horizontal is walked from its anchor, the first border of the highest slabs it crosses, outwards in both
directions. Meetings are added up over the cover nodes on the way; a node is entered only if a
multiple of the threshold is passed inside it, and a leaf reached so is cut at its left border. A piece then
meets at most the threshold plus one leaf. Verticals are split by exchanging the axes.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from slabsweep.sources.files import settled

from . import cover, rangecount, report, scan, sweep
from .rangecount import Tuning


def threshold(n: int, k: int, leaves: int, d: int) -> int:
    """Meetings above which a segment is heavy: ``max(n / P, k / (P log_d P))``."""
    return max(1, n // max(1, leaves), int(k / max(1.0, leaves * math.log(max(2, leaves), max(2, d)))))


def anchor(leaf1: Column, leaf2: Column, d: int, height: int) -> Column:
    """Leaf at whose left border the halves of a segment part: the start of the second child that
    the segment touches in the lowest node that holds both its ends; null inside one leaf."""
    out = F.lit(None).cast("long")
    for h in range(height + 1):  # the highest level with different nodes wins
        a, b = cover.node(leaf1, h, d), cover.node(leaf2, h, d)
        out = F.when(a != b, (a + 1) * (d**h)).otherwise(out)
    return out


def halves(h: DataFrame, at: sweep.Shape) -> DataFrame:
    """One row for each half: side 1 runs from the anchor to the right end, side -1 to the left end."""
    sides = F.explode(F.array(F.lit(-1), F.lit(1)))
    return h.withColumn("anchor", anchor(F.col("leaf1"), F.col("leaf2"), at.d, at.height)).where("anchor IS NOT NULL").withColumn("side", sides)


def _node_counts(rows: DataFrame, v: DataFrame, at: sweep.Shape, tuning: Tuning) -> DataFrame:
    """Adds ``k``, the meetings of each row (hid, side, height, node, y) inside its node."""
    span = rows.select((F.col("height") * sweep.STRIDE + F.col("node")).alias("inst"), F.col("hid").alias("pid"), F.col("y").alias("c"))
    got = rangecount.stab(span, sweep.stacks(v, at), tuning).select(F.col("inst").alias("__i"), F.col("pid").alias("__p"), "k")
    joined = rows.withColumn("__inst", F.col("height") * sweep.STRIDE + F.col("node"))
    return joined.join(got, (F.col("__inst") == F.col("__i")) & (F.col("hid") == F.col("__p"))).drop("__inst", "__i", "__p")


def ranks(rows: DataFrame, d: int) -> DataFrame:
    """Meetings from the anchor to both borders of every node: ``near`` and ``far``."""
    start = F.col("node") * F.pow(F.lit(float(d)), F.col("height")).cast("long")
    order = start * F.col("side")
    w = Window.partitionBy("hid", "side", "group").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    out = rows.withColumn("far", F.col("carried") + F.sum("k").over(w))
    return out.withColumn("near", F.col("far") - F.col("k"))


def cuts(h: DataFrame, v: DataFrame, k_prime: int, at: sweep.Shape, tuning: Tuning) -> DataFrame:
    """Cut leaves ``(hid, leaf)``: a segment is cut at the left border of the leaf."""
    both = settled(halves(h, at))
    first = F.when(F.col("side") == 1, F.col("anchor")).otherwise(F.col("leaf1") + 1)
    last = F.when(F.col("side") == 1, F.col("leaf2")).otherwise(F.col("anchor"))
    out = both.select("hid", F.col("anchor").alias("leaf"))
    # the leaf of the right end is crossed at its left border; the leaf of the left end is not
    out = out.unionByName(both.where("side = 1").select("hid", F.col("leaf2").cast("long").alias("leaf")))
    rows = both.withColumn("n", F.explode(cover.cover(first, last, at.d, at.height)))
    rows = rows.select("hid", "side", "y", F.col("n.height").alias("height"), F.col("n.node").alias("node"), F.lit(0).cast("long").alias("carried"), F.lit(0).cast("long").alias("group"))
    for _ in range(at.height + 1):
        ranked = settled(ranks(_node_counts(rows, v, at, tuning), at.d))
        passed = ranked.where(F.floor(F.col("near") / k_prime) != F.floor(F.col("far") / k_prime))
        out = out.unionByName(passed.where("height = 0").select("hid", F.col("node").alias("leaf")))
        deeper = passed.where("height > 0")
        kids = deeper.withColumn("child", F.explode(F.sequence(F.col("node") * at.d, F.col("node") * at.d + (at.d - 1))))
        rows = kids.select(
            "hid", "side", "y", (F.col("height") - 1).alias("height"), F.col("child").alias("node"),
            F.col("near").alias("carried"), (F.col("height") * sweep.STRIDE + F.col("node")).alias("group"),
        )
        if rows.isEmpty():
            break
    return out.distinct()


def materialise(h: DataFrame, at_leaf: DataFrame) -> DataFrame:
    """Pieces ``(hid, piece, y, leaf_lo, leaf_hi, x1, x2)`` of every segment; a piece owns leaves
    ``leaf_lo .. leaf_hi - 1``, so the parts of a segment never share a vertical."""
    inner = at_leaf.select("hid", F.col("leaf").cast("long").alias("lo"))
    starts = h.select("hid", F.col("leaf1").cast("long").alias("lo")).unionByName(inner.join(h.select("hid", "leaf1", "leaf2"), "hid").where("lo > leaf1 AND lo <= leaf2").select("hid", "lo")).distinct()
    w = Window.partitionBy("hid").orderBy("lo")
    pieces = starts.withColumn("piece", F.row_number().over(w) - 1).withColumn("nxt", F.lead("lo").over(w))
    got = h.join(pieces, "hid")
    last = F.col("nxt").isNull().alias("last")
    return got.select("hid", "piece", "y", F.col("lo").alias("leaf_lo"), F.coalesce("nxt", F.col("leaf2") + 1).cast("long").alias("leaf_hi"), "x1", "x2", last)


def crossings(h: DataFrame, v: DataFrame, leaves: int, tuning: Tuning = report.TUNING) -> DataFrame:
    return report.count_segments(h, v, "hid", leaves, tuning)


def _exchanged(h: DataFrame, v: DataFrame) -> tuple[DataFrame, DataFrame]:
    return (
        v.select(F.col("vid").alias("hid"), F.col("x").alias("y"), F.col("y1").alias("x1"), F.col("y2").alias("x2")),
        h.select(F.col("hid").alias("vid"), F.col("y").alias("x"), F.col("x1").alias("y1"), F.col("x2").alias("y2")),
    )


def _pieces(h: DataFrame, v: DataFrame, leaves: int, d: int, k_prime: int | None, tuning: Tuning):
    """Pieces of the heavy horizontals; the crossings of all, the located segments, borders and shape they were made with."""
    h, v = scan.steady(h), scan.steady(v)
    per = settled(crossings(h, v, leaves, tuning))
    n = h.count() + v.count()
    k = int(per.agg(F.sum("k")).first()[0] or 0)
    k_prime = k_prime or threshold(n, k, leaves, d)
    at = sweep.Shape(leaves, d, max(1, cover.levels(leaves, d)))
    big = settled(per.where(F.col("k") > k_prime).select("hid"))
    hl, vl, borders = sweep.locate(h, v, leaves, n)
    vl = settled(vl)
    hl = settled(hl.join(big, "hid", "left_semi"))
    return settled(materialise(hl, settled(cuts(hl, vl, k_prime, at, tuning)))), per, big, vl, borders, at, k_prime


def heavy(h: DataFrame, v: DataFrame, leaves: int, d: int = 4, axis: str = "h", k_prime: int | None = None, tuning: Tuning = report.TUNING) -> DataFrame:
    """Pieces of the heavy segments of one axis, and every light segment whole (piece 0, leaves null), with ``k``, the
    meetings of each. Ids must be unique.

    ``axis='v'`` returns pieces of the verticals (``hid`` then holds the vertical's id).
    """
    if axis == "v":
        h, v = _exchanged(h, v)
    h, v = settled(h), settled(v)
    pieces, per, big, vl, _, at, k_prime = _pieces(h, v, leaves, d, k_prime, tuning)
    cut = piece_counts(pieces, vl, at, tuning).withColumn("heavy", F.lit(True))
    whole = per.join(big, "hid", "left_anti").join(h, "hid")
    none = F.lit(None).cast("long")
    whole = whole.select("hid", F.lit(0).alias("piece"), "y", none.alias("leaf_lo"), none.alias("leaf_hi"), "x1", "x2", "k", F.lit(False).alias("heavy"))
    return cut.unionByName(whole).withColumn("k_prime", F.lit(k_prime))


def light_verticals(h: DataFrame, v: DataFrame, workers: int, k_prime: int | None = None, tuning: Tuning = report.TUNING, d: int = 4) -> DataFrame:
    """Verticals ``(vid, x, y1, y2)`` with the same meetings, in which heavy ones are replaced by pieces with the same id.

    Pieces meet at the coordinate of a leaf border: the lower one ends just below it, at the next smaller number of
    the coordinate's type, so no meeting is lost or doubled. Repeated ids are cut one by one.
    """
    v = settled(v.withColumn("__row", F.monotonically_increasing_id()))
    rows = v.select(F.col("__row").alias("vid"), "x", "y1", "y2")
    pieces, _, big, _, borders, _, _ = _pieces(*_exchanged(h, rows), workers, d, k_prime, tuning)
    whole = v.join(big, F.col("__row") == F.col("hid"), "left_anti").select("vid", "x", "y1", "y2")
    if not borders:
        return whole
    kind = dict(v.dtypes)["y1"]
    real = isinstance(borders[0][0], float)
    at = [b[0] for b in borders]
    below = [float(np.nextafter(b, -np.inf)) for b in at] if real else [b - 1 for b in at]
    listed = lambda xs: F.array(*[F.lit(x) for x in xs]) if len(xs) <= 64 else F.split(F.lit(",".join(map(repr, xs))), ",").cast(f"array<{'double' if real else 'long'}>")
    start = F.when(F.col("piece") == 0, F.col("x1")).otherwise(F.element_at(listed(at), F.greatest(F.col("leaf_lo"), F.lit(1)).cast("int")))
    end = F.when(F.col("last"), F.col("x2")).otherwise(F.element_at(listed(below), F.least(F.col("leaf_hi"), F.lit(len(at))).cast("int")))
    made = pieces.select("hid", F.greatest("x1", start).alias("a"), F.least("x2", end).alias("z")).where("a <= z")
    cut = made.join(v.select("__row", "vid", "x"), F.col("hid") == F.col("__row")).select("vid", "x", F.col("a").alias("y1"), F.col("z").alias("y2"))
    return whole.unionByName(cut)


def piece_counts(pieces: DataFrame, v: DataFrame, at: sweep.Shape, tuning: Tuning) -> DataFrame:
    """Adds ``k`` to pieces: whole leaves by counting, the leaves of the ends by their own rows."""
    rows = settled(pieces.withColumn("pid", F.monotonically_increasing_id()))
    inner = rows.select("pid", "y", F.explode(cover.cover(F.col("leaf_lo") + 1, F.greatest(F.col("leaf_hi") - 1, F.col("leaf_lo") + 1), at.d, at.height)).alias("n"))
    span = inner.select((F.col("n.height") * sweep.STRIDE + F.col("n.node")).alias("inst"), "pid", F.col("y").alias("c"))
    high = rangecount.stab(span, sweep.stacks(v, at), tuning).select(F.col("pid").alias("id"), "k")
    ends = rows.withColumn("leaf", F.explode(F.array_distinct(F.array("leaf_lo", F.col("leaf_hi") - 1))))
    ends = ends.select("leaf", F.col("pid").alias("id"), "x1", "x2", F.col("y").alias("y1"), F.col("y").alias("y2"))
    low = report.leaf_counts(ends, report._bars(v), 0)
    total = high.unionByName(low).groupBy("id").agg(F.sum("k").alias("k"))
    return rows.join(total, F.col("pid") == F.col("id"), "left").select("hid", "piece", "y", "leaf_lo", "leaf_hi", "x1", "x2", F.coalesce("k", F.lit(0)).cast("long").alias("k"))


def exact(h: DataFrame, v: DataFrame, k_prime: int) -> DataFrame:
    """Ideal pieces of exactly ``k_prime`` meetings, from enumerated meetings (reference only)."""
    met = report.segments(h, v).join(v.select("vid", "x"), "vid")
    w = Window.partitionBy("hid").orderBy("x", "vid")
    numbered = met.withColumn("piece", F.floor((F.row_number().over(w) - 1) / k_prime))
    return numbered.groupBy("hid", "piece").agg(F.count("*").alias("k"))


def verify(pieces: DataFrame, h: DataFrame, v: DataFrame, leaves: int, axis: str = "h") -> DataFrame:
    """One row: pieces and the largest one beside the bounds they keep: ``k_prime`` and one leaf; a piece a segment, and
    two at most for each ideal cut and end."""
    if axis == "v":
        h, v = _exchanged(h, v)
    leaf_max = sweep.locate(h, v, leaves)[1].groupBy("leaf").count().agg(F.max("count")).first()[0] or 0
    got = pieces.agg(
        F.count("*").alias("pieces"), F.max("k").alias("max_piece"), F.sum("k").alias("k"), F.max("k_prime").alias("k_prime"), F.countDistinct("hid").alias("segments")
    )
    bound = F.col("k_prime") + leaf_max
    most = 4 * F.col("segments") + 2 * F.col("k") / F.col("k_prime")
    return got.select("pieces", "max_piece", bound.alias("bound"), (F.col("max_piece") <= bound).alias("within"), (F.col("pieces") <= most).alias("few_enough"), "k")
