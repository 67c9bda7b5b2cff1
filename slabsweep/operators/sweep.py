"""Slabs over the x axis and the lists of every slab.

Leaf slabs hold equal numbers of vertical segments and horizontal ends; their borders are composite
keys, so ties of x cannot swell a slab. Nodes above the leaves are integer divisions of the leaf
number. A horizontal goes to the nodes of its canonical cover, the leaves strictly between those of its ends
(at most ``2 (d - 1)`` a height), a vertical to all its ancestors. A pair meets either in the one cover node
above the vertical's leaf, or in the leaf of one of the horizontal's ends: never twice.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import cover, rangecount, scan

STRIDE = 1 << 40  # instances of the counting problem: height * STRIDE + node


@dataclass(frozen=True)
class Shape:
    leaves: int
    d: int
    height: int


def shape(n: int, leaves: int, cache: int = 1 << 20, block: int = 256, d: int | None = None) -> Shape:
    """Fan-out ``max(2, min(sqrt(n / leaves), cache / block))``, or ``d``, and the tree height for it.

    A horizontal has up to ``2 (d - 1)`` rows a height, so the wide fan-out suits lists that hold only
    horizontals with a meeting; whole lists take a narrow one.
    """
    d = d or max(2, min(int(math.sqrt(max(1, n) / max(1, leaves))), cache // block, 64))
    return Shape(leaves, d, max(1, cover.levels(leaves, d)))


X_KEY = ["x", "kind", "id"]


def locate(h: DataFrame, v: DataFrame, leaves: int, n: int | None = None) -> tuple[DataFrame, DataFrame, list[tuple]]:
    """Adds ``leaf1, leaf2`` to horizontals and ``leaf`` to verticals; there are at most ``scan.MAX_BUCKETS`` leaves."""
    wide = "double" if "double" in (dict(h.dtypes)["x1"], dict(v.dtypes)["x"]) else "long"
    mark = lambda df, x, kind, i: df.select(F.col(x).cast(wide).alias("x"), F.lit(kind).alias("kind"), F.col(i).cast("long").alias("id"))
    marks = mark(h, "x1", 0, "hid").unionByName(mark(v, "x", 1, "vid")).unionByName(mark(h, "x2", 2, "hid"))
    cuts = scan.splitters(marks, X_KEY, leaves, n=None if n is None else 2 * n)

    def leaf(df: DataFrame, x: str, kind: int, i: str, out: str) -> DataFrame:
        keyed = df.withColumn("__x", F.col(x).cast(wide)).withColumn("__kind", F.lit(kind)).withColumn("__id", F.col(i).cast("long"))
        return scan.bucket(keyed, ["__x", "__kind", "__id"], cuts, out).drop("__x", "__kind", "__id")

    h = leaf(leaf(h.where("x1 <= x2"), "x1", 0, "hid", "leaf1"), "x2", 2, "hid", "leaf2")
    return h, leaf(v.where("y1 <= y2"), "x", 1, "vid", "leaf"), cuts


def spans(h: DataFrame, at: Shape, heights: list[int] | None = None) -> DataFrame:
    """Horizontals over whole slabs: ``(inst, pid, c)`` with y as coordinate."""
    nodes = cover.cover(F.col("leaf1") + 1, F.col("leaf2"), at.d, at.height)
    out = h.select("hid", "y", F.explode(nodes).alias("n"))
    if heights is not None:
        out = out.where(F.col("n.height").isin(heights))
    return out.select((F.col("n.height") * STRIDE + F.col("n.node")).alias("inst"), F.col("hid").alias("pid"), F.col("y").alias("c"))


def stacks(v: DataFrame, at: Shape, heights: list[int] | None = None) -> DataFrame:
    """Verticals in all their slabs: ``(inst, qid, lo, hi)`` with y ranges."""
    which = list(range(at.height + 1)) if heights is None else heights
    inst = F.array(*[(F.lit(k) * STRIDE + cover.node(F.col("leaf"), k, at.d)).cast("long") for k in which])
    return v.select(F.explode(inst).alias("inst"), F.col("vid").alias("qid"), F.col("y1").alias("lo"), F.col("y2").alias("hi"))


def used_spans(span: DataFrame, stack: DataFrame, tuning: rangecount.Tuning) -> DataFrame:
    """Spanning horizontals that meet something in their slab."""
    met = rangecount.stab(span, stack, tuning).where("k > 0").select("inst", F.col("pid").alias("__pid"))
    return span.join(met, (span.inst == met.inst) & (span.pid == met["__pid"]), "left_semi")


def leaf_rows(h: DataFrame, v: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Rows of the leaves: horizontals with an end there (one row if both), and verticals."""
    ends = h.withColumn("leaf", F.explode(F.array_distinct(F.array("leaf1", "leaf2")))).select("leaf", "hid", "y", "x1", "x2")
    return ends, v.select("leaf", "vid", "x", "y1", "y2")


def run(h: DataFrame, v: DataFrame, leaves: int, on_span, on_leaf, at: Shape | None = None):
    """Generic sweep: ``on_span(spans, stacks)`` for all slabs at once and ``on_leaf(ends, verticals)``."""
    h, v, _ = locate(h, v, leaves)
    at = at or shape(h.count() + v.count(), leaves)
    return on_span(spans(h, at), stacks(v, at)), on_leaf(*leaf_rows(h, v))
