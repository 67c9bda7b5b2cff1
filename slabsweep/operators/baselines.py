"""Older methods and brute force, for comparison."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import report, scan, split
from .rangecount import Tuning

BRUTE_PAIRS = 10**8
CELL_ROWS = 16_384  # rows for one line of cells
MAX_LINES = 64


def brute_segments(h: DataFrame, v: DataFrame) -> DataFrame:
    """Inequality join of all horizontals and verticals; a reference without slabs or ranks.

    Above ``BRUTE_PAIRS`` pairs the same comparison is made in the cells of a grid: a horizontal is copied along its row of
    cells, a vertical along its column, and a pair is compared in the one cell where row and column cross.
    """
    h, v = scan.steady(h), scan.steady(v)
    n, m = h.count(), v.count()
    met = (F.col("x") >= F.col("x1")) & (F.col("x") <= F.col("x2")) & (F.col("y") >= F.col("y1")) & (F.col("y") <= F.col("y2"))
    if n * m <= BRUTE_PAIRS:
        return h.join(v, met).select("hid", "vid")
    wide = lambda df, *names: df.select(*[F.col(c).cast("double").alias(c) for c in names])
    lines = max(2, min(MAX_LINES, (n + m) // CELL_ROWS))
    columns = scan.splitters(wide(v, "x"), ["x"], lines, n=m)
    rows = scan.splitters(wide(h, "y"), ["y"], lines, n=n)

    def line(df: DataFrame, name: str, cuts: list[tuple], out: str) -> DataFrame:
        return scan.bucket(df.withColumn("__at", F.col(name).cast("double")), ["__at"], cuts, out).drop("__at")

    a = line(line(line(h.where("x1 <= x2"), "y", rows, "row"), "x1", columns, "first"), "x2", columns, "last")
    b = line(line(line(v.where("y1 <= y2"), "x", columns, "column"), "y1", rows, "first"), "y2", rows, "last")
    a = a.withColumn("column", F.explode(F.sequence("first", "last"))).select("row", "column", "hid", "y", "x1", "x2")
    b = b.withColumn("row", F.explode(F.sequence("first", "last"))).select("row", "column", "vid", "x", "y1", "y2")
    return a.join(b, ["row", "column"]).where(met).select("hid", "vid")


def old_framework(h: DataFrame, v: DataFrame, leaves: int | None = None, tuning: Tuning = report.TUNING, workers: int = 128, splitting: bool = True) -> DataFrame:
    """Earlier sweep: one height after the other; at each, meetings are counted by the pairing sort, and verticals with
    more than the threshold there are cut into pieces of that many meetings just before they are reported."""
    cap = None
    if splitting:
        k = report.count_segments(h, v, "vid", leaves, tuning, "pairing_sort").agg(F.sum("k")).first()[0] or 0
        cap = split.threshold(h.count() + v.count(), int(k), workers, 4)
    return report.segments(h, v, leaves, "per_level", tuning=tuning, strategy="pairing_sort", filtered=False, cap=cap)
