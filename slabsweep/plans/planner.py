"""Choice of a counting strategy from one pass of statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame

from slabsweep.operators import rangecount, report

SMALL_POINTS = 200_000


def choose(n_points: int, n_intervals: int, presorted: bool = False) -> str:
    """Few points: broadcast search. Few intervals over unsorted points: pairing sort. Else look ahead."""
    if n_points <= SMALL_POINTS:
        return "broadcast_search"
    if not presorted and n_intervals * 100 < n_points:
        return "pairing_sort"
    return "lookahead"


def range_join(points: DataFrame, intervals: DataFrame, want: str = "count", value: str | None = None, fn: str = "sum") -> DataFrame:
    """``count``, ``exists``, ``pairs`` or ``agg`` of the points in ranges, always as equi-joins and windows."""
    if want == "exists":
        return rangecount.exists(points, intervals)
    if want == "pairs":
        return report.intervals(points, intervals)
    if want == "agg":
        return rangecount.aggregate(points, intervals, value, fn)
    return rangecount.count(points, intervals, choose(points.count(), intervals.count()))


def decision(points: DataFrame, intervals: DataFrame) -> DataFrame:
    """The choice as a one-row table."""
    n, m = points.count(), intervals.count()
    return points.sparkSession.createDataFrame([(n, m, choose(n, m))], "n_points long, n_intervals long, strategy string")
