"""Contracts of the engine's inputs and the adapters that make them.

Points are ``(inst, pid, c)``, intervals ``(inst, qid, lo, hi)`` with closed ends, horizontals
``(hid, y, x1, x2)``, verticals ``(vid, x, y1, y2)``. Rows with a null or NaN coordinate are dropped
(or refused, ``on_null='error'``); an interval with ``lo > hi`` holds nothing.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def require_columns(df: DataFrame, *names: str) -> None:
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"columns {missing} are missing; there are {df.columns}")


def micros(ts: Column | str) -> Column:
    """Microseconds since the epoch of a date or timestamp without zone (sessions run in UTC)."""
    return F.unix_micros((F.col(ts) if isinstance(ts, str) else ts).cast("timestamp"))


def _usable(df: DataFrame, names: tuple[str, ...], on_null: str) -> DataFrame:
    kinds = dict(df.dtypes)
    bad = [F.col(n).isNull() | (F.isnan(n) if kinds[n] in ("double", "float") else F.lit(False)) for n in names]
    any_bad = reduce(lambda a, b: a | b, bad)
    if on_null == "error":
        return df.where(F.when(any_bad, F.raise_error(F.lit("null or NaN coordinate"))).otherwise(F.lit(True)))
    return df.where(~any_bad)


def points_of(df: DataFrame, c, pid, inst=None, on_null: str = "drop") -> DataFrame:
    inst = F.lit(0).cast("long") if inst is None else inst
    return _usable(df.select(inst.alias("inst"), pid.alias("pid"), c.alias("c")), ("c",), on_null)


def intervals_of(df: DataFrame, lo, hi, qid, inst=None, on_null: str = "drop") -> DataFrame:
    inst = F.lit(0).cast("long") if inst is None else inst
    return _usable(df.select(inst.alias("inst"), qid.alias("qid"), lo.alias("lo"), hi.alias("hi")), ("lo", "hi"), on_null)


def horizontals_of(df: DataFrame, hid, y, x1, x2) -> DataFrame:
    return _usable(df.select(hid.alias("hid"), y.alias("y"), x1.alias("x1"), x2.alias("x2")), ("y", "x1", "x2"), "drop")


def verticals_of(df: DataFrame, vid, x, y1, y2) -> DataFrame:
    return _usable(df.select(vid.alias("vid"), x.alias("x"), y1.alias("y1"), y2.alias("y2")), ("x", "y1", "y2"), "drop")
