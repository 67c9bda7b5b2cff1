"""Nodes of a d-ary tree over leaves, as expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def levels(leaves: int, d: int) -> int:
    """Heights above the leaves until one node covers all."""
    out, size = 0, 1
    while size < max(1, leaves):
        size *= d
        out += 1
    return out


def node(leaf: Column, height: int, d: int) -> Column:
    return F.floor(leaf / F.lit(d**height)).cast("long")


def _span(first: Column, last: Column, height: int) -> Column:
    """Nodes first .. last - 1 of one height."""
    ids = F.when(first < last, F.sequence(first, last - 1)).otherwise(F.array().cast("array<bigint>"))
    return F.transform(ids, lambda n: F.struct(F.lit(height).alias("height"), n.alias("node")))


def cover(first: Column, last: Column, d: int, height: int) -> Column:
    """Disjoint nodes that cover leaves first .. last - 1 exactly, at most 2 (d - 1) a height."""
    parts = []
    first, last = first.cast("long"), F.greatest(first, last).cast("long")
    up = lambda h: F.ceil(first / F.lit(d**h)).cast("long")
    down = lambda h: F.floor(last / F.lit(d**h)).cast("long")
    for h in range(height + 1):
        lo, hi = up(h), down(h)
        if h == height:
            parts.append(_span(lo, hi, h))
            break
        # nodes beside the whole parents inside; without one, all that is left ends here
        whole = up(h + 1) < down(h + 1)
        parts.append(_span(lo, F.when(whole, up(h + 1) * d).otherwise(hi), h))
        parts.append(_span(F.when(whole, down(h + 1) * d).otherwise(hi), hi, h))
    return F.concat(*parts)
