"""Explicit division of an order into buckets, and sums, ranks and compaction over it.

A global order is a bucket number plus a sort key inside the bucket. Bucket borders are data
(composite keys from a hash sample), so they do not change when a task is run again, and no window
ever spans all rows: sums run inside buckets and start from a table with one row per bucket.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from slabsweep.sources.files import settled

CASE_LIMIT = 64
SAMPLE_PER_BUCKET = 64
MAX_BUCKETS = 16_384  # with the sample of a bucket this bounds what the driver holds
BUCKET_ROWS = 1_000_000


def buckets_for(n: int, parallelism: int) -> int:
    """Buckets of at most about ``BUCKET_ROWS`` rows; small inputs get one for every 60,000 rows, up to the cores."""
    return max(1, min(MAX_BUCKETS, max(-(-n // BUCKET_ROWS), min(parallelism, n // 60_000))))


def steady(df: DataFrame) -> DataFrame:
    """``df`` itself if it is a scan with projections, filters and unions; else a written table, so that
    counts, samples and the plan proper do not run windows, joins or aggregates three times."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    costly = ("Window", "Join", "Aggregate", "Generate", "Sort", "MapInArrow", "FlatMap", "Repartition", "Deduplicate", "Distinct", "Limit")
    return settled(df) if any(line.lstrip(" :+-").startswith(costly) for line in plan.splitlines()) else df


def _order(row) -> tuple:
    return tuple((v is not None, v) for v in row)


def splitters(df: DataFrame, keys: list[str], buckets: int, exact: bool = False, n: int | None = None) -> list[tuple]:
    """``buckets - 1`` (or fewer) ascending composite keys that divide ``df`` evenly.

    ``exact`` takes them at equal ranks of all rows; otherwise a hash sample of about
    ``SAMPLE_PER_BUCKET`` keys a bucket is ranked (a quarter of that for many buckets). At most ``MAX_BUCKETS``
    are made, so the driver never holds more than some 260,000 keys, whatever the input.
    """
    buckets = min(buckets, MAX_BUCKETS)
    if buckets <= 1:
        return []
    if exact:
        n = df.count()
        if not n:
            return []
        first = splitters(df, keys, max(1, min(buckets, n // 1000)))
        ranked = rank(df, keys, first)
        step = -(-n // buckets)
        rows = ranked.where((F.col("rank") % step == 0) & (F.col("rank") > 0)).select(*keys).collect()
        return sorted({tuple(r) for r in rows}, key=_order)
    n = df.count() if n is None else n
    want = (SAMPLE_PER_BUCKET if buckets <= 1024 else SAMPLE_PER_BUCKET // 4) * buckets
    hashed = F.pmod(F.xxhash64(*keys), F.lit(1 << 30))
    sample = df.select(*keys) if n <= want else df.where(hashed < int((1 << 30) * want / n)).select(*keys)
    rows = sorted((tuple(r) for r in sample.limit(4 * want).collect()), key=_order)
    picked = {rows[len(rows) * k // buckets] for k in range(1, buckets)} if rows else set()
    return sorted(picked, key=_order)


def _literal(value, kind: str) -> Column:
    return F.lit(value).cast(kind)


def bucket(df: DataFrame, keys: list[str], cuts: list[tuple], out: str = "bucket") -> DataFrame:
    """Adds the number of cuts that are not above the row's key."""
    if not cuts:
        return df.withColumn(out, F.lit(0))
    kinds = dict(df.dtypes)
    if len(cuts) <= CASE_LIMIT:
        key = F.struct(*[F.col(k).alias(f"k{i}") for i, k in enumerate(keys)])
        at = [F.struct(*[_literal(v, kinds[k]).alias(f"k{i}") for i, (v, k) in enumerate(zip(c, keys))]) for c in cuts]

        def tree(lo: int, hi: int) -> Column:
            if lo == hi:
                return F.lit(lo)
            mid = (lo + hi) // 2
            return F.when(key >= at[mid], tree(mid + 1, hi)).otherwise(tree(lo, mid))

        return df.withColumn(out, tree(0, len(cuts)))

    # many cuts: a binary search of whole columns in an Arrow function
    sides = [np.array([c[k] for c in cuts]) for k in range(len(keys))]

    @F.arrow_udf("int")
    def find(*cols: pa.Array) -> pa.Array:
        return pa.array(place(sides, [c.to_numpy(zero_copy_only=False) for c in cols]), pa.int32())

    return df.withColumn(out, find(*[F.col(k) for k in keys]))


def place(cuts: list[np.ndarray], cols: list[np.ndarray]) -> np.ndarray:
    """Number of composite cuts (a column for each key part) that are not above each row."""
    lo = np.zeros(len(cols[0]), np.int64)
    hi = np.full(len(cols[0]), len(cuts[0]), np.int64)
    while (open_ := lo < hi).any():
        mid = (lo + hi) // 2
        at = np.minimum(mid, len(cuts[0]) - 1)
        above, tied = np.zeros(len(lo), bool), np.ones(len(lo), bool)  # the cut is above the row
        for cut, col in zip(cuts, cols):
            above |= tied & (cut[at] > col)
            tied &= cut[at] == col
        lo, hi = np.where(open_ & ~above, mid + 1, lo), np.where(open_ & above, mid, hi)
    return lo


def global_sort(df: DataFrame, keys: list[str], buckets: int, cuts: list[tuple] | None = None) -> DataFrame:
    """Rows with a ``bucket`` column, one shuffle by that number, sorted by ``keys`` inside."""
    cuts = splitters(df, keys, buckets) if cuts is None else cuts
    out = bucket(df, keys, cuts)
    return out.repartitionById(len(cuts) + 1, F.col("bucket")).sortWithinPartitions("bucket", *keys)


def _before(sums: DataFrame, what: str, seg: list[str]) -> DataFrame:
    """Sum over all earlier buckets, on a table of one row per bucket (and segment)."""
    w = Window.partitionBy(*seg, F.lit(0)).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    return sums.select(*seg, "bucket", F.coalesce(F.sum(what).over(w), F.lit(0)).alias("before"))


def prefix_sum(
    df: DataFrame, value: str, keys: list[str], cuts: list[tuple], out: str = "prefix", exclusive: bool = False, seg: list[str] | None = None
) -> DataFrame:
    """Running sum of ``value`` in the order of ``keys``; with ``seg`` it starts anew in each segment.

    Segments are ordered first, so a large one spans many buckets and many small ones share one.
    """
    seg = seg or []
    order = [*seg, *[k for k in keys if k not in seg]]
    rows = bucket(df, order, cuts) if "bucket" not in df.columns else df
    rows = rows.repartitionById(len(cuts) + 1, F.col("bucket"))
    totals = rows.groupBy(*seg, "bucket").agg(F.sum(value).alias("total"))
    before = _before(totals, "total", seg)
    w = Window.partitionBy("bucket", *seg).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    inner = rows.withColumn("__run", F.sum(value).over(w))
    side = F.broadcast(before) if not seg else before
    joined = inner.join(side, [*seg, "bucket"])
    total = F.col("__run") + F.col("before") - (F.col(value) if exclusive else F.lit(0))
    return joined.withColumn(out, total).drop("__run", "before")


def rank(df: DataFrame, keys: list[str], cuts: list[tuple], out: str = "rank", of: Column | None = None) -> DataFrame:
    """Dense 0-based global rank in the order of ``keys``: rows that satisfy ``of`` and come earlier."""
    one = F.lit(1) if of is None else F.when(of, 1).otherwise(0)
    rows = bucket(df, keys, cuts).withColumn("__one", one.cast("long"))
    return prefix_sum(rows, "__one", keys, cuts, out, exclusive=True).drop("__one")


def compact(df: DataFrame, mask: Column, keys: list[str] | None = None, cuts: list[tuple] | None = None, pos: str = "pos") -> DataFrame:
    """Rows that satisfy ``mask``; with ``keys`` they get dense positions in that order."""
    kept = df.where(mask)
    return kept if keys is None else rank(kept, keys, cuts or [], pos)
