"""Contiguous pieces of weighted arrays for workers of even load."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import scan


def assign(df: DataFrame, workers: int, arr: list[str], order: list[str], weight: str, buckets: int | None = None) -> DataFrame:
    """Adds ``piece`` (dense over all arrays) and ``worker``.

    A piece is a contiguous part of one array of less than ``W / workers`` plus the largest weight; with r
    arrays there are at most ``workers + r`` pieces, dealt round robin.
    """
    keys = [*arr, *order]
    df = scan.steady(df)
    total, n = df.agg(F.sum(F.col(weight).cast("decimal(38,0)")).alias("w"), F.count("*").alias("n")).first()
    total = total or 0
    cuts = scan.splitters(df, keys, buckets or scan.buckets_for(n, df.sparkSession.sparkContext.defaultParallelism), n=n)
    rows = df.withColumn("__w", F.col(weight).cast("decimal(38,0)"))
    rows = scan.prefix_sum(rows, "__w", keys, cuts, "__at", exclusive=True, seg=arr)
    part = F.floor(F.col("__at") * workers / F.lit(max(1, int(total)))).cast("long")
    rows = rows.withColumn("__part", part)
    # one row per (array, part): few, so their dense numbers come from a window over that small table
    small = rows.groupBy(*arr, "__part").agg(F.count("*").alias("__n"))
    numbered = small.withColumn("piece", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(*arr, "__part")) - 1).drop("__n")
    out = rows.join(numbered, [*arr, "__part"])
    return out.withColumn("worker", F.pmod("piece", F.lit(workers))).drop("__w", "__at", "__part", "bucket")


def report(assigned: DataFrame, workers: int, weight: str) -> DataFrame:
    """One row: total, largest piece and worker loads, and the bounds they must keep."""
    by_piece = assigned.groupBy("piece", "worker").agg(F.sum(weight).alias("load"), F.max(weight).alias("w_max"))
    by_worker = by_piece.groupBy("worker").agg(F.sum("load").alias("load"), F.count("*").alias("pieces"), F.max("load").alias("piece_load"), F.max("w_max").alias("w_max"))
    return by_worker.agg(
        F.sum("load").alias("total"),
        F.max("piece_load").alias("max_piece"),
        F.max("load").alias("max_load"),
        F.sum("pieces").alias("pieces"),
        F.max("pieces").alias("max_pieces"),
        F.max("w_max").alias("w_max"),
    ).withColumn("piece_bound", F.col("total") / workers + F.col("w_max"))
