"""Table functions: canonical slabs of a leaf range, and left ranks over a partitioned table argument."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import col, udtf


@udtf(returnType="height int, node long, leaves long")
class CanonicalSlabs:
    """Nodes of a d-ary tree that cover leaves first .. last - 1."""

    def eval(self, first: int, last: int, d: int, height: int):
        size = 1
        for h in range(height + 1):
            while first < last and (first % d or h == height or first + d > last):
                if first % d == 0 and h < height and first + d <= last:
                    break
                yield h, first, size
                first += 1
            if first >= last:
                return
            tail = last % d
            for k in range(tail):
                yield h, last - 1 - k, size
            last -= tail
            first, last, size = first // d, last // d, size * d


@udtf(returnType="event_id long, ix long")
class LeftIndex:
    """Marks of one partition in order: for every query mark the points before it."""

    def __init__(self):
        self.points = 0

    def eval(self, row):
        if row["kind"] == 1:
            self.points += 1
        else:
            yield row["event_id"], self.points


def slabs_of(spark: SparkSession, ranges: DataFrame, d: int, height: int) -> DataFrame:
    name = f"slabs_{uuid.uuid4().hex}"
    spark.udtf.register(name, CanonicalSlabs)
    return spark.sql(f"SELECT a, z, s.* FROM {{r}}, LATERAL {name}(a, z, {d}, {height}) s", r=ranges)


def left_index(spark: SparkSession, events: DataFrame) -> DataFrame:
    """Errors of the same user before each purchase."""
    name = f"left_{uuid.uuid4().hex}"
    spark.udtf.register(name, LeftIndex)
    marks = events.where("event_type IN ('error', 'purchase')").selectExpr("user_id", "ts", "event_id", "CASE WHEN event_type = 'error' THEN 1 ELSE 0 END AS kind")
    marks.createOrReplaceTempView(name + "_marks")
    return spark.sql(f"SELECT event_id, ix FROM {name}(TABLE(SELECT * FROM {name}_marks) PARTITION BY user_id ORDER BY (ts, kind, event_id))").select(col("event_id"), col("ix"))
