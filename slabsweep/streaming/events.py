"""Streaming forms of the counting operators over ``events``, replayed from its files.

Every query runs with ``availableNow`` and writes its results batch by batch as files, so nothing gathers
in the driver. Counting is additive over arriving points, so static ranges are counted batch by batch and summed.
"""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slabsweep.model import micros, points_of
from slabsweep.operators import rangecount
from slabsweep.sources.files import scratch
from slabsweep.sources.tables import table

col = F.col
Q: dict = {}
SQL: dict[str, str] = {}


def source(s: SparkSession, d: str) -> DataFrame:
    schema = table(s, d, "events").schema
    stream = s.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    return stream.withColumn("t", col("ts").cast("timestamp"))


def drained(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a streaming query over all that is there and returns its result table, written batch by batch.

    A batch that is run again writes its own folder again. In complete mode the last batch is the table.
    """
    out, seen = scratch(df.sparkSession), []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/part-{number}")
        seen.append(f"{out}/part-{number}")

    query = df.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", scratch(df.sparkSession)).trigger(availableNow=True).start()
    query.awaitTermination()
    parts = list(dict.fromkeys(seen))[-1:] if mode == "complete" else list(dict.fromkeys(seen))
    return df.sparkSession.read.schema(df.schema).parquet(*parts) if parts else df.sparkSession.createDataFrame([], df.schema)


def st_tumbling(s, d):
    got = source(s, d).groupBy(F.window("t", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return drained(got, "complete").select(F.unix_micros("window.start").alias("start_us"), "event_type", "n")


def st_sliding(s, d):
    got = source(s, d).groupBy(F.window("t", "2 days", "1 day")).agg(F.count("*").alias("n"))
    return drained(got, "complete").select(F.unix_micros("window.start").alias("start_us"), "n")


def st_session(s, d):
    got = source(s, d).withWatermark("t", "1 hour").groupBy(F.session_window("t", "6 hours"), "user_id").agg(F.count("*").alias("n"))
    return drained(got, "complete").select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n")


def st_watermark_late(s, d):
    """Append mode: windows come out once the watermark has passed them."""
    got = source(s, d).withWatermark("t", "10 minutes").groupBy(F.window("t", "1 day")).agg(F.count("*").alias("n"))
    return drained(got).select(F.unix_micros("window.start").alias("start_us"), "n")


def st_dedup(s, d):
    return drained(source(s, d).withWatermark("t", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


def st_static_range_count(s, d):
    """Static weeks, points arriving: counts of every batch are added up."""
    weeks = s.range(0, 8).select(F.lit(0).cast("long").alias("inst"), col("id").alias("qid"), (F.lit(1704067200000000) + col("id") * 432_000_000_000).alias("lo"))
    weeks = weeks.withColumn("hi", col("lo") + 604_800_000_000)
    out = scratch(s)

    def count(batch: DataFrame, number: int) -> None:
        pts = points_of(batch, micros("ts"), col("event_id"))
        rangecount.count(pts, weeks, "pairing_sort").withColumn("batch", F.lit(number)).write.mode("append").parquet(out)

    query = source(s, d).writeStream.foreachBatch(count).option("checkpointLocation", scratch(s)).trigger(availableNow=True).start()
    query.awaitTermination()
    return s.read.parquet(out).groupBy("qid").agg(F.sum("k").alias("k"))


def st_stream_interval_join(s, d):
    """Errors within an hour after a purchase of the same user: both sides are streams."""
    e = source(s, d)
    buys = e.where("event_type = 'purchase'").select(col("event_id").alias("buy"), col("user_id").alias("u"), col("t").alias("tb")).withWatermark("tb", "1 hour")
    errs = e.where("event_type = 'error'").select(col("event_id").alias("err"), "user_id", "t").withWatermark("t", "1 hour")
    return drained(buys.join(errs, F.expr("u = user_id AND t >= tb AND t <= tb + interval 1 hour")).select("buy", "err"))


def st_stateful_count(s, d):
    """Arbitrary state per user with ``applyInPandasWithState``."""

    def step(key, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    got = source(s, d).select("user_id", "event_id").groupBy("user_id").applyInPandasWithState(step, "user_id long, n long", "n long", "update", "NoTimeout")
    return drained(got, "update").groupBy("user_id").agg(F.max("n").alias("n"))


def st_stateful_stab(s, d):
    """Running stab counts: every arriving point adds to the state of the static weeks that hold it."""

    def step(key, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"qid": [key[0]], "k": [n]})

    # weeks start every five days: a point is in those that start in the week before it
    t, step_us, week = F.unix_micros("t") - 1704067200000000, 432_000_000_000, 604_800_000_000
    first, last = F.greatest(F.ceil((t - week) / step_us), F.lit(0)), F.least(F.floor(t / step_us), F.lit(7))
    held = source(s, d).select("t", F.when(first <= last, F.sequence(first.cast("long"), last.cast("long"))).alias("q")).select(F.explode("q").alias("qid"))
    got = held.groupBy("qid").applyInPandasWithState(step, "qid long, k long", "k long", "update", "NoTimeout")
    return drained(got, "update").groupBy("qid").agg(F.max("k").alias("k"))


def st_foreach_batch_sink(s, d):
    out = scratch(s)
    query = source(s, d).where("value > 400").select("event_id", "value").writeStream.foreachBatch(lambda b, i: b.write.mode("append").parquet(out))
    query.option("checkpointLocation", scratch(s)).trigger(availableNow=True).start().awaitTermination()
    return s.read.parquet(out)


_DAY = "epoch_us(date_trunc('day', ts))"
for _q in (st_tumbling, st_sliding, st_session, st_watermark_late, st_dedup, st_static_range_count, st_stream_interval_join, st_stateful_count, st_stateful_stab, st_foreach_batch_sink):
    Q[_q.__name__] = _q
SQL |= {
    "st_tumbling": f"SELECT {_DAY} AS start_us, event_type, count(*) AS n FROM events GROUP BY ALL",
    "st_sliding": f"SELECT start_us, count(*) AS n FROM (SELECT unnest([{_DAY}, {_DAY} - 86400000000]) AS start_us FROM events) GROUP BY 1",
    "st_dedup": "SELECT event_id FROM events",
    "st_session": "WITH e AS (SELECT user_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 21600000000 THEN 0 ELSE 1 END AS fresh FROM events), g AS (SELECT user_id, t, sum(fresh) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS g FROM e) SELECT user_id, min(t) AS start_us, count(*) AS n FROM g GROUP BY user_id, g",
    "st_watermark_late": f"SELECT {_DAY} AS start_us, count(*) AS n FROM events GROUP BY 1 HAVING {_DAY} + 86400000000 <= (SELECT max(epoch_us(ts)) - 600000000 FROM events)",
    "st_stateful_stab": "SELECT q.range AS qid, count(*)::BIGINT AS k FROM range(8) q JOIN events e ON epoch_us(ts) >= 1704067200000000 + q.range * 432000000000 AND epoch_us(ts) <= 1704067200000000 + q.range * 432000000000 + 604800000000 GROUP BY 1",
    "st_static_range_count": "SELECT q.range AS qid, count(e.event_id)::BIGINT AS k FROM range(8) q LEFT JOIN events e ON epoch_us(ts) >= 1704067200000000 + q.range * 432000000000 AND epoch_us(ts) <= 1704067200000000 + q.range * 432000000000 + 604800000000 GROUP BY 1",
    "st_stream_interval_join": "SELECT b.event_id AS buy, e.event_id AS err FROM events b JOIN events e ON b.user_id = e.user_id AND b.event_type = 'purchase' AND e.event_type = 'error' AND e.ts >= b.ts AND e.ts <= b.ts + INTERVAL 1 HOUR",
    "st_stateful_count": "SELECT user_id, count(*) AS n FROM events GROUP BY 1",
    "st_foreach_batch_sink": "SELECT event_id, value FROM events WHERE value > 400",
}
