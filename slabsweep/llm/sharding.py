"""Sharding by longest processing time: units in order of size go to the least-loaded shard.

Documents with equal texts form one group and stay together. A group larger than its share of
``1 / (shards * SPLIT)`` of all bytes is a unit of its own, so there are at most
``shards * SPLIT`` of those; smaller groups are bundled by hash into ``BUNDLES`` units. The heap
therefore runs over a number of units that is fixed by parameters, whatever the table holds.

Null text: no bytes, size 1, grouped with empty texts. Null ids and repeated rows are placed like
any other row. An empty table gives an empty result.
"""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import written

SHARDS = 8
SPLIT = 512
BUNDLES = 4096
ROWS_A_CELL = 50_000


def longest_first(units: list[tuple[int, int]], shards: int) -> dict[int, int]:
    """Unit -> shard for ``(unit, size)``, largest first, each to the least-loaded shard."""
    heap = [(0, s) for s in range(shards)]
    out = {}
    for unit, size in sorted(units, key=lambda x: (-x[1], x[0])):
        load, s = heapq.heappop(heap)
        out[unit] = s
        heapq.heappush(heap, (load + size, s))
    return out


def assign(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shards: int = SHARDS) -> DataFrame:
    """Rows ``(id, size, text_crc32, shard, slot)`` for every row of ``docs``."""
    spark = docs.sparkSession
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    rows = written(
        docs.select(
            F.col(f"`{doc_id}`").alias("id"),
            (F.octet_length(body) + 1).cast("long").alias("size"),
            F.crc32(body.cast("binary")).alias("text_crc32"),
            F.xxhash64(body).alias("h"),
        ),
        "shard-rows",
    )
    total = rows.agg(F.coalesce(F.sum("size"), F.lit(0)).alias("bytes"), F.count("*").alias("n")).first()
    # units below 0 are bundles, so that they never meet the hash of a large group
    groups = rows.groupBy("h").agg(F.sum("size").alias("size"))
    large = F.col("size") * (shards * SPLIT) > total["bytes"]
    bundle = lambda h: F.pmod(h, F.lit(BUNDLES))
    units = (
        groups.groupBy(F.when(large, F.col("h")).alias("h"), F.when(~large, bundle(F.col("h"))).alias("bundle"))
        .agg(F.sum("size").alias("size"))
        .collect()
    )
    # keys of the heap: large groups and bundles are numbered apart, in an order fixed by their hash
    keys = sorted((u["h"] is None, u["h"] if u["h"] is not None else u["bundle"], u["size"]) for u in units)
    placed = longest_first([(i, k[2]) for i, k in enumerate(keys)], shards)
    whole = [(k[1], placed[i]) for i, k in enumerate(keys) if not k[0]]
    pooled = [(k[1], placed[i]) for i, k in enumerate(keys) if k[0]]
    by_group = spark.createDataFrame(whole, "h long, own int")
    by_bundle = spark.createDataFrame(pooled, "bundle long, shared int")
    salts = max(1, total["n"] // (shards * ROWS_A_CELL))
    put = (
        rows.join(F.broadcast(by_group), "h", "left")
        .withColumn("bundle", bundle(F.col("h")))
        .join(F.broadcast(by_bundle), "bundle", "left")
        .select(
            "id", "size", "text_crc32", F.coalesce("own", "shared").alias("shard"),
            F.pmod(F.xxhash64("id", "h"), F.lit(salts)).alias("salt"), "h",
        )
    )
    # slots: rows before the cell (a small table) plus the place inside the cell
    cells = put.groupBy("shard", "salt").agg(F.count("*").alias("n"))
    before = Window.partitionBy("shard").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    cells = cells.select("shard", "salt", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    inside = Window.partitionBy("shard", "salt").orderBy("id", "h", "size")
    return (
        put.withColumn("place", F.row_number().over(inside) - 1)
        .join(F.broadcast(cells) if shards * salts <= 100_000 else cells, ["shard", "salt"])
        .select("id", "size", "text_crc32", "shard", (F.col("before") + F.col("place")).alias("slot"))
    )


def sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return assign(docs).select(
        F.col("id").alias("doc_id"), "size", "text_crc32", F.lit("bytes").alias("law"), "shard",
        F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )
