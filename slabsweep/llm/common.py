"""Helpers shared by the corpus operators: shared folder, written tables, components."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see: ``spark.checkpoint.dir``.

    Only a local session (tests) may leave it unset; then a temporary folder is made once.
    """
    path = spark.conf.get("spark.checkpoint.dir", None)
    if path:
        return path.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _LOCAL:
        _LOCAL.append(tempfile.mkdtemp(prefix="slabsweep-"))
        atexit.register(shutil.rmtree, _LOCAL[0], ignore_errors=True)
    return "file://" + _LOCAL[0]


def written(df: DataFrame, name: str) -> DataFrame:
    """The rows of ``df`` as a Parquet table in the shared folder; survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_path = path
    return out


def drop_written(df: DataFrame) -> None:
    """Remove a table made by ``written`` that no later plan reads."""
    path = getattr(df, "_written_path", None)
    if path:
        jvm = df.sparkSession._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(p, True)


def total_bytes(df: DataFrame, text: str) -> int:
    """UTF-8 bytes of a text column over all rows (nulls count nothing)."""
    return int(df.agg(F.sum(F.octet_length(F.col(text))).alias("n")).first()["n"] or 0)


HOT = 50_000
FEW_EDGES = 300_000


def salted(rows: DataFrame, side: DataFrame, on: str, by: str = "id") -> tuple[DataFrame, DataFrame]:
    """Both sides of a join on ``on`` with a ``salt``. ``side`` has ``n``, the rows of its key in ``rows`` (one number a key);
    a key of more than ``HOT`` rows is spread over salts, and its rows of ``side`` are copied once a salt."""
    salts = F.ceil(F.col("n") / HOT).cast("int")
    many = side.withColumn("salt", F.explode(F.sequence(F.lit(1), F.greatest(salts, F.lit(1))))).drop("n")
    # hot keys alone are broadcast: at most one for every HOT rows
    hot = side.where(F.col("n") > HOT).select(on, salts.alias("salts")).distinct()
    salt = F.coalesce(F.pmod(F.xxhash64(by), F.col("salts")).cast("int") + 1, F.lit(1))
    return rows.join(F.broadcast(hot), on, "left").withColumn("salt", salt).drop("salts"), many


def _least_of(pairs: DataFrame, node: str, other: str) -> DataFrame:
    """``pairs`` with ``m``, the least neighbour of ``node``; hubs get it by a broadcast of at most one row for every ``HOT`` pairs."""
    least = written(pairs.groupBy(node).agg(F.min(other).alias("m"), F.count("*").alias("n")), "least")
    left, right = salted(pairs, least, node, other)
    return left.join(right, [node, "salt"]).drop("salt")


def _united(batches):
    """Union-find over the edges of one task."""
    root: dict = {}

    def find(x):
        top = x
        while root[top] != top:
            top = root[top]
        while root[x] != top:
            root[x], x = top, root[x]
        return top

    kinds = None
    for b in batches:
        kinds = b.schema.types
        for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            root.setdefault(x, x)
            root.setdefault(y, y)
            x, y = find(x), find(y)
            if x != y:
                root[max(x, y)] = min(x, y)
    if kinds:
        nodes = list(root)
        yield pa.RecordBatch.from_arrays([pa.array(nodes, kinds[0]), pa.array([find(x) for x in nodes], kinds[0])], names=["node", "root"])


def components(edges: DataFrame) -> DataFrame:
    """Connected components of ``edges(a, b)``: rows ``(node, root)``, root the smallest node.

    Up to ``FEW_EDGES`` edges (counted) are united in one task. Beyond that, large-star and small-star contraction; every round is
    a written table, and the loop ends when a round leaves the edge set as it was. Joins on a node are salted, so a hub is no single task. No edges give no
    rows; nodes without edges are absent; null nodes are dropped.
    """
    cur = written(
        edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(),
        "edges",
    )
    if cur.count() <= FEW_EDGES:
        kind = cur.schema["a"].dataType.simpleString()
        return cur.coalesce(1).mapInArrow(_united, f"node {kind}, root {kind}")
    seen = None
    while True:
        # large star: larger neighbours of u go to the smallest one
        both = cur.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(
            cur.select(F.col("b").alias("u"), F.col("a").alias("v"))
        )
        large = _least_of(both, "u", "v").withColumn("m", F.least("u", "m"))
        large = written(large.where("v > u AND v <> m").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct(), "large")
        # small star: u and its smaller neighbours go to the smallest of them
        small = _least_of(large, "a", "b")
        nxt = (
            small.select(F.col("b").alias("a"), F.col("m").alias("b"))
            .unionByName(small.select("a", F.col("m").alias("b")))
            .where("a <> b")
            .distinct()
        )
        nxt = written(nxt, "edges")
        got = nxt.agg(F.count("*").alias("n"), F.expr("sum(cast(xxhash64(a, b) as decimal(38,0)))").alias("h")).first()
        drop_written(cur)
        drop_written(large)
        cur = nxt
        if seen == (got["n"], got["h"]):
            break
        seen = (got["n"], got["h"])
    # at rest every edge points at its root
    return cur.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root")).unionByName(
        cur.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()
    )


BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


TEXT_ROWS = 1000


def short_batches(spark: SparkSession) -> None:
    """Rows that hold whole texts go to Python at most ``TEXT_ROWS`` at a time, in this session from now on (a setting
    that may change at run time): both sides of the pipe hold a batch, and 10,000 texts are tens of megabytes."""
    if int(spark.conf.get(BATCH_ROWS, None) or 10_000) > TEXT_ROWS:
        spark.conf.set(BATCH_ROWS, str(TEXT_ROWS))


def trimmed(run):
    """``run`` over batches, after which the Python worker gives free memory back; it lives on for other tasks."""

    def again(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL(None).malloc_trim(0)
            except (OSError, AttributeError):  # another C library
                pass

    return again


def written_in_batches(df: DataFrame, name: str, rows: int) -> DataFrame:
    """``written``, with at most ``rows`` rows in an Arrow batch: for rows of many kilobytes."""
    spark = df.sparkSession
    before = spark.conf.get(BATCH_ROWS, None)
    spark.conf.set(BATCH_ROWS, str(rows))
    try:
        return written(df, name)
    finally:
        if before is None:
            spark.conf.unset(BATCH_ROWS)
        else:
            spark.conf.set(BATCH_ROWS, before)


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def phase(df: DataFrame, name: str) -> DataFrame:
    """``written``, with the shuffle files of the phase removed when it ends, where Spark can."""
    spark = df.sparkSession
    try:
        before = spark.conf.get(CLEANUP, "false")
        spark.conf.set(CLEANUP, "true")
    except Exception:  # a session that fixes this setting keeps its files until its own cleaner runs
        return written(df, name)
    try:
        return written(df, name)
    finally:
        spark.conf.set(CLEANUP, before)
