"""Reading back what was written in other formats, and a small source of segments."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


_LOCAL: list[str] = []
_FOLDERS: list[str] = []
_TABLES: list[str] = []


def scratch(spark: SparkSession) -> str:
    """A fresh folder: in ``spark.checkpoint.dir``, or a temporary one in a local session."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        if not _LOCAL:
            _LOCAL.append(tempfile.mkdtemp(prefix="slabsweep-files-"))
            atexit.register(shutil.rmtree, _LOCAL[0], ignore_errors=True)
        base = "file://" + _LOCAL[0]
    _FOLDERS.append(f"{base.rstrip('/')}/{uuid.uuid4().hex}")
    return _FOLDERS[-1]


def settled(df: DataFrame) -> DataFrame:
    """``df`` as a written table: later plans start from a scan, and lost executors cost nothing."""
    path = scratch(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def round_trip(df: DataFrame, kind: str, partition: str | None = None) -> DataFrame:
    """Writes ``df`` as csv, json, orc or parquet and reads it with its own schema."""
    path = scratch(df.sparkSession)
    writer = df.write.option("header", True)
    (writer.partitionBy(partition) if partition else writer).format(kind).save(path)
    return df.sparkSession.read.schema(df.schema).option("header", True).format(kind).load(path)


def text_lines(df: DataFrame) -> DataFrame:
    path = scratch(df.sparkSession)
    df.write.text(path)
    return df.sparkSession.read.text(path)


def bucketed(df: DataFrame, key: str, buckets: int, order: list[str] | None = None) -> DataFrame:
    """A table bucketed by ``key`` and sorted by it (and ``order``): later joins and ranks on it need no shuffle."""
    spark = df.sparkSession
    name = f"bucketed_{uuid.uuid4().hex}"
    df.repartition(buckets, key).write.bucketBy(buckets, key).sortBy(key, *(order or [])).option("path", scratch(spark)).saveAsTable(name)
    _TABLES.append(name)
    return spark.table(name)


def tidy(spark: SparkSession) -> None:
    """Deletes the intermediate tables of all queries so far; call it when their results are saved."""
    jvm = spark._jvm
    conf = spark._jsparkSession.sessionState().newHadoopConf()
    while _TABLES:
        spark.sql(f"DROP TABLE IF EXISTS {_TABLES.pop()}")
    while _FOLDERS:
        path = jvm.org.apache.hadoop.fs.Path(_FOLDERS.pop())
        path.getFileSystem(conf).delete(path, True)


class Segments(DataSource):
    """Source ``segments``: a fixed number of horizontals made by a rule."""

    @classmethod
    def name(cls):
        return "segments"

    def schema(self):
        return "hid long, y double, x1 double, x2 double"

    def reader(self, schema):
        return _Reader(int(self.options.get("rows", 10)), int(self.options.get("parts", 2)))


class _Reader(DataSourceReader):
    def __init__(self, rows: int, parts: int):
        self.rows, self.parts = rows, parts

    def partitions(self):
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition):
        for i in range(partition.value, self.rows, self.parts):
            yield (i, float(i * 7 % 13), float(i), float(i + i % 5))


def segment_source(spark: SparkSession, rows: int) -> DataFrame:
    spark.dataSource.register(Segments)
    return spark.read.format("segments").option("rows", rows).load()
