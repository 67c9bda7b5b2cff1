"""Near-duplicate vectors by counting collisions of sorted one-dimensional projections.

Equal vectors are one class. Classes meet in cells: each of several tables takes the signs of ``bits`` random
projections, and vectors with equal signs share a cell; ``bits`` grows with the logarithm of the number of classes, so cells
keep their size. Inside a cell every one of ``PROJECTIONS`` further, mutually orthogonal projections is sorted, a window of fixed
half-width is laid around each vector, and the windows that hold a pair are counted. Pairs that reach the count are verified in
double precision.

No number is learned from the data, only the number of classes is counted (over all of them). Window and count lose no pair: a link spans a chord of at most
``sqrt(2 - 2 * threshold)``, the squares of its orthogonal projections sum to no more than the square of the chord, so at most
``MISSES`` of them can exceed the half-width ``chord / sqrt(MISSES + 1)``. Two vectors at the threshold angle have equal signs in one projection
with probability ``1 - angle / pi`` wherever they lie, so there are as many tables as let a pair at the threshold share a
cell of some table with probability ``RECALL`` (closer pairs: with more), over the draw of the projections, for every pair of every
data set. If that takes more than ``TABLES`` tables, cells have fewer bits; up to ``TILE`` classes are one cell, which is exact.
Crowded data (vectors in a narrow cone) make larger cells and cost more, not links. A pair belongs to the first table in which it shares a cell, so sums
over cells count it once. Cells above ``TILE`` classes are cut into tiles and compared tile by tile, so
no task holds an unbounded group; nothing is capped.

Null vectors, zero vectors and vectors with null or non-finite parts link with nothing, vectors of another
length only with their like. Null ids take part; a component of null ids alone shows null. Repeated rows are
separate vectors; columns of other names are not read. An empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, salted, written

THRESHOLD = 0.95
PROJECTIONS = 24
MISSES = 3
RECALL = 0.999
CELL = 256
TABLES = 64
TILE = 2048
SEED = 20


def tables_for(bits: int, threshold: float = THRESHOLD, recall: float = RECALL) -> int:
    """Tables of ``bits`` signs in which a pair at the threshold shares a cell at least once with probability ``recall``."""
    meet = (1 - math.acos(threshold) / math.pi) ** bits
    return 1 if meet >= recall else math.ceil(math.log(1 - recall) / math.log1p(-meet)) if meet > 0 else TABLES + 1


class Plan:
    """Projections and numbers for one vector length: the width of ``vectors``, whose values are not read."""

    def __init__(self, vectors: np.ndarray, classes: int, threshold: float = THRESHOLD, seed: int = SEED):
        rng = np.random.default_rng(seed)
        size = vectors.shape[1]
        self.threshold = threshold
        self.lines = np.linalg.qr(rng.standard_normal((size, min(size, PROJECTIONS))))[0]
        self.half = math.sqrt((2 - 2 * threshold + 1e-12) / (MISSES + 1))  # with a margin for rounding
        self.count = max(0, self.lines.shape[1] - MISSES)
        self.bits = 0 if classes <= TILE else min(48, max(0, math.ceil(math.log2(classes / CELL))))
        while True:
            self.tables = tables_for(self.bits, threshold)
            if self.tables <= TABLES:
                break
            self.bits -= 1
        self.cuts = rng.standard_normal((size, self.tables * self.bits))

    def keys(self, unit: np.ndarray) -> np.ndarray:
        """Cell of every vector in every table."""
        if not self.bits:
            return np.zeros((len(unit), self.tables), np.int64)
        sides = (unit @ self.cuts > 0).reshape(len(unit), self.tables, self.bits)
        return sides.astype(np.int64) @ (np.int64(1) << np.arange(self.bits, dtype=np.int64))

    def close(self, a: np.ndarray, b: np.ndarray, ka: np.ndarray, kb: np.ndarray, table: int) -> np.ndarray:
        """Boolean matrix of verified pairs between two groups that belong to this table."""
        hits = np.zeros((len(a), len(b)), np.uint8)
        pa_, pb = a @ self.lines, b @ self.lines
        for k in range(self.lines.shape[1]):
            order = np.argsort(pb[:, k], kind="stable")
            place = np.empty(len(b), np.int32)
            place[order] = np.arange(len(b), dtype=np.int32)
            line = pb[order, k]
            low = np.searchsorted(line, pa_[:, k] - self.half, "left").astype(np.int32)
            high = np.searchsorted(line, pa_[:, k] + self.half, "right").astype(np.int32)
            hits += (place >= low[:, None]) & (place < high[:, None])
        enough = hits >= self.count
        if 16 * np.count_nonzero(enough) > enough.size:  # one product of all rows costs less than rows gathered for so many pairs
            enough &= a @ b.T >= self.threshold - 1e-9
        i, j = np.nonzero(enough)
        good = np.zeros(len(i), bool)
        for s in range(0, len(i), 100_000):
            x, y = i[s : s + 100_000], j[s : s + 100_000]
            same = np.einsum("ij,ij->i", a[x], b[y]) >= self.threshold
            first = (ka[x] == kb[y]).argmax(axis=1) == table
            good[s : s + 100_000] = same & first
        out = np.zeros(hits.shape, bool)
        out[i[good], j[good]] = True
        return out


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _spread(plans: dict[int, Plan]):
    """One row for every class and table."""

    def run(batches):
        for b in batches:
            sizes = np.array([len(v) for v in b.column(1)])
            for size in np.unique(sizes):
                pick = np.flatnonzero(sizes == size)
                part = b.take(pa.array(pick))
                plan = plans[int(size)]
                unit = _unit(np.array(part.column(1).to_pylist(), dtype=np.float64))
                keys = plan.keys(unit)
                for t in range(plan.tables):
                    n = len(pick)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(n, size), pa.int32()), pa.array(np.full(n, t), pa.int32()), pa.array(keys[:, t]), *part.columns],
                        names=["size", "t", "cell", "cls", "v", "n"],
                    )

    return run


def _count_group(plans: dict[int, Plan]):
    names = ["cls", "links", "a", "b"]

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        rows = table.sort_by([("size", "ascending"), ("t", "ascending"), ("cell", "ascending"), ("x", "ascending"), ("y", "ascending"), ("tile", "ascending"), ("cls", "ascending")])
        tags = [rows.column(c).to_numpy() for c in ("size", "t", "cell", "x", "y", "tile")]
        cls, n = rows.column("cls").to_numpy(), rows.column("n").to_numpy()
        v = rows.column("v").combine_chunks()
        flat, ends = v.values.to_numpy(zero_copy_only=False), v.offsets.to_numpy()
        new = np.flatnonzero(np.any([np.diff(t) != 0 for t in tags[:5]], axis=0)) + 1 if rows.num_rows > 1 else np.zeros(0, int)
        out_cls, out_links, out_a, out_b = [], [], [], []
        for s, e in zip(np.append(0, new), np.append(new, rows.num_rows)):
            if e - s < 2:
                continue
            plan, t = plans[int(tags[0][s])], int(tags[1][s])
            unit = _unit(flat[ends[s] : ends[e]].reshape(e - s, -1).astype(np.float64))
            keys = plan.keys(unit)
            x, y = tags[3][s], tags[4][s]
            if x == y:
                left = right = np.arange(e - s)
            else:
                left, right = np.flatnonzero(tags[5][s:e] == x), np.flatnonzero(tags[5][s:e] == y)
            near = plan.close(unit[left], unit[right], keys[left], keys[right], t)
            if x == y:
                np.fill_diagonal(near, False)
            ids, w = cls[s:e], n[s:e]
            got = np.zeros(e - s, np.int64)
            got[left] += near @ w[right]
            if x != y:
                got[right] += near.T @ w[left]
            hit = np.flatnonzero(got)
            out_cls.append(ids[hit])
            out_links.append(got[hit])
            # edges: a star for each local component, found by passing the smallest place along links
            place = np.arange(e - s)
            while True:
                old = place.copy()
                far = np.where(near, place[right][None, :], e - s).min(axis=1, initial=e - s)
                place[left] = np.minimum(place[left], far)
                back = np.where(near, place[left][:, None], e - s).min(axis=0, initial=e - s)
                place[right] = np.minimum(place[right], back)
                place = place[place]
                if (place == old).all():
                    break
            tied = np.flatnonzero(place != np.arange(e - s))
            out_a.append(ids[tied])
            out_b.append(ids[place[tied]])
        cat = lambda xs: np.concatenate(xs) if xs else np.zeros(0, np.int64)
        c, links, a, b = map(cat, (out_cls, out_links, out_a, out_b))
        none = lambda k: pa.nulls(k, pa.int64())
        return pa.concat_tables(
            [
                pa.table([pa.array(c, pa.int64()), pa.array(links, pa.int64()), none(len(c)), none(len(c))], names=names),
                pa.table([none(len(a)), none(len(a)), pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=names),
            ]
        )

    return run


def near_vectors(vectors: DataFrame, vec_id: str = "vec_id", vector: str = "embedding", threshold: float = THRESHOLD) -> DataFrame:
    """Rows ``(id, n_links, component)`` for every row of ``vectors``."""
    spark = vectors.sparkSession
    v = F.col(f"`{vector}`")
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))
    usable = v.isNotNull() & F.forall(v, finite) & F.exists(v, lambda x: x != 0)
    rows = vectors.select(F.col(f"`{vec_id}`").alias("id"), v.cast("array<double>").alias("v"), F.coalesce(usable, F.lit(False)).alias("usable"))
    rows = rows.withColumn("k1", F.xxhash64("v")).withColumn("k2", F.md5(F.concat_ws(",", F.col("v").cast("array<string>"))))
    rows = rows.withColumn("k2", F.conv(F.substring("k2", 1, 15), 16, 10).cast("long"))
    good = rows.where("usable")
    # one class for equal vectors; it is named by its first hash, mixed with the second
    kind = "float" if vectors.select(v.alias("v")).schema["v"].dataType.elementType.typeName() == "float" else "double"  # floats move as floats
    classes = good.groupBy("k1", "k2").agg(F.min("id").alias("least"), F.count("*").alias("n"), F.any_value("v").cast(f"array<{kind}>").alias("v"))
    classes = written(classes.withColumn("cls", F.xxhash64("k1", "k2")), "vector-classes")
    total = classes.groupBy(F.size("v").alias("size")).agg(F.count("*").alias("n")).collect()  # one row for each vector length
    plans = {r["size"]: Plan(np.empty((0, r["size"])), r["n"], threshold) for r in total}
    spread = classes.select("cls", "v", "n").mapInArrow(_spread(plans), f"size int, t int, cell long, cls long, v array<{kind}>, n long")
    crowd = spread.groupBy("size", "t", "cell").agg(F.count("*").alias("crowd")).where(F.col("crowd") > TILE)
    crowd = written(crowd.withColumn("tiles", F.ceil(F.col("crowd") / TILE)), "crowded-cells")
    tiled = spread.join(crowd.select("size", "t", "cell", "tiles"), ["size", "t", "cell"], "left")
    tile = F.when(F.col("tiles").isNull(), 0).otherwise(F.pmod(F.xxhash64("cls"), F.coalesce("tiles", F.lit(1))))
    tiled = tiled.withColumn("tile", tile).withColumn("o", F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce(F.col("tiles") - 1, F.lit(0)))))
    tiled = tiled.withColumn("x", F.least("tile", "o")).withColumn("y", F.greatest("tile", "o"))
    groups = max(8, sum(p.tables * r["n"] for r in total for p in [plans[r["size"]]]) // 20_000)
    dealt = tiled.withColumn("group", F.pmod(F.xxhash64("size", "t", "cell", "x", "y"), F.lit(groups)))
    found = dealt.select("group", "size", "t", "cell", "x", "y", "tile", "cls", "n", "v").groupBy("group")
    found = written(found.applyInArrow(_count_group(plans), "cls long, links long, a long, b long"), "vector-links")
    links = found.where("cls IS NOT NULL").groupBy("cls").agg(F.sum("links").alias("links"))
    tree = written(components(found.where("a IS NOT NULL").select("a", "b")), "vector-components")
    named = classes.join(tree, classes.cls == tree.node, "left").select("cls", "k1", "k2", "least", "n", F.coalesce("root", "cls").alias("root"))
    smallest = named.groupBy("root").agg(F.min("least").alias("component"), F.count("*").alias("n"))
    a, b = salted(named, smallest, "root", "cls")
    labelled = a.join(b, ["root", "salt"]).drop("salt").join(links, "cls", "left")
    labelled = labelled.select("cls", "n", "component", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"))
    # one vector may be a large part of all rows: its class is met by salted parts; unusable rows have no class
    keyed = rows.select("id", "usable", F.when(F.col("usable"), F.xxhash64("k1", "k2")).alias("cls"))
    a, b = salted(keyed, written(labelled, "vector-labels"), "cls")
    bad = keyed.where("NOT usable").select("id", "usable", F.lit(None).cast("long").alias("n_links"), F.col("id").alias("component"))
    joined = a.where("usable").join(b, ["cls", "salt"]).select("id", "usable", "n_links", "component").unionByName(bad)
    return joined.select(
        "id",
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        F.when(F.col("usable"), F.col("component")).otherwise(F.col("id")).alias("component"),
    )


def embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return near_vectors(vectors).select(
        F.col("id").alias("vec_id"), "n_links", F.col("component").alias("component_id"), F.col("id").eqNullSafe(F.col("component")).alias("kept")
    )
