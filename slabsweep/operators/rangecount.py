"""Batched counting of points in ranges, without enumerating them.

All instances form one list in the order ``(inst, coordinate)``. The number of points in a
closed range is the difference of two ranks: points before its left end, and points up to its right end. One
shuffle deals the mixed list of points and left ends into buckets of even size; the task of a bucket sorts it, ranks
it and looks ahead from every left end as far as its own points go. The weights of look-ahead inside a bucket add up to at most
its rows plus one window, so even buckets are even work. Ends that lie beyond the bucket (or, with ``reach='window'``,
``d * B`` points or more away) are heavy: fence rows hold the first keys of ``d`` consecutive blocks of ``B`` points,
and the search goes on in windows that grow by ``d`` and then descends. Those lookups are equi-joins on a block or fence number.

Coordinates are long or double, instances and ids long. A null instance holds nothing: its points are
in no range, its ranges count 0, with every strategy.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from slabsweep.sources.files import bucketed, settled

from . import balance, cover, scan

STRATEGIES = ("lookahead", "lookahead_weighted", "fence_once", "bucket_local", "pairing_sort", "full_search", "enumerate", "grid_bins", "broadcast_search")
BROADCAST_POINTS = 2_000_000
FENCE_BROADCAST = 100_000
BAND = 1024  # values in a band of the enumeration, and in a bin of the grid if they are spread evenly
MAX_BINS = 1 << 16


@dataclass(frozen=True)
class Tuning:
    """``buckets=None`` takes them from the number of rows; ``reach`` is ``bucket`` or ``window`` (``d * block`` points)."""

    buckets: int | None = None
    block: int = 256
    d: int = 8
    reach: str = "bucket"

    def parts(self, df: DataFrame, n: int) -> int:
        return self.buckets or scan.buckets_for(n, df.sparkSession.sparkContext.defaultParallelism)


DEFAULT = Tuning()


def _usable(points: DataFrame, intervals: DataFrame) -> tuple[DataFrame, DataFrame]:
    return points.where("inst IS NOT NULL"), intervals.where("inst IS NOT NULL AND lo <= hi")


def _marks(points: DataFrame, intervals: DataFrame, right: bool = False, value: str | None = None) -> DataFrame:
    """Mixed list: left ends (kind 0), points (1) and, if asked for, right ends (2)."""
    none = F.lit(None)
    kind = dict(points.dtypes)["c"]
    wide = "double" if {kind, dict(intervals.dtypes)["lo"], dict(intervals.dtypes)["hi"]} - {"bigint", "int", "smallint", "tinyint"} else "bigint"
    cast = lambda c: F.col(c).cast(wide)
    points, ok = _usable(points, intervals)
    extra = [F.col(value).alias("v")] if value else []
    empty = [none.cast(dict(points.dtypes)[value]).alias("v")] if value else []
    row = lambda df, c, k, i, hi, more: df.select(F.col("inst").cast("long").alias("inst"), cast(c).alias("c"), F.lit(k).alias("kind"), F.col(i).cast("long").alias("id"), hi.alias("hi"), *more)
    out = row(points, "c", 1, "pid", none.cast(wide), extra).unionByName(row(ok, "lo", 0, "qid", cast("hi"), empty))
    return out.unionByName(row(ok, "hi", 2, "qid", none.cast(wide), empty)) if right else out


KEY = ["inst", "c", "kind", "id"]
OWN_KEY = ["inst", "c", "id"]  # points are the left ends themselves: an end comes after its own point


def _divided(marks: DataFrame, tuning: Tuning, n: int | None = None, keys: list[str] = KEY) -> tuple[DataFrame, list]:
    """The list, evaluated once if it is costly, and its bucket borders."""
    marks = scan.steady(marks)
    n = marks.count() if n is None else n
    return marks, scan.splitters(marks, keys, tuning.parts(marks, n), n=n)


def left_index(points: DataFrame, intervals: DataFrame, tuning: Tuning = DEFAULT) -> DataFrame:
    """Marks with ``ix``, the number of points before them."""
    marks, cuts = _divided(_marks(points, intervals), tuning)
    return scan.rank(marks, KEY, cuts, "ix", of=F.col("kind") == 1)


def extract(marks: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Point list and left list of an indexed mixed list."""
    pts = marks.where("kind = 1").select("inst", F.col("id").alias("pid"), "c", F.col("ix").alias("rank"))
    lefts = marks.where("kind = 0").select("inst", F.col("id").alias("qid"), "c", "hi", "ix")
    return pts, lefts


def lookahead_weight(lefts: DataFrame, n_points: int, tuning: Tuning = DEFAULT) -> DataFrame:
    """``weight``: points up to the next left end, between 1 and ``d * B``; at the end of the list, up to its end."""
    n = lefts.count()
    cuts = scan.splitters(lefts, ["inst", "c", "qid"], tuning.parts(lefts, n), n=n)
    rows = scan.bucket(lefts, ["inst", "c", "qid"], cuts)
    w = Window.partitionBy("bucket").orderBy("inst", "c", "qid")
    heads = rows.groupBy("bucket").agg(F.min("ix").alias("head"))
    later = Window.partitionBy(F.lit(0)).orderBy("bucket").rowsBetween(1, Window.unboundedFollowing)
    heads = heads.select("bucket", F.min("head").over(later).alias("after"))
    nxt = F.coalesce(F.lead("ix").over(w), F.col("after"), F.lit(n_points))
    return (
        rows.join(F.broadcast(heads), "bucket")
        .withColumn("weight", F.least(F.greatest(nxt - F.col("ix"), F.lit(1)), F.lit(tuning.d * tuning.block)).cast("long"))
        .drop("bucket", "after")
    )


def _bisect(keys: np.ndarray, lo: np.ndarray, hi: np.ndarray, x: np.ndarray, after: bool = True) -> np.ndarray:
    """Places of ``x`` in the parts ``lo .. hi`` of ``keys``, after equal ones or before them."""
    while (open_ := lo < hi).any():
        mid = (lo + hi) // 2
        at = keys[np.minimum(mid, len(keys) - 1)]
        up = at <= x if after else at < x
        lo, hi = np.where(open_ & up, mid + 1, lo), np.where(open_ & ~up, mid, hi)
    return lo


def _upto_in(inst: np.ndarray, c: np.ndarray, i: np.ndarray, x: np.ndarray, after: bool = True) -> np.ndarray:
    """Points of a sorted list up to each ``(i, x)``; without ``after``, those below it."""
    if not len(inst):
        return np.zeros(len(i), np.int64)
    if inst[0] == inst[-1]:
        return np.where(i < inst[0], 0, np.where(i > inst[0], len(c), np.searchsorted(c, x, "right" if after else "left")))
    return _bisect(c, np.searchsorted(inst, i, "left"), np.searchsorted(inst, i, "right"), x, after)


def _fragments(first: int, block: int, inst: pa.Array, c: pa.Array, more: dict) -> dict:
    """Rows of a bucket's points, cut at the borders of blocks."""
    n = len(inst)
    cuts = np.unique(np.concatenate(([0], np.arange(-first % block, n, block), [n])))[: n + 1] if n else np.zeros(1, np.int64)
    offsets = pa.array(cuts.astype(np.int32))
    starts = cuts[:-1] + first
    listed = lambda x: pa.ListArray.from_arrays(offsets, x)
    return {"ix": starts // block, "off": starts % block, "vals": listed(pa.StructArray.from_arrays([inst, c], ["inst", "c"]))} | {k: listed(x) for k, x in more.items()}


def _rank_kernel(before: list[int], total: int, block: int, light: int | None, keep: list[str], own: bool = False):
    """Task of one bucket: ranks, the look ahead, and the bucket's points as fragments of blocks.

    ``light`` is the window (None: as far as the bucket's points go). Rows of kind 0 are left ends (``ix_r`` null: heavy),
    rows of kind 1 fragments.
    """

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        first = before[key[0].as_py()]
        col = {k: table.column(k).combine_chunks() for k in table.column_names}
        num = lambda k: col[k].to_numpy(zero_copy_only=False)
        ids = col["id"].fill_null(-(1 << 63)).to_numpy(zero_copy_only=False)
        order = np.lexsort((-num("kind"), ids, num("c"), num("inst")) if own else (ids, num("kind"), num("c"), num("inst")))
        kind = num("kind")[order]
        pts, lefts = order[kind == 1], order[kind == 0]
        inst, c = num("inst")[pts], num("c")[pts]
        ix = np.cumsum(kind == 1)[kind == 0]
        hi = col["hi"].take(pa.array(lefts))
        ends = np.maximum(_upto_in(inst, c, num("inst")[lefts], hi.to_numpy(zero_copy_only=False)), ix) if len(lefts) else ix
        known = (ends < len(pts)) | (first + len(pts) == total)
        if light is not None:
            known &= ends - ix < light
        frag = _fragments(first, block, col["inst"].take(pa.array(pts)), col["c"].take(pa.array(pts)), {k: col[{"ids": "id", "pay": "v"}[k]].take(pa.array(pts)) for k in keep})
        n, m = len(lefts), len(frag["ix"])
        none = lambda t, k: pa.nulls(k, t)
        made = {
            "kind": pa.array(np.repeat([0, 1], [n, m]), pa.int32()), "ix": pa.array(np.concatenate((ix + first, frag["ix"])), pa.int64()),
            "inst": pa.concat_arrays([col["inst"].take(pa.array(lefts)), none(pa.int64(), m)]), "id": pa.concat_arrays([col["id"].take(pa.array(lefts)), none(pa.int64(), m)]),
            "hi": pa.concat_arrays([hi, none(hi.type, m)]), "ix_r": pa.concat_arrays([pa.array(ends + first, pa.int64(), mask=~known), none(pa.int64(), m)]),
            "off": pa.concat_arrays([none(pa.int32(), n), pa.array(frag["off"], pa.int32())]),
        }
        for k in ("vals", *keep):
            made[k] = pa.concat_arrays([none(frag[k].type, n), frag[k]])
        return pa.table(made)

    return run


class Ranked:
    """A mixed list after its one shuffle: ``ends`` with ``ix`` and, where it is known, ``ix_r``, and the blocks of its points.

    ``keep`` names what blocks carry beside coordinates: ``ids`` of points, ``pay`` (the column ``value``). With ``own``
    the points are the left ends of the ranges, and ``ix`` counts a range's own point and equal ones of smaller ids.
    """

    def __init__(
        self, points: DataFrame, intervals: DataFrame, tuning: Tuning, ids: bool = False, value: str | None = None, light: int | None = -1, presorted=None, own: bool = False
    ):
        self.tuning = tuning
        if presorted is None:
            keys = OWN_KEY if own else KEY
            marks, cuts = _divided(_marks(points, intervals, value=value), tuning, keys=keys)
            marks = scan.bucket(marks, keys, cuts)
        else:
            marks, cuts = presorted.marks, presorted.cuts
        counts = dict(marks.where("kind = 1").groupBy("bucket").count().collect()) if presorted is None else presorted.counts  # one row a bucket
        before = [0] * (len(cuts) + 1)
        for b in range(len(cuts)):
            before[b + 1] = before[b] + counts.get(b, 0)
        self.total = sum(counts.values())
        if light == -1:
            light = tuning.d * tuning.block if tuning.reach == "window" else None
        keep = (["ids"] if ids else []) + (["pay"] if value else [])
        wide = dict(marks.dtypes)["c"]
        out = f"kind int, ix long, inst long, id long, hi {wide}, ix_r long, off int, vals array<struct<inst:long,c:{wide}>>"
        out += ", ids array<long>" if ids else ""
        out += f", pay array<{dict(marks.dtypes)['v']}>" if value else ""
        kernel = _rank_kernel(before, self.total, tuning.block, light, keep, own)
        dealt = marks.repartitionById(len(cuts) + 1, F.col("bucket")) if presorted is None else marks
        self.plan = dealt.groupBy("bucket").applyInArrow(kernel, out)
        rows = settled(self.plan)
        self.ends = rows.where("kind = 0").select("inst", F.col("id").alias("qid"), "ix", "ix_r", F.struct("inst", F.col("hi").alias("c")).alias("x"))
        self.n_blocks = -(-self.total // tuning.block)
        cut = rows.where("kind = 1").select(F.col("ix").alias("blk"), "off", "vals", *keep)
        size = F.least(F.lit(tuning.block), F.lit(self.total) - F.col("blk") * tuning.block)
        whole = F.size("vals") == size
        # a block that two buckets share is put together; there are at most two of them a bucket
        joined = [F.flatten(F.sort_array(F.collect_list(F.struct("off", k)))[k]).alias(k) for k in ("vals", *keep)]
        names = ["blk", "vals", *keep]
        self.blk = cut.where(whole).select(*names).unionByName(cut.where(~whole).groupBy("blk").agg(*joined).select(*names))


def blocks(pts: DataFrame, tuning: Tuning) -> DataFrame:
    """Point blocks ``(blk, vals, ids)`` of ``B`` points in rank order."""
    got = pts.groupBy(F.floor(F.col("rank") / tuning.block).cast("long").alias("blk")).agg(
        F.sort_array(F.collect_list(F.struct("rank", "inst", "c", "pid"))).alias("rows")
    )
    key = F.transform("rows", lambda r: F.struct(r["inst"].alias("inst"), r["c"].alias("c")))
    return got.select("blk", key.alias("vals"), F.transform("rows", lambda r: r["pid"]).alias("ids"))


def fences(blk: DataFrame, tuning: Tuning, height: int) -> list[DataFrame]:
    """Tables of heights 1 .. height: ``(sup, own, near, beyond)``.

    ``own`` holds the first keys of the row's d children, ``near`` those of the next row too, ``beyond`` the first
    key of the row after that (null at the end of the list).
    """
    out, child = [], blk.select(F.col("blk").alias("n"), F.col("vals")[0].alias("first"))
    for _ in range(height):
        rows = child.groupBy(F.floor(F.col("n") / tuning.d).cast("long").alias("sup")).agg(
            F.transform(F.sort_array(F.collect_list(F.struct("n", "first"))), lambda x: x["first"]).alias("own")
        )
        two = rows.select((F.col("sup") - 1).alias("sup"), F.col("own").alias("second"))
        three = rows.select((F.col("sup") - 2).alias("sup"), F.col("own")[0].alias("beyond"))
        table = rows.join(two, "sup", "left").join(three, "sup", "left")
        empty = F.slice("own", 1, 0)
        out.append(table.select("sup", "own", F.concat("own", F.coalesce("second", empty)).alias("near"), "beyond"))
        child = rows.select(F.col("sup").alias("n"), F.col("own")[0].alias("first"))
    return out


def _upto(keys: Column, x: Column) -> Column:
    return F.size(F.filter(keys, lambda k: k <= x))


def _near_child(ends: DataFrame, fence: DataFrame, size: int, d: int) -> DataFrame:
    """Looks from ``ix`` into the two fence rows around it: ``child``, or null if the end lies beyond."""
    at = ends.withColumn("sup", F.floor(F.col("ix") / size).cast("long"))
    got = at.join(fence.select("sup", "near", "beyond"), "sup", "left")
    child = F.when(
        F.col("beyond").isNull() | (F.col("x") < F.col("beyond")),
        F.col("sup") * d + F.greatest(_upto(F.col("near"), F.col("x")) - 1, F.lit(0)),
    )
    return got.withColumn("child", child).drop("sup", "near", "beyond")


def _down(ends: DataFrame, fence: DataFrame, d: int) -> DataFrame:
    got = ends.join(fence.select(F.col("sup").alias("child"), "own"), "child", "left")
    return got.withColumn("child", F.col("child") * d + F.greatest(_upto(F.col("own"), F.col("x")) - 1, F.lit(0))).drop("own")


def _in_block(ends: DataFrame, blk: DataFrame, block: int) -> DataFrame:
    got = ends.join(blk.select(F.col("blk").alias("child"), "vals"), "child", "left")
    return got.withColumn("ix_r", F.col("child") * block + _upto(F.coalesce("vals", F.array().cast(dict(blk.dtypes)["vals"])), F.col("x"))).drop("vals", "child")


class Search:
    """Blocks and fences over a ranked point list."""

    def __init__(self, blk: DataFrame, n_blocks: int, tuning: Tuning):
        self.tuning, self.blk, self.n_blocks = tuning, blk, n_blocks
        self.height = max(1, cover.levels(self.n_blocks, tuning.d))
        heads = settled(blk.select("blk", F.slice("vals", 1, 1).alias("vals")))  # one key a block
        made = fences(heads, tuning, self.height)
        # rows of a height shrink by d: the small ones are broadcast, the others joined by shuffle
        self.fence = [F.broadcast(f) if self.n_blocks / tuning.d ** (h + 1) <= FENCE_BROADCAST else f for h, f in enumerate(made)]

    def light(self, ends: DataFrame) -> DataFrame:
        """Ends with ``child``; null marks a heavy one."""
        return _near_child(ends, self.fence[0], self.tuning.d * self.tuning.block, self.tuning.d)

    def finish(self, ends: DataFrame) -> DataFrame:
        return _in_block(ends, self.blk, self.tuning.block)

    def round(self, ends: DataFrame, h: int) -> DataFrame:
        """Round h of the heavy search: a window of d^(h+1) blocks, then the way down."""
        d, h = self.tuning.d, min(h, self.height - 1)
        got = _near_child(ends, self.fence[h], self.tuning.block * d ** (h + 1), d)
        found = got.where("child IS NOT NULL")
        for k in range(h - 1, -1, -1):
            found = _down(found, self.fence[k], d)
        return found.unionByName(got.where("child IS NULL"))

    def from_root(self, ends: DataFrame) -> DataFrame:
        out = ends.withColumn("child", F.lit(0).cast("long"))
        for k in range(self.height - 1, -1, -1):
            out = _down(out, self.fence[k], self.tuning.d)
        return self.finish(out)


def _heavy(ranked: Ranked, trace: list | None, full: bool = False) -> DataFrame:
    """Rows of all ends, the heavy ones found by rounds of growing windows (or, ``full``, from the root)."""
    tuning, names = ranked.tuning, ["inst", "qid", "ix", "ix_r"]
    done = ranked.ends.where("ix_r IS NOT NULL").select(*names)
    heavy = ranked.ends.where("ix_r IS NULL").drop("ix_r")
    left = heavy.count()
    if not left:
        return done
    search = Search(ranked.blk, ranked.n_blocks, tuning)
    if full:
        return done.unionByName(search.from_root(heavy).select(*names))
    # ends next to a bucket's border are often light: they are looked up in two fence rows first
    near = settled(search.light(heavy))
    done = done.unionByName(search.finish(near.where("child IS NOT NULL")).select(*names))
    heavy = near.where("child IS NULL").drop("child")
    h = 1
    while True:
        left = heavy.count()
        if trace is not None:
            trace.append({"round": h, "heavy": left})
        if not left:
            return done
        # few ends meet many workers: the list is spread evenly again in every round
        got = settled(search.round(heavy.repartition(tuning.parts(heavy, left)), h))
        done = done.unionByName(search.finish(got.where("child IS NOT NULL")).select(*names))
        heavy = got.where("child IS NULL").drop("child")
        h += 1


def _lookahead(points: DataFrame, intervals: DataFrame, tuning: Tuning, trace: list | None) -> DataFrame:
    return _heavy(Ranked(points, intervals, tuning), trace)


def _full_search(points: DataFrame, intervals: DataFrame, tuning: Tuning) -> DataFrame:
    """Every end with ``d * B`` points or more, or beyond its bucket, searches all points."""
    return _heavy(Ranked(points, intervals, tuning, light=tuning.d * tuning.block), None, full=True)


def _fence_once(points: DataFrame, intervals: DataFrame, tuning: Tuning) -> DataFrame:
    """All heights in one plan: every right end comes down from the root."""
    return _heavy(Ranked(points, intervals, tuning, light=0), None, full=True)


def _weighted(points: DataFrame, intervals: DataFrame, tuning: Tuning) -> DataFrame:
    """Light ends in contiguous pieces of even look-ahead weight; each piece reads its ranks and one window more."""
    marks = settled(left_index(points, intervals, tuning))
    pts, lefts = extract(marks)
    n, window = pts.count(), tuning.d * tuning.block
    workers = tuning.parts(marks, marks.count())
    weighed = lookahead_weight(lefts, n, tuning)
    dealt = settled(balance.assign(weighed, workers, ["inst"], ["c", "qid"], "weight", workers))
    # a window lies in two slots of `window` ranks; a piece reads the slots of its ends once each, and skips the others
    slot = F.floor(F.col("ix") / window)
    reach = dealt.select(F.col("piece").alias("reader"), F.explode(F.array(slot, slot + 1)).alias("slot")).distinct()
    wanted = pts.withColumn("slot", F.floor(F.col("rank") / window)).join(reach, "slot")
    wide = dict(pts.dtypes)["c"]

    def kernel(key: tuple[pa.Scalar, ...], left: pa.Table, right: pa.Table) -> pa.Table:
        right = right.sort_by("rank")
        rank, inst, c = (right.column(k).to_numpy() for k in ("rank", "inst", "c"))
        ix = left.column("ix").to_numpy()
        at = _upto_in(inst, c, left.column("inst").to_numpy(), left.column("hi").to_numpy())
        ends = np.maximum(np.append(0, rank + 1)[at], ix)
        return pa.table({k: left.column(k) for k in ("inst", "qid", "ix", "hi")} | {"ix_r": pa.array(ends, pa.int64(), mask=ends - ix >= window)})

    got = dealt.select("piece", "inst", "qid", "ix", "hi").groupBy("piece").cogroup(wanted.select("reader", "rank", "inst", "c").groupBy("reader"))
    rows = settled(got.applyInArrow(kernel, f"inst long, qid long, ix long, hi {wide}, ix_r long"))
    found = Ranked.__new__(Ranked)
    found.tuning, found.n_blocks = tuning, -(-n // tuning.block)
    found.ends = rows.select("inst", "qid", "ix", "ix_r", F.struct("inst", F.col("hi").alias("c")).alias("x"))
    found.blk = blocks(pts, tuning)
    return _heavy(found, None)


PAIR = ["inst", "id", "lo", "hi"]


def _both_ends(points: DataFrame, intervals: DataFrame, tuning: Tuning) -> tuple[DataFrame, list]:
    """Ends of all ranges with ``ix``; each carries both coordinates, so ranges that share an id stay apart."""
    plain = _marks(points, intervals)
    wide = dict(plain.dtypes)["c"]
    lo = F.when(F.col("kind") == 0, F.col("c")).alias("lo")
    _, ok = _usable(points, intervals)
    right = ok.select(F.col("inst").cast("long").alias("inst"), F.col("hi").cast(wide).alias("c"), F.lit(2).alias("kind"), F.col("qid").cast("long").alias("id"), F.col("hi").cast(wide).alias("hi"), F.col("lo").cast(wide).alias("lo"))
    marks, cuts = _divided(plain.select("*", lo).unionByName(right), tuning)
    return scan.rank(marks, KEY, cuts, "ix", of=F.col("kind") == 1).where("kind <> 1"), cuts


def _paired(ends: DataFrame, keys: list[str]) -> DataFrame:
    at = lambda kind: F.max(F.when(F.col("kind") == kind, F.col("ix")))
    got = ends.groupBy(*keys).agg(at(0).alias("ix"), at(2).alias("ix_r"), F.count_if(F.col("kind") == 0).cast("int").alias("times"))
    return got.select("inst", F.col("id").alias("qid"), "ix", "ix_r", F.explode(F.array_repeat(F.lit(0), F.col("times"))).alias("row")).drop("row")


def _pairing_sort(points: DataFrame, intervals: DataFrame, tuning: Tuning) -> DataFrame:
    """Earlier method: ranks of both ends, brought together by a second shuffle of all ends."""
    return _paired(_both_ends(points, intervals, tuning)[0], PAIR)


def _bucket_local(points: DataFrame, intervals: DataFrame, tuning: Tuning) -> DataFrame:
    """Intervals with both ends in one bucket pair up there; only the others move again."""
    ends, cuts = _both_ends(points, intervals, tuning)
    both = Window.partitionBy("bucket", *PAIR)
    ends = settled(ends.withColumn("here", F.min("kind").over(both) != F.max("kind").over(both)))
    return _paired(ends.where("here"), ["bucket", *PAIR]).unionByName(_paired(ends.where("NOT here"), PAIR))


def ranks(points: DataFrame, intervals: DataFrame, strategy: str = "lookahead", tuning: Tuning = DEFAULT, trace: list | None = None) -> DataFrame:
    """Rows ``(inst, qid, ix, ix_r)`` for intervals with ``lo <= hi``: global ranks of both ends."""
    if strategy == "lookahead":
        return _lookahead(points, intervals, tuning, trace)
    made = {"full_search": _full_search, "lookahead_weighted": _weighted, "fence_once": _fence_once, "pairing_sort": _pairing_sort, "bucket_local": _bucket_local}
    return made[strategy](points, intervals, tuning)


class Presorted:
    """A mixed list stored in order: a table bucketed by its bucket number. Counting from it has no sort and no shuffle
    of the list; made once, it serves any number of runs."""

    def __init__(self, points: DataFrame, intervals: DataFrame, tuning: Tuning = DEFAULT):
        marks, self.cuts = _divided(_marks(points, intervals), tuning)
        self.marks = bucketed(scan.bucket(marks, KEY, self.cuts), "bucket", len(self.cuts) + 1, KEY)
        self.counts = dict(self.marks.where("kind = 1").groupBy("bucket").count().collect())


def count_presorted(stored: Presorted, tuning: Tuning = DEFAULT, plan: bool = False) -> DataFrame:
    """Rows ``(inst, qid, k)`` for the ranges of a stored list that hold ``lo <= hi``."""
    ranked = Ranked(None, None, tuning, presorted=stored)
    return ranked.plan if plan else _heavy(ranked, None).select("inst", "qid", (F.col("ix_r") - F.col("ix")).cast("long").alias("k"))


def phases(points: DataFrame, intervals: DataFrame, tuning: Tuning = DEFAULT, trace: list | None = None) -> tuple[DataFrame, DataFrame]:
    """Light and heavy ranges ``(inst, qid, k)``: fewer than ``d * B`` points, settled by the look ahead or the nearest
    fences, and the rest, settled by the rounds."""
    got = settled(_heavy(Ranked(points, intervals, tuning, light=tuning.d * tuning.block), trace))
    got = got.select("inst", "qid", (F.col("ix_r") - F.col("ix")).cast("long").alias("k"))
    return got.where(F.col("k") < tuning.d * tuning.block), got.where(F.col("k") >= tuning.d * tuning.block)


def _values(points: DataFrame) -> DataFrame:
    """Points that tie as one row ``(inst, c, m)`` with their number."""
    return settled(points.where("inst IS NOT NULL").groupBy("inst", "c").agg(F.count("*").alias("m")))


def _enumerate(points: DataFrame, intervals: DataFrame) -> DataFrame:
    """Scans and enumerates every match of different points and ranges, then counts.

    The points are dealt in bands of ``BAND`` values, so that a large instance is many tasks; a range is copied to the bands it
    touches. A point lies in one band, so no match is met twice.
    """
    wide = "double" if {dict(points.dtypes)["c"], dict(intervals.dtypes)["lo"], dict(intervals.dtypes)["hi"]} - {"bigint", "int", "smallint", "tinyint"} else "bigint"
    values = _values(points.select(F.col("inst").cast("long").alias("inst"), F.col("c").cast(wide).alias("c")))
    n = values.count()
    cuts = scan.splitters(values, ["inst", "c"], -(-n // BAND), n=n)
    band = lambda df, c, out: scan.bucket(df, ["inst", c], cuts, out)
    q = _usable(points, intervals)[1].select(F.col("inst").cast("long").alias("inst"), F.col("lo").cast(wide).alias("lo"), F.col("hi").cast(wide).alias("hi")).distinct()
    q = band(band(q, "lo", "first"), "hi", "last").withColumn("band", F.explode(F.sequence("first", "last"))).select("band", "inst", "lo", "hi")
    p = band(values, "c", "band").withColumnRenamed("inst", "i")
    met = q.join(p, ["band"]).where("inst = i AND c >= lo AND c <= hi")
    return met.groupBy("inst", "lo", "hi").agg(F.sum("m").alias("k"))


def _grid(points: DataFrame, intervals: DataFrame, bins: int = 64, d: int = 8) -> DataFrame:
    """Common practice: bins of a fixed width, more of them for more values.

    Points are compared only in the bins of a range's two ends; the bins between lie whole inside it, and their counts
    are added up over a tree of fan-out ``d``. Points and ranges that tie are compared once.
    """
    values = _values(points)
    n, lo, hi = values.agg(F.count("*"), F.min("c"), F.max("c")).first()
    if not n:
        return intervals.select("inst", "lo", "hi", F.lit(0).cast("long").alias("k")).where("false")
    bins = min(max(bins, n // BAND), MAX_BINS)
    width = max(float(hi - lo) / bins, 1e-9)
    bin_of = lambda c: F.least(F.greatest(F.floor((F.col(c).cast("double") - float(lo)) / width), F.lit(0)), F.lit(bins)).cast("long")
    p = values.withColumn("bin", bin_of("c"))
    q = intervals.where("lo <= hi").select("inst", "lo", "hi").distinct().withColumn("first", bin_of("lo")).withColumn("last", bin_of("hi"))
    ends = q.select("inst", "lo", "hi", F.explode(F.array_distinct(F.array("first", "last"))).alias("bin"))
    met = ends.join(p, ["inst", "bin"]).where("c >= lo AND c <= hi").groupBy("inst", "lo", "hi").agg(F.sum("m").alias("k"))
    height = cover.levels(bins + 1, d)
    ups = F.explode(F.array(*[F.struct(F.lit(h).alias("height"), cover.node(F.col("bin"), h, d).alias("node")) for h in range(height + 1)])).alias("n")
    sums = p.groupBy("inst", "bin").agg(F.sum("m").alias("m")).select("inst", "m", ups).groupBy("inst", "n").agg(F.sum("m").alias("m"))
    between = q.where("last > first + 1").select("inst", "lo", "hi", F.explode(cover.cover(F.col("first") + 1, F.col("last"), d, height)).alias("n"))
    whole = between.join(sums, ["inst", "n"]).select("inst", "lo", "hi", F.col("m").alias("k"))
    return met.unionByName(whole).groupBy("inst", "lo", "hi").agg(F.sum("k").alias("k"))


def _broadcast_search(points: DataFrame, intervals: DataFrame) -> DataFrame | None:
    """Sorted values in every task, each with the points up to it, and two binary searches per interval.

    None if there are more than ``BROADCAST_POINTS`` different values: then only fences can be sent to all tasks.
    """
    values = _values(points)
    if values.count() > BROADCAST_POINTS:
        return None
    rows = values.toArrow()
    inst, c, m = (rows.column(k).to_numpy() for k in ("inst", "c", "m"))
    order = np.lexsort((c, inst))
    sent = points.sparkSession.sparkContext.broadcast((inst[order], c[order], np.concatenate(([0], np.cumsum(m[order])))))

    def run(batches):
        inst, c, upto = sent.value
        for b in batches:
            i, lo, hi = (b.column(k).fill_null(0).to_numpy(zero_copy_only=False) for k in (0, 2, 3))
            k = upto[_upto_in(inst, c, i, hi)] - upto[_upto_in(inst, c, i, lo, False)]
            k[(lo > hi) | ~b.column(0).is_valid().to_numpy(zero_copy_only=False)] = 0
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(k, pa.int64())], names=["inst", "qid", "k"])

    kinds = dict(intervals.dtypes)
    return intervals.select("inst", "qid", "lo", "hi").mapInArrow(run, f"inst {kinds['inst']}, qid {kinds['qid']}, k long")


def count(points: DataFrame, intervals: DataFrame, strategy: str = "lookahead", tuning: Tuning = DEFAULT, trace: list | None = None) -> DataFrame:
    """Rows ``(inst, qid, k)`` for every interval; the strategies differ in cost only."""
    if strategy in ("enumerate", "grid_bins"):
        intervals = scan.steady(intervals)
    if strategy == "enumerate":
        some = _enumerate(points, intervals)
    elif strategy == "grid_bins":
        some = _grid(points, intervals)
    elif strategy == "broadcast_search" and (found := _broadcast_search(points, intervals)) is not None:
        return found
    else:
        strategy = "fence_once" if strategy == "broadcast_search" else strategy
        return (
            ranks(points, intervals, strategy, tuning, trace).select("inst", "qid", (F.col("ix_r") - F.col("ix")).cast("long").alias("k"))
            .unionByName(intervals.where("lo > hi OR inst IS NULL").select("inst", F.col("qid").cast("long").alias("qid"), F.lit(0).cast("long").alias("k")))
        )
    # a range without a point is in no pair; equal ranges share one count
    keys = ["inst", "lo", "hi"]
    return intervals.join(some, keys, "left").select("inst", "qid", F.coalesce("k", F.lit(0)).alias("k"))


def stab(points: DataFrame, intervals: DataFrame, tuning: Tuning = DEFAULT) -> DataFrame:
    """Dual counts ``(inst, pid, k)``: intervals that hold each point; 0 for points of a null instance."""
    marks, cuts = _divided(_marks(points, intervals, right=True), tuning)
    step = F.when(F.col("kind") == 0, 1).when(F.col("kind") == 2, -1).otherwise(0)
    run = scan.prefix_sum(marks.withColumn("step", step.cast("long")), "step", KEY, cuts, "k")
    none = points.where("inst IS NULL").select(F.col("inst").cast("long").alias("inst"), F.col("pid").cast("long").alias("pid"), F.lit(0).cast("long").alias("k"))
    return run.where("kind = 1").select("inst", F.col("id").alias("pid"), "k").unionByName(none)


def exists(points: DataFrame, intervals: DataFrame, tuning: Tuning = DEFAULT) -> DataFrame:
    """Rows ``(inst, qid, hit)``: whether the range holds any point, from the next point alone."""
    marks, cuts = _divided(_marks(points, intervals), tuning)
    rows = scan.bucket(marks, KEY, cuts).repartitionById(len(cuts) + 1, F.col("bucket"))
    point = F.when(F.col("kind") == 1, F.struct("inst", "c"))
    # the next point is the last one met when the list is walked backwards: a frame that only grows
    ahead = Window.partitionBy("bucket").orderBy(*[F.col(k).desc() for k in KEY]).rowsBetween(Window.unboundedPreceding, 0)
    heads = rows.groupBy("bucket").agg(F.min(point).alias("head"))
    later = Window.partitionBy(F.lit(0)).orderBy("bucket").rowsBetween(1, Window.unboundedFollowing)
    heads = heads.select("bucket", F.min("head").over(later).alias("after"))
    nxt = rows.withColumn("nxt", F.last(point, ignorenulls=True).over(ahead)).where("kind = 0").join(F.broadcast(heads), "bucket", "left")
    hit = F.coalesce(F.coalesce("nxt", "after") <= F.struct("inst", F.col("hi").alias("c")), F.lit(False))
    some = nxt.select("inst", F.col("id").alias("qid"), hit.alias("hit"))
    return some.unionByName(intervals.where("lo > hi OR inst IS NULL").select("inst", F.col("qid").cast("long").alias("qid"), F.lit(False).alias("hit")))


def aggregate(points: DataFrame, intervals: DataFrame, value: str, fn: str, tuning: Tuning = DEFAULT) -> DataFrame:
    """Rows ``(inst, qid, k, agg)`` for ranges with ``lo <= hi``: sum, avg, min or max of a point's payload over each range.

    The payload travels with the points into their blocks, so repeated points stay apart. A sum is the difference of two
    exact prefix sums, each the sum of whole blocks and of a part of one. Minima and maxima come from the nodes
    of a d-ary tree over blocks that cover the whole blocks of a range, and from the parts of its two end blocks.
    Double payloads are summed as decimals with six digits after the point.
    """
    kind = dict(points.dtypes)[value]
    exact = "decimal(38,6)" if kind in ("double", "float") else "decimal(38,0)" if not kind.startswith("decimal") else f"decimal(38,{kind.rstrip(')').split(',')[1]})"
    ranked = Ranked(points, intervals, tuning, ids=False, value=value)
    ends = settled(_heavy(ranked, None))
    blk, size = ranked.blk.select("blk", "pay"), tuning.block
    k = F.col("ix_r") - F.col("ix")
    if fn in ("sum", "avg"):
        add = lambda xs: F.aggregate(xs, F.lit(0).cast(exact), lambda a, x: (a + F.coalesce(x.cast(exact), F.lit(0))).cast(exact))
        sums = settled(blk.select("blk", add(F.col("pay")).alias("s")))
        cuts = scan.splitters(sums, ["blk"], tuning.parts(sums, ranked.n_blocks), n=ranked.n_blocks)
        heads = scan.prefix_sum(sums, "s", ["blk"], cuts, "upto", exclusive=True).select("blk", "upto").join(blk, "blk")

        def total(side: str, out: str) -> DataFrame:
            part = F.slice("pay", F.lit(1), (F.col(side) % size).cast("int"))
            at = ends.select(side).distinct().withColumn("blk", F.floor(F.col(side) / size))
            last = F.lit(ranked.total) - 1
            # the end of the list may be the start of a block that is not there: then the last block counts whole
            at = at.withColumn("blk", F.least("blk", F.floor(last / size)))
            part = F.when(F.col(side) - F.col("blk") * size >= size, F.col("pay")).otherwise(part)
            return at.join(heads, "blk").select(side, (F.col("upto") + add(part)).cast(exact).alias(out))

        got = ends.join(total("ix", "a"), "ix", "left").join(total("ix_r", "z"), "ix_r", "left")
        whole = F.when(k > 0, F.col("z") - F.col("a")).cast(exact)
        return got.select("inst", "qid", k.cast("long").alias("k"), (whole if fn == "sum" else whole.cast("double") / k).alias("agg"))
    best, inner = (F.min, F.array_min) if fn == "min" else (F.max, F.array_max)
    height = cover.levels(ranked.n_blocks, tuning.d)
    base = settled(blk.select("blk", inner("pay").alias("v")))
    tree = base.select(F.lit(0).alias("height"), F.col("blk").alias("node"), "v")
    for h in range(1, height + 1):
        tree = tree.unionByName(base.groupBy(cover.node(F.col("blk"), h, tuning.d).alias("node")).agg(best("v").alias("v")).select(F.lit(h).alias("height"), "node", "v"))
    keys = ["inst", "qid", "ix", "ix_r"]
    spans = ends.where("ix_r > ix").distinct()
    first, last = F.ceil(F.col("ix") / size), F.floor(F.col("ix_r") / size)
    parts = spans.withColumn("n", F.explode(cover.cover(first, last, tuning.d, height))).select(*keys, F.col("n.height").alias("height"), F.col("n.node").alias("node"))
    high = parts.join(tree, ["height", "node"]).select(*keys, "v")
    edge = spans.withColumn("blk", F.explode(F.array_distinct(F.array(F.floor(F.col("ix") / size), F.floor((F.col("ix_r") - 1) / size)))))
    lo = F.greatest(F.col("ix") - F.col("blk") * size, F.lit(0)).cast("int")
    hi = F.least(F.col("ix_r") - F.col("blk") * size, F.lit(size)).cast("int")
    low = edge.join(blk, "blk").select(*keys, inner(F.slice("pay", lo + 1, hi - lo)).alias("v"))
    some = high.unionByName(low).groupBy(*keys).agg(best("v").alias("agg"))
    return ends.join(some, keys, "left").select("inst", "qid", k.cast("long").alias("k"), "agg")
