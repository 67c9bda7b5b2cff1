"""Removal of repeated byte strings with a threshold-bounded Burrows-Wheeler search.

A byte goes when a string of ``MIN_LENGTH`` bytes over it also starts in a document with a smaller id.

1. Equal texts are one text: the first document stands for them, the others are repeats as a whole.
2. Every window of ``MIN_LENGTH`` bytes names its key, the smallest hash of a ``GRAM``-byte string
   inside it. Equal windows have equal keys, so only keys that two documents share are followed; a
   key found in a large part of a document sample is shared beyond doubt and is spread over salts.
3. Runs of windows with one shared key become fragments, dealt to buckets by key. Equal fragments of
   a key are one string. Keys with several strings are settled by the Burrows-Wheeler transform of a
   bucket: prefixes grow by backward extension, breadth first, which fixes common-prefix lengths by
   increasing value; the expansion begins at the length that sorting already knows and stops at ``MIN_LENGTH``. Rows that are still together there
   are equal windows; the smallest document among them keeps the bytes.
   Fragments of hot keys are first reduced to their distinct strings and least ids, before any of them moves to a bucket; the
   answers find their fragments by a salted join. A hot key with more than ``MANY_STRINGS`` strings is settled
   window by window, by grouping equal windows.
4. Removed runs go back to their documents.

Nulls are empty texts. Documents with a null id lose nothing and are no source. An id names one text:
rows that repeat an id repeat its text, and get equal results. An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import drop_written, phase, salted, short_batches, total_bytes, trimmed, written

MIN_LENGTH = 50
GRAM = 22
SLICE = 1 << 15
HOT_SAMPLE = 32  # one document in so many is asked for hot keys
HOT_COUNT = 8  # a key is hot if so many sampled documents hold it ...
HOT_SHARE = 20_000  # ... and one in so many of all sampled documents
MANY_STRINGS = 50_000
SALTS = 64
BUCKET_BYTES = 3_000_000
BASE = 0x100000001B3


def _mixed(h: np.ndarray) -> np.ndarray:
    """``h`` mixed in its own place."""
    h *= np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    return h


def gram_hashes(b: np.ndarray, gram: int) -> np.ndarray:
    """Hash of every ``gram`` bytes, from the words of eight (or fewer) bytes that cover them."""
    size = len(b) - gram + 1
    width = min(8, gram)
    words, n = b.astype(np.uint64), 1
    while n < width:
        step = min(n, width - n)
        words = words[: len(words) - step] | words[step:] << np.uint64(8 * step)
        n += step
    h = words[:size] * np.uint64(BASE)
    for k, at in enumerate([*range(8, gram - 7, 8), gram - 8] if gram > 8 else []):
        h += words[at : at + size] * np.uint64(pow(BASE, k + 2, 1 << 64))
    return _mixed(h)


def sliding_min(h: np.ndarray, width: int) -> np.ndarray:
    n = 1
    while 2 * n <= width:
        h = np.minimum(h[:-n], h[n:])
        n *= 2
    rest = width - n
    return np.minimum(h[:-rest], h[rest:]) if rest else h


def keys_of(raws: list[bytes], length: int = MIN_LENGTH, gram: int = GRAM) -> list[np.ndarray]:
    """For every text the key of each of its windows."""
    out = []
    at = 0
    while at < len(raws):
        end, held = at, 0
        while end < len(raws) and (held == 0 or held + len(raws[end]) < SLICE):
            held += len(raws[end])
            end += 1
        joined = np.frombuffer(b"".join(raws[at:end]), dtype=np.uint8)
        keys = sliding_min(gram_hashes(joined, gram), length - gram + 1) if len(joined) >= length else np.zeros(0, np.uint64)
        start = 0
        for raw in raws[at:end]:
            out.append(keys[start : start + max(0, len(raw) - length + 1)])
            start += len(raw)
        at = end
    return out


def _changes(x: np.ndarray) -> np.ndarray:
    """Where a run of equal values begins."""
    return np.flatnonzero(np.concatenate((np.ones(min(1, len(x)), bool), x[1:] != x[:-1])))


def _emit_keys(length: int):
    def run(batches):
        for b in batches:
            raws = [x.as_py() for x in b.column(1)]
            ids = b.column(0).to_numpy(zero_copy_only=False)
            held, own = [], []
            for k, keys in enumerate(keys_of(raws, length)):
                if len(keys):
                    u = np.sort(keys[_changes(keys)])
                    u = u[_changes(u)]
                    held.append(u.view(np.int64))
                    own.append(np.full(len(u), ids[k]))
                if sum(map(len, held)) > 200_000:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(held)), pa.array(np.concatenate(own))], names=["g", "id"])
                    held, own = [], []
            if held:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(held)), pa.array(np.concatenate(own))], names=["g", "id"])

    return run


def _emit_fragments(length: int):
    names = ["g", "raw", "id", "start"]

    def run(batches):
        for b in batches:
            raws = [x.as_py() for x in b.column(1)]
            g, raw, own, start = [], [], [], []
            for k, keys in enumerate(keys_of(raws, length)):
                shared = np.sort(b.column(2)[k].values.to_numpy().view(np.uint64))
                firsts = _changes(keys)
                lasts = np.append(firsts[1:], len(keys))
                at = np.searchsorted(shared, keys[firsts])
                at[at == len(shared)] = 0
                pick = shared[at] == keys[firsts]
                i = b.column(0)[k].as_py()
                for s, e in zip(firsts[pick].tolist(), lasts[pick].tolist()):
                    raw.append(raws[k][s : e + length - 1])
                    start.append(s)
                    own.append(i)
                g.append(keys[firsts[pick]].view(np.int64))
                if len(raw) > 50_000:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(g)), pa.array(raw, pa.binary()), pa.array(own, pa.int64()), pa.array(start, pa.int64())], names=names)
                    g, raw, own, start = [], [], [], []
            if raw:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(g)), pa.array(raw, pa.binary()), pa.array(own, pa.int64()), pa.array(start, pa.int64())], names=names)

    return run


def suffix_order(text: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Suffix starts in the order of their first ``depth`` or more bytes, equal ones in any order; a number for the first ``known``
    bytes of every suffix, in the order of the text, with the largest ``known`` up to ``depth`` that was met; and ``known``."""
    n = len(text)
    padded = np.append(text.astype(np.uint64), np.zeros(8, np.uint64))
    key = np.zeros(n, np.uint64)
    for k in range(8):
        key = key << np.uint64(8) | padded[k : n + k]
    done = 8
    rank, known = text, 1
    while True:
        order = np.argsort(key)
        if done > depth:
            return order, rank, known
        ranked = key[order]
        rank, known = np.zeros(n, np.uint32), done
        rank[order] = np.cumsum(np.append(True, ranked[1:] != ranked[:-1]), dtype=np.uint32)
        if done == depth:
            return order, rank, known
        key = rank.astype(np.uint64) << np.uint64(32)
        if done < n:
            key[: n - done] |= rank[done:]
        done *= 2


def equal_prefixes(text: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffix starts in order, and for each the number of its group of equal ``length`` bytes.

    Works on the Burrows-Wheeler transform: a row of the suffix order starts a group at prefix
    length ``l + 1`` if its first byte differs from the row above, or if a group of length ``l``
    starts between the rows that both reach by dropping that byte. Groups that have started stay,
    so every round looks at the rows still open; rows open after ``length`` rounds share ``length`` bytes.
    The rounds begin at the prefix length that the order already knows.
    """
    order, rank, known = suffix_order(text, length)
    ranked = rank[order]
    starts = np.append(True, ranked[1:] != ranked[:-1])
    open_rows = np.flatnonzero(~starts)
    if known < length and len(open_rows):
        down = np.argsort(text[order - 1], kind="stable")  # row -> row of the suffix without its first byte
        here, above = down[open_rows], down[open_rows - 1]
    for _ in range(length - known):
        if not len(open_rows):
            break
        groups = np.cumsum(starts, dtype=np.int32)
        new = groups[here] != groups[above]
        if not new.any():
            break
        starts[open_rows[new]] = True
        open_rows, here, above = open_rows[~new], here[~new], above[~new]
    return order, np.cumsum(starts) - 1


def _runs(mask: np.ndarray) -> list[tuple[int, int]]:
    edge = np.flatnonzero(np.diff(np.concatenate(([False], mask, [False])).astype(np.int8)))
    return list(zip(edge[::2].tolist(), edge[1::2].tolist()))


def _places(first: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The ranges of ``n`` numbers from ``first``, one after the other."""
    upto = np.cumsum(n, dtype=np.int64)
    return np.repeat(first - (upto - n), n) + np.arange(upto[-1] if len(n) else 0)


def least_windows(g: np.ndarray, raw: pa.BinaryArray, least: np.ndarray, length: int = MIN_LENGTH) -> tuple[np.ndarray, np.ndarray]:
    """For distinct strings of whole keys: the smallest id that holds each of their windows, and where the windows of each string begin.

    Strings that are alone in their key are not compared: all their windows belong to their own least id.
    """
    sizes = pc.binary_length(raw).to_numpy(zero_copy_only=False).astype(np.int64)
    first = np.append(0, np.cumsum(sizes - length + 1))
    low = np.repeat(least, sizes - length + 1)
    _, key, strings = np.unique(g, return_inverse=True, return_counts=True)
    several = np.flatnonzero(strings[key] > 1)
    if len(several):
        # a zero byte ends every string; other bytes are shifted by one
        sizes = sizes[several]
        ends = np.cumsum(sizes + 1)
        inside = np.ones(ends[-1] + 1, bool)
        inside[0] = inside[ends] = False
        text = np.zeros(len(inside), np.uint8)
        text[inside] = np.frombuffer(b"".join(raw.take(pa.array(several)).to_numpy(zero_copy_only=False)), np.uint8) + np.uint8(1)
        order, group = equal_prefixes(text, length)
        by_place = np.empty(len(text), np.int64)
        by_place[order] = group
        windows = sizes - length + 1
        mine = by_place[_places(ends - sizes, windows)]
        smallest = np.full(group[-1] + 1, np.iinfo(np.int64).max)
        np.minimum.at(smallest, mine, np.repeat(least[several], windows))
        low[_places(first[several], windows)] = smallest[mine]
    return low, first


def _array(table: pa.Table, name: str) -> np.ndarray:
    return table.column(name).to_numpy()


def settle(table: pa.Table, length: int = MIN_LENGTH) -> pa.Table:
    """Removed ranges ``(id, lo, hi)`` for the fragments ``(g, raw, id, start)`` of one bucket (whole keys)."""
    own, start = _array(table, "id"), _array(table, "start")
    codes = table.column("raw").combine_chunks().dictionary_encode()
    code = codes.indices.to_numpy()
    # a string has one key, that of each of its windows
    g = np.empty(len(codes.dictionary), np.int64)
    g[code] = _array(table, "g")
    least = np.full(len(g), np.iinfo(np.int64).max)
    np.minimum.at(least, code, own)
    low, first = least_windows(g, codes.dictionary, least, length)
    windows = np.diff(first)[code]
    gone = low[_places(first[code], windows)] < np.repeat(own, windows)
    end = np.cumsum(windows)
    begin = end - windows
    before, after = np.zeros(len(gone), bool), np.zeros(len(gone), bool)
    before[1:], after[:-1] = gone[:-1], gone[1:]
    before[begin] = after[end - 1] = False
    lo, hi = np.flatnonzero(gone & ~before), np.flatnonzero(gone & ~after)
    k = np.searchsorted(end, lo, "right")
    shift = start[k] - begin[k]
    return pa.table({"id": own[k], "lo": lo + shift, "hi": hi + shift + length})


def _settle_bucket(length: int):
    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        return settle(table, length)

    return run


RUNS = "array<struct<a:int,z:int,low:long>>"


def _settle_strings(length: int):
    """Distinct strings of a bucket with runs ``(a, z, low)``: windows a to z - 1 belong to id ``low``."""

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        low, first = least_windows(_array(table, "g"), table.column("raw").combine_chunks(), _array(table, "least"), length)
        begins = np.append(True, low[1:] != low[:-1])
        begins[first[:-1]] = True
        a = np.flatnonzero(begins)
        z = np.append(a[1:], len(low))
        own = first[np.searchsorted(first, a, "right") - 1]
        runs = [pa.array(x, kind) for x, kind in ((a - own, pa.int32()), (z - own, pa.int32()), (low[a], pa.int64()))]
        lists = pa.ListArray.from_arrays(pa.array(np.searchsorted(a, first), pa.int32()), pa.StructArray.from_arrays(runs, ["a", "z", "low"]))
        return pa.table({"g": table.column("g"), "raw": table.column("raw"), "n": table.column("n"), "runs": lists})

    return run


def _hot_ranges(pieces: DataFrame, length: int) -> DataFrame:
    """Removed ranges of the fragments ``(g, raw, id, start)`` of hot keys: distinct strings alone are compared."""
    strings = pieces.groupBy("g", "raw").agg(F.min("id").alias("least"), F.count("*").alias("n"))
    strings = written(strings, "hot-strings")
    per = strings.groupBy("g").agg(F.count("*").alias("strings"), F.sum(F.octet_length("raw")).alias("bytes"))
    per = written(per, "hot-sizes")
    many = per.where(F.col("strings") > MANY_STRINGS).select("g")
    buckets = max(8, int(per.agg(F.sum("bytes")).first()[0] or 0) // BUCKET_BYTES)
    few = strings.join(many, "g", "left_anti").withColumn("bucket", F.pmod(F.xxhash64("g"), F.lit(buckets)))
    settled_ = few.groupBy("bucket").applyInArrow(_settle_strings(length), f"g long, raw binary, n long, runs {RUNS}")
    # keys with very many strings: equal windows are grouped, and the answers go back window by window
    wide = strings.join(many, "g", "left_semi")
    places = F.explode(F.sequence(F.lit(0), F.octet_length("raw") - length))
    windows = wide.select("g", "raw", "n", "least", places.alias("p")).withColumn("w", F.expr(f"substring(raw, p + 1, {length})"))
    lows = windows.groupBy("w").agg(F.min("least").alias("low"), F.count("*").alias("n"))
    left, right = salted(windows.withColumnRenamed("n", "rows"), lows, "w", "raw")
    back = left.join(right, ["w", "salt"]).groupBy("g", "raw").agg(
        F.max("rows").alias("n"), F.collect_list(F.struct(F.col("p").alias("a"), (F.col("p") + 1).alias("z"), "low")).cast(RUNS).alias("runs")
    )
    answers = written(settled_.unionByName(back), "hot-answers")
    # a fragment finds its string by two hashes
    named = lambda df: df.withColumn("h", F.xxhash64("g", "raw")).withColumn("h2", F.hash("raw", "g"))
    left, right = salted(named(pieces).drop("g", "raw"), named(answers).drop("g", "raw"), "h")
    met = left.join(right, ["h", "h2", "salt"]).select("id", "start", F.explode("runs").alias("r")).where("r.low < id")
    return met.select("id", (F.col("start") + F.col("r.a")).cast("long").alias("lo"), (F.col("start") + F.col("r.z") + (length - 1)).cast("long").alias("hi"))


def merged(ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Maximal runs of a union of ranges."""
    out: list[list[int]] = []
    for lo, hi in sorted(ranges):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return [(a, z) for a, z in out]


def _cut(raw: bytes, copy: bool, ranges, length: int) -> tuple[list[bytes], list[tuple[int, int]]]:
    """What stays of a text, piece by piece, and the removed runs."""
    spans = ([(0, len(raw))] if len(raw) >= length else []) if copy else merged([(r["lo"], r["hi"]) for r in ranges or ()])
    kept, at = [], 0
    for a, z in spans:
        kept.append(raw[at:a])
        at = z
    kept.append(raw[at:])
    return kept, spans


def removed_ranges(docs: DataFrame, doc_id: str, text: str, length: int = MIN_LENGTH) -> tuple[DataFrame, DataFrame]:
    """``(firsts, ranges)``: first id of every text by digest, and per id the removed ranges of first texts."""
    body = F.coalesce(F.col(f"`{text}`"), F.lit("")).cast("binary")
    rows = docs.select(F.col(f"`{doc_id}`").cast("long").alias("id"), body.alias("raw"))
    size = total_bytes(docs, text)
    digests = rows.select("id", F.unhex(F.md5("raw")).alias("md5")).where("id IS NOT NULL")
    firsts = phase(digests.groupBy("md5").agg(F.min("id").alias("first"), F.count("*").alias("n")), "first-texts")
    long_rows = rows.where((F.octet_length("raw") >= length) & F.col("id").isNotNull())
    lead = firsts.select(F.col("md5").alias("md5_first"), "first")
    unique = (
        long_rows.withColumn("md5", F.unhex(F.md5("raw")))
        .join(lead, (F.col("md5") == F.col("md5_first")) & (F.col("id") == F.col("first")))
        .select("id", "raw")
    )
    # hot keys: from a sample of documents, at most HOT_SHARE times the keys of one document
    sampled = long_rows.where(F.pmod(F.xxhash64(F.col("id"), F.lit(1)), F.lit(HOT_SAMPLE)) == 0)
    n = sampled.count()
    hot = sampled.mapInArrow(trimmed(_emit_keys(length)), "g long, id long").groupBy("g").agg(F.countDistinct("id").alias("n"))
    hot = written(hot.where(F.col("n") >= max(HOT_COUNT, n // HOT_SHARE)).select("g", F.lit(True).alias("hot")), "hot-keys")
    keys = unique.mapInArrow(trimmed(_emit_keys(length)), "g long, id long").join(F.broadcast(hot), "g", "left")
    salt = F.when(F.col("hot"), F.pmod(F.xxhash64("id"), F.lit(SALTS))).otherwise(F.lit(-1))
    by_key = Window.partitionBy("g", "salt")
    shared = (
        keys.withColumn("salt", salt)
        .withColumn("a", F.min("id").over(by_key))
        .withColumn("z", F.max("id").over(by_key))
        .where("hot OR a < z")
        .groupBy("id")
        .agg(F.collect_list("g").alias("gs"))
    )
    shared = phase(shared, "shared-keys")
    listed = shared.select(F.col("id").alias("key_id"), "gs")
    # ids in the list are those of first texts, and an id names one text: the id alone finds it
    pieces = long_rows.join(listed, F.col("id") == F.col("key_id")).select("id", "raw", "gs")
    pieces = pieces.mapInArrow(trimmed(_emit_fragments(length)), "g long, raw binary, id long, start long").join(F.broadcast(hot), "g", "left")
    pieces = written(pieces, "fragments")
    cold = pieces.where("hot IS NULL").drop("hot")
    buckets = max(8, size // BUCKET_BYTES)
    gone = (
        cold.withColumn("bucket", F.pmod(F.xxhash64("g"), F.lit(buckets)))
        .groupBy("bucket")
        .applyInArrow(_settle_bucket(length), "id long, lo long, hi long")
        .unionByName(_hot_ranges(pieces.where("hot").drop("hot"), length))
        .groupBy("id")
        .agg(F.collect_list(F.struct("lo", "hi")).alias("ranges"))
    )
    gone = phase(gone, "removed-ranges")
    drop_written(pieces)
    return firsts, gone


def cut_documents(docs: DataFrame, kernel, schema: str, extra: list[str], doc_id: str = "doc_id", text: str = "text", length: int = MIN_LENGTH) -> DataFrame:
    """Every row of ``docs`` with its removed ranges, handed to ``kernel`` (id, raw, copy, ranges, extra)."""
    short_batches(docs.sparkSession)
    firsts, gone = removed_ranges(docs, doc_id, text, length)
    body = F.coalesce(F.col(f"`{text}`"), F.lit("")).cast("binary")
    own = [F.col(f"`{c}`").alias(f"__x{k}") for k, c in enumerate(extra)]
    rows = docs.select(F.col(f"`{doc_id}`").cast("long").alias("__id"), body.alias("__raw"), *own)
    # copies have a smaller first id and no ranges of their own; one side, so the text moves once
    digests = docs.select(F.col(f"`{doc_id}`").cast("long").alias("id"), F.unhex(F.md5(body)).alias("m")).where("id IS NOT NULL")
    left, right = salted(digests.withColumnRenamed("m", "md5"), firsts, "md5")
    late = left.join(right, ["md5", "salt"]).where("id > first").select("id").distinct()
    side = gone.select(F.col("id").alias("__side_id"), "ranges", F.lit(False).alias("copy")).unionByName(
        late.select(F.col("id").alias("__side_id"), F.lit(None).cast(gone.schema["ranges"].dataType).alias("ranges"), F.lit(True).alias("copy"))
    )
    joined = rows.join(side, F.col("__id") == F.col("__side_id"), "left")
    picked = joined.select("__id", "__raw", F.coalesce("copy", F.lit(False)), "ranges", *[f"__x{k}" for k in range(len(extra))])
    return picked.mapInArrow(trimmed(kernel), schema)


def _digest_kernel(length: int):
    def run(batches):
        for b in batches:
            rows = []
            for raw, copy, ranges in zip(b.column(1), b.column(2), b.column(3)):
                raw = raw.as_py()
                pieces, spans = _cut(raw, copy.as_py(), ranges.as_py(), length)
                kept = b"".join(pieces)
                rows.append((len(raw), len(raw) - len(kept), len(spans), hashlib.sha256(kept).hexdigest()))
            cols = list(zip(*rows)) or [(), (), (), ()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), *[pa.array(c, pa.int64()) for c in cols[:3]], pa.array(cols[3], pa.string())],
                names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"],
            )

    return run


def _text_kernel(length: int, names: list[str], place: int):
    def run(batches):
        for b in batches:
            texts = []
            for raw, copy, ranges in zip(b.column(1), b.column(2), b.column(3)):
                kept, _ = _cut(raw.as_py(), copy.as_py(), ranges.as_py(), length)
                texts.append("".join([x.decode("utf-8", "ignore") for x in kept]))
            cols = [b.column(4 + k) for k in range(len(names) - 1)]
            cols.insert(place, pa.array(texts, pa.string()))
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return run


def without_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", length: int = MIN_LENGTH) -> DataFrame:
    """``docs`` with repeated strings taken out of the text; a character cut in two goes whole."""
    extra = [c for c in docs.columns if c != text]
    kernel = _text_kernel(length, docs.columns, docs.columns.index(text))
    return cut_documents(docs, kernel, docs.schema, extra, doc_id, text, length)


def suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
    return cut_documents(docs, _digest_kernel(MIN_LENGTH), schema, [])
