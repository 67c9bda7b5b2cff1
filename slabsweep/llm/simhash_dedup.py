"""SimHash near-duplicates by anchor-point covering.

A 64-bit fingerprint is cut into two blocks of 31 bits (two bits stay out of the search, not out
of the test). Fingerprints with at most three differing bits differ in at most one bit of some
block. The anchors of a block are the words of the perfect (31, 26) Hamming code: every block has
exactly one anchor within the covering radius 1 (its home), and is replicated to every anchor
within radius plus block threshold, 2. So both fingerprints of a link meet at a home anchor: no
link is lost. Fingerprints are compared per anchor by an equi-join whose condition is the bit
count; equal fingerprints are merged beforehand, so groups of copies never form pairs.

Null and empty texts have no words and fingerprint zero. A null id takes part, and shows as null
where its group has no other id. Repeated rows stay. Empty tables give empty results.

``near_groups`` and ``survivors`` take five-word shingles and a similarity (Jaccard) of 0.8, at which
whole-text fingerprints differ in more bits than anchors can cover selectively. There the anchored
groups are one source of candidates; ``SAMPLES`` keys, each made of the least shingles under ``DRAWN``
orders, are another: texts of similarity 0.8 share a key with probability above 0.99. A pair that shares a key is looked at if
its sketches of ``BITS`` bits (one bit of the least shingle under each of as many orders) differ in at most ``APART`` of them;
two texts of 0.8 differ in 13 of 128 on average and in more than 35 with a probability below 10^-9. Texts are compared over
their whole shingle sets (hashes of 64 bits), and a pair of 0.8 or more is a link. A member is first compared with the smallest of the
first documents of its groups, then with the others it is not yet tied to. In the end every pair of a group that is still in two
components is compared: in small groups pair by pair, in groups of more than ``SMALL`` members tile by tile, where
postings of a tile's shingles count all its similarities to a member at once. No pair that could tie two components is left out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, salted, short_batches, trimmed, written, written_in_batches

SEED = 42
SHINGLE = 3
THRESHOLD = 3
BLOCK_BITS = 31
BLOCK_SHIFTS = (33, 1)
CHUNK = 1 << 16
NEAR_SHINGLE = 5
NEAR = 0.8
SAMPLES = 8
DRAWN = 3
BITS = 128
APART = 35
SMALL = 48
BATCH = 256
TILE = 2048
TILE_SHINGLES = 1 << 20


def _digests(text: str | None, shingle: int):
    """Chunks of the eight-byte hashes of all shingles of a text; no words, no chunk."""
    words = (text or "").encode().lower().split()
    rows = max(1, len(words) - shingle + 1) if words else 0
    for at in range(0, rows, CHUNK):
        part = words[at : min(rows, at + CHUNK) + shingle - 1]
        runs = zip(*[part[k:] for k in range(shingle)]) if len(part) >= shingle else [part]
        yield b"".join([xxhash.xxh64_digest(b" ".join(x), SEED) for x in runs])


def _sign_bits(chunks: list[bytes] | Iterator[bytes]) -> int:
    ones, rows = np.zeros(64, dtype=np.int64), 0
    for raw in chunks:
        bits = np.unpackbits(np.frombuffer(raw, dtype=np.uint8)).reshape(-1, 64)
        ones += bits.sum(axis=0, dtype=np.int32)
        rows += len(bits)
    return int(np.frombuffer(np.packbits(2 * ones > rows).tobytes(), dtype=">i8")[0])


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """Signed 64-bit SimHash of a whole text over word shingles, repeats included."""
    return _sign_bits(_digests(text, shingle))


def _kernel(batches):
    for b in batches:
        fp = [fingerprint(x.as_py()) for x in b.column(1)]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp, pa.int64())], names=["id", "fp"])


def fingerprints(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows ``(id, fp)`` for every row of ``docs``."""
    kind = docs.schema[doc_id].dataType.simpleString()
    picked = docs.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{text}`").alias("text"))
    short_batches(docs.sparkSession)
    return picked.mapInArrow(trimmed(_kernel), f"id {kind}, fp long")


def _syndrome(x: Column) -> Column:
    """Number of the bit to flip (1 to 31) that makes a block an anchor; 0 if it is one."""
    out = F.lit(0)
    for j in range(5):
        mask = sum(1 << (i - 1) for i in range(1, BLOCK_BITS + 1) if i >> j & 1)
        out = out + F.shiftleft(F.bit_count(x.bitwiseAND(F.lit(mask).cast("long"))).bitwiseAND(F.lit(1)), j)
    return out


def _flip(x: Column, i: Column) -> Column:
    return x.bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), (i - 1).cast("int")))


def _blocks(fps: DataFrame) -> DataFrame:
    mask = F.lit((1 << BLOCK_BITS) - 1).cast("long")
    both = F.array(
        *[
            F.struct(F.lit(k).alias("k"), F.shiftrightunsigned("fp", s).bitwiseAND(mask).alias("x"))
            for k, s in enumerate(BLOCK_SHIFTS)
        ]
    )
    out = fps.select("fp", F.explode(both).alias("b")).select("fp", "b.k", "b.x")
    return out.withColumn("s", _syndrome(F.col("x")))


def links(fps: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """Pairs ``(a, b)`` of distinct fingerprints with at most ``threshold`` differing bits."""
    if threshold > THRESHOLD:
        raise ValueError("two blocks with block threshold 1 cover at most three differing bits")
    x, s = F.col("x"), F.col("s")
    blocks = _blocks(fps)
    home = F.when(s == 0, x).otherwise(_flip(x, F.greatest(s, F.lit(1))))
    pairs = F.filter(F.sequence(F.lit(1), F.lit(BLOCK_BITS)), lambda i: (s != 0) & (i.bitwiseXOR(s) > i))
    others = F.transform(pairs, lambda i: _flip(_flip(x, i), i.bitwiseXOR(s)))
    homes = blocks.select("k", home.alias("anchor"), F.col("fp").alias("a"))
    near = blocks.select("k", F.explode(F.concat(F.array(home), others)).alias("anchor"), F.col("fp").alias("b"))
    close = F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= threshold
    met = homes.join(near, (homes.k == near.k) & (homes.anchor == near.anchor) & (F.col("a") < F.col("b")) & close)
    return met.select("a", "b")


def _anchored(sig: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """Rows ``(fp, n, component)`` of a table ``(id, fp)``: the least id of every group of linked fingerprints, rows of each."""
    fps = written(sig.groupBy("fp").agg(F.min("id").alias("least"), F.count("*").alias("n")), "simhash-distinct")
    cc = written(components(links(fps.select("fp"), threshold)), "simhash-components")
    rooted = fps.join(cc, fps.fp == cc.node, "left").select("fp", "n", "least", F.coalesce("root", "fp").alias("root"))
    smallest = rooted.groupBy("root").agg(F.min("least").alias("component"), F.count("*").alias("fps"))
    left, right = salted(rooted, smallest.withColumnRenamed("fps", "n").withColumnRenamed("component", "c"), "root", "fp")
    return left.join(right, ["root", "salt"]).select("fp", "n", F.col("c").alias("component"))


def grouped(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", threshold: int = THRESHOLD) -> DataFrame:
    """Rows ``(id, fp, component)`` for every row of ``docs``."""
    sig = written(fingerprints(docs, doc_id, text), "simhash")
    left, right = salted(sig, written(_anchored(sig, threshold), "simhash-labels"), "fp")
    return left.join(right, ["fp", "salt"]).select("id", "fp", "component")


def _shingle_set(text: str | None) -> np.ndarray:
    return np.unique(np.frombuffer(b"".join(_digests(text, NEAR_SHINGLE)), dtype=">u8").astype(np.uint64))


def _orders(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(SEED)
    flip, odd = (rng.integers(0, 2**64, n, dtype=np.uint64) for _ in range(2))
    return flip, odd | np.uint64(1)


def _least(own: np.ndarray, flip: np.ndarray, odd: np.ndarray) -> np.ndarray:
    """Least shingle of a set under every order."""
    if not len(own):
        return np.zeros(len(odd), np.uint64)
    return np.array([((own ^ f) * o).min() for f, o in zip(flip, odd)], dtype=np.uint64)


def _sketch_kernel(batches):
    flip, odd = _orders(BITS)
    for b in batches:
        fp, same, size, keys, bits = [], [], [], [], []
        for x in b.column(1):
            chunks = list(_digests(x.as_py(), NEAR_SHINGLE))
            own = np.unique(np.frombuffer(b"".join(chunks), dtype=">u8").astype(np.uint64))
            fp.append(_sign_bits(chunks))
            same.append(xxhash.xxh128_digest(own.tobytes()))
            size.append(len(own))
            least = _least(own, flip, odd)
            drawn = least[: SAMPLES * DRAWN].reshape(SAMPLES, DRAWN)
            keys.append([xxhash.xxh64_intdigest(k.tobytes(), i) - (1 << 63) for i, k in enumerate(drawn)])
            bits.append(np.packbits(((least * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(63)).astype(np.uint8)).view(">i8").astype(np.int64))
        low, high = (np.array([x[k] for x in bits], dtype=np.int64) for k in (0, 1))
        cols = [b.column(0), pa.array(fp, pa.int64()), pa.array(same, pa.binary()), pa.array(size, pa.int64()), pa.array(keys, pa.list_(pa.int64())), pa.array(low), pa.array(high)]
        yield pa.RecordBatch.from_arrays(cols, names=["id", "fp", "same", "size", "keys", "b0", "b1"])


def _set_kernel(batches):
    for b in batches:
        sets = pa.array([_shingle_set(x.as_py()).tobytes() for x in b.column(1)], pa.binary())
        yield pa.RecordBatch.from_arrays([b.column(0), sets], names=["id", "own"])


def _similarity_kernel(batches):
    held, of_held = None, None
    for b in batches:
        near = []
        for own, first in zip(b.column(2), b.column(3)):
            raw = first.as_buffer()
            if held is None or held != raw:
                held, of_held = raw, np.frombuffer(raw, np.uint64)
            mine = np.frombuffer(own.as_buffer(), np.uint64)
            both = len(np.intersect1d(mine, of_held, assume_unique=True))
            near.append(both >= NEAR * (len(mine) + len(of_held) - both))
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(near, pa.bool_())], names=["a", "b", "near"])


def _compared(pairs: DataFrame, sets: DataFrame, kind: str) -> DataFrame:
    """Rows ``(a, b, near)`` of the pairs ``(id, first)``: similarity ``NEAR`` or not."""
    firsts = sets.withColumnRenamed("own", "first_own").withColumnRenamed("id", "first")
    sizes = pairs.groupBy("first").agg(F.count("*").alias("n"))
    left, right = salted(pairs.join(sets.hint("merge"), "id"), firsts.hint("merge").join(sizes, "first"), "first")
    return left.join(right.hint("merge"), ["first", "salt"]).select("id", "first", "own", "first_own").mapInArrow(trimmed(_similarity_kernel), f"a {kind}, b {kind}, near boolean")


def _found(pairs: DataFrame, sets: DataFrame, kind: str) -> DataFrame:
    """The pairs of similarity ``NEAR``, written; a row holds two whole sets, so batches are short."""
    return written_in_batches(_compared(pairs, sets, kind).where("near").select("a", "b").distinct(), "near-links", BATCH)


def _alike(a0: str, a1: str, b0: str, b1: str) -> Column:
    """Whether two sketches are close enough for a similarity of ``NEAR``."""
    return F.bit_count(F.col(a0).bitwiseXOR(F.col(b0))) + F.bit_count(F.col(a1).bitwiseXOR(F.col(b1))) <= APART


def _tied(groups: DataFrame, links_: DataFrame) -> DataFrame:
    """``groups`` (with ``id``) with the component of every member under the links so far."""
    cc = written(components(links_), "near-tied")
    return groups.join(cc, groups.id == cc.node, "left").withColumn("component", F.coalesce("root", "id")).drop("node", "root")


def _tile_kernel(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
    """Links between the askers and the others of one tile: for an asker one link to every component it meets."""
    asks = table.column("asks").to_numpy()
    names, comps = table.column("id"), table.column("component").to_pylist()
    sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in table.column("own")]
    sizes = np.array([len(x) for x in sets])
    held = np.flatnonzero(~asks)
    a, b = [], []
    if len(held):
        words = np.concatenate([sets[k] for k in held])
        owner = np.repeat(np.arange(len(held)), sizes[held])
        order = np.argsort(words, kind="stable")
        words, owner = words[order], owner[order]
        for x in np.flatnonzero(asks):
            lo, hi = np.searchsorted(words, sets[x], "left"), np.searchsorted(words, sets[x], "right")
            n = hi - lo
            at = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            both = np.bincount(owner[at], minlength=len(held))
            near = held[both >= NEAR * (sizes[x] + sizes[held] - both)]
            met = {comps[y]: y for y in near if comps[y] != comps[x]}
            a += [x] * len(met)
            b += list(met.values())
    return pa.table({"a": names.take(pa.array(a, pa.int64())), "b": names.take(pa.array(b, pa.int64()))})


def _completed(members: DataFrame, links_: DataFrame, done: DataFrame, sets: DataFrame, kind: str) -> DataFrame:
    """Links inside the groups ``members`` that tie components, beyond those of ``links_``; pairs ``done`` are known.

    ``members`` has ``key, id, size, b0, b1, n``. In every group the members outside its largest component are asked for.
    """
    at = written(_tied(members.where("n > 2"), links_), "near-placed")
    parts = at.groupBy("key", "component").agg(F.count("*").alias("m"), F.sum("size").alias("s"))
    parts = parts.groupBy("key").agg(
        F.count("*").alias("parts"), F.max(F.struct("m", "component")).alias("largest"), F.sum("m").alias("m"), F.sum("s").alias("s"),
        F.max_by("s", F.struct("m", "component")).alias("largest_s"),
    )
    tiles = lambda m, s: F.greatest(F.ceil(m / TILE), F.ceil(s / TILE_SHINGLES), F.lit(1)).cast("int")
    several = parts.where("parts > 1").select(
        "key", F.col("m").alias("n"), F.col("largest.component").alias("most"), tiles(F.col("m"), F.col("s")).alias("tiles"),
        tiles(F.col("m") - F.col("largest.m"), F.col("s") - F.col("largest_s")).alias("asker_tiles"),
    )
    several = written(several, "near-open")
    left, right = salted(at.drop("n"), several.withColumn("members", F.col("n")), "key")
    opened = written(left.join(right, ["key", "salt"]).drop("salt"), "near-opened")
    # small groups: pairs of members of different components, one of them outside the largest
    small = opened.where(F.col("members") <= SMALL)
    other = small.where("component <> most").select("key", F.col("id").alias("first"), F.col("size").alias("size2"), F.col("b0").alias("c0"), F.col("b1").alias("c1"), F.col("component").alias("component2"))
    both = small.join(other, "key").where("component <> component2 and (component = most or id > first)")
    both = both.where(F.least("size", "size2") >= NEAR * F.greatest("size", "size2")).where(_alike("b0", "b1", "c0", "c1"))
    back = done.unionByName(done.select(F.col("first").alias("id"), F.col("id").alias("first")))
    new = written(both.select("id", "first").distinct().join(back, ["id", "first"], "left_anti"), "near-pairs")
    found = _found(new, sets, kind)
    # large groups: tiles of members by tiles of those outside the largest component
    large = opened.where(F.col("members") > SMALL).join(sets, "id")
    spread = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    own = F.pmod(F.xxhash64("id"), F.col("tiles")).cast("int")
    asker = F.pmod(F.xxhash64("id", F.lit(1)), F.col("asker_tiles")).cast("int")
    shown = large.withColumn("x", spread(F.col("asker_tiles"))).withColumn("y", own).withColumn("asks", F.lit(False))
    asked = large.where("component <> most").withColumn("x", asker).withColumn("y", spread(F.col("tiles"))).withColumn("asks", F.lit(True))
    rows = shown.unionByName(asked).select("key", "x", "y", "asks", "id", "component", "own")
    tiled = written(rows.groupBy("key", "x", "y").applyInArrow(_tile_kernel, f"a {kind}, b {kind}"), "near-tiles")
    return links_.unionByName(found).unionByName(tiled)


def _near_classes(docs: DataFrame, doc_id: str, text: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """``(sig, classes, links)``: sketches of all rows, one row for equal shingle sets, and links between class ids."""
    kind = docs.schema[doc_id].dataType.simpleString()
    short_batches(docs.sparkSession)
    picked = docs.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{text}`").alias("text")).where("id is not null")
    sketch = picked.mapInArrow(trimmed(_sketch_kernel), f"id {kind}, fp long, same binary, size long, keys array<long>, b0 long, b1 long")
    sig = written(sketch, "near-sketch")
    # equal sets have equal sizes, keys and sketches; their fingerprints may differ, as repeats count there
    one = [F.min("id").alias("id"), F.min("fp").alias("fp"), F.count("*").alias("n"), *(F.first(c).alias(c) for c in ("size", "keys", "b0", "b1"))]
    classes = written(sig.groupBy("same").agg(*one), "near-classes")
    # groups: anchored ones and one a key, a row for every class in them
    about = ["id", "size", "b0", "b1"]
    label = written(_anchored(classes.select("id", "fp")), "near-anchored")
    left, right = salted(classes.select("fp", *about), label, "fp")
    met = left.join(right, ["fp", "salt"]).select(F.xxhash64(F.lit("anchored"), "component").alias("key"), *about)
    drawn = classes.select(F.explode("keys").alias("key"), *about).unionByName(met)
    firsts = drawn.groupBy("key").agg(F.min(F.struct("id", "b0", "b1")).alias("f"), F.count("*").alias("n")).where("n > 1")
    firsts = written(firsts.select("key", F.col("f.id").alias("first"), F.col("f.b0").alias("c0"), F.col("f.b1").alias("c1"), "n"), "near-firsts")
    left, right = salted(drawn, firsts.withColumn("members", F.col("n")), "key")
    members = written(left.join(right, ["key", "salt"]).drop("salt").withColumnRenamed("members", "n"), "near-members")
    sets = picked.join(members.select("id").distinct().hint("merge"), "id", "left_semi").mapInArrow(trimmed(_set_kernel), f"id {kind}, own binary")
    sets = written(sets, "near-sets")
    alike = members.where("id <> first").where(_alike("b0", "b1", "c0", "c1")).select("id", "first").distinct()
    # one comparison for every member, then the others that could still tie components
    pairs = written(alike.groupBy("id").agg(F.min("first").alias("first")), "near-pairs")
    links_ = _found(pairs, sets, kind)
    tied = _tied(alike.join(pairs, ["id", "first"], "left_anti"), links_)
    more = _tied(tied.select(F.col("first").alias("id"), F.col("id").alias("other"), F.col("component").alias("own")), links_)
    more = written(more.where("own <> component").select(F.col("other").alias("id"), F.col("id").alias("first")), "near-pairs")
    links_ = links_.unionByName(_found(more, sets, kind))
    links_ = _completed(members.select("key", *about, "n"), links_, pairs.unionByName(more), sets, kind)
    # an id with several texts ties their classes together
    torn = sig.groupBy("id").agg(F.min("same").alias("a"), F.max("same").alias("z")).where("a <> z").select("id")
    torn = sig.join(torn, "id", "left_semi").select("id", "same").distinct()
    left, right = salted(torn, classes.select("same", F.col("id").alias("b"), "n"), "same")
    return sig, classes, links_.unionByName(left.join(right, ["same", "salt"]).select(F.col("id").alias("a"), "b"))


def near_groups(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows ``(id, component)`` for every distinct id but null: groups of five-word similarity 0.8 or more.

    Texts of equal shingle sets are one class (texts without a word too) and take part once. Of an
    id with several texts all are compared, and the id belongs to the groups of each.
    """
    sig, classes, links_ = _near_classes(docs, doc_id, text)
    cc = written(components(links_), "near-components")
    named = classes.join(cc, classes.id == cc.node, "left").select("same", "n", F.coalesce("root", "id").alias("component"))
    left, right = salted(sig.select("id", "same"), named, "same")
    return left.join(right, ["same", "salt"]).groupBy("id").agg(F.min("component").alias("component"))


def survivors(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows of ``docs`` that are the first of their near group; the columns are those of ``docs``.

    Rows with a null id stay. Rows that repeat the kept id stay too. Only the first ids of classes matter here, so copies are
    not joined with their class.
    """
    _, classes, links_ = _near_classes(docs, doc_id, text)
    cc = written(components(links_), "near-components")
    kept = classes.join(cc, classes.id == cc.node, "left").select(F.coalesce("root", "id").alias("__kept")).distinct()
    own = F.col(f"`{doc_id}`")
    kept = written(kept, "near-kept")
    return docs.join(kept, own == F.col("__kept"), "left_semi").unionByName(docs.where(own.isNull()))


def simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return grouped(docs).select(
        F.col("id").alias("doc_id"),
        F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"),
        F.col("component").alias("component_id"),
    )
