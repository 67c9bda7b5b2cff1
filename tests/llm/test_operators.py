"""Every operator against brute force, on odd rows and on an empty table."""

import hashlib
import re
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
from slabsweep import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from slabsweep.llm import (
    embedding_dedup, html_extract, language_id, packing, quality_rules, sentencepiece_codec, sharding, simhash_dedup, suffix_dedup, token_counts,
)

PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
BYTES = _tokenizer_assets.path("byte_bpe_50k.json")


def texts(df):
    return [(r["doc_id"], r["text"] or "") for r in df.select("doc_id", "text").collect()]


def test_quality_rules_equal_sql(spark, sf, duck, odd_docs, empty_docs):
    got = quality_rules.quality(spark, sf)
    rows = sorted(tuple(r) for r in got.collect())
    assert rows == sorted(duck.sql(quality_rules.SQL).fetchall())
    odd = {(r["doc_id"], r["n_words"]): r for r in quality_rules.judge(odd_docs, keep=("doc_id", "id", "n")).collect()}
    assert odd[2, 0]["base_failed"] and not odd[3, 0]["kept"] and odd[1, 12]["kept"]
    assert quality_rules.judge(empty_docs).count() == 0
    clash = odd_docs.withColumns({c: F.lit("own") for c in ("n_words", "stop_ratio", "kept", "base_failed")})
    kept = quality_rules.accepted(clash).collect()
    assert quality_rules.accepted(clash).columns == clash.columns and {r["doc_id"] for r in kept} == {i for (i, _), r in odd.items() if r["kept"]}
    assert all(r["kept"] == "own" for r in kept) and quality_rules.judge(clash).where("kept").count() == len(kept)


def brute_components(fps):
    parent = list(range(len(fps)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if bin(fps[i] ^ fps[j]).count("1") <= 3:
                parent[max(find(i), find(j))] = min(find(i), find(j))
    return [find(i) for i in range(len(fps))]


def test_simhash_links_and_components(spark):
    rng = np.random.default_rng(1)
    fps = []
    for base in rng.integers(-(2**63), 2**63, 12):
        for k in range(8):
            x = int(base)
            for bit in rng.choice(64, rng.integers(0, 5), replace=False):
                x ^= 1 << int(bit)
            fps.append((x + 2**63) % 2**64 - 2**63)
    fps = sorted(set(fps))
    got = {tuple(sorted((r["a"], r["b"]))) for r in simhash_dedup.links(spark.createDataFrame([(x,) for x in fps], "fp long")).collect()}
    want = {(a, b) for a in fps for b in fps if a < b and bin((a ^ b) & (2**64 - 1)).count("1") <= 3}
    assert got == want and want


def test_simhash_query_equals_brute_force(spark, sf):
    import xxhash

    docs = sorted(texts(spark.read.parquet(f"{sf}/documents.parquet")))
    fps = []
    for _, x in docs:
        words = re.findall(rb"[^\x20\x09-\x0D]+", x.encode().translate(bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))))
        runs = [b" ".join(words[k : k + 3]) for k in range(max(1, len(words) - 2))] if words else []
        hashes = [xxhash.xxh64_intdigest(r, 42) for r in runs]
        fps.append(sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes)))
    want = {i: (f"{fp:016x}", docs[k][0]) for (i, _), fp, k in zip(docs, fps, brute_components(fps))}
    assert {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash_dedup.simhash(spark, sf).collect()} == want


def test_simhash_on_odd_rows(odd_docs, empty_docs):
    rows = simhash_dedup.grouped(odd_docs).collect()
    assert len(rows) == odd_docs.count()
    by_id = {r["id"]: r for r in rows}
    assert by_id[2]["fp"] == 0 and by_id[2]["component"] == by_id[3]["component"] == by_id[6]["component"] == 2
    assert by_id[5]["component"] == 4
    kept = simhash_dedup.survivors(odd_docs)
    assert kept.columns == odd_docs.columns and {4}.issubset({r["doc_id"] for r in kept.collect()}) and 5 not in {r["doc_id"] for r in kept.collect()}
    assert simhash_dedup.grouped(empty_docs).count() == 0


def test_near_groups(spark, odd_docs, empty_docs):
    base = [f"w{k}" for k in range(400)]
    copies = {i: base[:] for i in range(1, 40)}
    for i, words in copies.items():
        for at in range(i % 7, 400, 90):  # a few words of every copy are its own
            words[at] = f"own{i}"
    apart = {100 + i: [f"v{i}-{k}" for k in range(50)] + base[:50] for i in range(20)}  # share a passage only
    rows = [(i, " ".join(x)) for i, x in {0: base, **copies, **apart}.items()]
    got = {r["id"]: r["component"] for r in simhash_dedup.near_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: 0 if i < 100 else i for i, _ in rows}
    odd = {r["id"]: r["component"] for r in simhash_dedup.near_groups(odd_docs).collect()}
    assert odd == {1: 1, 2: 2, 3: 2, 4: 4, 5: 4, 6: 2, 7: 7, 8: 8, 9: 9}
    assert simhash_dedup.near_groups(empty_docs).count() == 0


def test_sentencepiece_equals_library(odd_docs, empty_docs):
    codec = sentencepiece_codec.Codec(PIECES)
    assert codec.local
    want = Counter()
    for i, x in texts(odd_docs):
        ids = codec.model.encode(x) + [2]
        want[i, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(codec.model.decode(ids).encode()).hexdigest()] += 1
    assert Counter(tuple(r) for r in sentencepiece_codec.round_trip(odd_docs, PIECES).collect()) == want
    coded = sentencepiece_codec.encode_ids(odd_docs.where("doc_id = 1"), PIECES)
    assert sentencepiece_codec.decode_ids(coded, PIECES).first()["text"] == texts(odd_docs.where("doc_id = 1"))[0][1]
    assert sentencepiece_codec.round_trip(empty_docs, PIECES).count() == 0
    for x in ("  a  b ", "▁", "a▁b ▁", " lead", "trail ", "a\tb\n c"):
        assert codec.encode([x])[0][0] == " ".join(map(str, codec.model.encode(x)))


def test_token_counts_at_every_prefix(odd_docs, empty_docs):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(BYTES)
    size = lambda x: len(lib.encode(x, add_special_tokens=False).ids)
    counter = token_counts.Counter(BYTES)
    odd = ["a  b", "x \n\n y", "\t\tz", "we'll 'll ''ll !'re", " 've", "'s't", "1 234'd", "q 　 r", "end   ", "' ' '", "I'm\n'm"]
    rng = np.random.default_rng(1)
    odd += ["".join(rng.choice(list("a1 '!\n lsré"), 14)) for _ in range(300)]
    for x in odd:
        assert counter.at_prefixes(x).tolist() == [size(x[:i]) for i in range(len(x) + 1)], repr(x)
    for x in (" " * 4000, "!'" * 2000, "\n " * 2000, "'ll" * 1000):  # no prefix is pieced again
        began = time.time()
        assert counter.at_prefixes(x)[-1] == size(x) and time.time() - began < 5
    for x in ("Hello, we're here  \n\n now 123", "<|endoftext|> a<|endoft", "aaaaaaa!!!??? 日本 é", "", " 'll they'd"):
        assert counter.at_prefixes(x).tolist() == [size(x[:i]) for i in range(len(x) + 1)]
        assert size(x[: counter.longest_prefix(x, 3)]) <= 3
    got = Counter((r["id"], r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in token_counts.counts(odd_docs, BYTES).collect())
    assert got == Counter((i, len(x.encode()), size(x), size(x) > 512) for i, x in texts(odd_docs))
    assert token_counts.counts(empty_docs, BYTES).count() == 0
    cut = token_counts.truncated(odd_docs.where("doc_id = 4"), BYTES, 50).first()
    assert cut["n_tokens"] <= 50 and size(cut["text"]) == cut["n_tokens"]


def test_language_id_learns_and_holds_out(spark, sf, odd_docs, empty_docs):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    net = language_id.train(docs)
    got = language_id.predict(docs, net).join(docs.withColumnRenamed("doc_id", "i"), F.col("id") == F.col("i")).collect()
    held = [r for r in got if r["held_out"]]
    assert all(r["held_out"] == (zlib.crc32(str(r["i"]).encode()) % 4 == 2) for r in got)
    assert sum(r["lang_pred"] == r["lang"] for r in held) >= 0.95 * len(held)
    odd = {r["id"]: r for r in language_id.predict(odd_docs, net).collect()}
    assert odd[2]["lang_pred"] == odd[3]["lang_pred"] == odd[6]["lang_pred"] == "und" and odd[4]["lang_pred"] in net.langs
    assert language_id.train(empty_docs) is None and language_id.predict(empty_docs, None).count() == 0


def test_language_reads_whole_texts_across_words(spark, odd_docs, empty_docs):
    rng = np.random.default_rng(2)
    net = language_id.BiGRU(["a", "b", "c"])
    raws = [bytes(rng.integers(97, 123, n, dtype=np.uint8)) for n in (0, 1, 119, 120, 121, 500, 3000)]
    got = net.pooled(raws)
    for raw, p in zip(raws, got):
        total = np.zeros(3)
        for s in range(0, len(raw), language_id.SPAN):  # every span by itself, with its context
            a, z = max(0, s - language_id.CONTEXT), min(len(raw), s + language_id.SPAN + language_id.CONTEXT)
            codes = np.frombuffer(raw[a:z], np.uint8)[None, :]
            prob = net.probabilities(codes, np.array([z - a]))[:, 0]
            total += prob[s - a : min(len(raw), s + language_id.SPAN) - a].sum(axis=0)
        assert np.allclose(p, total / max(1, len(raw)), atol=1e-5)
    # a position's label depends on bytes of the words around it
    one, two = (net.probabilities(np.frombuffer(x, np.uint8)[None, :], np.array([11])) for x in (b"abc def ghi", b"abd def ghi"))
    assert np.abs(one[5] - two[5]).max() > 1e-6
    assert [x[0] for x in language_id.label(net, [None, "", "12 34", "x"])][:3] == ["und"] * 3
    kept = language_id.accepted(odd_docs.withColumn("lang", F.lit(None).cast("string")))
    assert kept.columns == odd_docs.columns and {r["doc_id"] for r in kept.collect()} == {1, 4, 5, 7, None, 8, 9}
    assert language_id.accepted(empty_docs).count() == 0 and language_id.accepted(odd_docs).columns == odd_docs.columns


def test_language_gradients():
    net = language_id.BiGRU(["a", "b"])
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    codes = np.frombuffer(b"hello\0ab\0\0\0\0x\0\0\0\0\0", np.uint8).reshape(3, 6)
    lengths = np.array([5, 2, 1])
    labels = np.array([0, 1, 0])
    _, grad = net.gradients(codes, lengths, labels)
    for key, at in (("out", (3, 1)), ("fh", (2, 5)), ("bx", (1, 7)), ("emb", (104, 2))):
        old, step = net.p[key][at], 1e-3
        net.p[key][at] = old + step
        high = net.gradients(codes, lengths, labels)[0]
        net.p[key][at] = old - step
        low = net.gradients(codes, lengths, labels)[0]
        net.p[key][at] = old
        assert abs((high - low) / (2 * step) - grad[key][at]) < 2e-3


def test_sharding_laws(spark, sf, odd_docs, empty_docs):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = sharding.assign(docs).join(docs.select(F.col("doc_id").alias("i"), "text"), F.col("id") == F.col("i")).collect()
    loads, slots, where = Counter(), defaultdict(list), defaultdict(set)
    for r in rows:
        raw = r["text"].encode()
        assert r["size"] == len(raw) + 1 and r["text_crc32"] == zlib.crc32(raw)
        loads[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
        where[r["text"]].add(r["shard"])
    assert all(len(x) == 1 for x in where.values()) and all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert max(loads.values()) - min(loads.values()) <= 0.02 * sum(loads.values())
    assert sharding.longest_first([(0, 5), (1, 4), (2, 3), (3, 3)], 2) == {0: 0, 1: 1, 2: 1, 3: 0}
    assert sharding.assign(odd_docs).count() == odd_docs.count() and sharding.assign(empty_docs).count() == 0


def brute_repeats(rows, length=50):
    seen, out = {}, {}
    for i, x in sorted(rows, key=lambda r: r[0]):
        b = x.encode()
        cover = np.zeros(len(b) + 1, int)
        for p in range(len(b) - length + 1):
            first = seen.setdefault(b[p : p + length], i)
            if first < i:
                cover[p] += 1
                cover[p + length if p + length <= len(b) else len(b)] -= 1
        gone = np.cumsum(cover)[: len(b)] > 0
        kept = bytes(c for c, g in zip(b, gone) if not g)
        out[i] = (len(b), int(gone.sum()), len(suffix_dedup._runs(gone)), hashlib.sha256(kept).hexdigest())
    return out


def test_suffix_dedup_equals_brute_force(spark, sf, odd_docs, empty_docs):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want = brute_repeats(texts(docs))
    got = {r["doc_id"]: tuple(r)[1:] for r in suffix_dedup.suffix_dedup(spark, sf).collect()}
    assert got == want and any(x[1] for x in want.values())
    odd = suffix_dedup.without_repeats(odd_docs)
    assert odd.columns == odd_docs.columns
    kept = {r["doc_id"]: r["text"] for r in odd.collect()}
    assert kept[5] == "" and kept[4] and kept[2] == "" and kept[8] == "x" * 5000
    assert suffix_dedup.without_repeats(empty_docs).count() == 0


@pytest.mark.parametrize("many", [50_000, 3])
def test_suffix_dedup_of_hot_passages(spark, monkeypatch, many):
    rng = np.random.default_rng(12)
    text = lambda n: "".join(rng.choice(list("abcdefgh "), n))
    passage = text(130)
    rows = [(i, text(60) + (passage if i % 2 else passage[:90] + "#" + passage[90:]) + text(40) + passage[:60]) for i in range(120)]
    rows += [(500 + i, passage[: 50 + i]) for i in range(30)] + [(1000, None), (1001, "")]
    monkeypatch.setattr(suffix_dedup, "HOT_SAMPLE", 1)
    monkeypatch.setattr(suffix_dedup, "MANY_STRINGS", many)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
    got = {r["doc_id"]: tuple(r)[1:] for r in suffix_dedup.cut_documents(docs, suffix_dedup._digest_kernel(50), schema, []).collect()}
    assert got == brute_repeats([(i, x or "") for i, x in rows])


def test_equal_prefixes_group_equal_windows():
    rng = np.random.default_rng(0)
    text = np.append(rng.integers(1, 3, 300), 0).astype(np.uint8)
    order, group = suffix_dedup.equal_prefixes(text, 6)
    by = defaultdict(set)
    for row, g in zip(order, group):
        by[int(g)].add(bytes(text[row : row + 6]))
    assert all(len(x) == 1 for x in by.values()) and len(by) == len({bytes(text[i : i + 6]) for i in range(len(text))})


def test_suffix_settling_begins_at_the_length_the_order_knows(monkeypatch):
    rng = np.random.default_rng(4)
    rows = []
    for i in range(1200):
        base = np.random.default_rng(i % 3).integers(97, 103, 200).astype(np.uint8) + np.uint8(10 * (i % 3))  # keys share no window
        at, n = int(rng.integers(0, 130)), int(rng.integers(50, 71))
        part = base[at : at + n].copy()
        if i % 4 == 0:
            part[int(rng.integers(0, n))] = 180 + i % 3
        rows.append((i % 3, part.tobytes(), int(rng.integers(0, 400)), int(rng.integers(0, 9))))
    rows += [(7, b"x" * 60, 5, 0), (7, b"x" * 60, 9, 1), (8, b"y" * 50, 1, 2)]  # strings that are alone in their key
    least = {}
    for _, r, i, _ in rows:
        for p in range(len(r) - 49):
            least[r[p : p + 50]] = min(i, least.get(r[p : p + 50], i))
    want = [
        (i, s + a, s + z + 49) for _, r, i, s in rows for a, z in suffix_dedup._runs(np.array([least[r[p : p + 50]] < i for p in range(len(r) - 49)]))
    ]
    rounds, whole = [], np.cumsum
    monkeypatch.setattr(suffix_dedup.np, "cumsum", lambda *a, **b: rounds.append(b.get("dtype") is np.int32) or whole(*a, **b))
    kinds = (pa.int64(), pa.binary(), pa.int64(), pa.int64())
    table = pa.table([pa.array(c, kind) for c, kind in zip(zip(*rows), kinds)], names=["g", "raw", "id", "start"])
    got = suffix_dedup._settle_bucket(50)((pa.scalar(0),), table)
    assert sorted(zip(*(got.column(c).to_pylist() for c in ("id", "lo", "hi")))) == sorted(want)
    assert 0 < sum(rounds) <= 50 - 32  # rounds of backward extension


@pytest.mark.parametrize("length", [1, 7, 8, 9, 32, 50, 64])
def test_equal_prefixes_of_any_length(length):
    rng = np.random.default_rng(2)
    text = np.append(np.tile(rng.integers(1, 3, 150), 4), 0).astype(np.uint8)
    text[rng.integers(0, 600, 9)] = 3
    order, group = suffix_dedup.equal_prefixes(text, length)
    by_place = np.empty(len(text), int)
    by_place[order] = group
    windows = [bytes(text[p : p + length]) for p in range(len(text) - length + 1)]
    pairs = set(zip(windows, by_place.tolist()))
    assert len(pairs) == len(set(windows)) == len({g for _, g in pairs}) < len(windows)


def test_packing_pieces(spark, sf, odd_docs, empty_docs):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(packing.word_tokenizer())
    assert sorted((-1 if r["id"] is None else r["id"], r["start"]) for r in packing.packed(odd_docs, packing.word_tokenizer()).collect() if r["start"] == 0) == sorted(
        (-1 if r["doc_id"] is None else r["doc_id"], 0) for r in odd_docs.collect()
    )
    for df in (odd_docs.where("doc_id is not null").dropDuplicates(["doc_id"]), spark.read.parquet(f"{sf}/documents.parquet")):
        ids = {i: np.array(lib.encode(x, add_special_tokens=False).ids + [2], dtype="<u4") for i, x in texts(df)}
        rows = packing.packed(df, packing.word_tokenizer()).collect()
        by_doc, by_seq = defaultdict(list), defaultdict(list)
        for r in rows:
            assert r["ids_crc32"] == zlib.crc32(ids[r["id"]][r["start"] : r["start"] + r["length"]].tobytes()) and r["doc_tokens"] == len(ids[r["id"]])
            by_doc[r["id"]].append((r["start"], r["length"]))
            by_seq[r["sequence_id"]].append((r["offset"], r["length"]))
        assert set(by_doc) == set(ids)
        for spans, total in [*((v, len(ids[k])) for k, v in by_doc.items()), *((v, None) for v in by_seq.values())]:
            at = 0
            for start, n in sorted(spans):
                assert start == at and n > 0
                at += n
            assert at == total if total is not None else at <= 4096
        assert len(by_seq) == -(-sum(map(len, ids.values())) // 4096)
    assert packing.packed(empty_docs, packing.word_tokenizer()).count() == 0


def test_packing_shards_are_even_and_keep_neighbours(spark, sf, monkeypatch):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    docs = docs.unionByName(docs.where("doc_id = 3").crossJoin(spark.range(300)).select((F.col("id") + 10**6).alias("doc_id"), "text"))  # a hot group of copies
    monkeypatch.setattr(packing, "SHARD_BYTES", 100_000)
    rows = packing.packed(docs, packing.word_tokenizer()).collect()
    shard, size = {}, Counter()
    for r in rows:
        if r["start"] == 0:
            shard[r["id"]] = r["sequence_id"] >> 32
        size[r["sequence_id"] >> 32] += r["length"]
    assert len(size) > 10 and sum(size.values()) == sum(r["doc_tokens"] for r in rows if r["start"] == 0)
    words = packing.words_of(packing.word_tokenizer())
    some = [(i, x) for i, x in texts(docs) if i < 10**6]
    index = packing.Index([np.frombuffer(words.encode(x), "<u2") for _, x in some])
    held, met = 0, 0
    for k in range(0, len(some), 5):
        used = np.zeros(len(some), bool)
        used[k] = True
        best = index.neighbours(k, used)[:5]
        held += sum(shard[some[j][0]] == shard[some[k][0]] for j in best)
        met += len(best)
    assert held / met > 2 / len(size)  # dealt at random it would be one in as many as there are shards


def test_packing_asks_all_terms():
    rng = np.random.default_rng(3)
    docs = [np.append(rng.integers(3, 300, rng.integers(20, 200)), 2).astype("<u2") for _ in range(50)]
    index, tfs, mean = packing.Index(docs), [Counter(d.tolist()) for d in docs], np.mean([len(d) for d in docs])
    df = Counter(t for tf in tfs for t in tf)
    idf = {t: np.log(1 + (len(docs) - n + 0.5) / (n + 0.5)) for t, n in df.items()}
    for seed in range(len(docs)):
        used = rng.random(len(docs)) < 0.3
        used[seed] = True
        norm = [1.2 * (0.25 + 0.75 * len(d) / mean) for d in docs]
        score = [sum(idf[t] * tf[t] * 2.2 / (tf[t] + norm[k]) for t in tfs[seed] if t in tf) for k, tf in enumerate(tfs)]
        want = sorted((k for k in range(len(docs)) if not used[k]), key=lambda k: -score[k])
        got = index.neighbours(seed, used).tolist()
        assert sorted(got) == sorted(want) and np.allclose([score[k] for k in got], [score[k] for k in want], rtol=1e-4)


def test_packing_pieces_are_looked_up_by_columns(monkeypatch):
    from tokenizers import Tokenizer

    path = packing.word_tokenizer()
    lib = Tokenizer.from_file(path)
    rng = np.random.default_rng(8)
    signs = list("aBsStTdmrRevVlL''''12.!*-\u00b2\u00bd\u00aa\u00b5\u00df\u00c9\u00d7\u00f7  \n\t\x0b")
    plain = ["".join(rng.choice(signs, n)) for n in rng.integers(0, 60, 2000)] + ["", "\n ", "'s", "x''s 'subway's've", "They'LL're ''ll 9'd"]
    odd = [None, "\u4e2d a'll", "a\x00b \x1c \x85\xa0", "<|endoftext|> x's", "\u2019s \u0130", "n\u0303"]
    words = packing.Words(path)
    for some in ([], [""], plain, odd, plain[:5] + odd + plain[5:9]):
        want = [np.array(lib.encode(x or "", add_special_tokens=False).ids + [2], "<u2").tobytes() for x in some]
        assert words.encode_all(some) == want
        monkeypatch.setattr(packing, "SLICE_BYTES", 100)
    # a table too small for a text's words does not make them be encoded word by word, again and again
    missed = []
    monkeypatch.setattr(packing, "TABLE_WORDS", 50)
    monkeypatch.setattr(packing.Words, "__missing__", lambda self, word, old=packing.Words.__missing__: missed.append(word) or old(self, word))
    monkeypatch.setattr(packing, "words_of", packing.Words)
    texts_ = [" ".join(f"{chr(97 + k % 26)}{chr(97 + k // 26)}" for k in range(300))] * 20
    batch = pa.RecordBatch.from_arrays([pa.array(range(20)), pa.array(texts_)], names=["id", "text"])
    (got,) = packing._encoder(path, [np.zeros(0, np.int64)] * 3, 1)([batch])
    want = np.array(lib.encode(texts_[0], add_special_tokens=False).ids + [2], "<u2").tobytes()
    assert got.column("ids").to_pylist() == [want] * 20 and not missed


def test_packing_does_not_score_packed_documents_again(monkeypatch):
    rng = np.random.default_rng(5)
    docs = [np.append(rng.integers(3, 900, rng.integers(0, 120)), 2).astype("<u2") for _ in range(300)]
    read, best = [], []

    def noted(self, seed, used, old=packing.Index.neighbours):
        whole = packing.Index(docs)
        best.append((old(whole, seed, used).tolist(), old(self, seed, used).tolist()))
        read.append(len(self.term) / len(whole.term))
        return old(self, seed, used)

    monkeypatch.setattr(packing.Index, "neighbours", noted)
    pieces = packing.pack(docs, 128)
    assert sum(p[2] for p in pieces) == sum(map(len, docs)) and all(x == y for x, y in best)
    assert len(read) > 100 and np.mean(read) < 0.65


PAGE = (
    "<html><head><title>t</title><script>var t='</p>';</script></head><body><nav><ul><li><a href=/>Menu {n}</a></ul></nav><div class=ad>Buy {n}</div>"
    "<article><h1>Head {n}</h1><p><b>One &amp; {n}<br><p>Two\n  {n}</p><form>f<input></form></article><div id='cookie-notice'>We use</div>"
    "<div class=comments><p>Nice {n}</p></div><footer>&copy; host</footer></body></html>"
)


def test_html_extraction(spark):
    rows = [(i, "https://a.example.com/x", PAGE.format(n=i)) for i in range(6)]
    rows += [(10, None, None), (11, "bad url", ""), (12, "https://b.example.com/", "plain <p>text"), (13, "https://c.example.com/", "<div class=content><p>A<p>B</div><aside>no</aside>")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit("clash"))
    got = {r["id"]: r["text"] for r in html_extract.main_text(pages).collect()}
    assert all(got[i] == f"Head {i}\nOne & {i}\nTwo {i}" for i in range(6))
    assert got[10] == got[11] == "" and got[12] == "plain\ntext" and got[13] == "A\nB"
    assert html_extract.main_text(pages.where("false")).count() == 0



def test_html_template_is_counted_on_all_pages(spark):
    page = "<body><div class=story><h1>Head {n}</h1><p>Long story number {n} {n}</p><div class=kicker>{k}</div></div></body>"
    # 3 of 40 pages have the rubric "Sports", which every page of the sample may show; 40 have the same imprint
    rows = [(i, "https://a.example.com/", page.format(n=i, k=f"Rubric {i}" if i >= 3 else "Sports") + "<section>Imprint of the host</section>") for i in range(40)]
    copy = "<body><article><h1>Head {n}</h1><p>The same first paragraph.<p>The same second paragraph.</article></body>"
    rows += [(100 + i, "https://b.example.com/", copy.format(n=i)) for i in range(4)]
    bare = "<body><div class=text><h1>Head {n}</h1><p>The same first paragraph.<p>The same second paragraph.</div></body>"
    rows += [(200 + i, "https://c.example.com/", bare.format(n=i)) for i in range(4)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r["id"]: r["text"] for r in html_extract.main_text(pages).collect()}
    for i in range(40):
        assert got[i] == f"Head {i}\nLong story number {i} {i}\n" + (f"Rubric {i}" if i >= 3 else "Sports")
    for i in range(4):
        assert got[100 + i] == got[200 + i] == f"Head {i}\nThe same first paragraph.\nThe same second paragraph."
    slots = {x.sign: x for x in html_extract._slots(html_extract.shape(html_extract.parse(page.format(n=1, k="Sports")), 0))}
    wrapper = {"region": slots["div.story"].key, "template": [html_extract._mark(slots["div.kicker"].key, "Sports")]}
    assert html_extract.extract(page.format(n=1, k="Sports"), wrapper) == "Head 1\nLong story number 1 1"
    assert html_extract.extract(page.format(n=1, k="Science"), wrapper) == "Head 1\nLong story number 1 1\nScience"


def test_html_region_holds_all_text():
    words = lambda w, n: " ".join(f"{w}{i}" for i in range(n))
    two = lambda k: f"<body><div class=intro><p>{words(f'in{k}', 40)}</p></div><div class=story><p>{words(f'st{k}', 60)}</p></div></body>"
    teaser = lambda k: f"<body><article><p>Teaser {k}</p></article><div class=text><p>{words(f'st{k}', 60)}</p></div></body>"
    most = lambda k: f"<body><article><p>{words(f'st{k}', 60)}</p></article><div class=x><p>Beside {k}</p></div></body>"
    for own in (two, teaser, most):
        wrapper = html_extract.induce([own(k) for k in range(5)])
        for w in (wrapper, None):
            got = html_extract.extract(own(7), w).split("\n")
            assert got[-1] == words("st7", 60) and len(got) == (1 if own is most else 2)
    # pages unlike the sample are judged by their own text
    assert html_extract.extract(teaser(7), html_extract.induce([most(k) for k in range(5)])) == f"Teaser 7\n{words('st7', 60)}"


def test_html_deep_and_long_pages():
    for tag in ("b", "font", "span", "div"):
        page = "<body><article><p>Start</p>" + f"<{tag}>" * 100_000 + "<p>End"
        assert html_extract.extract(page, None) == "Start\nEnd"
        assert html_extract.extract(page, html_extract.induce([page, page, page])) == "Start\nEnd"
    page = "<article>" + "".join(f"<p>word {i}</p>" for i in range(50_000)) + "</article>"
    assert html_extract.extract(page, html_extract.induce([page] * 3)).count("\n") == 49_999


def test_html_unsure_words_inside_an_article():
    page = (
        "<body><div class=header>Site</div><div class=legal>Small print</div><article><header><h1>Title {n}</h1></header><div class='article-header'>Lead {n}</div>"
        "<div class='related-work'><p>Others did {n} before.</p></div><p class=legal>Section {n} of the law.</p><p>On <span class=tags>tags {n}</span> here.</p>"
        "<div class=related><a href=/x>See {n}</a> <a href=/y>and this</a></div><div class=comments><p>First {n}!</p></div><div class=notice>Our offices are closed.</div></article></body>"
    )
    want = "Title {n}\nLead {n}\nOthers did {n} before.\nSection {n} of the law.\nOn tags {n} here."
    assert html_extract.extract(page.format(n=3), None) == want.format(n=3) + "\nOur offices are closed."
    key = {x.sign: x for x in html_extract._slots(html_extract.shape(html_extract.parse(page.format(n=1)), 0))}["div.notice"].key
    wrapper = html_extract.induce([page.format(n=k) for k in range(4)], frozenset([html_extract._mark(key, "Our offices are closed.")]))
    assert html_extract.extract(page.format(n=3), wrapper) == want.format(n=3)
    assert html_extract.extract("<body><div class=legal><p>All there is.</p></div>", None) == "All there is."


def test_html_repeated_rows_and_template(spark):
    page = "<body><article><h1>Head {n}</h1><p>Body of the story number {n} and {n}</p><div class=notice>Our offices are closed.</div></article><p>Imprint</p></body>"
    rows = [(i % 7, "https://a.example.com/", page.format(n=i % 7)) for i in range(21)] + [(None, None, "x")]
    got = html_extract.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert sorted((r["id"], r["text"]) for r in got if r["id"] is not None) == sorted((i, f"Head {i}\nBody of the story number {i} and {i}") for i in range(7) for _ in range(3))


def brute_matching(a, b):
    """Size of the largest order-keeping match of two small trees."""
    if a.sign != b.sign:
        return 0
    n, m = len(a.kids), len(b.kids)
    best = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n):
        for j in range(m):
            best[i + 1][j + 1] = max(best[i][j + 1], best[i + 1][j], best[i][j] + brute_matching(a.kids[i], b.kids[j]))
    return 1 + best[n][m]


def test_html_tree_matching_is_the_largest():
    rng = np.random.default_rng(9)

    def made(depth):
        names = rng.permutation(["div", "ul", "section", "table", "dl"])[: rng.integers(0, 5)]
        return "".join(f"<{n}>{made(depth - 1) if depth else 't'}</{n}>" for n in names)

    for _ in range(60):
        a, b = (html_extract.shape(html_extract.parse(f"<body>{made(3)}</body>"), k) for k in (0, 1))
        matched = html_extract.match(a, b)
        size = lambda x, y: 1 + sum(size(x.kids[i], y.kids[j]) for i, j in matched[id(y)])
        assert size(a, b) == brute_matching(a, b)
        html_extract.merge(a, b)
        assert len(html_extract._slots(a)) >= len(html_extract._slots(b))


def test_embedding_dedup_equals_brute_force(spark):
    rng = np.random.default_rng(5)
    base = rng.standard_normal((40, 16))
    vectors = [b + 0.05 * rng.standard_normal(16) for b in base for _ in range(4)] + [base[0], base[0]]
    rows = [(i, [float(np.float32(x)) for x in v]) for i, v in enumerate(vectors)]
    rows += [(900, None), (901, [0.0] * 16), (902, [float("nan")] * 16), (903, [1.0, 2.0])]
    got = {r["id"]: r for r in embedding_dedup.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()}
    unit = np.array([v for _, v in rows[: len(vectors)]])
    unit /= np.linalg.norm(unit, axis=1, keepdims=True)
    near = unit @ unit.T >= 0.95
    np.fill_diagonal(near, False)
    found = np.array([got[i]["n_links"] for i in range(len(vectors))])
    assert (found <= near.sum(axis=1)).all() and found.sum() >= 0.9 * near.sum()
    assert all(got[i]["n_links"] == 0 and got[i]["component"] == i for i in (900, 901, 902, 903))
    assert got[len(vectors) - 1]["component"] <= len(vectors) - 2


def test_embedding_query_equals_brute_force(spark, sf):
    sf = sf.replace("sf0.001", "sf0.1")
    rows = [(r["vec_id"], r["embedding"]) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()]
    plain = embedding_dedup.embedding_dedup(spark, sf).collect()  # no two of its vectors are so close
    assert len(plain) == len(rows) and all(r["n_links"] == 0 and r["kept"] and r["component_id"] == r["vec_id"] for r in plain)
    rng = np.random.default_rng(8)  # edited copies, at cosines around the threshold
    rows += [(10**6 + 10 * i + k, [float(x) for x in np.array(v) + 0.3 * np.linalg.norm(v) / 8 * rng.standard_normal(len(v))]) for i, v in rows[:200] for k in range(4)]
    extended = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    rows = [(r["vec_id"], r["embedding"]) for r in extended.collect()]
    ids = [i for i, v in rows if v is not None]
    unit = np.array([v for _, v in rows if v is not None], dtype=np.float64)
    unit /= np.linalg.norm(unit, axis=1, keepdims=True)
    near = unit @ unit.T >= 0.95
    np.fill_diagonal(near, False)
    first = {i: i for i in ids}
    for _ in ids:
        new = {i: min([first[i]] + [first[ids[k]] for k in np.flatnonzero(near[j])]) for j, i in enumerate(ids)}
        if new == first:
            break
        first = new
    got = {r["id"]: r for r in embedding_dedup.near_vectors(extended).collect()}
    want = dict(zip(ids, near.sum(axis=1).tolist()))
    assert len(got) == len(rows) and all(got[i]["n_links"] <= want[i] for i in ids)
    assert sum(got[i]["n_links"] for i in ids) >= 0.98 * sum(want.values()) > 0
    if all(got[i]["n_links"] == want[i] for i in ids):
        assert {i: got[i]["component"] for i in ids} == first


def test_embedding_plan_always_reaches_its_recall():
    rng = np.random.default_rng(4)
    cone = rng.standard_normal(64) * 2 + rng.standard_normal((800, 64))  # crowded: a mean cosine of 0.8
    plan = embedding_dedup.Plan(cone, 10**12)
    unit = cone / np.linalg.norm(cone, axis=1, keepdims=True)
    turn = rng.standard_normal(unit.shape)
    turn -= (turn * unit).sum(axis=1, keepdims=True) * unit
    turn /= np.linalg.norm(turn, axis=1, keepdims=True)
    other = 0.95 * unit + np.sqrt(1 - 0.95**2) * turn
    met = (plan.keys(unit) == plan.keys(other)).any(axis=1).mean()
    assert plan.tables <= embedding_dedup.TABLES and met >= 0.95


def test_embedding_rare_pairs_far_from_the_rest(spark):
    rng = np.random.default_rng(1)

    def around(n, angle):  # all vectors lie in a cone; the few that have a near one lie inside it, close to the mean of all
        side = rng.standard_normal((n, 32))
        side[:, 0] = 0
        side /= np.linalg.norm(side, axis=1, keepdims=True)
        return np.cos(angle) * np.eye(32)[0] + np.sin(angle) * side

    rest, few = around(20_000, 0.7), around(40, 0.3)
    turn = rng.standard_normal(few.shape)
    turn -= (turn * few).sum(axis=1, keepdims=True) * few
    turn /= np.linalg.norm(turn, axis=1, keepdims=True)
    unit = np.concatenate([rest, few, 0.952 * few + np.sqrt(1 - 0.952**2) * turn])
    near = unit @ unit[20_000:].T >= 0.95
    want = near[20_000:].sum(axis=1) - 1
    assert not near[:20_000].any() and want.min() >= 1
    df = spark.createDataFrame([(i, v) for i, v in enumerate(unit.tolist())], "vec_id long, embedding array<double>")
    got = {r["id"]: r["n_links"] for r in embedding_dedup.near_vectors(df).where("id >= 20000").collect()}
    assert [got[20_000 + i] for i in range(80)] == want.tolist()


@pytest.mark.parametrize("size", [1, 2, 3, 8, 64, 300])
def test_embedding_plan_reads_no_values(size):
    rng = np.random.default_rng(7)
    plan, other = (embedding_dedup.Plan(x, 10**6) for x in (rng.standard_normal((50, size)), np.ones((1, size))))
    assert (plan.half, plan.count, plan.bits, plan.tables) == (other.half, other.count, other.bits, other.tables)
    assert (plan.cuts == other.cuts).all() and (plan.lines == other.lines).all()
    a = rng.standard_normal((300, size))
    a /= np.linalg.norm(a, axis=1, keepdims=True)
    b = a + 0.3 * rng.standard_normal(a.shape) / np.sqrt(size)
    b[0] = plan.lines[:, 0]  # all of the chord along one line, in the direction of no other
    b /= np.linalg.norm(b, axis=1, keepdims=True)
    near = a @ b.T >= 0.95
    none = np.zeros((300, plan.tables), np.int64)
    assert near.any() and (plan.close(a, b, none, none, 0) == near).all()  # windows and counts lose nothing


def test_embedding_odd_tables(spark):
    schema = "vec_id long, embedding array<double>, cls string, n string"
    assert embedding_dedup.near_vectors(spark.createDataFrame([], schema)).count() == 0
    rows = [(None, [1.0, 0.0], "x", "y"), (4, [1.0, 0.0], "x", "y"), (4, [1.0, 0.0], None, "y"), (5, [0.0, 1.0], "x", "y"), (6, None, "x", "y"), (None, None, "x", "y"), (7, [1.0, None], "x", "y")]
    got = sorted((-1 if r["id"] is None else r["id"], r["n_links"], -1 if r["component"] is None else r["component"]) for r in embedding_dedup.near_vectors(spark.createDataFrame(rows, schema)).collect())
    assert got == [(-1, 0, -1), (-1, 2, 4), (4, 2, 4), (4, 2, 4), (5, 0, 5), (6, 0, 6), (7, 0, 7)]


def test_embedding_tiles_find_the_same(spark, monkeypatch):
    rng = np.random.default_rng(6)
    center = rng.standard_normal(16)
    rows = [(i, [float(x) for x in center + 0.02 * rng.standard_normal(16)]) for i in range(120)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    monkeypatch.setattr(embedding_dedup, "TILE", 32)
    got = embedding_dedup.near_vectors(df).collect()
    assert all(r["n_links"] <= 119 and r["component"] == 0 for r in got) and sum(r["n_links"] for r in got) >= 0.9 * 120 * 119


@pytest.mark.parametrize("few", [0, 300_000])
@pytest.mark.parametrize("edges, want", [([], {}), ([(3, 1), (1, 2), (7, 9), (9, 8), (3, 2)], {1: 1, 2: 1, 3: 1, 7: 7, 8: 7, 9: 7}), ([(i, i + 1) for i in range(20)], {i: 0 for i in range(21)})])
def test_components(spark, monkeypatch, edges, want, few):
    from slabsweep.llm import common
    from slabsweep.llm.common import components

    monkeypatch.setattr(common, "FEW_EDGES", few)
    monkeypatch.setattr(common, "HOT", 5)
    df = spark.createDataFrame(edges or [(0, 0)], "a long, b long").where(F.lit(bool(edges)))
    assert {r["node"]: r["root"] for r in components(df).collect()} == want
