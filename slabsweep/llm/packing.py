"""Packing by lexical retrieval: neighbours of a seed document fill its window.

Token ids are made word by word: a word is a run without ASCII white space, and the vocabulary drops
white space, so a text's ids are its words' ids in order. Texts of Latin-1 letters are cut into the vocabulary's pieces (runs of
letters, digits, runs of other signs) by whole columns, each distinct piece of a slice is looked up once and new pieces are encoded
by one call; other texts go word by word. Documents are put in the order of two weighted min-hashes of their ids, in which a late id of the vocabulary (a rare one)
weighs more, so documents that share rare ids stand together; the order is cut into shards of about ``SHARD_BYTES``, and a
group of equal hashes may span many shards. Each shard holds
a BM25 inverted index over its documents' ids. A seed opens a window, the best unused
neighbours fill it, and the last one is cut where the window ends: its rest seeds the next one. All terms of a seed
are asked, in its own shard; other shards are not searched.
Only the last window of a shard is short, and the tails of all shards keep their own window.

Null and empty texts hold only the end id. Repeated rows are packed one by one; a null id is kept
and hashed like a value; columns of other names are not read. An empty table gives an empty result. One document is never held
twice: a long one simply spans many windows.
"""

from __future__ import annotations

import functools
import json
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slabsweep.operators.scan import place

from .common import short_batches, total_bytes, trimmed

LENGTH = 4096
END = 2
SHARD_BYTES = 6_000_000
SAMPLE = 24
MAX_SHARDS = 16_384
SEED = 11
K1, B = 1.2, 0.75
TABLE_WORDS = 800_000  # of a Python worker, which keeps them for its next tasks
SLICE_BYTES = 8_000_000  # of texts whose pieces are looked up together; a longer text is a slice of its own
# Characters whose normal form and lower case do not depend on their neighbours.
PLAIN = regex.compile(r"[\x21-\x7e\xa1-\xff]+")
SPACE, LETTER, DIGIT, SIGN = range(4)
# The pieces that the column path cuts: those of this pattern only.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def _latin_tables() -> tuple[bytes, bytes, bytes]:
    """Of the 256 Latin-1 characters: class, lower case, and those that a plain text holds."""
    chars = [chr(b) for b in range(256)]
    plain = [b for b in range(256) if chars[b] in "\t\n\v\f\r " or PLAIN.fullmatch(chars[b])]
    kind = [SPACE if c.isspace() else LETTER if regex.match(r"\p{L}", c) else DIGIT if regex.match(r"\p{N}", c) else SIGN for c in chars]
    low = [ord(x) if len(x := c.lower()) == 1 and ord(x) < 256 else ord(c) for c in chars]
    return bytes(kind), bytes(low), bytes(plain)


KIND, LOW, PLAIN_BYTES = _latin_tables()


def cut_pieces(text: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of plain Latin-1 bytes: lower-case bytes, where a piece begins, and which bytes are no white space."""
    low = text.translate(LOW)
    kind = np.frombuffer(text.translate(KIND), np.uint8)
    chars = np.frombuffer(low, np.uint8)
    begins = kind == DIGIT
    begins[:1] = True
    begins[1:] |= kind[1:] != kind[:-1]
    ink = kind != SPACE
    begins &= ink
    # an ending after an apostrophe is a piece with it, if no other sign stands before
    at = np.flatnonzero((chars == ord("'")) & begins)
    after = [low[a + 1 : a + 4] for a in at.tolist()]
    size = np.array([1 + (x[:2] in (b"re", b"ve", b"ll")) if x[:1] in (b"s", b"t", b"m", b"d") or x[:2] in (b"re", b"ve", b"ll") else 0 for x in after], np.int64)
    at, size = at[size > 0], size[size > 0]
    begins[at + 1] = False
    rest = at + size + 1
    rest = rest[rest < len(chars)]
    begins[rest] = ink[rest]
    return chars, begins, ink


class Words(dict):
    """Word (UTF-8 bytes) -> its ids as little-endian 16-bit numbers; filled as words are met.

    ``young`` and ``old`` hold the same of lower-case pieces (Latin-1 bytes), the last ones met."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        super().__init__()
        self.full = Tokenizer.from_file(path)
        spec = json.load(open(path, encoding="utf-8"))
        pattern = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.pattern = regex.compile(pattern)
        self.by_columns = pattern == PIECES
        self.young: dict[bytes, bytes] = {}
        self.old: dict[bytes, bytes] = {}
        self.single = self._merger(spec["model"])

    def _merger(self, model: dict):
        """The same merges in a faster library; a control character that no longer token holds ends a word."""
        import tiktoken

        chars = _byte_chars()
        end = model["end_of_word_suffix"]
        stems = {}
        for token, i in model["vocab"].items():
            last = token.endswith(end) and len(token) > len(end)
            stems[i] = bytes(chars[c] for c in (token.removesuffix(end) if last else token)), last
        held = {b for raw, _ in stems.values() if len(raw) > 1 for b in raw}
        mark = bytes([next(b for b in range(9) if b not in held)])
        back = {raw + mark * last: i for i, (raw, last) in stems.items()}
        ranks = {bytes([i]): i for i in range(256)}
        order = sorted((i, raw) for raw, i in back.items() if raw not in ranks)
        ids = {ranks[raw]: back[raw] for raw in ranks if raw in back}
        for raw in [bytes([i]) + mark for i in range(256)] + [raw for _, raw in order]:
            if raw not in ranks:
                ranks[raw] = len(ranks)
                ids[ranks[raw]] = back.get(raw, 0)
        self.mark = mark.decode()
        self.core = tiktoken.Encoding("words", pat_str=r"\S+", mergeable_ranks=ranks, special_tokens={})._core_bpe
        self.ids = np.array([ids.get(k, 0) for k in range(len(ranks))], dtype="<u2")
        self.last = np.array([raw.endswith(mark) for raw in ranks])
        table = [x.tobytes() for x in self.ids]
        return lambda piece: b"".join([table[i] for i in self.core.encode_single_piece(piece.encode() + mark)])

    def __missing__(self, word: bytes) -> bytes:
        text = word.decode()
        if PLAIN.fullmatch(text) and "<|" not in text:
            text = text.lower()
            ids = self.single(text) if text.isalpha() else b"".join(map(self.single, self.pattern.findall(text)))
        else:
            ids = np.array(self.full.encode(text, add_special_tokens=False).ids, dtype="<u2").tobytes()
        self[word] = ids
        return ids

    def encode(self, text: str | None) -> bytes:
        """Ids of a whole text and the end id, 16 bits each."""
        if len(self) + len(self.young) + len(self.old) > TABLE_WORDS:
            self.clear()
            self.old = {}
        return b"".join(map(self.__getitem__, (text or "").encode().split())) + END.to_bytes(2, "little")

    def _new_pieces(self, pieces: list[bytes]) -> list[bytes]:
        tail = self.mark + " "
        text = tail.join([x.decode("latin-1") for x in pieces]) + tail
        tokens = np.frombuffer(self.core.encode_to_tiktoken_buffer(text, set()), dtype=np.uint32)
        ids = self.ids[tokens].tobytes()
        upto = (2 * (np.flatnonzero(self.last[tokens]) + 1)).tolist()
        return [ids[a:z] for a, z in zip([0, *upto], upto)]

    def pieces(self, distinct: list[bytes]) -> list[bytes]:
        """Ids of distinct pieces; each new one is encoded once."""
        out = list(map(self.young.get, distinct))
        late = [k for k, x in enumerate(out) if x is None]
        words = [distinct[k] for k in late]
        found = list(map(self.old.get, words))
        new = [w for w, x in zip(words, found) if x is None]
        fresh = iter(self._new_pieces(new) if new else ())
        found = [next(fresh) if x is None else x for x in found]
        for k, x in zip(late, found):
            out[k] = x
        self.young.update(zip(words, found))
        if len(self.young) > TABLE_WORDS // 2:
            self.old, self.young = self.young, {}
            if len(self) > TABLE_WORDS // 2:
                self.clear()
        return out

    def _columns(self, texts: list[bytes]) -> list[bytes]:
        """Ids of plain Latin-1 texts."""
        chars, begins, ink = cut_pieces(b"\n".join(texts) + b"\n")
        first = np.append(0, np.cumsum([len(x) + 1 for x in texts[:-1]], dtype=np.int64)) if len(texts) > 1 else np.zeros(1, np.int64)
        each = np.add.reduceat(begins, first, dtype=np.int64)
        offsets = np.append(np.flatnonzero(begins[ink]), np.count_nonzero(ink)).astype(np.int32)
        cut = pa.Array.from_buffers(pa.binary(), len(offsets) - 1, [None, pa.py_buffer(offsets), pa.py_buffer(chars[ink])]).dictionary_encode()
        ids = pa.array(self.pieces(cut.dictionary.to_numpy(zero_copy_only=False).tolist()), pa.binary())
        lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(each)), pa.int32()), ids.take(cut.indices))
        return pc.binary_join(lists, b"").to_pylist()

    def encode_all(self, texts: list[str | None]) -> list[bytes]:
        """``encode`` of every text."""
        out: list[bytes | None] = [None] * len(texts)
        tail = END.to_bytes(2, "little")
        held, at, size = [], [], 0
        for k, text in enumerate(texts):
            text = text or ""
            try:
                raw = text.encode("latin-1")
            except UnicodeEncodeError:
                raw = None
            if raw is None or not self.by_columns or "<|" in text or raw.translate(None, PLAIN_BYTES):
                out[k] = self.encode(text)
            else:
                held.append(raw)
                at.append(k)
                size += len(raw)
            if held and (size > SLICE_BYTES or k == len(texts) - 1):
                for i, x in zip(at, self._columns(held)):
                    out[i] = x + tail
                held, at, size = [], [], 0
        return out


def _byte_chars() -> dict[str, int]:
    """Printable stand-ins of byte-level vocabularies, by the rule that defines them."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = {chr(b): b for b in own}
    return out | {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in set(own))}


@functools.cache
def words_of(path: str) -> Words:
    """The table of this Python worker; it serves all tasks that the worker runs."""
    return Words(path)


@functools.cache
def _races() -> tuple[np.ndarray, np.ndarray]:
    """Exponential races of all ids: the winner among a document's ids is a min-hash weighted by their rarity."""
    rng = np.random.default_rng(SEED)
    rarity = (np.arange(65536) / 65536 + 0.01) ** 4
    first, second = ((-np.log(rng.random(65536)) / rarity).astype(np.float32) for _ in range(2))
    first[END] = second[END] = np.inf  # every document has it
    return first, second


def route(ids: np.ndarray) -> tuple[int, int]:
    """Winners of both races among a document's ids."""
    return tuple(int(ids[race[ids].argmin()]) for race in _races())


def _encoder(path: str, cuts: list[np.ndarray] | None, parts: int):
    """Ids of every text with its place in the order; with ``cuts`` also its shard."""

    def run(batches):
        words = words_of(path)
        for b in batches:
            ids = words.encode_all(b.column(1).to_pylist())
            mix = np.array([zlib.crc32(x) for x in ids], dtype=np.int64)
            places = [route(np.frombuffer(x, "<u2")) for x in ids]
            one, two = (np.array([p[k] for p in places], dtype=np.int64) for k in (0, 1))
            # equal places are told apart by a hash of the row, so a hot place can be cut
            own = np.array([zlib.crc32(f"{i}/{m}".encode()) for i, m in zip(b.column(0).to_pylist(), mix)], dtype=np.int64)
            if cuts is None:
                cols = [pa.array(one), pa.array(two), pa.array(own), pa.array([len(x) for x in ids], pa.int64())]
                yield pa.RecordBatch.from_arrays(cols, names=["one", "two", "own", "size"])
                continue
            shard = place(cuts, [one, two, own]) * parts + own % parts
            cols = [b.column(0), pa.array(ids, pa.binary()), pa.array(mix), pa.array(shard, pa.int64())]
            yield pa.RecordBatch.from_arrays(cols, names=["id", "ids", "mix", "shard"])

    return run


def _cuts(picked: DataFrame, tokenizer: str, shards: int) -> list[np.ndarray]:
    """Places that cut the order into shards of even size, from a sample of ``SAMPLE`` documents a shard."""
    if shards < 2:
        return [np.zeros(0, np.int64)] * 3
    n = picked.count()
    share = min(1.0, SAMPLE * shards / max(1, n))
    drawn = picked.where(F.pmod(F.xxhash64("id", "text", F.lit(7)), F.lit(1 << 30)) < int(share * (1 << 30)))
    # bounded: at most MAX_SHARDS times SAMPLE rows of four numbers, twice that for repeated rows
    rows = drawn.mapInArrow(trimmed(_encoder(tokenizer, None, 1)), "one long, two long, own long, size long").limit(2 * SAMPLE * shards + 1000).toPandas()
    rows = rows.sort_values(["one", "two", "own"])
    if rows.empty:
        return [np.zeros(0, np.int64)] * 3
    upto = rows["size"].cumsum().to_numpy()
    at = np.unique(np.searchsorted(upto, upto[-1] * np.arange(1, shards) / shards))
    return [rows[c].to_numpy()[at] for c in ("one", "two", "own")]


class Index:
    """BM25 over the ids of one shard's documents: weights by document and term."""

    def __init__(self, docs: list[np.ndarray]):
        sizes = np.array([len(d) for d in docs])
        code = np.concatenate(docs).astype(np.int64) + (np.repeat(np.arange(len(docs)), sizes) << 16)
        code, tf = np.unique(code, return_counts=True)
        doc, term = code >> 16, code & 0xFFFF
        df = np.bincount(term, minlength=65536)
        idf = np.log(1 + (len(docs) - df + 0.5) / (df + 0.5))
        norm = K1 * (1 - B + B * sizes[doc] / max(1.0, sizes.mean()))
        self.weight = (idf[term] * tf * (K1 + 1) / (tf + norm)).astype(np.float32)
        self.first = np.searchsorted(doc, np.arange(len(docs) + 1))
        self.own = self.term = term
        self.asked = np.zeros(65536, dtype=np.float32)
        # documents that are still looked at, and where their terms begin
        self.live, self.starts = np.arange(len(docs)), self.first[:-1]

    def forget(self, used: np.ndarray) -> None:
        """Used documents are not looked at again; they may still be seeds."""
        gone = used[self.live]
        sizes = np.diff(np.append(self.starts, len(self.term)))
        kept = np.repeat(~gone, sizes)
        self.term, self.weight, self.live = self.term[kept], self.weight[kept], self.live[~gone]
        self.starts = np.append(0, np.cumsum(sizes[~gone]))[:-1]

    def neighbours(self, seed: int, used: np.ndarray) -> np.ndarray:
        """Unused documents that share a term with the seed, best first; all terms of the seed are asked."""
        if not len(self.live):
            return self.live
        terms = self.own[self.first[seed] : self.first[seed + 1]]
        self.asked[terms] = 1
        score = np.add.reduceat(self.weight * self.asked.take(self.term), self.starts)
        self.asked[terms] = 0
        score[used[self.live]] = 0
        hits = np.nonzero(score)[0]
        return self.live[hits[np.argsort(-score[hits], kind="stable")]]


def pack(docs: list[np.ndarray], length: int = LENGTH) -> list[tuple[int, int, int, int, int]]:
    """Pieces ``(document, start, length, window, offset)`` of one shard."""
    if not docs:
        return []
    index = Index(docs)
    used = np.zeros(len(docs), dtype=bool)
    out, room, window, fresh, late = [], length, 0, 0, 0
    queue: list[int] = []
    while True:
        if queue:
            d = queue.pop()
            if used[d]:
                continue
        else:
            while fresh < len(docs) and used[fresh]:
                fresh += 1
            if fresh == len(docs):
                return out
            d = fresh
        used[d] = True
        late += 1
        start = 0
        opened = room == length
        while start < len(docs[d]):
            n = min(room, len(docs[d]) - start)
            out.append((d, start, n, window, length - room))
            start += n
            room -= n
            if room == 0:
                window, room, opened = window + 1, length, True
        if opened or not queue:  # this document begins the open window: it is the seed
            if late * 16 > len(index.live):
                index.forget(used)
                late = 0
            queue = index.neighbours(d, used)[::-1].tolist()


def _packer(length: int):
    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        rows = table.sort_by([("id", "ascending"), ("mix", "ascending"), ("ids", "ascending")])
        docs = [np.frombuffer(x.as_py(), dtype="<u2") for x in rows.column("ids")]
        pieces = pack(docs, length)
        at = np.array([p[0] for p in pieces], dtype=np.int64)
        col = lambda k: pa.array([p[k] for p in pieces], pa.int64())
        crc = [zlib.crc32(docs[d][s : s + n].astype("<u4").tobytes()) for d, s, n, _, _ in pieces]
        shard = key[0].as_py()
        return pa.table(
            {
                "id": rows.column("id").combine_chunks().take(pa.array(at)),
                "start": col(1),
                "length": col(2),
                "ids_crc32": pa.array(crc, pa.int64()),
                "doc_tokens": pa.array([len(docs[d]) for d in at], pa.int64()),
                "sequence_id": pa.array([(shard << 32) + p[3] for p in pieces], pa.int64()),
                "offset": col(4),
            }
        )

    return run


def packed(docs: DataFrame, tokenizer: str, doc_id: str = "doc_id", text: str = "text", length: int = LENGTH) -> DataFrame:
    """One row per piece: ``id, start, length, ids_crc32, doc_tokens, sequence_id, offset``."""
    kind = docs.schema[doc_id].dataType.simpleString()
    short_batches(docs.sparkSession)
    picked = docs.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{text}`").alias("text"))
    shards = max(1, round(total_bytes(picked, "text") / SHARD_BYTES))
    # beyond MAX_SHARDS a stretch of the order is dealt to several shards by hash
    parts = -(-shards // MAX_SHARDS)
    cuts = _cuts(picked, tokenizer, shards // parts)
    dealt = picked.mapInArrow(trimmed(_encoder(tokenizer, cuts, parts)), f"id {kind}, ids binary, mix long, shard long")
    out = f"id {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return dealt.groupBy("shard").applyInArrow(_packer(length), out)


def word_tokenizer() -> str:
    from slabsweep import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def packing(spark: SparkSession, sf_dir: str, tokenizer: str | None = None) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return packed(docs, tokenizer or word_tokenizer()).withColumnRenamed("id", "doc_id")
