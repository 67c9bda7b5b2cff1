"""SentencePiece encoding and decoding through a table of distinct marked words.

The vocabulary is checked first: if no piece holds a whitespace marker after another character,
merges cannot cross the start of a run of markers. A text is then cut before each such run, every
distinct cut is segmented once by the library, and its ids are joined back by position. The table
is kept per Python worker and emptied when it holds ``TABLE_WORDS`` words; a vocabulary that fails the
check is encoded text by text instead.

Null and empty texts have no pieces, only the end id. Repeated rows give equal results; an empty
table gives an empty result.
"""

from __future__ import annotations

import functools
import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MARK = "▁"
CUT = re.compile(f"[ {MARK}]+[^ {MARK}]*")
RUN = re.compile(f"  |{MARK}")
RUN_START = f" {MARK}"
TABLE_WORDS = 800_000


class Codec:
    """Encoder and decoder for one model file."""

    def __init__(self, path: str, table_words: int = TABLE_WORDS):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        size = self.model.get_piece_size()
        pieces = [self.model.id_to_piece(i) for i in range(size)]
        probe = " x  y\tÉ ① "
        plain = self.model.normalize(probe) in (MARK + probe.replace(" ", MARK), probe.replace(" ", MARK))
        self.local = plain and not any(MARK in p.lstrip(MARK) for p in pieces)
        self.decimal = [str(i) for i in range(size)]
        self.lone = self.model.piece_to_id(MARK)
        self.table_words = table_words
        self.table: dict[str, str] = {}  # marked word without its first marker -> its ids
        self.back: dict[str, str] = {}  # the same -> its decoded form, where that differs from the word

    def words(self, text: str) -> list[str]:
        """Marked words of a text, each without its first marker."""
        if not text:
            return []
        if text[0] in RUN_START or RUN.search(text):
            return [c[1:] for c in CUT.findall(" " + text)]
        return text.split(" ")

    def learn(self, words: set[str]) -> None:
        """Segment and decode every word that the table lacks, once."""
        if len(self.table) > self.table_words:
            self.table.clear()
            self.back.clear()
        new = [w for w in words if w not in self.table]
        coded = [ids or [self.lone] for ids in self.model.encode(new, num_threads=1)]  # a lone marker: "" to the library
        digits = self.decimal
        for w, ids, plain in zip(new, coded, self.model.decode(coded, num_threads=1)):
            self.table[w] = " ".join([digits[i] for i in ids])
            if plain != w:
                self.back[w] = plain

    def encode(self, texts: list[str]) -> list[tuple[str, str]]:
        """Decimal ids joined by spaces (no end id) and the decoded text, for every text."""
        if not self.local:
            coded = self.model.encode(texts, num_threads=1)
            return [(" ".join(map(str, ids)), self.model.decode(ids)) for ids in coded]
        cut = [self.words(x) for x in texts]
        self.learn(set().union(*cut))
        table, back = self.table, self.back
        return [
            (
                " ".join([table[w] for w in words]),
                " ".join(words if back.keys().isdisjoint(words) else [back.get(w, w) for w in words]),
            )
            for words in cut
        ]


@functools.cache
def codec_of(path: str) -> Codec:
    """The codec of this Python worker; its table serves all tasks that the worker runs."""
    return Codec(path)


def _digest(x: str) -> str:
    return hashlib.sha256(x.encode()).hexdigest()


def _slices(texts: list[str], chars: int):
    """Runs of texts of about ``chars`` characters, so that memory follows one text at most."""
    at, held = 0, 0
    for i, x in enumerate(texts):
        held += len(x)
        if held >= chars:
            yield at, i + 1
            at, held = i + 1, 0
    if at < len(texts):
        yield at, len(texts)


def kernel(path: str):
    def run(batches):
        codec = codec_of(path)
        end = codec.model.eos_id()
        for b in batches:
            texts = [x or "" for x in b.column(1).to_pylist()]
            counts, ids, back = [], [], []
            for lo, hi in _slices(texts, 1_000_000):
                for s, plain in codec.encode(texts[lo:hi]):
                    s = f"{s} {end}" if s else str(end)
                    counts.append(s.count(" ") + 1)
                    ids.append(_digest(s))
                    back.append(_digest(plain))
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(counts, pa.int64()), pa.array(ids, pa.string()), pa.array(back, pa.string())],
                names=["id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return run


def encode_ids(docs: DataFrame, model: str, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows ``(id, ids)`` with the id arrays themselves, end id included."""
    kind = docs.schema[doc_id].dataType.simpleString()

    def run(batches):
        codec = codec_of(model)
        end = codec.model.eos_id()
        for b in batches:
            for one in range(b.num_rows):
                s = codec.encode([b.column(1)[one].as_py() or ""])[0][0]
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(one, 1), pa.array([[*map(int, s.split()), end]], pa.list_(pa.int32()))], names=["id", "ids"]
                )

    return docs.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{text}`").alias("text")).mapInArrow(run, f"id {kind}, ids array<int>")


def decode_ids(coded: DataFrame, model: str, doc_id: str = "id", ids: str = "ids") -> DataFrame:
    """Rows ``(id, text)`` from id arrays; a null array decodes to the empty text."""
    kind = coded.schema[doc_id].dataType.simpleString()

    def run(batches):
        codec = codec_of(model)
        for b in batches:
            back = [codec.model.decode(x or []) for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(back, pa.string())], names=["id", "text"])

    return coded.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{ids}`").alias("ids")).mapInArrow(run, f"id {kind}, text string")


def round_trip(docs: DataFrame, model: str, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows ``(id, n_tokens, ids_sha256, decoded_sha256)``."""
    kind = docs.schema[doc_id].dataType.simpleString()
    picked = docs.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{text}`").alias("text"))
    return picked.mapInArrow(kernel(model), f"id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")


def sentencepiece_codec(spark: SparkSession, sf_dir: str, model: str | None = None) -> DataFrame:
    if model is None:
        from slabsweep import _tokenizer_assets

        model = _tokenizer_assets.path("piece_bpe_32k.model")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return round_trip(docs, model).withColumnRenamed("id", "doc_id")
