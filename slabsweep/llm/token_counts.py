"""Token counts by prefix dynamic programming over a byte-level pair vocabulary.

The last token of a prefix settles it: if the tokens of ``p[:j]`` end in ``u`` and ``t = p[j:i]`` is a
token, then ``p[:i]`` is the tokens of ``p[:j]`` followed by ``t`` exactly when no merge across the
border of ``u`` and ``t`` would have come first. So the count of every prefix follows from a
shorter one, and truncation or budget questions need no second encoding.

A text is cut at single spaces between two characters that are not white space (the vocabulary's
pattern always starts a new piece there); counts of distinct cuts are kept per Python worker.
Strings of special tokens count one, as the library does by default. Null and empty texts have no tokens. Repeated
rows get equal counts; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import json
import re

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LIMIT = 512
TABLE_WORDS = 1_000_000
SHARED = 48  # longer pieces are solved without keeping each of their prefixes
NEXT_TO_SPACE = re.compile(r" \s|\s ")
# Fixed value: the pattern that byte-level vocabularies of this kind split texts with.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"


def _byte_chars() -> dict[str, int]:
    """Printable stand-ins of byte-level vocabularies, by the rule that defines them."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = {chr(b): b for b in own}
    return out | {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in set(own))}


class Spaced(dict):
    """The same for cuts that begin with a space, under the word that follows it."""

    def __init__(self, owner: Counter):
        super().__init__()
        self.owner = owner

    def __missing__(self, word: str) -> int:
        n = self[word] = self.owner.solve(" " + word)
        return n


class Counter(dict):
    """Cut of a text -> number of its tokens; filled as cuts are met."""

    def __init__(self, path: str):
        super().__init__()
        spec = json.load(open(path, encoding="utf-8"))
        chars = _byte_chars()
        raw = lambda s: bytes(chars[c] for c in s)
        vocab = spec["model"]["vocab"]
        special = {t["content"] for t in spec["added_tokens"]}
        self.ids = {raw(s): i for s, i in vocab.items() if s not in special}
        merges = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        self.merge = {}
        self.parts: dict[int, tuple[int, int]] = {}
        self.born = dict.fromkeys(self.ids.values(), -1)
        for rank, (a, b) in enumerate(merges):
            left, right, whole = vocab[a], vocab[b], vocab[a + b]
            self.merge[left, right] = rank
            if whole not in self.parts:
                self.parts[whole] = (left, right)
                self.born[whole] = rank
        self.longest = max(map(len, self.ids))
        self.special = sorted(special, key=len, reverse=True)
        self.split_special = re.compile("|".join(map(re.escape, self.special))) if special else None
        self.pattern = regex.compile(PATTERN)
        self.state: dict[bytes, tuple[int, int]] = {b"": (0, -1)}
        self.spines: tuple[dict, dict] = ({}, {})
        self.fits: dict[tuple[int, int], bool] = {}
        self.spaced = Spaced(self)
        self.alone: dict[int, bool] = {}

    def _spine(self, token: int, side: int) -> list[tuple[int, float]]:
        """Symbols at one edge of a token while it is built, each with the rank that ends it."""
        found = self.spines[side].get(token)
        if found is None:
            own, rest = (token, float("inf")), []
            if token in self.parts:
                (first, _), *more = self._spine(self.parts[token][side], side)
                rest = [(first, self.born[token]), *more]
            found = self.spines[side][token] = [own, *rest]
        return found

    def _crossed(self, a: int, b: int, before: float) -> bool:
        """Whether a merge over the border of ``a`` and ``b`` comes first (and under rank ``before``)."""
        get, left = self.merge.get, self._spine(b, 0)
        for x, x_ends in self._spine(a, 1):
            for y, y_ends in left:
                rank = get((x, y))
                # of equal ranks the left one goes first: it may end x, but not y
                if rank is not None and rank < before and rank < x_ends and rank <= y_ends:
                    return True
        return False

    def _follows(self, a: int, b: int) -> bool:
        key = (a, b)
        found = self.fits.get(key)
        if found is None:
            if len(self.fits) > 2 * TABLE_WORDS:
                self.fits.clear()
            found = self.fits[key] = not self._crossed(a, b, float("inf"))
        return found

    def _whole(self, t: int) -> bool:
        """Whether the token's own bytes encode to the token."""
        found = self.alone.get(t)
        if found is None:
            found = t not in self.parts or (
                self._whole(self.parts[t][0]) and self._whole(self.parts[t][1]) and not self._crossed(*self.parts[t], self.born[t])
            )
            self.alone[t] = found
        return found

    def _last(self, piece: bytes, i: int, last_at) -> tuple[int, int]:
        """Start and id of the last token of ``piece[:i]``."""
        for j in range(max(0, i - self.longest), i):
            t = self.ids.get(piece[j:i])
            if t is not None and (self._whole(t) if j == 0 else self._follows(last_at(j), t)):
                return j, t
        raise ValueError("the vocabulary lacks a byte")

    def prefixes(self, piece: bytes) -> list[int]:
        """Token counts of ``piece[:0]``, ``piece[:1]``, ... ``piece``."""
        count, last = [0], [-1]
        for i in range(1, len(piece) + 1):
            j, t = self._last(piece, i, last.__getitem__)
            count.append(count[j] + 1)
            last.append(t)
        return count

    def _piece(self, piece: bytes) -> int:
        n = len(piece)
        if n > SHARED:
            return self.prefixes(piece)[-1]
        state = self.state
        row = state.get(piece)
        if row is not None:
            return row[0]
        known = n - 1
        while (row := state.get(piece[:known])) is None:
            known -= 1
        rows = [None] * known + [row]  # states of prefixes, looked up when they are asked for
        ids, fits = self.ids.get, self.fits.get
        for i in range(known + 1, n + 1):
            for j in range(max(0, i - self.longest), i):
                t = ids(piece[j:i])
                if t is None:
                    continue
                before = rows[j]
                if before is None:
                    before = rows[j] = state[piece[:j]]
                if not j:
                    good = self._whole(t)
                else:
                    good = fits((before[1], t))
                    if good is None:
                        good = self._follows(before[1], t)
                if good:
                    row = state[piece[:i]] = (before[0] + 1, t)
                    rows.append(row)
                    break
            else:
                raise ValueError("the vocabulary lacks a byte")
        return row[0]

    def solve(self, cut: str) -> int:
        if cut.isalpha() or cut[1:].isalpha() and cut[0] == " ":
            return self._piece(cut.encode())
        return sum([self._piece(x.encode()) for x in self.pattern.findall(cut)])

    def __missing__(self, cut: str) -> int:
        n = self[cut] = self.solve(cut)
        return n

    def _tidy(self) -> None:
        if len(self) > TABLE_WORDS:
            self.clear()
        if len(self.spaced) > TABLE_WORDS:
            self.spaced.clear()
        if len(self.state) > TABLE_WORDS:
            self.state.clear()
            self.state[b""] = (0, -1)

    def cuts(self, plain: str) -> list[str]:
        """A text without special strings, cut where a piece starts whatever stands around."""
        if not plain:
            return []
        parts = plain.split(" ")
        if not (NEXT_TO_SPACE.search(plain) or plain[0] == " " or plain[-1] == " "):
            return [parts[0], *[" " + x for x in parts[1:]]]
        out = [parts[0]]
        for x in parts[1:]:
            if x and not x[0].isspace() and out[-1] and not out[-1][-1].isspace():
                out.append(" " + x)
            else:
                out[-1] += " " + x
        return out

    def _plain(self, text: str) -> list[str]:
        return self.split_special.split(text) if self.split_special and any(s in text for s in self.special) else [text]

    def count(self, text: str | None) -> int:
        """Number of tokens of a whole text."""
        self._tidy()
        parts = self._plain(text or "")
        total = len(parts) - 1
        for x in parts:
            if NEXT_TO_SPACE.search(x) or x[:1] == " " or x[-1:] == " ":
                total += sum(map(self.__getitem__, self.cuts(x)))
            elif x:
                first, *rest = x.split(" ")
                total += self[first] + sum(map(self.spaced.__getitem__, rest))
        return total

    def at_prefixes(self, text: str | None) -> np.ndarray:
        """Exact token count of every prefix of a text: ``len(text) + 1`` numbers."""
        self._tidy()
        text = text or ""
        out = np.zeros(len(text) + 1, dtype=np.int64)
        base, at = 0, 0
        parts = self._plain(text)
        for k, plain in enumerate(parts):
            for cut in self.cuts(plain):
                out[at + 1 : at + len(cut) + 1] = base + np.array(self._inside(cut), dtype=np.int64)
                base, at = base + self[cut], at + len(cut)
            if k + 1 < len(parts):  # prefixes that end inside a special string see plain characters
                mark = next(s for s in self.special if text.startswith(s, at))
                tail = self.cuts(plain)[-1] if plain else ""
                for r in range(1, len(mark)):
                    out[at + r] = base - (self[tail] if tail else 0) + sum(self[c] for c in self.cuts(tail + mark[:r]))
                base, at = base + 1, at + len(mark)
                out[at] = base
        return out

    def _inside(self, cut: str) -> list[int]:
        """Counts of the prefixes of one cut, from its first character on; every piece is looked at once.

        A prefix that ends in a run of white space holds the run so far as one piece, however the whole text
        pieces it. A prefix that ends inside a contraction holds its apostrophe and its letter as pieces. Any
        other prefix ends in a prefix of one piece.
        """
        out, base = [], 0
        run_base, run, own_run, held, at = 0, -1, [], 0, 0  # counts before the run, its first character, counts inside it
        for p in self.pattern.findall(cut):
            own = self.prefixes(p.encode())
            short = p[0] == "'" and p[1:].isalpha()
            size = 0
            for r, ch in enumerate(p):
                size += len(ch.encode())
                if ch.isspace():
                    if run < 0:
                        run, run_base, held = at + r, base, 0
                        end = run
                        while end < len(cut) and cut[end].isspace():
                            end += 1
                        own_run = self.prefixes(cut[run:end].encode())
                    held += len(ch.encode())
                    out.append(run_base + own_run[held])
                    continue
                run = -1
                if short and r + 1 < len(p):
                    out.append(base + self._piece(b"'") + (self._piece(p[1 : r + 1].encode()) if r else 0))
                else:
                    out.append(base + own[size])
            base, at = base + own[-1], at + len(p)
        return out

    def longest_prefix(self, text: str | None, budget: int) -> int:
        """Length of the longest prefix of at most ``budget`` tokens."""
        return int(np.nonzero(self.at_prefixes(text) <= budget)[0][-1])


@functools.cache
def counter_of(path: str) -> Counter:
    """The tables of this Python worker; they serve all tasks that the worker runs."""
    return Counter(path)


def counts(docs: DataFrame, vocabulary: str, doc_id: str = "doc_id", text: str = "text", limit: int = LIMIT) -> DataFrame:
    """Rows ``(id, n_bytes, n_tokens, over_limit)`` for every row of ``docs``."""
    kind = docs.schema[doc_id].dataType.simpleString()

    def run(batches):
        c = counter_of(vocabulary)
        for b in batches:
            n = [c.count(x.as_py()) for x in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(n, pa.int64())], names=["id", "n_bytes", "n_tokens"])

    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    picked = docs.select(F.col(f"`{doc_id}`").alias("id"), body.alias("text"), F.octet_length(body).cast("long").alias("n_bytes"))
    out = picked.mapInArrow(run, f"id {kind}, n_bytes long, n_tokens long")
    return out.withColumn("over_limit", F.col("n_tokens") > limit)


def truncated(docs: DataFrame, vocabulary: str, budget: int, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows ``(id, text, n_tokens)``: the longest prefix of every text within ``budget`` tokens."""
    kind = docs.schema[doc_id].dataType.simpleString()

    def run(batches):
        c = counter_of(vocabulary)
        for b in batches:
            texts, n = [], []
            for x in b.column(1):
                x = x.as_py() or ""
                table = c.at_prefixes(x)
                end = int(np.nonzero(table <= budget)[0][-1])
                texts.append(x[:end])
                n.append(int(table[end]))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string()), pa.array(n, pa.int64())], names=["id", "text", "n_tokens"])

    picked = docs.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{text}`").alias("text"))
    return picked.mapInArrow(run, f"id {kind}, text string, n_tokens long")


def token_counts(spark: SparkSession, sf_dir: str, vocabulary: str | None = None) -> DataFrame:
    if vocabulary is None:
        from slabsweep import _tokenizer_assets

        vocabulary = _tokenizer_assets.path("byte_bpe_50k.json")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return counts(docs, vocabulary).withColumnRenamed("id", "doc_id")
