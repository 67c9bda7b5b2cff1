"""Language identification with a bidirectional gated recurrent network over bytes.

The network reads the bytes of a text, across words and lines, in both directions and labels every position with a
language; a document's probabilities are the mean over all positions of its whole text, so the score says how
much of the text speaks for its language. Texts are laid out in spans of ``SPAN`` bytes, each read with ``CONTEXT``
bytes more on both sides whose positions do not count; all spans of a batch go through the network together. Gates are
rational (``x / (1 + |x|)``), which needs no exponentials.

It is trained in numpy by backpropagation through time on a bounded sample of labelled rows: ``SAMPLE_DOCS`` documents,
``SAMPLE_SPANS`` spans of each at places drawn by a fixed rule, ``STEPS`` batches. That bound is the only sampling;
prediction reads whole texts, however long, a batch of spans at a time.

Null texts and texts without a letter are ``und`` with score 0; so is every text if no row could be
learned from. Repeated rows get equal labels; an empty table gives an empty result; columns of other names are not read.
"""

from __future__ import annotations

import pickle
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import short_batches, trimmed

SAMPLE_DOCS = 1200
SAMPLE_SPANS = 24
TRAINED = 56  # bytes of a span to learn from
STEPS = 450
BATCH = 160
SPAN = 120
CONTEXT = 8
ROWS = 1024  # spans that go through the network together
HIDDEN = 12
EMBED = 12
RATE = 0.02
SEED = 3
LEAST = 0.35  # mean probability from which the pipeline takes a language for known; texts in several languages reach about 0.4
UNKNOWN = "und"
LETTER = re.compile(r"[^\W\d_]")


def _soft(x: np.ndarray) -> np.ndarray:
    """``x / (1 + |x|)`` in place."""
    size = np.abs(x)
    size += 1
    x /= size
    return x


def spans(raws: list[bytes], span: int = SPAN, context: int = CONTEXT) -> tuple[np.ndarray, ...]:
    """Byte matrix of all spans, their first and last counted position, their row length, and the text of each."""
    width = span + 2 * context
    texts = np.array([len(r) for r in raws], np.int64)
    per = -(-texts // span)
    owner = np.repeat(np.arange(len(raws)), per)
    place = np.arange(len(owner)) - np.repeat(np.cumsum(per) - per, per)
    start = np.maximum(place * span - context, 0)
    stop = np.minimum((place + 1) * span + context, texts[owner])
    first = place * span - start
    last = np.minimum((place + 1) * span, texts[owner]) - start
    flat = np.frombuffer(b"".join(raws) + b"\0" * width, np.uint8)
    base = (np.cumsum(texts) - texts)[owner] + start
    codes = flat[base[:, None] + np.arange(width)[None, :]]
    return codes, first, last, stop - start, owner


class BiGRU:
    """One gated recurrent layer in each direction and a softmax over languages at every position."""

    def __init__(self, langs: list[str], seed: int = SEED):
        rng = np.random.default_rng(seed)
        self.langs = langs
        r = lambda *s: (rng.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        self.p = {"emb": r(256, EMBED) * 4, "out": r(2 * HIDDEN, len(langs)), "bias": np.zeros(len(langs), np.float32)}
        for d in "fb":
            self.p |= {f"{d}x": r(EMBED, 3 * HIDDEN), f"{d}h": r(HIDDEN, 3 * HIDDEN), f"{d}b": np.zeros(3 * HIDDEN, np.float32)}

    def _pass(self, d: str, codes: np.ndarray, lengths: np.ndarray, tape: list | None) -> np.ndarray:
        """States of one direction, position by position; past the end of a row they are not used (forward) or zero (backward)."""
        n, steps = codes.shape
        table = self.p["emb"] @ self.p[f"{d}x"] + self.p[f"{d}b"]
        wh, h = self.p[f"{d}h"], np.zeros((n, HIDDEN), self.p["emb"].dtype)
        out = np.empty((steps, n, HIDDEN), h.dtype)
        shortest = int(lengths.min(initial=steps))
        by_step = np.ascontiguousarray(codes.T)
        for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
            x, u = table[by_step[t]], h @ wh
            zr = x[:, : 2 * HIDDEN] + u[:, : 2 * HIDDEN]
            zr = _soft(zr)
            zr += 1
            zr *= 0.5
            z, r = zr[:, :HIDDEN], zr[:, HIDDEN:]
            c = r * u[:, 2 * HIDDEN :]
            c += x[:, 2 * HIDDEN :]
            c = _soft(c)
            new = h - c
            new *= z
            new += c
            if d == "b" and t >= shortest:
                new *= (t < lengths)[:, None]
            if tape is not None:
                tape.append((t, h, u, z, r, c))
            out[t] = h = new
        return out

    def probabilities(self, codes: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Probabilities (positions, rows, languages)."""
        half = [self._pass(d, codes, lengths, None) @ self.p["out"][k * HIDDEN : (k + 1) * HIDDEN] for k, d in enumerate("fb")]
        logits = half[0] + half[1] + self.p["bias"]
        logits -= logits.max(axis=2, keepdims=True)
        np.exp(logits, out=logits)
        logits /= logits.sum(axis=2, keepdims=True)
        return logits

    def gradients(self, codes: np.ndarray, lengths: np.ndarray, labels: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean loss over all positions and its gradients, by backpropagation through time."""
        n, steps = codes.shape
        tapes: dict[str, list] = {"f": [], "b": []}
        states = {d: self._pass(d, codes, lengths, tapes[d]) for d in "fb"}
        both = np.concatenate([states["f"], states["b"]], axis=2)
        logits = both @ self.p["out"] + self.p["bias"]
        logits -= logits.max(axis=2, keepdims=True)
        prob = np.exp(logits)
        prob /= prob.sum(axis=2, keepdims=True)
        live = np.arange(steps)[:, None] < lengths[None, :]
        total = max(1, live.sum())
        at, rows = np.arange(steps)[:, None], np.arange(n)[None, :]
        loss = float(-(np.log(prob[at, rows, labels[None, :]] + 1e-9) * live).sum() / total)
        delta = prob
        delta[at, rows, labels[None, :]] -= 1
        delta *= live[:, :, None] / total
        grad = {k: np.zeros_like(v) for k, v in self.p.items()}
        grad["out"] = np.einsum("tnh,tnc->hc", both, delta, optimize=True)
        grad["bias"] = delta.sum(axis=(0, 1))
        back = delta @ self.p["out"].T
        for k, d in enumerate("fb"):
            wh, wx = self.p[f"{d}h"], self.p[f"{d}x"]
            own = back[:, :, k * HIDDEN : (k + 1) * HIDDEN]
            carry = np.zeros((n, HIDDEN), back.dtype)
            gates = []
            for t, h, u, z, r, c in reversed(tapes[d]):
                g = carry + own[t]
                if d == "b":
                    g = g * live[t][:, None]
                # of f = x / (1 + |x|) the slope is (1 - |f|)^2; a gate is (1 + f) / 2
                dc = g * (1 - z) * (1 - np.abs(c)) ** 2
                dz = g * (h - c) * 0.5 * (1 - np.abs(2 * z - 1)) ** 2
                dr = dc * u[:, 2 * HIDDEN :] * 0.5 * (1 - np.abs(2 * r - 1)) ** 2
                gate = np.concatenate([dz, dr, dc], axis=1)
                rec = np.concatenate([dz, dr, dc * r], axis=1)
                grad[f"{d}h"] += h.T @ rec
                gates.append((codes[:, t], gate))
                carry = g * z + rec @ wh.T
            at_code, all_rows = np.concatenate([c for c, _ in gates]), np.concatenate([g for _, g in gates])
            order = np.argsort(at_code, kind="stable")
            used, starts = np.unique(at_code[order], return_index=True)
            by_code = np.zeros((256, 3 * HIDDEN), all_rows.dtype)
            by_code[used] = np.add.reduceat(all_rows[order], starts, axis=0)
            grad[f"{d}b"] = by_code.sum(axis=0)
            grad[f"{d}x"] = self.p["emb"].T @ by_code
            grad["emb"] += by_code @ wx.T
        return loss, grad

    def fit(self, rows: list[bytes], labels: np.ndarray, weights: np.ndarray, steps: int = STEPS, seed: int = SEED) -> float:
        """Adam over batches of spans drawn by weight; returns the last loss."""
        rng = np.random.default_rng(seed)
        width = max(map(len, rows))
        codes = np.frombuffer(b"".join(r.ljust(width, b"\0") for r in rows), np.uint8).reshape(len(rows), width)
        lengths = np.array([len(r) for r in rows])
        chance = weights / weights.sum()
        first = {k: np.zeros_like(v) for k, v in self.p.items()}
        second = {k: np.zeros_like(v) for k, v in self.p.items()}
        loss = 0.0
        for step in range(1, steps + 1):
            pick = rng.choice(len(codes), BATCH, p=chance)
            loss, grad = self.gradients(codes[pick], lengths[pick], labels[pick])
            rate = RATE * (1 - 0.9 * step / steps) / (1 - 0.9**step) * np.sqrt(1 - 0.999**step)
            for k, g in grad.items():
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.999 * second[k] + 0.001 * g * g
                self.p[k] = (self.p[k] - rate * first[k] / (np.sqrt(second[k]) + 1e-8)).astype(np.float32)
        return loss

    def pooled(self, raws: list[bytes]) -> np.ndarray:
        """Mean probabilities over all positions of every text; zeros for an empty one."""
        out = np.zeros((len(raws), len(self.langs)))
        codes, first, last, lengths, owner = spans(raws)
        width = np.arange(codes.shape[1])[:, None]
        for s in range(0, len(codes), ROWS):
            part = slice(s, s + ROWS)
            prob = self.probabilities(codes[part], lengths[part])
            counted = (width >= first[None, part]) & (width < last[None, part])
            np.add.at(out, owner[part], np.einsum("tnc,tn->nc", prob, counted.astype(prob.dtype)))
        return out / np.maximum(1, np.array([len(r) for r in raws]))[:, None]


def _read(text: str) -> bytes:
    return text.encode().lower()


def label(net: BiGRU | None, texts: list[str | None]) -> list[tuple[str, float]]:
    """Language and score of every text."""
    out: list[tuple[str, float]] = [(UNKNOWN, 0.0)] * len(texts)
    known = [k for k, x in enumerate(texts) if net is not None and x and LETTER.search(x)]
    at = 0
    while at < len(known):  # a million bytes at a time, and a very long text in parts
        end, held = at, 0
        while end < len(known) and (end == at or held + len(texts[known[end]]) < 1_000_000):
            held += len(texts[known[end]])
            end += 1
        raws = [_read(texts[k]) for k in known[at:end]]
        if len(raws) == 1:
            parts = [raws[0][s : s + 1_200_000] for s in range(0, len(raws[0]), 1_200_000)]
            pooled = [sum(net.pooled([p])[0] * len(p) for p in parts) / len(raws[0])]
        else:
            pooled = net.pooled(raws)
        for k, p in zip(known[at:end], pooled):
            best = int(p.argmax())
            out[k] = (net.langs[best], float(min(1.0, p[best])))
        at = end
    return out


def _cut_kernel(batches):
    """Spans to learn from: at most ``SAMPLE_SPANS`` of a text, at places that its hash draws."""
    for b in batches:
        rows, langs = [], []
        for text, lang in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            if LETTER.search(text):
                raw = _read(text)
                rng = np.random.default_rng(xxhash.xxh64_intdigest(raw, SEED))
                last = max(0, len(raw) - TRAINED)
                for s in sorted(set(rng.integers(0, last + 1, SAMPLE_SPANS).tolist())):
                    rows.append(raw[s : s + TRAINED])
                    langs.append(lang)
        yield pa.RecordBatch.from_arrays([pa.array(rows, pa.binary()), pa.array(langs, pa.string())], names=["raw", "lang"])


def train(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", lang: str = "lang") -> BiGRU | None:
    """Network fitted to a bounded sample of rows with a label whose id is not held out."""
    known = docs.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{text}`").alias("text"), F.col(f"`{lang}`").alias("lang"))
    known = known.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out("id"))
    n = known.count()
    drawn = known.withColumn("r", F.pmod(F.xxhash64(F.col("id"), F.col("text"), F.lit(5)), F.lit(1 << 30)))
    drawn = drawn.where(F.col("r") < int(min(1.0, 2 * SAMPLE_DOCS / max(1, n)) * (1 << 30)))
    # equal rows are drawn once, and the smallest hashes are taken: no order of rows matters
    few = drawn.dropDuplicates(["r", "id", "lang"]).orderBy("r", "id", "lang").limit(SAMPLE_DOCS)
    # one task fits the network: the sample is bounded, and so is what comes back
    cut = few.select("text", "lang").mapInArrow(trimmed(_cut_kernel), "raw binary, lang string")
    got = cut.coalesce(1).mapInArrow(trimmed(_fit_sample), "net binary").collect()
    return pickle.loads(got[0]["net"]) if got else None


def _fit_sample(batches):
    rows = [r for b in batches for r in b.to_pylist()]
    net = fit_rows([(r["raw"], r["lang"]) for r in rows])
    yield pa.RecordBatch.from_arrays([pa.array([] if net is None else [pickle.dumps(net)], pa.binary())], names=["net"])


def fit_rows(rows: list[tuple[bytes, str]]) -> BiGRU | None:
    """Network fitted to labelled spans; the order of the rows does not matter."""
    rows = sorted(rows)
    if not rows:
        return None
    langs = sorted({x for _, x in rows})
    net = BiGRU(langs)
    labels = np.array([langs.index(x) for _, x in rows])
    weights = np.ones(len(rows))
    for k in range(len(langs)):  # every language weighs the same
        weights[labels == k] /= weights[labels == k].sum()
    net.fit([r for r, _ in rows], labels, weights)
    return net


def held_out(doc_id: str):
    return F.coalesce(F.pmod(F.crc32(F.col(f"`{doc_id}`").cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def _kernel(net: BiGRU | None):
    def run(batches):
        for b in batches:
            got = label(net, b.column(1).to_pylist())
            cols = [b.column(0), *b.columns[2:], pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())]
            yield pa.RecordBatch.from_arrays(cols, names=["id", *b.schema.names[2:], "lang_pred", "score"])

    return run


def predict(docs: DataFrame, net: BiGRU | None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows ``(id, held_out, lang_pred, score)`` for every row of ``docs``; only the text is read."""
    kind = docs.schema[doc_id].dataType.simpleString()
    picked = docs.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{text}`").alias("text"), held_out(doc_id).alias("held_out"))
    short_batches(docs.sparkSession)
    return picked.mapInArrow(trimmed(_kernel(net)), f"id {kind}, held_out boolean, lang_pred string, score double")


def accepted(docs: DataFrame, least: float = LEAST, doc_id: str = "doc_id", text: str = "text", lang: str = "lang") -> DataFrame:
    """Rows of ``docs`` whose text has a language with a score of ``least`` or more; columns as they were.

    Without any row to learn from nothing is known of languages: texts with a letter stay.
    """
    net = train(docs, doc_id, text, lang)
    names = docs.columns

    def run(batches):
        for b in batches:
            texts = b.column(names.index(text)).to_pylist()
            if net is None:
                stays = [bool(x and LETTER.search(x)) for x in texts]
            else:
                stays = [g[0] != UNKNOWN and g[1] >= least for g in label(net, texts)]
            yield b.filter(pa.array(stays, pa.bool_()))

    short_batches(docs.sparkSession)
    return docs.mapInArrow(trimmed(run), docs.schema)


def language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    return predict(docs, train(docs)).withColumnRenamed("id", "doc_id")
