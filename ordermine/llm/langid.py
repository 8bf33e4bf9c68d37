"""Language identification by a bidirectional gated recurrent network over bytes.

The network reads windows of bytes in both directions, gives every position a probability of
each language, and a document's prediction is the mean over all positions of its whole text. It is
trained in numpy by backpropagation through time on a bounded sample (``per_lang`` documents
of each language, ``windows`` windows of each), drawn by hash from the rows that may be learned from. A
prediction uses the text only. Weights are some thousands of numbers, whatever the input.

A null text, and one without a letter, is ``und`` with score 0. Rows with a null lang are never
learned from, nor are rows without a doc_id (whose fold is unknown; they count as held out). With nothing to learn from all are ``und``. Repeated
rows are predicted alike. An empty table gives an empty result.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordermine.llm.text import documents
from ordermine.storage import shipped

SPAN = 64


def _windows(text: bytes, span: int = SPAN) -> np.ndarray:
    """The bytes of a text in rows of ``span``, the last one padded with zeros."""
    raw = np.frombuffer(text.lower(), np.uint8)
    out = np.zeros((max(1, -(-len(raw) // span)), span), np.uint8)
    out.reshape(-1)[: len(raw)] = raw
    return out


class ByteBiGru:
    """Two gated recurrent layers, one per direction, and a softmax at every position."""

    def __init__(self, langs: list[str], hidden: int = 8, seed: int = 3):
        draw = np.random.default_rng(seed)
        self.langs, self.hidden = langs, hidden
        self.p = {}
        for way in "fb":
            self.p["in" + way] = draw.normal(0, 0.3, (256, 3 * hidden))
            self.p["re" + way] = draw.normal(0, 0.6 / np.sqrt(hidden), (hidden, 3 * hidden))
            self.p["bias" + way] = np.zeros(hidden)
        self.p["out"] = draw.normal(0, 0.3, (2 * hidden, len(langs)))
        self.p["base"] = np.zeros(len(langs))
        self._cast()

    def _cast(self) -> None:
        self.p = {k: np.ascontiguousarray(v, np.float32) for k, v in self.p.items()}

    def _run(self, x: np.ndarray, way: str, keep: bool = False) -> tuple[np.ndarray, list]:
        """States after each step, of ``x`` (steps by rows), and what a backward pass needs."""
        h, n = self.hidden, x.shape[1]
        table, u, bias = self.p["in" + way], self.p["re" + way], self.p["bias" + way]
        state = np.zeros((n, h), np.float32)
        states = np.empty((len(x), n, h), np.float32)
        kept = []
        for t, now in enumerate(x):
            given, back = table[now], state @ u
            gates = np.tanh(0.5 * (given[:, : 2 * h] + back[:, : 2 * h])) * 0.5 + 0.5
            z, r = gates[:, :h], gates[:, h:]
            inner = back[:, 2 * h :] + bias
            fresh = np.tanh(given[:, 2 * h :] + r * inner)
            if keep:
                kept.append((state, z, r, inner, fresh))
            state = fresh + z * (state - fresh)
            states[t] = state
        return states, kept

    def positions(self, x: np.ndarray) -> np.ndarray:
        """Probabilities of each language at each position of ``x`` (rows by steps): steps, rows, languages."""
        steps = np.ascontiguousarray(x.T)
        h = self.hidden
        logits = self._run(steps, "f")[0] @ self.p["out"][:h] + self._run(steps[::-1], "b")[0][::-1] @ self.p["out"][h:]
        logits += self.p["base"]
        logits -= logits.max(axis=2, keepdims=True)
        np.exp(logits, out=logits)
        return logits / logits.sum(axis=2, keepdims=True)

    def _back(self, x: np.ndarray, kept: list, pull: np.ndarray, way: str, grads: dict) -> None:
        """Backpropagation through time of ``pull``, the loss's slope at every state."""
        h, u = self.hidden, self.p["re" + way]
        later = np.zeros_like(pull[0])
        g_in, g_re = np.zeros((256, 3 * h), np.float32), np.zeros_like(u)
        g_bias = np.zeros(h, np.float32)
        for t in range(len(x) - 1, -1, -1):
            before, z, r, inner, fresh = kept[t]
            d = pull[t] + later
            d_fresh = d * (1 - z) * (1 - fresh * fresh)
            d_z = d * (before - fresh) * z * (1 - z)
            d_r = d_fresh * inner * r * (1 - r)
            d_inner = d_fresh * r
            given = np.concatenate([d_z, d_r, d_fresh], axis=1)
            back = np.concatenate([d_z, d_r, d_inner], axis=1)
            np.add.at(g_in, x[t], given)
            g_re += before.T @ back
            g_bias += d_inner.sum(axis=0)
            later = d * z + back @ u.T
        grads["in" + way], grads["re" + way], grads["bias" + way] = g_in, g_re, g_bias

    def step(self, x: np.ndarray, langs: np.ndarray) -> tuple[float, dict]:
        """Mean loss over the positions of ``x`` that hold text, and its slopes."""
        h, steps = self.hidden, np.ascontiguousarray(x.T)
        forward, kept_f = self._run(steps, "f", True)
        backward, kept_b = self._run(steps[::-1], "b", True)
        both = np.concatenate([forward, backward[::-1]], axis=2)
        logits = both @ self.p["out"] + self.p["base"]
        logits -= logits.max(axis=2, keepdims=True)
        prob = np.exp(logits)
        prob /= prob.sum(axis=2, keepdims=True)
        mask = (steps > 0)[:, :, None] / max(1, (steps > 0).sum())
        loss = -(np.log(prob[:, np.arange(len(langs)), langs] + 1e-9) * mask[:, :, 0]).sum()
        prob[:, np.arange(len(langs)), langs] -= 1
        d = (prob * mask).astype(np.float32)
        grads = {"out": np.tensordot(both, d, ([0, 1], [0, 1])), "base": d.sum(axis=(0, 1))}
        pull = d @ self.p["out"].T
        self._back(steps, kept_f, np.ascontiguousarray(pull[:, :, :h]), "f", grads)
        self._back(steps[::-1], kept_b, np.ascontiguousarray(pull[::-1, :, h:]), "b", grads)
        return float(loss), grads

    def fit(self, x: np.ndarray, langs: np.ndarray, passes: int = 10, batch: int = 64, rate: float = 0.02, seed: int = 4) -> ByteBiGru:
        """Adam over seeded batches."""
        draw = np.random.default_rng(seed)
        one = {k: np.zeros_like(v) for k, v in self.p.items()}
        two = {k: np.zeros_like(v) for k, v in self.p.items()}
        t = 0
        for _ in range(passes):
            order = draw.permutation(len(x))
            for k in range(0, len(x), batch):
                _, grads = self.step(x[order[k : k + batch]], langs[order[k : k + batch]])
                norm = np.sqrt(sum(float((g * g).sum()) for g in grads.values()))
                t += 1
                for name, g in grads.items():
                    g = g * min(1.0, 1.0 / (norm + 1e-9))
                    one[name] += 0.1 * (g - one[name])
                    two[name] += 0.01 * (g * g - two[name])
                    move = one[name] / (1 - 0.9**t) / (np.sqrt(two[name] / (1 - 0.99**t)) + 1e-8)
                    self.p[name] -= (rate / (1 + t / 200) * move).astype(np.float32)
        return self

    def pooled(self, texts: list[bytes], rows: int = 2048) -> np.ndarray:
        """Mean probabilities over all positions of each text."""
        each = [_windows(x) for x in texts]
        owner = np.repeat(np.arange(len(texts)), [len(w) for w in each])
        out = np.zeros((len(texts), len(self.langs)))
        x = np.concatenate(each) if each else np.empty((0, SPAN), np.uint8)
        for k in range(0, len(x), rows):
            part = x[k : k + rows]
            prob = (self.positions(part) * (part.T > 0)[:, :, None]).sum(axis=0)
            np.add.at(out, owner[k : k + rows], prob)
        return out / np.maximum(out.sum(axis=1, keepdims=True), 1e-9)


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 0, F.lit(True))


def sample(docs: DataFrame, per_lang: int = 150, windows: int = 4, seed: int = 1) -> DataFrame:
    """``lang``, ``w``: up to ``windows`` windows of bytes, at seeded places, of about ``per_lang`` learnable documents of each
    language; a fixed threshold on a hash of the document per language. Windows are cut where the texts are, equal ones count once.
    """
    fair = documents(docs, "doc_id", "text", "lang").where(~held_out(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}"))
    counts = fair.groupBy("lang").agg(F.count("*").alias("n")).withColumnRenamed("lang", "_lang")
    chance = F.shiftrightunsigned(F.xxhash64("doc_id", "text"), 11) / float(1 << 53)

    @F.arrow_udf("binary")
    def cut(texts: pa.Array) -> pa.Array:
        out = []
        for x in texts.cast(pa.large_binary()):
            raw = x.as_py()
            every = _windows(raw)
            draw = np.random.default_rng([seed, zlib.crc32(raw)])
            out.append(every[draw.permutation(len(every))[:windows]].tobytes())
        return pa.array(out, pa.binary())

    return (
        fair.join(F.broadcast(counts), F.col("lang") == F.col("_lang"))
        .where(chance * F.col("n") < per_lang)
        .select("lang", cut(F.col("text")).alias("w"))
        .distinct()
    )


def train(docs: DataFrame, per_lang: int = 150, windows: int = 4, seed: int = 1) -> ByteBiGru | None:
    """The network fitted to the windows of :func:`sample`, a bounded number of bytes per language."""
    rows = sorted((r["lang"], bytes(r["w"])) for r in sample(docs, per_lang, windows, seed).collect())
    langs = sorted({lang for lang, _ in rows})
    if not langs:
        return None
    x = [np.frombuffer(w, np.uint8).reshape(-1, SPAN) for _, w in rows]
    y = [langs.index(lang) for (lang, _), part in zip(rows, x, strict=True) for _ in part]
    return ByteBiGru(langs).fit(np.concatenate(x), np.array(y))


def predict(docs: DataFrame, model: ByteBiGru | None) -> DataFrame:
    """Per row: ``doc_id``, ``held_out``, ``lang_pred``, ``score``."""
    rows = documents(docs, "doc_id", "text")
    out = [F.col("doc_id"), held_out(F.col("doc_id")).alias("held_out")]
    if model is None:
        return rows.select(*out, F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"))
    get = shipped(docs.sparkSession, model)

    @F.arrow_udf("lang string, score double")
    def run(texts: pa.Array) -> pa.Array:
        m, langs, scores = get(), [], []
        texts = texts.cast(pa.large_binary())
        start = 0
        while start < len(texts):  # about 4 MB at a time
            stop, held = start, 0
            while stop < len(texts) and held < 4 << 20:
                held += len(texts[stop].as_py() or b"")
                stop += 1
            prob = m.pooled([x.as_py() or b"" for x in texts[start:stop]])
            langs += [m.langs[k] for k in prob.argmax(axis=1)]
            scores += prob.max(axis=1).clip(0, 1).tolist()
            start = stop
        return pa.StructArray.from_arrays([pa.array(langs, pa.string()), pa.array(scores, pa.float64())], names=["lang", "score"])

    said = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))
    return rows.withColumn("_m", run(F.col("text"))).select(
        *out,
        F.when(said, F.col("_m.lang")).otherwise("und").alias("lang_pred"),
        F.when(said, F.col("_m.score")).otherwise(0.0).alias("score"),
    )
