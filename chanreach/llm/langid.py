"""Language identification by a bidirectional gated recurrent network over bytes.

The network reads stretches of bytes without blanks (long ones in pieces), labels every byte position with a language
distribution, and a document's distribution is the mean over its positions in words that have a letter. It is trained here
in numpy, by backpropagation through time, on a bounded sample of labelled documents. Since a stretch is read without its
neighbours, each distinct one is read once per worker and remembered, which changes no result.

Defined cases: null texts and texts without a letter are ``und`` with score 0; without any labelled row everything else is
``und`` too; with one language everything else has it; texts of any length are read whole; repeated rows are predicted
each; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chanreach.session import ship

from .common import Places, id_crc, lower_words, map_frames, memo

PIECE = 24
UNDETERMINED = "und"


def _has_letter(word: bytes) -> bool:
    return word.isalpha() or any(c.isalpha() for c in word.decode("utf-8", "surrogatepass"))


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * np.tanh(0.5 * x) + 0.5


@dataclass
class Direction:
    """A gated recurrent layer; ``table`` holds each byte's input to the update, reset and candidate gates."""

    table: np.ndarray
    state: np.ndarray

    @property
    def width(self) -> int:
        return self.state.shape[0]

    def forward(self, x: np.ndarray, keep: bool = False):
        """States after each step for x[batch, steps]; with ``keep``, what the backward pass needs."""
        n, steps, w = len(x), x.shape[1], self.width
        h = np.zeros((n, w), np.float32)
        out, saved = np.empty((steps, n, w), np.float32), []
        for t in range(steps):
            a = self.table[x[:, t]]
            u = h @ self.state
            gates = _sigmoid(a[:, : 2 * w] + u[:, : 2 * w])
            z, r = gates[:, :w], gates[:, w:]
            c = np.tanh(a[:, 2 * w :] + r * u[:, 2 * w :])
            new = c + z * (h - c)
            if keep:
                saved.append((h, z, r, c, u[:, 2 * w :]))
            out[t] = h = new
        return out, saved

    def backward(self, x: np.ndarray, saved: list, grad: np.ndarray):
        w = self.width
        d_table, d_state = np.zeros_like(self.table), np.zeros_like(self.state)
        carry = np.zeros_like(grad[0])
        for t in range(len(saved) - 1, -1, -1):
            h, z, r, c, u = saved[t]
            g = grad[t] + carry
            d_c = g * (1 - z) * (1 - c * c)
            d_z = g * (h - c) * z * (1 - z)
            d_r = d_c * u * r * (1 - r)
            d_in = np.concatenate([d_z, d_r, d_c], 1)
            np.add.at(d_table, x[:, t], d_in)
            d_u = np.concatenate([d_z, d_r, d_c * r], 1)
            d_state += h.T @ d_u
            carry = g * z + d_u @ self.state.T
        return d_table, d_state


@dataclass
class Model:
    languages: list[str]
    ahead: Direction
    back: Direction
    out: np.ndarray
    bias: np.ndarray

    def positions(self, x: np.ndarray) -> np.ndarray:
        """Language distribution at every position of x[batch, steps]: [batch, steps, languages]."""
        f, _ = self.ahead.forward(x)
        b, _ = self.back.forward(x[:, ::-1])
        logit = f @ self.out[: self.ahead.width] + b[::-1] @ self.out[self.ahead.width :] + self.bias
        logit -= logit.max(-1, keepdims=True)
        p = np.exp(logit)
        p /= p.sum(-1, keepdims=True)
        return p.transpose(1, 0, 2)

    def word_sums(self, stretches: list[bytes], batch: int = 4096) -> np.ndarray:
        """For each stretch, its distribution summed over positions, and in the last column their number."""
        out = np.zeros((len(stretches), len(self.languages) + 1), np.float32)
        pieces: dict[int, list[tuple[int, bytes]]] = {}
        for i, w in enumerate(stretches):
            if not _has_letter(w):
                continue
            for k in range(0, len(w), PIECE):
                part = w[k : k + PIECE]
                pieces.setdefault(len(part), []).append((i, part))
        for n, rows in pieces.items():
            for k in range(0, len(rows), batch):
                part = rows[k : k + batch]
                x = np.frombuffer(b"".join(p for _, p in part), np.uint8).reshape(-1, n)
                own = np.fromiter((i for i, _ in part), np.int64, len(part))
                np.add.at(out, (own, slice(0, -1)), self.positions(x).sum(1))
                np.add.at(out, (own, -1), n)
        return out


def train(texts: list[tuple[str, str]], *, width: int = 16, words_per_language: int = 15_000, epochs: int = 5, batch: int = 192, seed: int = 11) -> Model | None:
    """A model from (text, language) pairs; None without any. Backpropagation through time with adaptive steps."""
    languages = sorted({lang for _, lang in texts})
    if not languages:
        return None
    rng = np.random.default_rng(seed)
    by_length: dict[int, list[tuple[bytes, int]]] = {}
    for k, lang in enumerate(languages):
        found = [w for t, own in texts if own == lang for w in lower_words(t) if _has_letter(w)]
        pick = rng.permutation(len(found))[:words_per_language]
        for i in pick:
            data = found[i][:PIECE]
            by_length.setdefault(len(data), []).append((data, k))
    w, n_lang = width, len(languages)
    make = lambda: Direction((rng.standard_normal((256, 3 * w)) * 0.3).astype(np.float32), (rng.standard_normal((w, 3 * w)) / np.sqrt(w)).astype(np.float32))
    m = Model(languages, make(), make(), (rng.standard_normal((2 * w, n_lang)) / np.sqrt(2 * w)).astype(np.float32), np.zeros(n_lang, np.float32))
    if n_lang == 1:
        return m
    params = [m.ahead.table, m.ahead.state, m.back.table, m.back.state, m.out, m.bias]
    first, second = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    step, groups = 0, []
    for n, rows in sorted(by_length.items()):
        x = np.frombuffer(b"".join(d for d, _ in rows), np.uint8).reshape(-1, n)
        groups.append((x, np.array([k for _, k in rows])))
    for epoch in range(epochs):
        todo = []
        for g, (x, _) in enumerate(groups):
            order = rng.permutation(len(x))
            todo += [(g, order[k : k + batch]) for k in range(0, len(order), batch)]
        rng.shuffle(todo)
        rate = 0.01 * (1 - epoch / (epochs + 1))
        for g, pick in todo:
            x, y = groups[g][0][pick], groups[g][1][pick]
            f, kept_f = m.ahead.forward(x, True)
            b, kept_b = m.back.forward(x[:, ::-1], True)
            both = np.concatenate([f, b[::-1]], -1)
            logit = both @ m.out + m.bias
            logit -= logit.max(-1, keepdims=True)
            p = np.exp(logit)
            p /= p.sum(-1, keepdims=True)
            p[:, np.arange(len(y)), y] -= 1
            p /= p.shape[0] * p.shape[1]
            flat = p.reshape(-1, n_lang)
            d_out, d_bias = both.reshape(-1, 2 * w).T @ flat, flat.sum(0)
            d_both = p @ m.out.T
            grads = [*m.ahead.backward(x, kept_f, d_both[..., :w]), *m.back.backward(x[:, ::-1], kept_b, d_both[::-1, :, w:]), d_out, d_bias]
            norm = np.sqrt(sum(float((q * q).sum()) for q in grads))
            step += 1
            for q, v, a, s in zip(params, grads, first, second):
                v = v / max(1.0, norm)
                a += 0.1 * (v - a)
                s += 0.01 * (v * v - s)
                q -= rate * (a / (1 - 0.9**step)) / (np.sqrt(s / (1 - 0.99**step)) + 1e-8)
    return m


def train_texts(docs: DataFrame, learn: Column, *, per_language: int = 300, windows: int = 60_000, chars: int = 1500) -> list[tuple[str, str]]:
    """A window of at most ``chars`` characters from at most ``per_language`` documents of each language: all that
    reaches the driver. Many languages share ``windows``, each has one at least; none is left out."""
    rows = docs.where(F.col("text").isNotNull() & F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & learn)
    counts = rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).withColumnRenamed("lang", "own")
    each = min(per_language, max(1, windows // max(1, counts.count())))
    # the documents of least hash; of a large language only a share of hashes is looked at, some times what is needed
    place = F.xxhash64("doc_id").bitwiseAND(F.lit((1 << 60) - 1))
    few = rows.select("doc_id", F.col("lang").alias("own"), place.alias("place")).join(counts, "own")
    few = few.where(F.col("place") <= F.lit(float(1 << 60)) * F.lit(8.0 * each) / F.col("n"))
    order = Window.partitionBy("own").orderBy("place", "doc_id")
    pick = few.select("doc_id", "own", "place").distinct().withColumn("k", F.row_number().over(order)).where(F.col("k") <= each).select("doc_id", "own")
    at = F.pmod(F.xxhash64("doc_id"), F.greatest(F.length("text") - chars, F.lit(1))).cast("int") + 1
    got = rows.join(F.broadcast(pick), "doc_id").where("lang = own").groupBy("doc_id", "lang").agg(F.min(F.substring("text", at, F.lit(chars))).alias("t"))
    return [(r["t"], r["lang"]) for r in got.orderBy("doc_id", "lang").collect()]


_MEMO_BYTES = 24 << 20


def pool(texts: list[str | None], model: Model, name: str) -> tuple[list[str], np.ndarray]:
    """(language, score) of whole texts. ``name`` tells models apart in the worker's memory."""
    index, held = memo(f"langid-{name}", lambda: (Places(), [np.zeros((0, len(model.languages) + 1), np.float32)]))
    split = [lower_words(t) if t else [] for t in texts]
    if index.held > _MEMO_BYTES:
        index.clear()
        held[0] = held[0][:0]
    n = np.array([len(s) for s in split])
    ids = np.fromiter(map(index.__getitem__, chain.from_iterable(split)), np.int64, int(n.sum()))
    if index.new:
        held[0] = np.concatenate([held[0], model.word_sums(index.taken())])
    edge = np.concatenate([[0], np.cumsum(n)])
    sums = np.zeros((len(ids) + 1, held[0].shape[1]))
    np.cumsum(held[0][ids], axis=0, dtype=np.float64, out=sums[1:])
    total = sums[edge[1:]] - sums[edge[:-1]]
    seen = total[:, -1] > 0.5
    p = total[:, :-1] / np.maximum(total[:, -1:], 1.0)
    best = p.argmax(1)
    score = np.where(seen, p[np.arange(len(p)), best], 0.0).clip(0.0, 1.0)
    return [model.languages[k] if s else UNDETERMINED for k, s in zip(best, seen)], score


PREDICTED = "doc_id long, held_out boolean, lang_pred string, score double"


def _trained(docs: DataFrame, learn: Column):
    ship(docs.sparkSession)
    model = train(train_texts(docs, learn))
    return docs.sparkSession.sparkContext.broadcast((model, f"{id(model)}-{docs.sparkSession.sparkContext.applicationId}-{np.random.default_rng().integers(1 << 60)}"))


def identify(docs: DataFrame, *, fold: int = 0, folds: int = 5) -> DataFrame:
    """One row of PREDICTED per document; learns from labelled rows outside fold ``fold``."""
    held = F.pmod(id_crc(), F.lit(folds)) == fold
    spread = _trained(docs, ~held)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model, name = spread.value
        for pdf in batches:
            lang, score = predicted(pdf["text"].tolist(), model, name)
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "held_out": pdf["held_out"], "lang_pred": lang, "score": score})

    return map_frames(docs.select("doc_id", held.alias("held_out"), "text"), run, PREDICTED)


def predicted(texts: list[str | None], model: Model | None, name: str, batch: int = 1024) -> tuple[list[str], np.ndarray]:
    if model is None:
        return [UNDETERMINED] * len(texts), np.zeros(len(texts))
    out = [pool(texts[k : k + batch], model, name) for k in range(0, len(texts), batch)]
    return [x for langs, _ in out for x in langs], np.concatenate([s for _, s in out]) if out else np.zeros(0)


def accepted(docs: DataFrame, *, least: float = 0.3, fold: int = 0, folds: int = 5) -> DataFrame:
    """``docs`` without the rows that have no language or one below ``least``; ``lang`` becomes the prediction."""
    spread = _trained(docs, F.pmod(id_crc(), F.lit(folds)) != fold)

    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, name = spread.value
        for b in (whole.slice(k, 1024) for whole in batches for k in range(0, whole.num_rows, 1024)):
            lang, score = predicted(b.column(names.index("text")).to_pylist(), model, name)
            columns = [pa.array(lang) if c == "lang" else b.column(i) for i, c in enumerate(names)]
            keep = pa.array([x != UNDETERMINED and s >= least for x, s in zip(lang, score)], pa.bool_())
            yield pa.RecordBatch.from_arrays(columns, names=names).filter(keep)

    return docs.mapInArrow(run, docs.schema)
