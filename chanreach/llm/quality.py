"""Naive Bayes support vectors: n-gram indicators scaled by class log-count ratios, then a linear hinge-loss model fitted
by dual coordinate descent.

Indicators are hashed: words and word pairs, word shapes with their pairs and triples, and steps of the share of distinct
word triples and of the length. The classifier is fitted on at most ``sample`` labelled documents, the ones of least id
hash; every document is scored, on its whole text, once per distinct text of a batch.

Defined cases: null and empty texts have only the length indicator; without any label, or with labels of one class, every
score is that class's smoothed share; labels other than 0 and 1 are ignored, of labels that disagree on a document the
larger counts; repeated rows are scored each; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chanreach.session import ship

from .common import Remembered, id_crc, map_frames, memo, words

BITS = 18
_SHAPE = ((re.compile(r"[0-9]+"), "9"), (re.compile(r"[^\W\d_A-Z]+"), "a"), (re.compile(r"[A-Z]+"), "A"))


def _word_code(word: bytes) -> int:
    """Two 32-bit hashes in one number: the word's and its shape's."""
    shape = word.decode("utf-8", "surrogatepass")
    for pattern, to in _SHAPE:
        shape = pattern.sub(to, shape)
    return zlib.crc32(word.lower()) | zlib.crc32(shape.encode("utf-8", "surrogatepass")) << 32


def features(text: str) -> np.ndarray:
    """Sorted distinct indicator ids of a text."""
    ws = words(text)
    known = memo("quality", lambda: Remembered(_word_code))
    c = np.fromiter(map(known.__getitem__, ws), np.uint64, len(ws))
    word, shape = c & np.uint64(0xFFFFFFFF), c >> np.uint64(32)
    parts = [_fold(word, 1), _fold(shape, 2)]
    triples = 1.0
    if len(ws) > 1:
        parts += [_fold(word[:-1] * _K + word[1:], 3), _fold(shape[:-1] * _K + shape[1:], 4)]
    if len(ws) > 2:
        parts.append(_fold((shape[:-2] * _K + shape[1:-1]) * _K + shape[2:], 5))
        t = (word[:-2] * _K + word[1:-1]) * _K + word[2:]
        triples = len(np.unique(t)) / len(t)
    steps = np.array([int(triples * 20), 100 + int(np.log2(len(ws) + 1) * 2)], dtype=np.uint64)
    parts.append(_fold(steps, 6))
    return np.unique(np.concatenate(parts))


#: Odd multipliers that spread hashes.
_K, _SPREAD = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)


def _fold(x: np.ndarray, kind: int) -> np.ndarray:
    h = (x + np.uint64(kind)) * _SPREAD
    h ^= h >> np.uint64(32)
    return ((h * _K) >> np.uint64(64 - BITS)).astype(np.int32)


@dataclass
class Model:
    weight: np.ndarray
    bias: float
    slope: float
    shift: float

    def score(self, ids: np.ndarray) -> float:
        margin = float(self.weight[ids].sum()) / max(1.0, np.sqrt(len(ids))) + self.bias
        return float(1.0 / (1.0 + np.exp(-np.clip(self.slope * margin + self.shift, -35, 35))))


def log_count_ratio(rows: list[np.ndarray], y: np.ndarray, alpha: float = 1.0) -> np.ndarray:
    p, q = np.full(1 << BITS, alpha), np.full(1 << BITS, alpha)
    for ids, label in zip(rows, y):
        (p if label > 0 else q)[ids] += 1
    return np.log(p / p.sum()) - np.log(q / q.sum())


def dual_coordinate_descent(rows, values, y, cost, epochs: int, seed: int):
    """Hinge loss with an L2 penalty, one dual variable at a time; the bias is a feature of value 1."""
    w, b = np.zeros(1 << BITS), 0.0
    dual = np.zeros(len(rows))
    square = np.array([float(v @ v) + 1.0 for v in values])
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            gradient = y[i] * (float(w[rows[i]] @ values[i]) + b) - 1.0
            new = min(max(dual[i] - gradient / square[i], 0.0), cost[i])
            step = (new - dual[i]) * y[i]
            if step:
                w[rows[i]] += step * values[i]
                b += step
                dual[i] = new
    return w, b


def fit(rows: list[np.ndarray], labels: np.ndarray, *, cost: float = 1.0, epochs: int = 12, seed: int = 3) -> Model:
    """A fifth of the rows is kept from the fit to turn margins into probabilities."""
    y = np.where(labels == 1, 1.0, -1.0)
    if not len(rows) or len(set(y)) < 2:
        share = (float((y > 0).sum()) + 1.0) / (len(rows) + 2.0)
        return Model(np.zeros(1 << BITS), 0.0, 0.0, float(np.log(share / (1 - share))))

    def train(pick):
        own, own_y = [rows[i] for i in pick], y[pick]
        ratio = log_count_ratio(own, own_y)
        values = [ratio[r] / max(1.0, np.sqrt(len(r))) for r in own]
        share = (own_y > 0).mean()
        balance = np.where(own_y > 0, 0.5 / max(share, 1e-9), 0.5 / max(1 - share, 1e-9))
        w, b = dual_coordinate_descent(own, values, own_y, cost * balance, epochs, seed)
        return w * ratio, b

    order = np.random.default_rng(seed).permutation(len(rows))
    held, kept = order[: len(rows) // 5], order[len(rows) // 5 :]
    slope, shift = 2.0, 0.0
    if len(held) >= 20 and len(set(y[held])) == 2 and len(set(y[kept])) == 2:
        w, b = train(kept)
        m = np.array([w[rows[i]].sum() / max(1.0, np.sqrt(len(rows[i]))) + b for i in held])
        slope, shift = _platt(m, y[held] > 0)
    w, b = train(order)
    return Model(w, b, slope, shift)


def _platt(margin: np.ndarray, positive: np.ndarray, rounds: int = 60) -> tuple[float, float]:
    n1, n0 = positive.sum(), (~positive).sum()
    goal = np.where(positive, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    x = np.stack([margin, np.ones_like(margin)], 1)
    v = np.array([1.0, 0.0])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ v, -35, 35)))
        h = (x * (p * (1 - p) + 1e-9)[:, None]).T @ x + 1e-3 * np.eye(2)
        step = np.linalg.solve(h, x.T @ (p - goal) + 1e-3 * v)
        v -= np.clip(step, -2, 2)
    return float(max(v[0], 1e-3)), float(v[1])


def train_rows(docs: DataFrame, labels: DataFrame, learn: Column, sample: int) -> tuple[list[np.ndarray], np.ndarray]:
    """Indicators and labels of at most ``sample`` labelled documents; only these come to the driver. Of rows that repeat an id
    the smallest text counts."""
    ship(docs.sparkSession)
    pick = (
        labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & learn)
        .groupBy("doc_id").agg(F.max("quality").alias("y"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    )

    def extract(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"y": pdf["y"], "doc_id": pdf["doc_id"], "ids": [features(x or "").tobytes() for x in pdf["text"]]})

    # at most ``sample`` rows are broadcast
    one = docs.select("doc_id", "text").join(F.broadcast(pick), "doc_id").groupBy("doc_id", "y").agg(F.min("text").alias("text"))
    got = one.mapInPandas(extract, "y int, doc_id long, ids binary").toPandas().sort_values("doc_id", kind="stable")
    return [np.frombuffer(x, dtype=np.int32) for x in got["ids"]], got["y"].to_numpy(dtype=np.int64)


def classify(docs: DataFrame, labels: DataFrame, *, sample: int = 8000, limit: float = 0.7, fold: int = 2, folds: int = 4) -> DataFrame:
    """doc_id, held_out, score, predicted. Learns from rows outside fold ``fold`` of ``folds``."""
    held = (F.pmod(id_crc(), F.lit(folds)) == fold).alias("held_out")
    model = fit(*train_rows(docs, labels, F.pmod(id_crc(), F.lit(folds)) != fold, sample))
    spread = docs.sparkSession.sparkContext.broadcast(model)  # a fixed 2**BITS weights

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = spread.value
        for pdf in batches:
            seen: dict[str, float] = {}
            scores = []
            for text in pdf["text"]:
                text = text or ""
                s = seen.get(text)
                if s is None:
                    s = seen[text] = m.score(features(text))
                scores.append(s)
            s = np.array(scores, dtype=float)
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "held_out": pdf["held_out"], "score": s, "predicted": (s >= limit).astype("int32")})

    return map_frames(docs.select("doc_id", held, "text"), run, "doc_id long, held_out boolean, score double, predicted int")
