"""Quality classifier: a support vector machine on naive Bayes features.

Indicators of word and punctuation n-grams are scaled by the log ratio of their class counts; a linear
hinge-loss model is fitted to them by dual coordinate descent, and a logistic curve, fitted to the margins of
rows that the machine has not seen, turns margins into scores.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import LOWER, labelled_sample, map_columns, texts_of
from .models import fit_in_task, fit_logistic, logistic
from zlib import crc32

DIMS = 1 << 18
_TOKEN = re.compile(rb"[0-9a-z\x80-\xff]+|[^\x00-\x20\x7f0-9a-z\x80-\xff]+")
_MASK = np.uint64(DIMS - 1)


class _Ids(dict):
    """Token to hash, kept for at most `most` tokens."""

    def __init__(self, most: int = 1 << 17) -> None:
        super().__init__()
        self.most = most

    def __missing__(self, token: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
        h = self[token] = crc32(token) + 1
        return h


def features(text: bytes | None, ids: dict) -> np.ndarray:
    """The distinct hashed 1- and 2-grams of the whole text, and one for the number, in powers of two, of words that follow themselves."""
    tokens = _TOKEN.findall((text or b"").translate(LOWER))
    if not tokens:
        return np.zeros(0, np.int32)
    h = np.fromiter(map(ids.__getitem__, tokens), np.uint64, len(tokens))
    one = (h * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(40)
    two = ((h[:-1] * np.uint64(0xC2B2AE3D27D4EB4F)) ^ (h[1:] * np.uint64(0x165667B19E3779F9))) >> np.uint64(40)
    again = np.uint64(int((h[1:] == h[:-1]).sum()).bit_length())
    return np.unique(np.r_[one, two, again] & _MASK).astype(np.int32)


def dual_coordinate_descent(rows: list[np.ndarray], values: np.ndarray, y: np.ndarray, cost: np.ndarray, rounds: int = 20, seed: int = 7) -> np.ndarray:
    """Weights (bias last) of the hinge-loss machine; row i has values[rows[i]] at rows[i]; y is -1 or 1, cost its bound."""
    rng = np.random.default_rng(seed)
    w, bias = np.zeros(len(values)), 0.0
    alpha = np.zeros(len(y))
    scale = [1 / max(1e-9, np.sqrt((values[r] ** 2).sum())) for r in rows]  # rows of unit length
    for _ in range(rounds):
        worst = 0.0
        for i in rng.permutation(len(y)):
            r = rows[i]
            v = values[r] * scale[i]
            g = y[i] * (w[r] @ v + bias) - 1
            new = min(max(alpha[i] - g / 2.0, 0.0), cost[i])  # 2: the squared length with the bias feature
            if (d := (new - alpha[i]) * y[i]) != 0.0:
                w[r] += d * v
                bias += d
                alpha[i] = new
                worst = max(worst, abs(d))
        if worst < 1e-3:
            break
    return np.r_[w, bias]


def margin(model: dict, r: np.ndarray) -> float:
    if not len(r):
        return float(model["bias"])
    v = model["ratio"][r]
    return float(model["weight"][r] @ v / max(1e-9, np.sqrt((v**2).sum())) + model["bias"])


def fit(rows: list[tuple], cost: float = 1.0) -> dict:
    """A model from (id, text, y) rows; without both classes, one that scores every text by the prior."""
    ids = _Ids()
    sparse = [features(None if t is None else t.encode(), ids) for _, t, _ in rows]
    y = np.array([1 if q else -1 for *_, q in rows])
    if not (len(y) and (y > 0).any() and (y < 0).any()):
        prior = ((y > 0).sum() + 1) / (len(y) + 2)
        return {"ratio": np.zeros(DIMS), "weight": np.zeros(DIMS), "bias": 0.0, "curve": np.array([0.0, np.log(prior / (1 - prior))])}
    aside = np.arange(len(y)) % 5 == 4 if min((y > 0).sum(), (y < 0).sum()) >= 50 else np.zeros(len(y), bool)
    counts = {}
    for s in (-1, 1):
        counts[s] = np.ones(DIMS)
        for r in (r for r, v, a in zip(sparse, y, aside, strict=True) if v == s and not a):
            counts[s][r] += 1
    ratio = np.log(counts[1] / counts[1].sum()) - np.log(counts[-1] / counts[-1].sum())
    used = np.flatnonzero(~aside)
    share = (y[used] > 0).mean()
    c = np.where(y[used] > 0, cost / (2 * share), cost / (2 * (1 - share)))
    w = dual_coordinate_descent([sparse[i] for i in used], ratio, y[used], c)
    model = {"ratio": ratio, "weight": w[:-1], "bias": w[-1]}
    judge = np.flatnonzero(aside) if aside.any() else used
    m = np.array([margin(model, sparse[i]) for i in judge])
    model["curve"] = fit_logistic(m[:, None], (y[judge] > 0).astype(float))
    return {k: v.astype(np.float32) if k in ("ratio", "weight") else v for k, v in model.items()}


def fit_quality(docs: DataFrame, labels: DataFrame, rows: int = 6000, label: str = "quality", id_col: str = "doc_id", text_col: str = "text") -> dict:
    """A model from at most `rows` labelled documents outside the held-out part."""
    return fit_in_task(labelled_sample(docs, labels, label, rows, id_col, text_col), fit)


def score_quality(docs: DataFrame, model: dict, out: str = "quality_score", text_col: str = "text") -> DataFrame:
    """docs with a score from 0 to 1 of each whole text; null and empty texts get the score of no n-grams."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    known = _Ids()

    def work(batch: pa.RecordBatch):
        model = held.value
        m = np.array([margin(model, features(t, known)) for t in texts_of(batch, text_col)])
        return {out: pa.array(logistic(m * model["curve"][0] + model["curve"][1]), pa.float64())}

    return map_columns(docs, work, {out: T.DoubleType()})
