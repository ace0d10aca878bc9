"""Model fitting in one executor task over a bounded sample, and the pieces that the classifiers share."""

from __future__ import annotations

import pickle
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame

from .common import trimmed


def fit_in_task(sample: DataFrame, fit: Callable[[list[tuple]], object]) -> object:
    """fit(rows) in one task; `sample` has a bounded number of rows, sorted here so that every run fits the same model."""

    def run(batches):
        rows = [r for b in batches for r in zip(*(c.to_pylist() for c in b.columns), strict=True)]
        rows.sort(key=lambda r: tuple((x is None, x) for x in r))
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(fit(rows))], pa.binary())], names=["model"])

    got = sample.repartition(1).mapInArrow(trimmed(run), "model binary").collect()
    return pickle.loads(bytes(got[0]["model"])) if got else fit([])


def hash_order(doc_id: object) -> tuple[int, str]:
    """A sort key that is fixed for an id and tells nothing of its place."""
    return xxhash.xxh3_64_intdigest(str(doc_id).encode()), str(doc_id)


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 50) -> np.ndarray:
    """Weights and, last, the intercept of a logistic regression, by Newton's method."""
    X = np.c_[x, np.ones(len(y))]
    w = np.zeros(X.shape[1])
    if not len(y):
        return w
    penalty = ridge * np.r_[np.ones(X.shape[1] - 1), 1e-3]
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(X @ w, -30, 30)))
        step = np.linalg.solve((X * (p * (1 - p))[:, None]).T @ X + np.diag(penalty) + 1e-9 * np.eye(len(w)), X.T @ (p - y) + penalty * w)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def logistic(z):
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))
