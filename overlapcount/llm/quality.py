"""Quality: a linear support vector machine over naive Bayes log-count ratios of byte n-grams.

A document is the set of its hashed byte n-grams of 1 to 4 bytes. Each n-gram present counts its log ratio
of class frequencies; vectors have length one. Dual coordinate descent fits the hinge loss, and a
logistic curve over the margins gives scores.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .batches import map_slices, schema_of, utf8
from .folds import labelled_sample

#: Labelled rows of a class that the model is fitted on, bits of the feature hash, largest n-gram.
PER_CLASS, BITS, GRAMS = 1500, 17, 4
SMOOTH, COST, PASSES, MIX = 1.0, 1.0, 30, 0.75


class Grams:
    """Hashed n-gram sets of the texts of a slice."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, bits: int = BITS):
        self.offsets, self.bits, self.codes = offsets.tolist(), bits, []
        whole = data.astype(np.uint32)
        code = np.zeros(len(data), np.uint32)
        for n in range(1, GRAMS + 1):
            code = (code[: len(data) - n + 1] << np.uint32(8)) | whole[n - 1 :] if len(data) >= n else code[:0]
            self.codes.append(((code + np.uint32(n * 0x61C88647 & 0xFFFFFFFF)) * np.uint32(0x9E3779B1)) >> np.uint32(32 - bits))
        self.seen = np.zeros(1 << bits, bool)

    def __len__(self) -> int:
        return len(self.offsets) - 1

    def of(self, i: int) -> np.ndarray:
        a, b = self.offsets[i], self.offsets[i + 1]
        for n, codes in enumerate(self.codes, 1):
            if b - a >= n:
                self.seen[codes[a : b - n + 1]] = True
        out = np.flatnonzero(self.seen)
        self.seen[out] = False
        return out


class SupportVectors:
    """Weights over the hash space, and the logistic curve from margin to score."""

    def __init__(self, rows: list[np.ndarray], y: np.ndarray, size: int = 1 << BITS):
        self.weights, self.bias, self.slope, self.shift = np.zeros(size), 0.0, 0.0, 0.0
        counts = [SMOOTH + np.bincount(np.concatenate([r for r, k in zip(rows, y, strict=True) if k == c] or [np.zeros(0, int)]), minlength=size) for c in (0, 1)]
        if min((y == 0).sum(), (y == 1).sum()) == 0:
            self.shift = float(np.log((1 + (y == 1).sum()) / (1 + (y == 0).sum())))
            return
        # shares of documents, not of all n-grams: an n-gram that both classes always have weighs nothing
        ratio = np.log(counts[1] / (2 * SMOOTH + (y == 1).sum())) - np.log(counts[0] / (2 * SMOOTH + (y == 0).sum()))
        values = [ratio[r] / max(1e-9, np.linalg.norm(ratio[r])) for r in rows]
        w, sign, alpha = np.zeros(size + 1), np.where(y == 1, 1.0, -1.0), np.zeros(len(rows))
        cost = COST * len(y) / (2 * np.where(y == 1, (y == 1).sum(), (y == 0).sum()))
        rng = np.random.default_rng(42)
        for _ in range(PASSES):
            for i in rng.permutation(len(rows)):
                gradient = sign[i] * (w[rows[i]] @ values[i] + w[size]) - 1
                new = min(max(alpha[i] - gradient / 2, 0.0), cost[i])
                if new != alpha[i]:
                    step = (new - alpha[i]) * sign[i]
                    w[rows[i]] += step * values[i]
                    w[size] += step
                    alpha[i] = new
        self.ratio, self.bias = ratio, w[size]
        self.weights = MIX * w[:size] + (1 - MIX) * np.abs(w[:size]).mean()
        self.curve(np.array([self.margin(r) for r in rows]), y)

    def margin(self, row: np.ndarray) -> float:
        r = self.ratio[row]
        return float(r @ self.weights[row] / max(1e-9, np.linalg.norm(r)) + self.bias) if len(row) else self.bias

    def curve(self, margins: np.ndarray, y: np.ndarray) -> None:
        """Newton steps for the two parameters of the logistic curve, with smoothed targets and balanced classes."""
        n1, n0 = (y == 1).sum(), (y == 0).sum()
        target = np.where(y == 1, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
        x, p = np.stack([margins, np.ones(len(y))], 1), np.array([1.0, 0.0])
        weight = np.where(y == 1, 0.5 / n1, 0.5 / n0)
        for _ in range(25):
            q = 1 / (1 + np.exp(-np.clip(x @ p, -30, 30)))
            hessian = (x * (weight * q * (1 - q))[:, None]).T @ x + 1e-6 * np.eye(2)
            p = p - np.linalg.solve(hessian, x.T @ (weight * (q - target)))
        self.slope, self.shift = float(p[0]), float(p[1])

    def score(self, row: np.ndarray) -> float:
        z = self.shift + (self.slope * self.margin(row) if self.slope else 0.0)
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def features(rows: DataFrame, keep: list[str]) -> DataFrame:
    """The columns ``keep`` and ``grams``, the hashed n-gram set of each text as little-endian 32-bit integers."""

    def make():
        def kernel(part: pa.RecordBatch) -> list:
            grams = Grams(*utf8(part.column("text")))
            return [*[part.column(c) for c in keep], pa.array([grams.of(i).astype("<i4").tobytes() for i in range(len(grams))], pa.binary())]

        return kernel

    return map_slices(rows.select(*keep, "text"), make, schema_of(rows, keep, "grams binary"))


def fit(docs: DataFrame, labels: DataFrame, train: Column, label: str = "quality", per_class: int = PER_CLASS) -> SupportVectors:
    """The model from about ``per_class`` labelled rows of each class among those that ``train`` (over labels) admits."""
    sample, _ = labelled_sample(labels, label, train, per_class)
    rows = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id")
    got = sorted((r.y, r.doc_id, bytes(r.grams)) for r in features(rows, ["doc_id", "y"]).collect())
    return SupportVectors([np.frombuffer(g, "<i4") for *_, g in got], np.array([y for y, *_ in got]))


def score(docs: DataFrame, model: SupportVectors) -> DataFrame:
    """The rows of ``docs`` with ``score`` (0 to 1) and ``predicted``; null texts score as empty ones.

    Repeated rows stay; columns of these two names are replaced. A model of one class or none gives
    every text the smoothed share of label 1.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)
    names = [c for c in docs.columns if c not in ("score", "predicted")]

    def make():
        def kernel(part: pa.RecordBatch) -> list:
            grams = Grams(*utf8(part.column("text")))
            scores = np.array([held.value.score(grams.of(i)) for i in range(len(grams))])
            return [*[part.column(c) for c in names], pa.array(scores), pa.array((scores >= 0.5).astype(np.int32))]

        return kernel

    return map_slices(docs.select(*names), make, schema_of(docs, names, "score double, predicted int"))
