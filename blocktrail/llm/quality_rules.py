"""Quality rules: base counts, and a calibrated logistic regression over hashed word and character n-grams."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.llm.common import arrow_map, small_batches, utf8
from blocktrail.llm.labelled import labelled_features
from blocktrail.llm.textfeatures import counts, features

#: Most labelled rows that a model is fitted on.
LABELLED_ROWS = 2000
KEEP_AT = 0.5
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50


@dataclass(frozen=True)
class QualityModel:
    weights: np.ndarray
    bias: float
    slope: float
    shift: float

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * (x @ self.weights + self.bias) + self.shift, -40, 40)))


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float, steps: int = 120) -> tuple[np.ndarray, float]:
    """Accelerated gradient descent on the class-balanced logistic loss."""
    n = len(y)
    cost = np.where(y == 1, n / (2 * max(1, y.sum())), n / (2 * max(1, (1 - y).sum()))) / n
    x, cost = x.astype(np.float32, copy=False), cost.astype(np.float32)
    w, b, vw, vb = np.zeros(x.shape[1], np.float32), 0.0, np.zeros(x.shape[1], np.float32), 0.0
    rate = np.float32(4 / (cost * ((x * x).sum(axis=1) + 1)).sum())
    for step in range(steps):
        pull = np.float32(step / (step + 3))
        pw, pb = w + pull * vw, b + pull * vb
        miss = (cost * (1 / (1 + np.exp(-np.clip(x @ pw + pb, -40, 40))) - y)).astype(np.float32)
        nw, nb = pw - rate * (miss @ x + np.float32(ridge) * pw), pb - float(rate * miss.sum())
        vw, vb, w, b = nw - w, nb - b, nw, nb
    return w, b


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1e-4, folds: int = 3) -> QualityModel:
    """Out-of-fold scores give the calibration (a logistic fit of one slope and shift); all rows give the weights.
    Without rows of both classes every text gets a probability of 1, or 0 if all are of class 0."""
    if len(set(y.tolist())) < 2:
        return QualityModel(np.zeros(x.shape[1] or 1), 0.0, 0.0, -40.0 if len(y) and y[0] == 0 else 40.0)
    out = np.zeros(len(y), dtype=np.float64)
    for k in range(folds):
        test = np.arange(len(y)) % folds == k
        if len(set(y[~test].tolist())) == 2:
            w, b = _logistic(x[~test], y[~test], ridge)
            out[test] = x[test] @ w + b
    slope, shift = 1.0, 0.0
    soft = np.where(y == 1, (y.sum() + 1) / (y.sum() + 2), 1 / ((1 - y).sum() + 2))
    for _ in range(50):  # Newton steps
        p = 1 / (1 + np.exp(-np.clip(slope * out + shift, -40, 40)))
        g, h = np.array([((p - soft) * out).sum(), (p - soft).sum()]), p * (1 - p) + 1e-9
        step = np.linalg.solve(np.array([[(h * out * out).sum(), (h * out).sum()], [(h * out).sum(), h.sum()]]) + 1e-6 * np.eye(2), g)
        slope, shift = slope - step[0], shift - step[1]
    w, b = _logistic(x, y, ridge)
    return QualityModel(w.astype(np.float32), float(b), float(max(slope, 0.0)), float(shift))


def train(docs: DataFrame, labels: DataFrame, rows: int = LABELLED_ROWS, id_col: str = "doc_id", text_col: str = "text") -> QualityModel:
    return fit(*labelled_features(docs, labels, rows, id_col=id_col, text_col=text_col))


def score_rules(docs: DataFrame, model: QualityModel, id_col: str = "doc_id", text_col: str = "text", keep_at: float = KEEP_AT) -> DataFrame:
    """(id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, probability, kept) of every whole text.

    A text fails the base rules with fewer than 50 words or with over half of its words in repeated windows of three;
    others are kept if the model's probability is keep_at or more. Null texts count as empty and fail; every input row
    gives one row; an empty table gives none; extra columns are ignored.
    """

    def rows(batch: pa.RecordBatch) -> dict:
        found, vectors = [], []
        for text in batch.column(1).to_pylist():
            known = counts(text)
            found.append(known[0])
            vectors.append(features(text, known))
        made = {name: [f[name] for f in found] for name in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")}
        p = model.probability(np.stack(vectors)) if vectors else np.zeros(0)
        failed = [f["n_words"] < MIN_WORDS or 100 * f["n_repeat_words"] > MAX_REPEAT_PERCENT * f["n_words"] for f in found]
        return {"id": batch.column(0), **made, "base_failed": failed, "probability": p.astype(float), "kept": [bool(q >= keep_at and not f) for q, f in zip(p, failed)]}

    schema = "id bigint, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, probability double, kept boolean"
    return arrow_map(docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t")), rows, schema)


def keep_good(docs: DataFrame, model: QualityModel, keep_at: float = KEEP_AT, text_col: str = "text") -> DataFrame:
    """docs without the rows whose text the rules reject; all columns, no shuffle."""
    names = docs.columns
    at, target = names.index(text_col), docs.schema

    def run(batches):
        for big in batches:
            for start in range(0, big.num_rows, 256):
                batch = big.slice(start, 256)
                keep = []
                for text in batch.column(at).to_pylist():
                    raw = text if isinstance(text, bytes) else str(text if text is not None else "").encode("utf-8", "replace")
                    known = counts(raw)
                    failed = known[0]["n_words"] < MIN_WORDS or 100 * known[0]["n_repeat_words"] > MAX_REPEAT_PERCENT * known[0]["n_words"]
                    keep.append(not failed and bool(model.probability(features(raw, known)[None])[0] >= keep_at))
                yield batch.filter(pa.array(keep, pa.bool_()))

    return small_batches(docs.select(*[F.col(f"`{c}`") for c in names])).mapInArrow(run, target)
