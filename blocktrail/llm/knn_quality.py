"""Quality by nearest neighbours: labelled latent-semantic vectors are broadcast, every text votes among its nearest."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.llm.common import arrow_map, utf8
from blocktrail.llm.labelled import labelled_features
from blocktrail.llm.textfeatures import CHARS, SIZE, WORDS, features

#: Most labelled rows whose vectors are broadcast: rows * (rank + 1) * 4 bytes, 0.8 MB.
LABELLED_ROWS = 3000
RANK, NEIGHBOURS = 64, 25
#: What the shares of a text weigh beside its n-grams.
SHAPE_WEIGHT = 1.5


def fit_space(x: np.ndarray, rank: int = RANK, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    """(idf, axes): inverse document frequencies and the leading right singular directions, by randomised iteration."""
    n = max(1, len(x))
    idf = (np.log((1 + n) / (1 + (x > 0).sum(axis=0))) + 0.2).astype(np.float32)
    idf[CHARS + WORDS :] = SHAPE_WEIGHT
    if not len(x):
        return np.ones(SIZE, dtype=np.float32), np.zeros((SIZE, rank), dtype=np.float32)
    a = x * idf
    basis = np.random.default_rng(seed).standard_normal((a.shape[1], rank + 16)).astype(np.float32)
    for _ in range(4):
        basis = np.linalg.qr(a.T @ (a @ basis))[0]
    _, _, turn = np.linalg.svd(a @ basis, full_matrices=False)
    return idf, (basis @ turn.T[:, :rank]).astype(np.float32)


def _units(x: np.ndarray) -> np.ndarray:
    norm = np.linalg.norm(x, axis=1, keepdims=True)
    return x / np.where(norm > 0, norm, 1)


def vote(x: np.ndarray, idf: np.ndarray, axes: np.ndarray, near: np.ndarray, y: np.ndarray, neighbours: int = NEIGHBOURS) -> np.ndarray:
    """Similarity-weighted share of label 1 among the nearest; of rows tied at the edge the first ones count."""
    prior = float(y.mean()) if len(y) else 0.5
    if not len(y):
        return np.full(len(x), prior)
    cosine = _units((x * idf) @ axes) @ near.T
    k = min(neighbours, len(y))
    edge = -np.partition(-cosine, k - 1, axis=1)[:, k - 1 : k]
    above, tied = cosine > edge, cosine == edge
    near_enough = above | (tied & (np.cumsum(tied, axis=1) <= k - above.sum(axis=1, keepdims=True)))
    weight = np.where(near_enough, np.clip(cosine, 0, None), 0) ** 4
    total = weight.sum(axis=1)
    return np.clip(np.where(total > 1e-9, (weight @ y) / np.where(total > 1e-9, total, 1), prior), 0, 1)


def score_quality(docs: DataFrame, labels: DataFrame, rows: int = LABELLED_ROWS, id_col: str = "doc_id", text_col: str = "text", predict_at: float = 0.7) -> DataFrame:
    """(id, held_out, score, predicted) of every whole text.

    Labels are learnt only from ids whose CRC-32 (of the decimal text) leaves another remainder than 2 by 4; the score
    sees nothing but the text. Cosines with all labelled vectors are exact, in blocks. Null texts count as empty; an
    empty text has no direction and gets the share of label 1; without labels every score is 0.5; repeated rows score
    alike; an empty table gives no rows; extra columns are ignored.
    """
    remainder = F.crc32(F.col("id").cast("string").cast("binary")) % 4
    x, y = labelled_features(docs, labels, rows, usable=remainder != 2, id_col=id_col, text_col=text_col)
    idf, axes = fit_space(x)
    near = _units((x * idf) @ axes).astype(np.float32) if len(y) else np.zeros((0, axes.shape[1]), dtype=np.float32)
    shared = docs.sparkSession.sparkContext.broadcast((idf, axes, near, y))

    def score(batch: pa.RecordBatch) -> dict:
        texts = batch.column(2).to_pylist()
        found = vote(np.stack([features(t) for t in texts]), *shared.value) if texts else np.zeros(0)
        return {"id": batch.column(0), "held_out": batch.column(1), "score": found.astype(float), "predicted": [int(s >= predict_at) for s in found]}

    texts = docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t"))
    texts = texts.select("id", F.coalesce(remainder == 2, F.lit(False)).alias("held_out"), "t")
    return arrow_map(texts, score, "id bigint, held_out boolean, score double, predicted int")
