"""A bounded, reproducible sample of labelled rows with their feature vectors."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blocktrail.llm.common import arrow_map, utf8
from blocktrail.llm.textfeatures import SIZE, features


def labelled_features(docs: DataFrame, labels: DataFrame, rows: int, label: str = "quality", usable: Column | None = None, id_col: str = "doc_id", text_col: str = "text") -> tuple[np.ndarray, np.ndarray]:
    """(features, 0/1 labels) of at most `rows` labelled documents, those first by the MD5 of their id.

    Ids whose labels disagree or are null are left out; of rows that repeat an id the one of the smallest text is taken.
    """
    told = labels.select(F.col("doc_id").cast("bigint").alias("id"), F.col(label).cast("int").alias("y")).where(F.col("y").isin(0, 1) & F.col("id").isNotNull())
    told = told.where(usable) if usable is not None else told
    told = told.groupBy("id").agg(F.min("y").alias("y"), F.max("y").alias("z")).where("y = z").select("id", "y")
    # size bound: the number of rows is a parameter
    chosen = F.broadcast(told.orderBy(F.md5(F.col("id").cast("string")), "id").limit(rows))
    texts = docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t")).join(chosen, "id").groupBy("id").agg(F.min("y").alias("y"), F.min("t").alias("t"))

    def vectors(batch: pa.RecordBatch) -> dict:
        return {"id": batch.column(0), "y": batch.column(1), "x": [features(t).tobytes() for t in batch.column(2).to_pylist()]}

    found = sorted(arrow_map(texts.select("id", "y", "t"), vectors, "id bigint, y int, x binary").collect())
    x = np.stack([np.frombuffer(r.x, dtype=np.float32) for r in found]) if found else np.zeros((0, SIZE), dtype=np.float32)
    return x, np.array([r.y for r in found], dtype=np.float32)
