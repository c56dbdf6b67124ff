"""Scoring with a fitted model: one Arrow pass, the model broadcast with the function."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.model.encoder import Pool, Precomputed


def _pool(model):
    """Texts or given vectors -> pooled vectors."""
    e = model.spec.encoder
    return e.matrix if isinstance(e, Precomputed) else Pool(e, model.table)


def _kind(model) -> str:
    return "array<double>" if isinstance(model.spec.encoder, Precomputed) else "string"


class _Score:
    def __init__(self, model, threshold: float):
        self.model, self.threshold = model, threshold

    def __call__(self, batches):
        pool = _pool(self.model)
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                logits = self.model.logits(pool(part.column(part.num_columns - 1).to_pylist()))
                e = np.exp(logits - logits.max(1, keepdims=True))
                p = e[:, 1] / e.sum(1)
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(p), pa.array((p >= self.threshold).astype(np.int32))], [*part.schema.names[:-1], "p", "yhat"])


def score(df: DataFrame, model, *, text: str = "text", keep=("doc_id",), threshold: float = 0.5) -> DataFrame:
    """``keep`` columns, ``p`` of class 1 and ``yhat``; null and empty texts are scored as one mask."""
    rows = df.select(*keep, F.col(text).cast(_kind(model)).alias("__text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema[:-1]) + ", p double, yhat int"
    return rows.mapInArrow(_Score(model, threshold), schema)


class _Encode:
    def __init__(self, model):
        self.model = model

    def __call__(self, batches):
        from offlang.model import heads

        pool = _pool(self.model)
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                z, _ = heads.project(self.model.head, pool(part.column(part.num_columns - 1).to_pylist()))
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(list(z.astype(np.float32)), pa.list_(pa.float32()))], [*part.schema.names[:-1], "z"])


def encode(df: DataFrame, model, *, text: str = "text", keep=("doc_id",)) -> DataFrame:
    """``keep`` columns and ``z``, the projected sentence embedding."""
    rows = df.select(*keep, F.col(text).cast(_kind(model)).alias("__text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema[:-1]) + ", z array<float>"
    return rows.mapInArrow(_Encode(model), schema)
