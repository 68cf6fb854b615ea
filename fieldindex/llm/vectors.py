"""Cleaning of embedding tables, shared by exact and approximate search."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def clean(vectors: DataFrame, key: str = "vec_id", value: str = "embedding") -> DataFrame:
    """key long, v array<double>: rows with an id and a vector free of nulls, NaN and infinities. An id that
    is repeated counts once, with the smallest of its vectors. Vectors of fewer components than others are
    as if filled up with zeros."""
    v = F.col(value).cast("array<double>")
    good = F.col(key).isNotNull() & F.col(value).isNotNull() & ~F.coalesce(F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))), F.lit(True))
    return vectors.where(good).select(F.col(key).cast("long").alias(key), v.alias("v")).groupBy(key).agg(F.min("v").alias("v"))


def matrix(column, width: int) -> np.ndarray:
    """Rows of doubles of an Arrow column of vectors, filled up with zeros to the width; without a Python
    object for any component."""
    whole = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = whole.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    offsets = whole.offsets.to_numpy()
    lengths, starts = np.diff(offsets), offsets[:-1] - offsets[0]
    if len(lengths) and (lengths == width).all():
        return flat.reshape(len(lengths), width)
    out = np.zeros((len(lengths), width))
    row = np.repeat(np.arange(len(lengths)), lengths)
    out[row, np.arange(len(flat)) - np.repeat(starts, lengths)] = flat
    return out
