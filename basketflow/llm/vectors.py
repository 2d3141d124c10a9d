"""Embedding columns as packed doubles or floats."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def usable(df: DataFrame, column: str = "embedding") -> DataFrame:
    """Rows whose vector takes part: not null, not zero, without null or non-finite components, of the table's most common
    number of components (the smaller of two equally common)."""
    v = F.col(column)
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    good = df.where(v.isNotNull() & (F.size(v) > 0) & finite & F.exists(v, lambda x: x != 0))
    common = good.groupBy(F.size(v).alias("d")).count().orderBy(F.desc("count"), "d").first()
    return good.where(F.size(v) == (common["d"] if common else 0))


def component_type(df: DataFrame, column: str = "embedding") -> str:
    """numpy's name of the type that keeps the components exactly."""
    return "<f4" if isinstance(df.schema[column].dataType.elementType, T.FloatType) else "<f8"


def matrix(column: pa.Array) -> np.ndarray:
    """A list column (equal lengths, no nulls) as rows."""
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, 0))


def unpacked(column: pa.Array | pa.ChunkedArray, kind: str) -> np.ndarray:
    """Rows of a binary column as doubles."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    rows = column.to_pylist()
    return np.frombuffer(b"".join(rows), dtype=kind).reshape(len(rows), -1).astype(np.float64) if rows else np.zeros((0, 0))


def packed(rows: np.ndarray, kind: str) -> pa.Array:
    rows = np.ascontiguousarray(rows, dtype=kind)
    return pa.array([r.tobytes() for r in rows], pa.binary())
