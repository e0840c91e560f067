"""What the vector operators share: valid vectors, their bytes and numpy views."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def is_valid(embedding: Column) -> Column:
    """Neither null nor zero, and without null or non-finite components."""
    finite = F.forall(embedding, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return F.coalesce(embedding.isNotNull() & finite & F.exists(embedding, lambda x: x != 0), F.lit(False))


def to_matrix(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """Float64 rows of a list column; lengths that differ are an error."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not len(column):
        return np.zeros((0, 0))
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    if len(flat) % len(column) or len(set(column.value_lengths().to_pylist())) > 1:
        raise ValueError("the vectors differ in length")
    return flat.reshape(len(column), -1)


def from_binary(column: pa.Array | pa.ChunkedArray, dtype: str = "<f8") -> np.ndarray:
    """Rows of a binary column of equal lengths."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    rows = column.to_pylist()
    return np.frombuffer(b"".join(rows), dtype).reshape(len(rows), -1) if rows else np.zeros((0, 0), dtype)


def valid_vectors(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    return vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("vector")).where(is_valid(F.col("vector")) & F.col("id").isNotNull())
