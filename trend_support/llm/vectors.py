"""Vectors from an array column, and fixed random projections."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def usable(name: str) -> Column:
    """Not null, not empty, without null or non-finite components, not all zero."""
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    return F.coalesce((F.size(name) > 0) & F.forall(name, finite) & F.exists(name, lambda x: x != 0), F.lit(False))


def vector_rows(df: DataFrame, vector: str, vec_id: str) -> DataFrame:
    """(id, v) with v in double precision; other columns are left behind."""
    return df.select(F.col(f"`{vec_id}`").cast("long").alias("id"), F.col(f"`{vector}`").cast("array<double>").alias("v"))


def matrix(column: pa.Array) -> np.ndarray:
    """Rows of equal length as a matrix."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(n, -1) if n else np.zeros((0, 0))


def directions(n: int, dim: int, seed: int) -> np.ndarray:
    """n fixed Gaussian directions."""
    return np.random.Generator(np.random.PCG64(seed)).standard_normal((n, dim))


def by_length(batch: pa.RecordBatch, name: str = "v"):
    """Parts of a batch whose vectors have one length (vectors of different lengths are never compared)."""
    import pyarrow.compute as pc

    sizes = pc.list_value_length(batch[name]).to_numpy(zero_copy_only=False)
    for size in np.unique(sizes):
        yield int(size), batch.filter(pa.array(sizes == size))
