"""What the vector operators share: which vectors count, and their transport."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def usable(vector: Column) -> Column:
    """False for null, empty and zero vectors and for those with null or non-finite components."""
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    return vector.isNotNull() & ~F.coalesce(bad, F.lit(True)) & F.exists(vector, lambda x: x != 0)


def one_per_id(df: DataFrame, id_col: str, *cols: str) -> DataFrame:
    """One row per id, as longs and double arrays; of rows that repeat an id the smallest counts."""
    row = F.struct(*[F.col(c).cast("array<double>").alias(c) if df.schema[c].dataType.typeName() == "array" else F.col(c) for c in cols])
    kept = df.where(F.col(id_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias(id_col)).agg(F.min(row).alias("_r"))
    return kept.select(id_col, "_r.*")


def matrix(column: pa.Array) -> np.ndarray:
    """Rows of a list column of equal lengths."""
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return np.asarray(flat, dtype=np.float64).reshape(len(column), -1)


def by_length(column: pa.Array) -> dict[int, np.ndarray]:
    """Positions by vector length; vectors of different lengths are never compared."""
    n = np.diff(column.offsets.to_numpy()) if isinstance(column, pa.ListArray) else np.array([len(x) for x in column.to_pylist()])
    return {int(k): np.nonzero(n == k)[0] for k in np.unique(n)}


def norms(x: np.ndarray) -> np.ndarray:
    return np.sqrt(np.einsum("ij,ij->i", x, x))


def cosines(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Cosine of each row pair, in double precision; the same for the same two vectors wherever they stand."""
    return np.einsum("ij,ij->i", x, y) / (norms(x) * norms(y))
