"""Reading vectors out of Arrow batches and telling usable rows from others."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def usable(rows: DataFrame, id_col: str = "vec_id", vector: str = "embedding", zero: bool = True) -> DataFrame:
    """id (bigint) and vec (doubles) of the rows whose id is known and whose vector is
    neither null nor empty nor holds a null, NaN or infinity (zero=False: nor is zero)."""
    vec = F.col(vector).cast("array<double>")
    fine = F.size(vec) > 0
    fine &= F.forall(vec, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    if not zero:
        fine &= F.exists(vec, lambda x: x != 0)
    return rows.select(F.col(id_col).cast("bigint").alias("id"), vec.alias("vec")).where("id is not null").where(F.coalesce(fine, F.lit(False)))


def matrix(column: pa.Array, width: int, dtype=np.float64) -> np.ndarray:
    """Rows of a list column as a matrix; shorter rows are filled up with zeros."""
    sizes = column.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(dtype)
    if len(sizes) and (sizes == width).all():
        return flat.reshape(-1, width)
    out = np.zeros((len(sizes), width), dtype=dtype)
    row = np.repeat(np.arange(len(sizes)), sizes)
    out[row, np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)] = flat
    return out


def squares(vec: str) -> Column:
    return F.aggregate(F.col(vec), F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
