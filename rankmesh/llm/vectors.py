"""Reading embedding columns as matrices."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F


def finite(col: Column) -> Column:
    """True if the vector is neither null nor empty and all its components are finite numbers."""
    bad = F.exists(col, lambda v: v.isNull() | F.isnan(v) | (F.abs(v.cast("double")) == F.lit(float("inf"))))
    return col.isNotNull() & (F.size(col) > 0) & ~bad


def matrix(column: pa.ChunkedArray | pa.Array, dtype=np.float64) -> np.ndarray:
    """Rows of a list column (all of one length) as a matrix."""
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    n = len(flat)
    values = flat.flatten().to_numpy(zero_copy_only=False).astype(dtype, copy=False)
    return values.reshape(n, -1) if n else np.zeros((0, 0), dtype)
