"""What the operators over embeddings share: which vectors take part, and their arrays."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F


def sound(vector: Column) -> Column:
    """Whether a vector is neither null nor empty and all its components are finite numbers."""
    limit = F.lit(float("inf"))
    fine = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < limit))
    return F.coalesce(vector.isNotNull() & (F.size(vector) > 0) & fine, F.lit(False))


def matrix(column: pa.ListArray, kind: type = np.float64) -> np.ndarray:
    """Rows of one length as a matrix."""
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.astype(kind).reshape(len(column), -1) if len(column) else np.zeros((0, 0), kind)


def rows_by_length(column: pa.ListArray) -> list[np.ndarray]:
    """Positions of the rows of each length."""
    n = column.value_lengths().to_numpy(zero_copy_only=False)
    return [np.flatnonzero(n == d) for d in np.unique(n)]
