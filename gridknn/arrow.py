"""Arrow columns to numpy and back."""

from __future__ import annotations

import numpy as np
import pyarrow as pa


def matrix(column: pa.Array, d: int) -> np.ndarray:
    """A list column of equal lengths as a float64 matrix."""
    if not len(column):
        return np.zeros((0, d))
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False).reshape(len(column), d)


def lists(m: np.ndarray) -> pa.Array:
    n, d = m.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(0, (n + 1) * d, max(d, 1), dtype=np.int32)[: n + 1] if d else np.zeros(n + 1, np.int32)), pa.array(np.ascontiguousarray(m).ravel()))
