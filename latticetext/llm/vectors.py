"""What the two operators on vectors share: which vectors count, and copies as one row."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def usable(v: str = "embedding") -> Column:
    """Not null, no null or non-finite part, not zero."""
    x = F.col(v).cast("array<double>")
    bad = F.exists(x, lambda e: e.isNull() | F.isnan(e) | (F.abs(e) == F.lit(float("inf"))))
    return F.coalesce(~bad & F.exists(x, lambda e: e != 0), F.lit(False))


def unit(rows: np.ndarray) -> np.ndarray:
    """Rows of length one, in double precision. Scaling by the largest part first keeps squares from overflow."""
    rows = rows.astype(np.float64)
    rows = rows / np.abs(rows).max(1, keepdims=True)
    return rows / np.sqrt((rows * rows).sum(1, keepdims=True))
