"""Arrow-batched twins of built-in expressions, for users who write their own distances in Python."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


@F.pandas_udf(DoubleType())
def l2_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    """Euclidean distance of two columns of vectors, null where either is null."""
    return pd.Series([None if x is None or y is None else float(np.linalg.norm(np.asarray(x, float) - np.asarray(y, float))) for x, y in zip(a, b, strict=True)], dtype="float64")


def kth_smallest(value: str, k: int) -> Column:
    """k-th smallest of a group, null if it holds fewer. A group comes to one worker whole, so reduce it first to a bounded size."""

    @F.pandas_udf(DoubleType())
    def kth(v: pd.Series) -> float:
        known = np.sort(v.dropna().to_numpy(float))
        return float(known[k - 1]) if len(known) >= k else None

    return kth(F.col(value))
