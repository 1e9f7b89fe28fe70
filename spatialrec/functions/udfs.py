"""Arrow-batched functions for what a user adds in Python: a scalar distance and a grouped aggregate."""

from __future__ import annotations

import pandas as pd
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import DoubleType


@pandas_udf(DoubleType())
def haversine_miles(alat: pd.Series, alon: pd.Series, blat: pd.Series, blon: pd.Series) -> pd.Series:
    import numpy as np

    p, q = np.radians(alat), np.radians(blat)
    u, v = np.sin((q - p) / 2), np.sin(np.radians(blon - alon) / 2)
    return pd.Series(np.arcsin(np.sqrt(u * u + np.cos(p) * np.cos(q) * v * v)) * (2 * 3958.8))


@pandas_udf(DoubleType())
def entropy(n: pd.Series) -> float:
    """Bits of a distribution given by its counts."""
    import numpy as np

    p = n / n.sum()
    return float(-(p * np.log2(p)).sum())
