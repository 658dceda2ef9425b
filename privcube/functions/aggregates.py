"""Aggregates that have no built-in form."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf


@pandas_udf("double")
def lp_norm(difference: pd.Series, p: pd.Series) -> float:
    """The p-norm of a group's differences; p is one value per group and may be infinite. A convenience
    for small groups, as a group goes to one worker whole; reconcile.lp_distance has no such limit."""
    d = np.abs(difference.dropna().to_numpy(float))
    if not len(d):
        return 0.0
    k = float(p.iloc[0])
    return float(d.max()) if np.isinf(k) else float((d**k).sum() ** (1 / k))
