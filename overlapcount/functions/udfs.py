"""Vectorised functions for grouped and batched use."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.LongType())
def peak_open(start: pd.Series, end: pd.Series) -> int:
    """Most closed intervals of a group open at once, from ordinals of start and end."""
    points = pd.concat([pd.DataFrame({"v": start, "c": 0, "d": 1}), pd.DataFrame({"v": end, "c": 1, "d": -1})])
    return int(points.sort_values(["v", "c"]).d.cumsum().max()) if len(points) else 0


def search_count(starts, ends):
    """A pandas UDF of (start key, end key) that counts by two binary searches in broadcast sorted key arrays."""

    @F.pandas_udf(T.LongType())
    def count(low: pd.Series, high: pd.Series) -> pd.Series:
        import numpy as np

        return pd.Series(np.searchsorted(starts.value, high.to_numpy(), "left") - np.searchsorted(ends.value, low.to_numpy(), "left"))

    return count
