"""Python functions for small results; nothing on a hot path needs them."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.StringType())
def slot_text(a: pd.Series, b: pd.Series) -> pd.Series:
    """A column name for two breakdown values."""
    return (a.fillna("null").astype(str) + "_" + b.fillna("null").astype(str)).str.replace(r"\W+", "_", regex=True)


@F.pandas_udf(T.DoubleType())
def largest_share(v: pd.Series) -> float:
    """Grouped aggregate: share of the largest value of a group; null where the sum is zero."""
    s = v.sum()
    return float(v.max() / s) if s else None


@F.udtf(returnType=T.StructType([T.StructField("part", T.IntegerType()), T.StructField("pct", T.DoubleType())]))
class PercentRows:
    """Table function: equal shares of ``n`` parts."""

    def eval(self, n: int):
        for i in range(n or 0):
            yield i + 1, 1.0 / n
