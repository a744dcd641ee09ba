"""Python functions where SQL has none: a costly target, a grouped support, a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.LongType())
def _length(text: pd.Series) -> pd.Series:
    return text.str.len()


def length_target(column: Column) -> Column:
    """A stand-in for a costly target (a model's score of a text); evaluated on drawn points only."""
    return _length(column)


@F.pandas_udf(T.DoubleType())
def grouped_support(side: pd.Series, y: pd.Series) -> float:
    """Support of 'greater than' within a small group, by sorting its ends."""
    b, e = y[side == "b"].to_numpy(), np.sort(y[side == "e"].to_numpy())
    if not len(b) or not len(e):
        return float("nan")
    return float((len(e) - np.searchsorted(e, b, side="right")).sum() / (len(b) * len(e)))


class TrendLines:
    """Table function: the valid pairs of one begin, given its target and its ends' targets."""

    def eval(self, yb: int, ends: list):
        for i, ye in enumerate(ends or []):
            yield i, yb, int(ye), int(ye) - yb


trendlines = F.udtf(TrendLines, returnType=T.StructType([T.StructField("place", T.IntegerType()), *[T.StructField(c, T.LongType()) for c in ("yb", "ye", "diff")]]))
