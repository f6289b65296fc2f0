"""One formula as four kinds of user function, an aggregate, and a table function."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T

# types, not strings: workers import this module without a session
_LONG, _DOUBLE = T.LongType(), T.DoubleType()


@F.udf(_LONG)
def formula_plain(price, discount):
    return math.floor(price * (1 - discount))


@F.udf(_LONG, useArrow=True)
def formula_arrow(price, discount):
    return math.floor(price * (1 - discount))


@F.pandas_udf(_LONG)
def formula_pandas(price: pd.Series, discount: pd.Series) -> pd.Series:
    return np.floor(price * (1 - discount)).astype("int64")


@F.pandas_udf(_LONG)
def formula_iter(parts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
    for price, discount in parts:
        yield np.floor(price * (1 - discount)).astype("int64")


@F.pandas_udf(_DOUBLE)
def label_mean(values: pd.Series) -> float:
    return round(float(values.mean()), 4)


@F.udtf(returnType=T.StructType([T.StructField("dst", _LONG), T.StructField("cid", _LONG)]))
class neighbours:
    """Expands a vertex, its label and its neighbours to one offer for each neighbour."""

    def eval(self, vid: int, cid: int, near: list):
        for dst in near:
            yield dst, cid
