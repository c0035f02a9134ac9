"""User functions in Arrow form. Each must be total and of constant shape; that is the caller's duty."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.LongType())
def twice_and_one(x: pd.Series) -> pd.Series:
    return x.astype("int64") * 2 + 1


@F.pandas_udf(T.LongType())
def value_range(x: pd.Series) -> int:
    return int(x.max() - x.min())


@F.udtf(returnType=T.StructType([T.StructField("i", T.IntegerType())]))
class Copies:
    """Three rows per input row: the fan-out is fixed."""

    def eval(self, n: int):
        for i in range(3):
            yield (i,)
