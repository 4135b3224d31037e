"""Python functions for users and as cross-checks of the native ones; built when called, since they need a session."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def _h(values) -> int:
    x = np.sort(np.asarray(values, dtype=np.int64))[::-1]
    return int(np.minimum(x, np.arange(1, len(x) + 1)).max()) if len(x) else 0


def h_index_udf():
    """H-index of an int array, in Arrow batches."""

    @F.pandas_udf("int")
    def of(xs: pd.Series) -> pd.Series:
        return xs.map(lambda x: _h(x) if x is not None else 0).astype("int32")

    return of


def h_index_agg():
    """H-index of a group's values; a group's values meet in one task, so groups are bounded by memory."""

    @F.pandas_udf("int")
    def of(xs: pd.Series) -> int:
        return _h(xs.dropna())

    return of


def register_udtf(spark: SparkSession) -> None:
    """bc_profile_pairs(profile): one row (alpha, beta) per slot."""

    @F.udtf(returnType="alpha int, beta int")
    class Pairs:
        def eval(self, profile):
            for i, b in enumerate(profile or [], 1):
                yield i, b

    spark.udtf.register("bc_profile_pairs", Pairs)
