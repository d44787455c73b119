"""Functions and table functions for SQL users."""

from __future__ import annotations

from bisect import bisect_right

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from nearorder.functions import arrays


def near_bucket(bounds: list):
    """Column function: the number of bounds at or below each value, by binary search."""
    import numpy as np

    @F.pandas_udf("int")
    def bucket(value: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(np.array(bounds), value.to_numpy(), "right").astype("int32"))

    return bucket


@udtf(returnType="ell: bigint, k: bigint")
class NearSortProfile:
    """near_sort_profile(keys array<double>, c int): the exact removals at each power of c, of an array in row order."""

    def eval(self, keys: list, c: int):
        ell = 1
        while ell < max(2, len(keys)):
            yield ell, arrays.exact_k(list(keys), ell)
            ell *= max(2, c)


@udtf(returnType="near: boolean, k: bigint, min_ell: bigint")
class NearSortTest:
    """near_sort_test(keys array<double>, k bigint, ell bigint): whether an array in row order is (k, ell)-near."""

    def eval(self, keys: list, k: int, ell: int):
        need = arrays.exact_k(list(keys), ell)
        yield need <= k, need, arrays.min_ell(list(keys))


def register(spark: SparkSession) -> None:
    spark.udtf.register("near_sort_profile", NearSortProfile)
    spark.udtf.register("near_sort_test", NearSortTest)
    spark.udf.register("runs_below", lambda bounds, x: bisect_right(bounds, x), "int")
