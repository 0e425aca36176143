"""User-defined aggregates over Arrow batches."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import functions as F


def kth_least(k: int) -> Callable:
    """The k-th least value of a group (null where it has fewer): the radius that holds k neighbours.

    Spark hands a whole group over at once: cut groups to their k first beforehand where they can be large.
    """

    @F.pandas_udf("double")
    def kth(values: pd.Series) -> float:
        few = values.dropna().nsmallest(k)
        return float(few.iloc[-1]) if len(few) == k else None

    return kth
