"""User-defined functions that users of the methods need: quota rules, mergeable moments, expansion as a table function."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType


@F.pandas_udf(LongType())
def root_quota(d: pd.Series) -> pd.Series:
    """Quota rule in pandas: the square root of the stratum's size, rounded up."""
    return d.pow(0.5).apply(lambda x: -int(-x // 1)).astype("int64")


@F.pandas_udf(DoubleType())
def sample_variance(y: pd.Series) -> float:
    """Variance of a group's values; for intervals where the built-in sums don't do."""
    return float(y.var(ddof=1)) if len(y) > 1 else 0.0


class ExpandCounts:
    """Table function: a row for each copy of a quota."""

    def eval(self, count: int) -> Iterator[tuple[int]]:
        for k in range(count or 0):
            yield (k + 1,)


def register(spark) -> None:
    spark.udtf.register("expand_counts", F.udtf(ExpandCounts, returnType="copy_no: int"))
