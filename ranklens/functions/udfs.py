"""User functions: Arrow-batched where no built-in exists, SQL functions and a table function."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())  # types as objects: no session is needed to define them
def log_choose(n: pd.Series, k: pd.Series) -> pd.Series:
    """Log of the binomial coefficient (there is no built-in log-gamma)."""
    return pd.Series([math.lgamma(a + 1) - math.lgamma(b + 1) - math.lgamma(a - b + 1) if 0 <= b <= a else -math.inf for a, b in zip(n, k, strict=True)])


@F.udtf(returnType=T.StructType([T.StructField("subset", T.StringType()), T.StructField("size", T.IntegerType())]))
class SubsetsOf:
    """All non-empty subsets of a comma-separated ascending list, of at most max_size items."""

    def eval(self, items: str, max_size: int):
        parts = items.split(",") if items else []
        level = [[p] for p in parts]
        for size in range(1, max_size + 1):
            for s in level:
                yield ",".join(s), size
            level = [[*s, p] for s in level for p in parts if p > s[-1]]


def register(spark: SparkSession) -> None:
    """Scalar SQL functions, which the optimizer inlines, and the table function subsets_of."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION jaccard_of(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE RETURN try_divide(size(array_intersect(a, b)), size(array_union(a, b)))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION miss_chance(p DOUBLE, unseen BIGINT) RETURNS DOUBLE RETURN exp(unseen * ln(1 - p))")
    spark.udtf.register("subsets_of", SubsetsOf)


@F.pandas_udf(T.LongType())
def inversions(a: pd.Series, b: pd.Series) -> int:
    """Pairs of rows that a and b order differently (strictly), counted for each value of a against the smaller ones:
    a sorted list of b and a binary search a row."""
    from bisect import bisect_right, insort

    rows = pd.DataFrame({"a": a, "b": b}).dropna().sort_values("a")
    seen, total = [], 0
    for _, same in rows.groupby("a", sort=True):
        total += sum(len(seen) - bisect_right(seen, x) for x in same["b"])
        for x in same["b"]:
            insort(seen, x)
    return total
