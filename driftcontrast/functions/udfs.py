"""Python functions, used on metadata only, and the SQL functions that the engine registers."""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from driftcontrast.functions.stats import chi2_pvalue, wilcoxon_signed_rank


@F.pandas_udf(T.DoubleType())
def pvalue(stat: pd.Series, dof: pd.Series) -> pd.Series:
    """p-values for display; tests compare statistics with critical values instead."""
    return pd.Series([chi2_pvalue(s, int(d)) for s, d in zip(stat, dof, strict=True)])


@F.pandas_udf(T.DoubleType())
def wilcoxon_p(difference: pd.Series) -> float:
    """The p-value of paired differences, as a grouped aggregate."""
    return wilcoxon_signed_rank([x for x in difference if x is not None and not math.isnan(x)])["p"]


@F.udtf(returnType=T.StructType([T.StructField("combo", T.StringType()), T.StructField("level", T.IntegerType())]))
class EnumerateCombos:
    """All combinations of some comma-separated features up to a length."""

    def eval(self, features: str, max_level: int) -> Iterator[tuple[str, int]]:
        names = [f for f in features.split(",") if f]
        for level in range(1, max_level + 1):
            for c in combinations(sorted(names), level):
                yield ",".join(c), level


#: SQL functions, in SQL: they stay inside generated code.
SQL_FUNCTIONS = {
    "item_key": "(feature STRING, value STRING) RETURNS STRING RETURN concat(feature, '=', value)",
    "chi2_2x2": "(a DOUBLE, n1 DOUBLE, b DOUBLE, n2 DOUBLE) RETURNS DOUBLE RETURN coalesce(try_divide((n1 + n2) * power(a * (n2 - b) - b * (n1 - a), 2), n1 * n2 * (a + b) * (n1 + n2 - a - b)), 0D)",
    "overlap_1d": "(lo1 DOUBLE, hi1 DOUBLE, lo2 DOUBLE, hi2 DOUBLE) RETURNS DOUBLE RETURN coalesce(try_divide(greatest(least(hi1, hi2) - greatest(lo1, lo2), 0D), least(hi1 - lo1, hi2 - lo2)), 0D)",
}


def register(spark: SparkSession) -> None:
    """Temporary SQL functions and the table function enumerate_combos."""
    for name, rest in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{rest}")
    spark.udtf.register("enumerate_combos", EnumerateCombos)
