"""Functions for SQL users: checks as SQL, an entropy aggregate, sub-patterns."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

CHI2 = (
    "CREATE OR REPLACE TEMPORARY FUNCTION chi2_two_way(a DOUBLE, b DOUBLE, share DOUBLE) RETURNS DOUBLE RETURN "
    "(a - share * (a + b)) * (a - share * (a + b)) / (share * (a + b)) "
    "+ (b - (1 - share) * (a + b)) * (b - (1 - share) * (a + b)) / ((1 - share) * (a + b))"
)
CONVICTION = (
    "CREATE OR REPLACE TEMPORARY FUNCTION conviction(conf DOUBLE, p_rhs DOUBLE) RETURNS DOUBLE RETURN "
    "CASE WHEN conf < 1 THEN (1 - p_rhs) / (1 - conf) END"
)


@F.pandas_udf(T.DoubleType(), F.PandasUDFType.GROUPED_AGG)
def entropy_bits(n: pd.Series) -> float:
    """Entropy of a distribution given by counts, for groups that are counted already."""
    p = n.to_numpy(float)
    p = p[p > 0] / p.sum()
    return float(-(p * np.log2(p)).sum())


class SubPatterns:
    """All non-empty sub-patterns of an antecedent text ``a=1 & b=2``."""

    def eval(self, lhs: str) -> Iterator[tuple[str, int]]:
        parts = lhs.split(" & ") if lhs else []
        for k in range(1, len(parts) + 1):
            for chosen in combinations(parts, k):
                yield " & ".join(chosen), k


def sub_patterns():
    return F.udtf(SubPatterns, returnType="sub string, size int")


def register(spark: SparkSession) -> None:
    """Make the functions known to a session."""
    spark.sql(CHI2)
    spark.sql(CONVICTION)
    spark.udf.register("entropy_bits", entropy_bits)
    spark.udtf.register("sub_patterns", sub_patterns())
