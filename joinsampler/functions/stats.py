"""Tests of uniformity and independence, as DataFrame aggregates."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Fixed value: the normal quantile of 1 - 1e-6.
Q6 = 4.753


def chi_square_limit(df: int, q: float = Q6) -> float:
    """Wilson and Hilferty's approximation of a chi-square quantile."""
    return df * (1 - 2 / (9 * df) + q * math.sqrt(2 / (9 * df))) ** 3 if df else 0.0


def chi_square_uniform(counts: DataFrame, cells: int, n: str = "count") -> float:
    """The statistic of observed counts against equal shares over ``cells``; cells without a row count 0."""
    total, squares = counts.agg(F.sum(n), F.sum(F.col(n) * F.col(n))).first()
    return float(squares) * cells / float(total) - float(total)
