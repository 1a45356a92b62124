"""Measures of a partial dependency X -> A as column expressions over its counts.

n records, k classes of X, v violators (records outside their class's most frequent value), `impurity`, the sum over classes of n_x - sum of squares / n_x, that is
n * (1 - pdep), and `pa`, the marginal pdep of A. Integers decide validity; doubles never do.
"""

from __future__ import annotations

from fractions import Fraction
from math import ceil

from pyspark.sql import Column
from pyspark.sql import functions as F


def budget(n: int, rho_min) -> int:
    """Violators that n records may have: n - ceil(rho_min * n), with rho_min read as an exact decimal."""
    rho = Fraction(str(rho_min))
    if not 0 < rho <= 1:
        raise ValueError("rho_min lies in (0, 1]")
    return n - ceil(rho * n)


def is_valid(v: int, n: int, rho_min) -> bool:
    return v <= budget(n, rho_min)


def budget_column(n: Column, rho_min) -> Column:
    rho = Fraction(str(rho_min))
    return n - F.ceil((n * F.lit(rho.numerator)).cast("decimal(38,0)") / F.lit(rho.denominator)).cast("bigint")


def rho(n: Column, v: Column) -> Column:
    return F.when(n > 0, 1 - v / n)


def pdep(n: Column, impurity: Column) -> Column:
    return F.when(n > 0, 1 - impurity / n)


def expected_pdep(n: Column, k: Column, pa: Column) -> Column:
    """Expectation of pdep when A's values are dealt at random."""
    return F.when(n > 1, pa + (k - 1) / (n - 1) * (1 - pa)).when(n == 1, F.lit(1.0))


def gpdep(n: Column, k: Column, impurity: Column, pa: Column) -> Column:
    return pdep(n, impurity) - expected_pdep(n, k, pa)


def omega(n: Column, k: Column, impurity: Column, pa: Column) -> Column:
    """Genuineness: (pdep - E) / (1 - E), at least 0; in a form without cancellation near 1. 0 where E = 1 (X a key, A constant, one record)."""
    room = (n - k) * (1 - pa)
    return F.when((n > k) & (pa < 1), F.greatest(F.lit(0.0), 1 - (n - 1) * (impurity / n) / room)).otherwise(0.0)


def holds(v: Column) -> Column:
    return (v == 0).cast("int")
