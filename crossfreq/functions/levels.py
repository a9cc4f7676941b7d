"""Exact support levels: fractions, compared with counts in integers only."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column
from pyspark.sql import functions as F

Level = Fraction | str | float | int


def level(value: Level) -> Fraction:
    """A level as an exact fraction; a float is read as it prints."""
    out = value if isinstance(value, Fraction) else Fraction(str(value))
    if out < 0:
        raise ValueError(f"a support level can't be negative: {value}")
    return out


def reaches(count: int, n: int, alpha: Fraction) -> bool:
    """Whether ``count`` of ``n`` transactions is a support of at least ``alpha``."""
    return count * alpha.denominator >= alpha.numerator * n


def least_count(n: int, alpha: Fraction) -> int:
    """The smallest count that reaches ``alpha``."""
    return -(-alpha.numerator * n // alpha.denominator)


def reaches_col(count: Column, n: Column | int, alpha: Fraction) -> Column:
    """``reaches`` as a column; decimals keep the products exact at any size."""
    n = n if isinstance(n, Column) else F.lit(n)
    wide = "decimal(38,0)"
    return count.cast("decimal(19,0)") * F.lit(alpha.denominator).cast("decimal(18,0)") >= (n.cast("decimal(19,0)") * F.lit(alpha.numerator).cast("decimal(18,0)")).cast(wide)
