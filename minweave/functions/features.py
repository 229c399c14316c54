"""Positive features of an element, each a row of the sketch; a zero feature never touches a register."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def ones() -> Column:
    """Counts distinct elements."""
    return F.lit(1.0)


def weight(column: Column) -> Column:
    return column.cast("double")


def power(column: Column, r: float) -> Column:
    """The r-th raw moment's feature."""
    return F.pow(column.cast("double"), F.lit(float(r)))


def centred(column: Column, centre: Column | float, r: float) -> Column:
    """The r-th central moment's feature about a given centre."""
    return F.pow(F.abs(column.cast("double") - (centre if isinstance(centre, Column) else F.lit(float(centre)))), F.lit(float(r)))


def indicator(condition: Column) -> Column:
    """Counts distinct elements that meet a condition: points of the distribution function, histogram bars."""
    return F.when(condition, F.lit(1.0)).otherwise(F.lit(0.0))


def vector(column: Column, d: int) -> list[Column]:
    """The first d entries of an array as d features."""
    return [F.coalesce(F.get(column, k).cast("double"), F.lit(0.0)) for k in range(d)]


def moments(column: Column, r: int = 2) -> list[Column]:
    """One, the value and its powers up to r: what mean and variance need."""
    return [ones(), weight(column), *[power(column, k) for k in range(2, r + 1)]]
