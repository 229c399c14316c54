"""Mean, variance and tails of the features of distinct elements, from sketch rows (row 0 counts, row 1 sums, row 2 squares)."""

from __future__ import annotations

import math
from collections.abc import Iterable

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from minweave.functions.algebra import union
from minweave.functions.estimators import total


def _row(matrix: Column, j: int) -> Column:
    return F.get(matrix, j)


def mean(matrix: Column) -> Column:
    """Independent rows: unbiased with the factor (m - 1) / m."""
    m = F.size(_row(matrix, 0)).cast("double")
    return (m - 1.0) / m * total(_row(matrix, 1)) / total(_row(matrix, 0))


def mean_coupled(matrix: Column) -> Column:
    """Coupled rows: the plain ratio, exact where all weights are equal."""
    return total(_row(matrix, 1)) / total(_row(matrix, 0))


def ratio(matrix: Column, j1: int, j2: int) -> Column:
    """Ratio of two feature totals from independent rows."""
    m = F.size(_row(matrix, 0)).cast("double")
    return (m - 1.0) / m * total(_row(matrix, j1)) / total(_row(matrix, j2))


def merge_rows(matrix: Column, j1: int, j2: int) -> Column:
    """The row of the sum of two features; needs independent rows."""
    return union(_row(matrix, j1), _row(matrix, j2))


def sum_of_features(matrix: Column, j1: int, j2: int) -> Column:
    return total(merge_rows(matrix, j1, j2))


def raw(matrix: Column, row: int, coupled: bool = True) -> Column:
    """The raw moment whose power feature is in a row."""
    return total(_row(matrix, row)) / total(_row(matrix, 0)) if coupled else ratio(matrix, row, 0)


def variance_naive(matrix: Column) -> Column:
    """Mean of squares less the squared mean: two large numbers subtracted, unstable."""
    count = total(_row(matrix, 0))
    return total(_row(matrix, 2)) / count - F.pow(total(_row(matrix, 1)) / count, F.lit(2.0))


def variance_centred(matrix: Column, centre: Column) -> Column:
    """Row 2 holds squared distances from a pilot centre; corrected for its distance from the mean.  Stable."""
    count = total(_row(matrix, 0))
    return total(_row(matrix, 2)) / count - F.pow(total(_row(matrix, 1)) / count - centre, F.lit(2.0))


def variance_sample(weights: Column) -> Column:
    """From the weights that own the count row's registers, a uniform sample of distinct elements: running mean and squares."""
    start = F.struct(F.lit(0.0).alias("n"), F.lit(0.0).alias("mean"), F.lit(0.0).alias("rest"))

    def step(s: Column, x: Column) -> Column:
        n = s["n"] + 1.0
        new = s["mean"] + (x - s["mean"]) / n
        return F.struct(n.alias("n"), new.alias("mean"), (s["rest"] + (x - s["mean"]) * (x - new)).alias("rest"))

    return F.aggregate(weights, start, step, lambda s: F.when(s["n"] > 1, s["rest"] / (s["n"] - 1.0)))


def tail_bound(mean_: Column, variance: Column, distance: float, one_sided: bool = False) -> Column:
    """Most that can lie so far from the mean, by the variance alone."""
    square = F.lit(float(distance) ** 2)
    return F.least(F.lit(1.0), variance / (variance + square) if one_sided else variance / square)


def cdf_points(matrix: Column, rows: Iterable[int]) -> Column:
    """Share of elements under each cut whose indicator features are in the rows."""
    return F.array(*[total(_row(matrix, j)) / total(_row(matrix, 0)) for j in rows])


class OnlineVariance:
    """Variance of a stream from sketches alone: the running mean before and after an arrival makes the weight of a third row.

    Rows count and sum are coupled, the deviation row hashes on its own.  A repeat changes neither count nor sum, but it
    would bring another deviation weight, so callers remove repeats first.
    """

    def __init__(self, m: int):
        self.m = m
        self.count, self.sum, self.rest = (np.full(m, np.inf) for _ in range(3))

    def add(self, coupled: np.ndarray, own: np.ndarray, x: float) -> None:
        """coupled, own: unit exponential variates of the element for the two hash families."""
        before = self.mean()
        np.minimum(self.count, coupled, out=self.count)
        np.minimum(self.sum, coupled / x, out=self.sum)
        after = self.mean()
        weight = (x - before) * (x - after)
        if weight > 0:
            np.minimum(self.rest, own / weight, out=self.rest)

    def mean(self) -> float:
        return float(self.count.sum() / self.sum.sum()) if np.isfinite(self.count[0]) else 0.0

    def variance(self) -> float:
        if not np.isfinite(self.count[0]):
            return math.nan
        rest = self.rest.sum()
        return float(self.count.sum() / rest) if np.isfinite(rest) else 0.0
