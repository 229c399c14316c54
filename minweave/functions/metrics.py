"""Measures of accuracy and cost."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minweave.functions.theory import relative_sigma


def normalised(estimate: Column, truth: Column) -> Column:
    return estimate / truth


def relative_error(estimate: Column, truth: Column) -> Column:
    return F.abs(estimate - truth) / truth


def sigma_coverage(df: DataFrame, ratio: str, m: int, by: list[str] | None = None) -> DataFrame:
    """Share of normalised estimates within one, two and three deviations."""
    sigma = relative_sigma(m)
    shares = [F.avg((F.abs(F.col(ratio) - 1) <= k * sigma).cast("double")).alias(f"within_{k}s") for k in (1, 2, 3)]
    return df.groupBy(*(by or [])).agg(*shares)


def within_band(df: DataFrame, ratio: str, band: float = 0.1, by: list[str] | None = None) -> DataFrame:
    return df.groupBy(*(by or [])).agg(F.avg((F.abs(F.col(ratio) - 1) <= band).cast("double")).alias("within"))


def histogram(df: DataFrame, value: str, low: float, high: float, bins: int) -> DataFrame:
    """Counts by bin, ends gathered in the outer bins."""
    width = (high - low) / bins
    slot = F.greatest(F.lit(0), F.least(F.lit(bins - 1), F.floor((F.col(value) - low) / width))).cast("long")
    return df.groupBy(slot.alias("bin")).agg(F.count("*").alias("n"))


def ks_distance(sample: np.ndarray, cdf) -> float:
    """Largest distance between a sample's distribution and a given one."""
    x = np.sort(np.asarray(sample, float))
    at = np.array([cdf(v) for v in x])
    n = len(x)
    return float(max((np.arange(1, n + 1) / n - at).max(), (at - np.arange(n) / n).max()))


def hash_quality(registers: np.ndarray, weight: float) -> dict[str, float]:
    """registers: sets x m of equal total weight.  KS distance to the exponential law times the root of the sample, spread of
    pairwise correlations times the root of the number of sets (about 1), relative deviation of totals times the root of m - 2 (about 1).
    """
    sets, m = registers.shape
    ks = ks_distance(registers.ravel(), lambda v: -math.expm1(-weight * v)) * math.sqrt(registers.size)
    pairs = np.corrcoef(registers.T)[np.triu_indices(m, 1)]
    totals = (m - 1) / registers.sum(1) / weight
    return {"ks": ks, "correlation": float(pairs.std() * math.sqrt(sets)), "deviation": float(totals.std() * math.sqrt(m - 2))}


def total_variation(p: list[Column], q: list[Column]) -> Column:
    """Half the summed distance of two distributions."""
    out = F.lit(0.0)
    for a, b in zip(p, q, strict=True):
        out = out + F.abs(a - b)
    return out / 2.0


def sketch_bytes(regs: Column, bytes_each: int = 8) -> Column:
    return F.size(regs) * bytes_each


def link_bytes(sketches: int, rows: int, m: int, bytes_each: int = 8) -> int:
    """Bytes that so many sketches take on a link."""
    return sketches * rows * m * bytes_each
