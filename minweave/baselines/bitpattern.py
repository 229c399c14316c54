"""Counts from bit patterns of hashes: stochastic averaging of lowest bits, LogLog, HyperLogLog; unweighted."""

from __future__ import annotations

import itertools
import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PHI = 0.77351  # fixed values: bias constants of the published estimators
LOGLOG = 0.39701


def word(ids: Column, fn: str = "xx64") -> Column:
    """52 hash bits as a long."""
    if fn == "md5":
        return F.conv(F.substring(F.md5(ids.cast("string")), 1, 13), 16, 10).cast("long")
    return F.shiftrightunsigned(F.xxhash64(ids), 12)


def observables(df: DataFrame, by: list[str], id_col: str, p: int, fn: str = "xx64") -> DataFrame:
    """(by..., bucket, rho, bits): largest position of the first 1-bit, and the set of positions seen, in each of 2**p buckets."""
    h = word(F.col(id_col), fn)
    low = F.shiftrightunsigned(F.col("h"), p)
    lowest = low.bitwiseAND(-low)
    rho = F.when(low == 0, 52 - p).otherwise(F.round(F.log2(lowest.cast("double"))).cast("int")) + 1
    rows = df.select(*by, h.alias("h")).select(*by, F.col("h").bitwiseAND(F.lit((1 << p) - 1)).alias("bucket"), rho.alias("rho"))
    return rows.groupBy(*by, "bucket").agg(F.max("rho").alias("rho"), F.bit_or(F.expr("shiftleft(1L, rho - 1)")).alias("bits"))


def count_fm(obs: DataFrame, by: list[str], p: int) -> DataFrame:
    """Probabilistic counting with averaging: the mean position of the lowest bit never seen."""
    gap = F.bitwise_not("bits").bitwiseAND(F.col("bits") + 1)
    at = F.round(F.log2(gap.cast("double")))
    return obs.groupBy(*by).agg((F.lit(float(1 << p)) / PHI * F.pow(F.lit(2.0), F.sum(at) / float(1 << p))).alias("est"))


def count_loglog(obs: DataFrame, by: list[str], p: int) -> DataFrame:
    """Geometric mean of the buckets' largest positions; empty buckets count as zero."""
    return obs.groupBy(*by).agg((F.lit(LOGLOG * (1 << p)) * F.pow(F.lit(2.0), F.sum("rho") / float(1 << p))).alias("est"))


def alpha(m: int) -> float:
    return {16: 0.673, 32: 0.697, 64: 0.709}.get(m, 0.7213 / (1 + 1.079 / m))


def count_hll(obs: DataFrame, by: list[str], p: int) -> DataFrame:
    """Harmonic mean, with linear counting while buckets are empty."""
    m = 1 << p
    inverse = F.sum(F.pow(F.lit(2.0), -F.col("rho").cast("double"))) + (m - F.count("*"))
    raw = F.lit(alpha(m) * m * m) / inverse
    empty = m - F.count("*")
    small = F.lit(float(m)) * F.log(F.lit(float(m)) / empty)
    return obs.groupBy(*by).agg(F.when((raw <= 2.5 * m) & (empty > 0), small).otherwise(raw).alias("est"))


def merge(obs: DataFrame, by: list[str]) -> DataFrame:
    """Union: larger positions, joined bit sets."""
    return obs.groupBy(*by, "bucket").agg(F.max("rho").alias("rho"), F.bit_or("bits").alias("bits"))


def inclusion_exclusion(unions: dict[frozenset, float], sets: list[str]) -> float:
    """Intersection of t sets from the counts of all 2**t - 1 unions; errors add up."""
    return sum((-1) ** (r + 1) * unions[frozenset(c)] for r in range(1, len(sets) + 1) for c in itertools.combinations(sets, r))


def likelihood(a: np.ndarray, b: np.ndarray, rounds: int = 80) -> tuple[float, float, float]:
    """Sizes only in a, only in b, in both, that make two register arrays likeliest under Poisson arrivals."""
    m = len(a)
    pairs, counts = np.unique(np.stack([a, b]), axis=1, return_counts=True)

    def below(rate: float, x: np.ndarray) -> np.ndarray:
        return np.where(x < 0, 0.0, np.exp(-rate / m * 2.0 ** -np.maximum(x, 0)))

    def loss(x: np.ndarray) -> float:
        i, j = pairs.astype(float)

        def joint(p: np.ndarray, q: np.ndarray) -> np.ndarray:
            return below(x[0], p) * below(x[1], q) * below(x[2], np.minimum(p, q))

        chance = joint(i, j) - joint(i - 1, j) - joint(i, j - 1) + joint(i - 1, j - 1)
        return float(-(counts * np.log(np.maximum(chance, 1e-300))).sum())

    size = lambda r: alpha(m) * m * m / (2.0 ** -r.astype(float)).sum()
    na, nb, nu = size(a), size(b), size(np.maximum(a, b))
    both = max(1.0, na + nb - nu)
    x, step = np.maximum([na - both, nb - both, both], 1.0), 0.5
    best = loss(x)
    for _ in range(rounds):
        moved = False
        for k in range(3):
            for f in (1 + step, 1 / (1 + step)):
                trial = x.copy()
                trial[k] *= f
                value = loss(trial)
                if value < best:
                    x, best, moved = trial, value, True
        step = step if moved else step / 2
        if step < 1e-5:
            break
    return float(x[0]), float(x[1]), float(x[2])


def hll_error(p: int) -> float:
    return 1.04 / math.sqrt(1 << p)
