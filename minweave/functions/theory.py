"""Error laws, sizes and bounds in closed form.  Plain functions of numbers, a few with a Column twin."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

SIGMA_SHARES = (0.6827, 0.9545, 0.9973)  # fixed values: normal shares within one, two and three deviations


def gamma_sum_moments(weight: float, m: int) -> dict[str, float]:
    """Mean and variance of the sum of registers and of its inverse; nan where a moment does not exist."""
    return {
        "mean": m / weight,
        "variance": m / weight**2,
        "inverse_mean": weight / (m - 1) if m >= 2 else math.nan,
        "inverse_variance": weight**2 / ((m - 1) ** 2 * (m - 2)) if m >= 3 else math.nan,
    }


def relative_variance(m: int) -> float:
    """Of a total or union: 1 / (m - 2)."""
    return 1.0 / (m - 2) if m >= 3 else math.nan


def relative_sigma(m: int) -> float:
    return math.sqrt(relative_variance(m))


def mean_relative_variance(m: int) -> float:
    """Of the mean from two independent rows, exactly; about 2 / m."""
    return (2 * m - 1) / (m * (m - 2)) if m >= 3 else math.nan


def var_jaccard(j: float, m: int) -> float:
    """A mean of m Bernoulli trials."""
    return j * (1 - j) / m


def var_setop(part: float, union: float, m: int) -> float:
    """Of an intersection or difference of weight ``part`` within a union: exact form."""
    return (part**2 + (m - 1) * part * union) / (m * (m - 2)) if m >= 3 else math.nan


def sigma_setop_column(part: Column, union: Column, m: int) -> Column:
    return F.sqrt((part * part + (m - 1.0) * part * union) / F.lit(float(m * (m - 2)))) if m >= 3 else F.lit(None).cast("double")


def _log_choose(n: int, k: int) -> float:
    return math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1)


def var_partial_intersection(part: float, union: float, m: int) -> float:
    """Of the estimate from a partial intersection, given at least three surviving registers."""
    q = part / union
    if not 0 < q < 1:
        return union**2 / (m - 2) if q == 1 else math.nan
    chance = {n: math.exp(_log_choose(m, n) + n * math.log(q) + (m - n) * math.log1p(-q)) for n in range(3, m + 1)}
    seen = sum(chance.values())
    second = sum(p * (n / m) ** 2 * (n - 1) / (n - 2) for n, p in chance.items()) / seen
    first = sum(p * n / m for n, p in chance.items()) / seen
    return union**2 * (second - first**2)


def var_partial_difference(part: float, both: float, union: float, m: int) -> float:
    """Of the estimate from a partial difference, given at least three agreeing registers; ``both`` is the intersection's weight."""
    q = both / union
    if not 0 < q < 1:
        return math.nan
    share = part / (union - both)
    second = first = seen = 0.0
    for n in range(3, m + 1):
        p = math.exp(_log_choose(m, n) + n * math.log(q) + (m - n) * math.log1p(-q))
        mean = (m - n) * share
        seen += p
        second += p * (mean * (1 - share) + mean**2) / m**2 * (n - 1) / (n - 2)
        first += p * mean / m
    return union**2 * (second / seen - (first / seen) ** 2)


def size_for(epsilon: float) -> int:
    """Registers for a relative error of one deviation."""
    return 2 + math.ceil(1 / epsilon**2)


def memory_bits(rows: int, m: int, bits: int = 64) -> int:
    return rows * m * bits


def hash_count(rows: int, m: int, coupled: bool) -> int:
    """Hash evaluations for one element."""
    return m if coupled else rows * m


def collision_probability(n: float, bits: int) -> float:
    """That two of n ids share all bits of a hash."""
    return -math.expm1(-n * (n - 1) / 2 / 2.0**bits)


def max_safe_n(bits: int) -> float:
    """About as many ids as a hash of so many bits tells apart."""
    return 2.0 ** (bits / 2)


def single_path_loss(p: float, layer: int) -> float:
    """Share of packets that a single path has lost by a layer."""
    return 1 - p ** (layer - 1)


def normal_quantile(p: float) -> float:
    """Inverse of the normal distribution function, by Newton steps on the error function."""
    x = 0.0
    for _ in range(60):
        step = (0.5 * (1 + math.erf(x / math.sqrt(2))) - p) / (math.exp(-x * x / 2) / math.sqrt(2 * math.pi))
        x -= max(-1.0, min(1.0, step))
        if abs(step) < 1e-13:
            break
    return x


def gamma_cdf(x: float, m: int) -> float:
    """Chance that a gamma variate of integer shape stays under x: one less a Poisson tail."""
    if x <= 0:
        return 0.0
    if x >= 700:
        logs = [-x + k * math.log(x) - math.lgamma(k + 1) for k in range(m)]
        top = max(logs)
        return 1 - math.exp(top) * sum(math.exp(v - top) for v in logs)
    term = total = math.exp(-x)
    for k in range(1, m):
        term *= x / k
        total += term
    return 1 - total


def gamma_quantile(p: float, m: int) -> float:
    """Quantile of a gamma law of integer shape, by bisection from the cube-root approximation."""
    z = normal_quantile(p)
    guess = m * max(1e-9, (1 - 1 / (9 * m) + z / (3 * math.sqrt(m)))) ** 3
    low, high = 0.0, 4 * guess + 40

    for _ in range(200):
        middle = (low + high) / 2
        low, high = (middle, high) if gamma_cdf(middle, m) < p else (low, middle)
    return (low + high) / 2


def interval(regs: Column, m: int, level: float = 0.9973, method: str = "sigma") -> tuple[Column, Column]:
    """Bounds of a total.  sigma: normal with the known deviation; gamma: exact; bound: large-deviation, holds for any m."""
    total = F.aggregate(regs, F.lit(0.0), lambda a, x: a + x)
    estimate = (m - 1.0) / total
    if method == "sigma":
        reach = normal_quantile(0.5 + level / 2) * relative_sigma(m)
        return estimate / F.lit(1 + reach), estimate / F.lit(max(1e-12, 1 - reach))
    if method == "gamma":
        return F.lit(gamma_quantile((1 - level) / 2, m)) / total, F.lit(gamma_quantile((1 + level) / 2, m)) / total
    if method == "bound":
        low, high = deviation_bounds(level, m)
        return F.lit(m * low) / total, F.lit(m * high) / total
    raise ValueError("method must be sigma, gamma or bound")


def deviation_bounds(level: float, m: int) -> tuple[float, float]:
    """x < 1 < y such that the mean of m unit exponentials stays within them at the level, by the rate function x - 1 - ln x."""
    rate = math.log(2 / (1 - level)) / m

    def solve(low: float, high: float, rising: bool) -> float:
        for _ in range(200):
            middle = (low + high) / 2
            over = middle - 1 - math.log(middle) > rate
            low, high = (low, middle) if over == rising else (middle, high)
        return (low + high) / 2

    return solve(1e-300, 1.0, False), solve(1.0, 1e6, True)
