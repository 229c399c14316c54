"""Closed-form estimates from register rows; each is one pass over m numbers inside a projection."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from minweave.functions.algebra import INFINITY, union

ZERO = 0.0


def _sum(values: Column) -> Column:
    return F.aggregate(values, F.lit(ZERO), lambda total, x: total + x)


def _count(flags: Column) -> Column:
    return F.aggregate(flags, F.lit(ZERO), lambda total, hit: total + F.when(hit, F.lit(1.0)).otherwise(F.lit(ZERO)))


def _size(regs: Column) -> Column:
    return F.size(regs).cast("double")


def single(regs: Column) -> Column:
    """The inverse of the first register; its mean is unbounded, so it only shows why one experiment is not enough."""
    return F.lit(1.0) / F.get(regs, 0)


def total(regs: Column) -> Column:
    """Total weight of the set: (m - 1) over the sum of the registers; 0 for an empty set, null below two registers."""
    return F.when(F.size(regs) >= 2, (_size(regs) - 1.0) / _sum(regs))


def distinct(regs: Column) -> Column:
    """Distinct count: the total of a row whose weights are all one."""
    return total(regs)


def totals(matrix: Column) -> Column:
    """The total of each row of a sketch."""
    return F.transform(matrix, total)


def union_total(*regs: Column) -> Column:
    return total(union(*regs))


def equal_share(*regs: Column) -> Column:
    """Share of the experiments in which all operands hold the same finite minimum."""
    zipped = F.arrays_zip(*[r.alias(f"r{i}") for i, r in enumerate(regs)])
    same = lambda z: _all([(z["r0"] == z[f"r{i}"]) for i in range(1, len(regs))] + [z["r0"] < F.lit(INFINITY)])
    return _count(F.transform(zipped, same)) / _size(regs[0])


def _all(conditions: list[Column]) -> Column:
    out = conditions[0]
    for c in conditions[1:]:
        out = out & c
    return out


def jaccard(*regs: Column) -> Column:
    """Weighted Jaccard similarity of two or more sets; null where all of them are empty."""
    return F.when(_sum(union(*regs)) < F.lit(INFINITY), equal_share(*regs))


def intersection(*regs: Column) -> Column:
    """Weight of the intersection: similarity times union."""
    return jaccard(*regs) * union_total(*regs)


def intersection_incl_excl(a: Column, b: Column) -> Column:
    """The same by inclusion and exclusion, whose errors add up."""
    return total(a) + total(b) - union_total(a, b)


def less_share(a: Column, b: Column) -> Column:
    """Share of the experiments that the left set wins: weight of a minus b over the union."""
    return _count(F.zip_with(a, b, lambda x, y: x < y)) / _size(a)


def difference(a: Column, b: Column) -> Column:
    """Weight of a minus b, directly: share times union."""
    return less_share(a, b) * union_total(a, b)


def difference_naive(a: Column, b: Column) -> Column:
    """The same by subtracting the intersection, worse where the difference is small."""
    return total(a) - intersection(a, b)


def difference_planned(a: Column, b: Column, switch: float = 0.55) -> Column:
    """Direct while the estimated difference is a small part of a, else by subtraction."""
    direct = difference(a, b)
    return F.when(direct < total(a) * F.lit(switch), direct).otherwise(difference_naive(a, b))


def symmetric_difference(a: Column, b: Column) -> Column:
    return _count(F.zip_with(a, b, lambda x, y: x != y)) / _size(a) * union_total(a, b)


def containment(a: Column, b: Column) -> Column:
    """Share of a's weight that lies in b."""
    equal = equal_share(a, b)
    inside = equal + less_share(a, b)
    return F.when(inside > 0, equal / inside)


def overlap(a: Column, b: Column) -> Column:
    """Intersection over the smaller of both sets."""
    return F.greatest(containment(a, b), containment(b, a))


def defined_positions(partial: Column) -> Column:
    """Registers that survive in a partial sketch; estimates need two, their variance three."""
    return F.size(F.filter(partial, lambda x: x.isNotNull()))


def partial_intersection(partial: Column) -> Column:
    """Weight of the intersection from a partial sketch alone: null without survivors, 0 with one."""
    live = F.filter(partial, lambda x: x.isNotNull())
    n = F.size(live).cast("double")
    return F.when(n >= 1, n / _size(partial) * (n - 1.0) / _sum(live))


def partial_difference(partial: Column) -> Column:
    """Weight of left minus right from a partial difference sketch alone: the share that the left won times the union's total,
    which the agreeing registers estimate."""
    live = F.filter(partial, lambda x: x["value"].isNotNull())
    n = F.size(live).cast("double")
    left = _count(F.transform(partial, lambda x: x["tag"] == -1))
    return F.when(n >= 1, left / _size(partial) * (n - 1.0) / _sum(F.transform(live, lambda x: x["value"])))
