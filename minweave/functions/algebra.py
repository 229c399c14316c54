"""Register algebra: what sketches of unions, intersections and differences are made of.

A register row is an ``array<double>``; a full sketch holds +infinity where no element came, a partial sketch holds null
where its operands disagree.  Nulls absorb, infinities are the identity of the union.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

INFINITY = float("inf")


def empty(m: int) -> Column:
    """The sketch of the empty set."""
    return F.array_repeat(F.lit(INFINITY), m)


def prefix(regs: Column, m: int) -> Column:
    """The sketch that fewer experiments would have given."""
    return F.slice(regs, 1, m)


def union(*regs: Column) -> Column:
    """Registerwise minimum: the full sketch of the union."""
    return reduce(lambda a, b: F.zip_with(a, b, lambda x, y: F.least(x, y)), regs)


def union_partial(*_: Column) -> Column:
    raise ValueError("a partial sketch hides which register was smaller, so its union is undefined; combine the full sketches")


def intersect_partial(*regs: Column) -> Column:
    """Registers on which all operands, full or partial, agree; others are null.  Any order of chaining gives the same."""

    def both(a: Column, b: Column) -> Column:
        return F.zip_with(a, b, lambda x, y: F.when((x == y) & (x < F.lit(INFINITY)), x))

    return reduce(both, regs)


def difference_partial(a: Column, b: Column) -> Column:
    """array<struct<value, tag>>: the register where both agree, else null and which side is smaller (-1: left, 1: right)."""

    def cell(x: Column, y: Column) -> Column:
        tag = F.when(x < y, F.lit(-1)).when(x > y, F.lit(1)).otherwise(F.lit(0)).cast("byte")
        return F.struct(F.when((x == y) & (x < F.lit(INFINITY)), x).alias("value"), tag.alias("tag"))

    return F.zip_with(a, b, cell)


def union_tagged(a: Column, b: Column) -> Column:
    """Union of array<struct<r, tag>>: the winner's tag travels with the minimum."""
    return F.zip_with(a, b, lambda x, y: F.least(x, y))


def union_agg(df: DataFrame, by: list[str], regs: str = "regs") -> DataFrame:
    """Union of sketches in rows, for each group: registers are minimized before and after one small shuffle."""
    long = df.select(*by, F.posexplode(regs).alias("k", "r"))
    return pack(long.groupBy(*by, "k").agg(F.min("r").alias("r")), by, regs)


def intersect_agg(df: DataFrame, by: list[str], regs: str = "regs") -> DataFrame:
    """Partial intersection of sketches in rows, for each group."""
    counted = df.groupBy(*by).agg(F.count("*").alias("_t")) if by else df.agg(F.count("*").alias("_t"))
    long = df.select(*by, F.posexplode(regs).alias("k", "r")).groupBy(*by, "k").agg(F.min("r").alias("lo"), F.max("r").alias("hi"), F.count("r").alias("n"))
    joined = long.join(counted, by) if by else long.crossJoin(F.broadcast(counted))
    kept = joined.select(*by, "k", F.when((F.col("lo") == F.col("hi")) & (F.col("n") == F.col("_t")) & (F.col("lo") < INFINITY), F.col("lo")).alias("r"))
    return pack(kept, by, regs)


def pack(long: DataFrame, by: list[str], regs: str = "regs") -> DataFrame:
    """(by..., k, r) rows to one array for each group, in the order of k; at most m rows meet in a task for a group."""
    return long.groupBy(*by).agg(F.sort_array(F.collect_list(F.struct("k", "r"))).alias("_x")).select(*by, F.transform("_x", lambda x: x["r"]).alias(regs))


def unpack(df: DataFrame, by: list[str], regs: str = "regs") -> DataFrame:
    """One row for each register, k from 1."""
    return df.select(*by, F.posexplode(regs).alias("k", "r")).withColumn("k", F.col("k") + 1)
