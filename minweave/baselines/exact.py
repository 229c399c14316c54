"""Exact answers by shuffling the distinct ids: real set operations, sums and counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def distinct_elements(df: DataFrame, set_col: str = "set", id_col: str = "id", weight: str = "w") -> DataFrame:
    """One row for each set and id, its largest weight."""
    return df.groupBy(set_col, id_col).agg(F.max(weight).alias(weight))


def totals(df: DataFrame) -> DataFrame:
    return distinct_elements(df).groupBy("set").agg(F.count("*").alias("n"), F.sum("w").alias("total"))


def _pairs(df: DataFrame) -> DataFrame:
    """(a, b, id, w) for ids that are in both sets of a pair; an id that is in t sets makes t(t-1)/2 rows."""
    e = distinct_elements(df)
    left = e.select(F.col("set").alias("a"), "id", "w")
    right = e.select(F.col("set").alias("b"), "id", F.col("w").alias("w2"))
    return left.join(right, "id").filter("a < b").withColumn("w", F.greatest("w", "w2")).drop("w2")


def pair_weights(df: DataFrame) -> DataFrame:
    """(a, b, intersection, union, difference, jaccard) for all pairs of sets that meet."""
    t = totals(df)
    both = _pairs(df).groupBy("a", "b").agg(F.sum("w").alias("intersection"))
    joined = both.join(F.broadcast(t.select(F.col("set").alias("a"), F.col("total").alias("ta"))), "a").join(F.broadcast(t.select(F.col("set").alias("b"), F.col("total").alias("tb"))), "b")
    union = F.col("ta") + F.col("tb") - F.col("intersection")
    return joined.select("a", "b", "intersection", union.alias("union"), (F.col("ta") - F.col("intersection")).alias("difference"), (F.col("intersection") / union).alias("jaccard"))


def expression_weight(memberships: DataFrame, condition) -> DataFrame:
    """Total weight of ids whose list of sets meets a condition: memberships has (id, w, sets)."""
    return memberships.filter(condition).agg(F.sum("w").alias("total"))


def memberships(df: DataFrame) -> DataFrame:
    return df.groupBy("id").agg(F.max("w").alias("w"), F.sort_array(F.collect_set("set")).alias("sets"))


def federated_total(df: DataFrame) -> DataFrame:
    """Total over overlapping databases, by a real join of their entries."""
    return df.groupBy("id").agg(F.max("w").alias("w")).agg(F.sum("w").alias("total"))
