"""All-pairs similarity of a table of sketches by joining equal registers."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from minweave.functions.algebra import INFINITY
from minweave.plans.iteration import materialize

#: Registers held by at most so many sketches are paired directly.
DIRECT = 64
#: Sketches that may be paired with each other without looking for equal registers.
MOST = 2000


def pairs(sketches: DataFrame, key: str, regs: str = "regs", min_matches: int = 1) -> DataFrame:
    """(a, b, matches, jaccard) for sketches that share at least ``min_matches`` registers.

    Two sets with similarity J share a register with chance J in every experiment, so pairs that share none never meet.  A pair that
    shares min_matches registers shares one among any m - min_matches + 1 of its own, so a sketch needs to look for partners
    only under its rarest registers; matches are then counted on the sketches.  A register held by many sketches is dealt into as
    many blocks as it has DIRECT holders, so no task pairs all of them.
    """
    own = sketches.select(F.col(key).alias("key"), F.col(regs).alias("regs"))
    long = own.select("key", F.size("regs").alias("m"), F.posexplode("regs").alias("k", "r")).filter(F.col("r") < INFINITY)
    held = long.groupBy("k", "r").agg(F.count("*").alias("n"))
    rare = long.join(held, ["k", "r"]).withColumn("i", F.row_number().over(Window.partitionBy("key").orderBy("n", "k")))
    met = rare.filter((F.col("i") <= F.col("m") - min_matches + 1) & (F.col("n") > 1))
    deal = F.when(F.col("n") > DIRECT, F.ceil(F.col("n") / DIRECT).cast("int")).otherwise(F.lit(1))
    left = met.select("k", "r", "m", F.col("key").alias("a"), F.pmod(F.xxhash64("key"), deal).cast("int").alias("block"))
    right = met.select("k", "r", F.col("key").alias("b"), F.explode(F.sequence(F.lit(0), deal - 1)).alias("block"))
    if min_matches == 1:  # every shared register is among those looked under
        counted = left.join(right, ["k", "r", "block"]).filter("a < b").groupBy("a", "b").agg(F.count("*").alias("matches"), F.max("m").alias("m"))
    else:
        one, other = (own.select(F.col("key").alias(c), F.col("regs").alias(f"regs_{c}")) for c in "ab")
        apart = left.join(right, ["k", "r", "block"]).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "m").filter("a <> b").distinct()
        both = apart.join(one, "a").join(other, "b")
        equal = F.zip_with("regs_a", "regs_b", lambda x, y: ((x == y) & (x < INFINITY)).cast("int"))
        counted = both.select("a", "b", "m", F.aggregate(equal, F.lit(0), lambda t, x: t + F.coalesce(x, F.lit(0))).cast("long").alias("matches"))
    return counted.filter(F.col("matches") >= min_matches).select("a", "b", "matches", (F.col("matches") / F.col("m")).alias("jaccard"))


def cross_metrics(sketches: DataFrame, key: str, regs: str = "regs") -> DataFrame:
    """(a, b, regs_a, regs_b) for all pairs of a small table of sketches, written once; its size is checked before it is joined with itself."""
    sketches = materialize(sketches.select(key, regs))
    n = sketches.count()
    if n > MOST:
        raise ValueError(f"{n} sketches make too many pairs; use pairs(), which joins equal registers")
    left = sketches.select(F.col(key).alias("a"), F.col(regs).alias("regs_a"))
    right = sketches.select(F.col(key).alias("b"), F.col(regs).alias("regs_b"))
    return left.join(F.broadcast(right), F.col("a") < F.col("b"))
