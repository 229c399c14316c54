"""Connected components of an edge table by alternating star contractions, without any driver-side graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minweave.llm.common import materialize

MAX_ROUNDS = 60


def _hook(pairs: DataFrame) -> DataFrame:
    """Every node beside its smallest neighbour or itself; pairs hold both directions."""
    return pairs.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"))


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of (u, v) edges with long ids; the component is its smallest node.

    Large-star then small-star rounds: each keeps connectivity, and the edge table never grows beyond its first size.  Rounds end
    when the edges no longer change.  Every round is written to the shared folder.
    """
    spark = edges.sparkSession
    now = materialize(edges.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    state = None
    for _ in range(MAX_ROUNDS):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = both.join(_hook(both), "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        down = large.filter("u > v")
        low = _hook(down)
        small = down.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).filter("u <> v").distinct()
        now = materialize(small)
        mark = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        mark = (mark["n"], mark["h"])
        if mark == state:
            break
        state = mark
    else:
        raise RuntimeError("components did not settle")
    stars = now.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return stars.unionByName(stars.select(F.col("component").alias("node"), "component").distinct())
