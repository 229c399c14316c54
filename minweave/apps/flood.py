"""Spreading minima over a graph: multi-path aggregation and flooding to a fixed point."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minweave.plans.iteration import materialize


def step(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """One round: every node takes the minimum of its own registers and of what its neighbours send; ``fell`` counts what was lowered.

    nodes: (node, k, r); edges: (src, dst).  A message is one sketch, whatever it has already gathered.
    """
    sent = nodes.join(edges, nodes["node"] == edges["src"]).select(F.col("dst").alias("node"), "k", "r", F.lit(None).cast("double").alias("own"))
    both = nodes.select("node", "k", "r", F.col("r").alias("own")).unionByName(sent)
    low = both.groupBy("node", "k").agg(F.min("r").alias("r"), F.min("own").alias("own"))
    return low.select("node", "k", "r", (F.col("own").isNull() | (F.col("r") < F.col("own"))).alias("fell"))


def spread(nodes: DataFrame, edges: DataFrame, max_rounds: int = 64) -> tuple[DataFrame, int]:
    """Registers after flooding until no register of any node falls, and the rounds that lowered one (the graph's diameter at most).

    Every round compares each register with its own value before, so infinite registers and ties do not end it early.  A graph
    that is not settled after max_rounds raises an error.
    """
    now = materialize(nodes.select("node", "k", "r"))
    for rounds in range(max_rounds + 1):
        after = materialize(step(now, edges))
        now = after.select("node", "k", "r")
        if after.filter("fell").limit(1).count() == 0:
            return now, rounds
    raise RuntimeError(f"registers still fall after {max_rounds} rounds")


def multipath(nodes: DataFrame, edges: DataFrame, sink, max_rounds: int = 64) -> DataFrame:
    """(k, r) at the sink after sending along every path; what arrives twice counts once."""
    return spread(nodes, edges, max_rounds)[0].filter(F.col("node") == sink).select("k", "r")
