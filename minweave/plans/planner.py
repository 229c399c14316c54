"""Choices made on our own trees before a DataFrame is built."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.plans import build

#: Repeats of an element from which removing them first pays for its shuffle.
REPEATS = 8.0
#: Groups x rows x registers that a task may hold for the Arrow plan.
HELD = 4_000_000


@dataclass(frozen=True)
class Choice:
    plan: str
    dedupe: bool
    reason: str


def choose(rows: float, distinct: float, groups: float, spec: SketchSpec) -> Choice:
    """Plan for a build from its size: repeats removed where they are many, numpy kernels where hashing dominates."""
    dedupe = distinct > 0 and rows / distinct >= REPEATS and spec.conflict in ("max", "salt")
    variates = (distinct if dedupe else rows) * spec.m * (1 if spec.coupled else spec.rows)
    if variates >= 1e11 and groups * spec.rows * spec.m <= HELD:
        return Choice("arrow", dedupe, f"{variates:.3g} variates dominate and the groups fit a task")
    return Choice("long", dedupe, "minima combine before the shuffle")


def measure(df: DataFrame, ids: list[str], by: list[str]) -> tuple[float, float, float]:
    """Rows, distinct ids and groups, approximately, in one pass."""
    got = df.agg(F.count("*").alias("n"), F.approx_count_distinct(F.struct(*ids), 0.05).alias("d"), (F.approx_count_distinct(F.struct(*by), 0.05) if by else F.lit(1)).alias("g")).first()
    return float(got["n"]), float(got["d"]), float(got["g"])


def planned_sketch(df: DataFrame, ids: list[str], spec: SketchSpec, by: list[str] | None = None, features: list | None = None) -> DataFrame:
    """A sketch by the plan that its measured size calls for; hash families stay as the spec says unless hashing dominates."""
    choice = choose(*measure(df, ids, list(by or [])), spec)
    return build.sketch(df, ids, spec, by, features, plan=choice.plan, dedupe=choice.dedupe)


def sketch_of_union(parts: list[DataFrame], ids: list[str], spec: SketchSpec, by: list[str] | None = None, features: list | None = None) -> DataFrame:
    """The sketch of a union as the union of sketches: parts that are stored already need no scan, new ones are built alone."""
    made = [p if "regs" in p.columns else build.sketch(p, ids, spec, by, features) for p in parts]
    whole = made[0]
    for p in made[1:]:
        whole = whole.unionByName(p)
    return build.merge(whole, by)
