"""Queries over databases that overlap: each releases a sketch of its own answer, ids never leave it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions import estimators, expression
from minweave.plans import build


def release(database: DataFrame, ids: list[str], spec: SketchSpec, weight: str, predicate: Column | None = None) -> DataFrame:
    """The one row that a database gives away: the sketch of the entries that meet the predicate."""
    return build.row_of(database.filter(predicate) if predicate is not None else database, ids, spec, [], weight)


def query(releases: dict[str, DataFrame], formula: str) -> DataFrame:
    """(est): weight of a set expression over named releases."""
    whole = None
    for name, row in releases.items():
        named = row.select(F.col("regs").alias(name))
        whole = named if whole is None else whole.join(F.broadcast(named))
    return whole.select(expression.estimate(formula, {n: F.col(n) for n in releases}).alias("est"))


def total(databases: DataFrame, ids: list[str], spec: SketchSpec, weight: str, by: str) -> DataFrame:
    """(est): total of the union of all databases in rows, from one sketch each."""
    from minweave.functions.algebra import union_agg

    rows = build.row_of(databases, ids, spec, [by], weight)
    return union_agg(rows, []).select(estimators.total(F.col("regs")).alias("est"))
