"""SQL surface: estimators as temporary SQL functions that inline into plans, a table function, and a wrapper for DataFrames.

A sketch in SQL is ``min(ws_variate(id, k, w))`` grouped by set and experiment: a built-in minimum, combined before the shuffle.  An
aggregate that returned the whole sketch would have to gather a group in one task, so there is none.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions import estimators, expression
from minweave.plans import build

SUM = "aggregate({r}, 0D, (s, x) -> s + x)"
LOW = "zip_with(a, b, (x, y) -> least(x, y))"
TOTAL = f"(size({{r}}) - 1) / {SUM}"

#: Name, parameters, result, body.
FUNCTIONS = [
    ("ws_total", "r ARRAY<DOUBLE>", "DOUBLE", TOTAL.format(r="r")),
    ("ws_union", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "ARRAY<DOUBLE>", LOW),
    ("ws_jaccard", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> if(x = y, 1D, 0D)), 0D, (s, x) -> s + x) / size(a)"),
    ("ws_less", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> if(x < y, 1D, 0D)), 0D, (s, x) -> s + x) / size(a)"),
    ("ws_intersection", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "ws_jaccard(a, b) * ws_total(ws_union(a, b))"),
    ("ws_difference", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "ws_less(a, b) * ws_total(ws_union(a, b))"),
    ("ws_partial_and", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "zip_with(a, b, (x, y) -> if(x = y, x, NULL))"),
    ("ws_partial_less", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "CASE WHEN size(filter(ws_partial_and(a, b), x -> x IS NOT NULL)) > 0 THEN ws_less(a, b) * (size(filter(ws_partial_and(a, b), x -> x IS NOT NULL)) - 1) / aggregate(filter(ws_partial_and(a, b), x -> x IS NOT NULL), 0D, (s, x) -> s + x) END"),
    ("ws_variate", "id STRING, k BIGINT, w DOUBLE", "DOUBLE", "CASE WHEN w > 0 THEN -ln((CAST(conv(substr(md5(concat_ws(':', id, CAST(k AS STRING))), 1, 13), 16, 10) AS DOUBLE) + 1D) / 4503599627370497D) / w END"),
    ("ws_partial_total", "p ARRAY<DOUBLE>", "DOUBLE", "size(filter(p, x -> x IS NOT NULL)) / size(p) * (size(filter(p, x -> x IS NOT NULL)) - 1) / aggregate(filter(p, x -> x IS NOT NULL), 0D, (s, x) -> s + x)"),
]


def register(spark: SparkSession) -> None:
    """Make the functions and the table function ``ws_explode(regs)`` known to a session."""
    for name, parameters, result, body in FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {result} RETURN {body}")

    @F.udtf(returnType="k: bigint, r: double")
    class Explode:
        def eval(self, regs: list):
            for k, r in enumerate(regs or []):
                yield k + 1, r

    spark.udtf.register("ws_explode", Explode)


class SketchFrame:
    """Sketches of the groups of a table, by name: ``SketchFrame(df, spec, ids, weight).by("set").estimate("A & B")``."""

    def __init__(self, df: DataFrame, spec: SketchSpec, ids: list[str], weight: str | None = None):
        self.df, self.spec, self.ids, self.weight, self.group = df, spec, ids, weight, None

    def by(self, column: str) -> SketchFrame:
        self.group = column
        return self

    def rows(self) -> DataFrame:
        return build.row_of(self.df, self.ids, self.spec, [self.group] if self.group else [], self.weight)

    def totals(self) -> DataFrame:
        return self.rows().select(*([self.group] if self.group else []), estimators.total(F.col("regs")).alias("est"))

    def estimate(self, formula: str) -> DataFrame:
        """(est) of an expression over the groups' values; absent groups count as empty."""
        names = expression.leaves(expression.parse(formula))
        empty = F.array_repeat(F.lit(float("inf")), self.spec.m)
        got = self.rows().filter(F.col(self.group).cast("string").isin(names))
        row = got.agg(*[F.coalesce(F.first(F.when(F.col(self.group).cast("string") == n, F.col("regs")), ignorenulls=True), empty).alias(n) for n in names])
        return row.select(expression.estimate(formula, {n: F.col(n) for n in names}).alias("est"))
