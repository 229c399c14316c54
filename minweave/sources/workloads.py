"""Carriers of the published experiments: elements of the given tables with the wanted laws of weights."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from minweave.sources.tables import table

KINDS = ("normal", "uniform", "outlier")
OUTLIER = 1000.0


def carrier(spark: SparkSession, sf_dir: str, kind: str, n: int = 1000) -> DataFrame:
    """(r, id, w): the n smallest ids of a table with their ranks.

    normal: parts by the mean quantity of their lines, about thirty uniforms each, so a deviation of a tenth of the mean; uniform: orders by price;
    outlier: events of weight one, but for the first, which weighs a thousand.
    """
    if kind == "normal":
        source = table(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").alias("id")).agg(F.avg("l_quantity").alias("w"))
    elif kind == "uniform":
        source = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("w"))
    elif kind == "outlier":
        source = table(spark, sf_dir, "events").select(F.col("event_id").alias("id"), F.lit(1.0).alias("w"))
    else:
        raise ValueError(f"kind must be one of {KINDS}")
    ranked = source.orderBy("id").limit(n).select(F.row_number().over(Window.orderBy("id")).cast("long").alias("r"), "id", "w")
    return ranked.withColumn("w", F.when(F.col("r") == 1, OUTLIER).otherwise(F.col("w"))) if kind == "outlier" else ranked


def carrier_sql(kind: str, n: int = 1000) -> str:
    source = {
        "normal": "SELECT l_partkey AS id, avg(l_quantity) AS w FROM lineitem GROUP BY l_partkey",
        "uniform": "SELECT o_orderkey AS id, o_totalprice AS w FROM orders",
        "outlier": f"SELECT event_id AS id, CASE WHEN event_id = (SELECT min(event_id) FROM events) THEN {OUTLIER}::DOUBLE ELSE 1::DOUBLE END AS w FROM events",
    }[kind]
    return f"SELECT row_number() OVER (ORDER BY id) AS r, id, w FROM ({source}) QUALIFY r <= {n}"


def ranked_orders(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """(r, id): the n smallest order keys with their ranks, in r; the table's own first elements stand for the published sets."""
    least = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id")).orderBy("id").limit(n)
    return least.select(F.row_number().over(Window.orderBy("id")).cast("long").alias("r"), "id")
