"""Weighted sets taken from the given tables: (set, id, w), and their SQL twins for DuckDB."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from minweave.sources.tables import table

SHIFTS = (50, 250, 500, 750, 950)
SHIFT_N = 1000


def orders_by_flag(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders that own a line of each (return flag, line status), weight total price."""
    lines = table(spark, sf_dir, "lineitem").select(F.concat("l_returnflag", "l_linestatus").alias("set"), F.col("l_orderkey").alias("id")).distinct()
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("w"))
    return lines.join(orders, "id").select("set", "id", "w")


def first_orders(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """(r, id): the n smallest order keys, ranked; the rank runs over these n rows only."""
    least = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id")).orderBy("id").limit(n)
    return least.select(F.row_number().over(Window.orderBy("id")).cast("long").alias("r"), "id")


def shifted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set A of the first n orders and sets B shifted by j, all weights one."""
    ranked = first_orders(spark, sf_dir, 2 * SHIFT_N)
    sets = F.concat(
        F.when(F.col("r") <= SHIFT_N, F.array(F.lit("A"))).otherwise(F.array().cast("array<string>")),
        F.transform(F.filter(F.array(*[F.lit(j) for j in SHIFTS]), lambda j: (F.col("r") > j) & (F.col("r") <= j + SHIFT_N)), lambda j: F.concat(F.lit("B"), j.cast("string"))),
    )
    return ranked.select(F.explode(sets).alias("set"), "id", F.lit(1.0).alias("w"))


def parts_by_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("set"), F.col("l_partkey").alias("id")).distinct()
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"), F.col("p_retailprice").alias("w"))
    return lines.join(parts, "id").select("set", "id", "w")


def part_price(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_brand").alias("set"), F.col("p_partkey").alias("id"), F.col("p_retailprice").alias("w"))


def quantity(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    return table(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("set"), line.alias("id"), F.col("l_quantity").alias("w"))


def outlier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of weight one, but for the first of each type, which weighs a thousand."""
    events = table(spark, sf_dir, "events").select(F.col("event_type").alias("set"), F.col("event_id").alias("id"))
    first = events.groupBy("set").agg(F.min("id").alias("id")).withColumn("w1", F.lit(1000.0))
    return events.join(F.broadcast(first), ["set", "id"], "left").select("set", "id", F.coalesce("w1", F.lit(1.0)).alias("w"))


def event_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(F.col("event_type").alias("set"), F.col("event_id").alias("id"), F.col("value").alias("w"))


def users_by_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(F.date_format("ts", "yyyy-MM-dd").alias("set"), F.col("user_id").alias("id"), F.lit(1.0).alias("w")).distinct()


def users_by_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(F.col("event_type").alias("set"), F.col("user_id").alias("id"), F.lit(1.0).alias("w")).distinct()


def orders_by_priority(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers of each priority's database, weight the largest price there."""
    return table(spark, sf_dir, "orders").groupBy(F.col("o_orderpriority").alias("set"), F.col("o_custkey").alias("id")).agg(F.max("o_totalprice").alias("w"))


def all_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select(F.col("o_orderstatus").alias("set"), F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("w"))


def customers_by_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers with money, by nation; others have no positive weight and take no part."""
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").cast("long").alias("set"), F.col("c_custkey").alias("id"), F.col("c_acctbal").alias("w"))


def vocabulary(spark: SparkSession, sf_dir: str, name: str, set_col: str) -> DataFrame:
    """Words of texts by a column, weight their length."""
    words = table(spark, sf_dir, name).select(F.col(set_col).cast("string").alias("set"), F.explode(F.split("text", " ")).alias("id")).filter(F.length("id") > 0).distinct()
    return words.select("set", "id", F.length("id").cast("double").alias("w"))


def hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First path parts of each host's pages."""
    pages = table(spark, sf_dir, "pages")
    host = F.regexp_extract("url", r"^https?://([^/]+)", 1)
    return pages.select(F.element_at(F.split(host, r"\."), -1).alias("set"), F.regexp_extract("url", r"/([a-z]+)/[0-9]+", 1).alias("lang"), F.regexp_extract("url", r"/([0-9]+)", 1).alias("id")).filter("id <> ''").select("set", "id", F.lit(1.0).alias("w")).distinct()


SQL = {
    "orders_by_flag": "SELECT DISTINCT l_returnflag || l_linestatus AS set, o_orderkey AS id, o_totalprice AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "shifted": "SELECT t.s AS set, id, 1::DOUBLE AS w FROM (SELECT o_orderkey AS id, row_number() OVER (ORDER BY o_orderkey) AS r FROM orders) o JOIN (VALUES ('A', 0), "
    + ", ".join(f"('B{j}', {j})" for j in SHIFTS)
    + f") t(s, j) ON r > t.j AND r <= t.j + {SHIFT_N}",
    "parts_by_supplier": "SELECT DISTINCT l_suppkey AS set, l_partkey AS id, p_retailprice AS w FROM lineitem JOIN part ON l_partkey = p_partkey",
    "part_price": "SELECT p_brand AS set, p_partkey AS id, p_retailprice AS w FROM part",
    "quantity": "SELECT l_returnflag AS set, concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey) AS id, l_quantity AS w FROM lineitem",
    "outlier": "SELECT event_type AS set, event_id AS id, CASE WHEN event_id = min(event_id) OVER (PARTITION BY event_type) THEN 1000::DOUBLE ELSE 1::DOUBLE END AS w FROM events",
    "event_values": "SELECT event_type AS set, event_id AS id, value AS w FROM events",
    "users_by_day": "SELECT DISTINCT strftime(ts, '%Y-%m-%d') AS set, user_id AS id, 1::DOUBLE AS w FROM events",
    "users_by_type": "SELECT DISTINCT event_type AS set, user_id AS id, 1::DOUBLE AS w FROM events",
    "orders_by_priority": "SELECT o_orderpriority AS set, o_custkey AS id, max(o_totalprice) AS w FROM orders GROUP BY ALL",
    "all_orders": "SELECT o_orderstatus AS set, o_orderkey AS id, o_totalprice AS w FROM orders",
    "customers_by_nation": "SELECT c_nationkey::BIGINT AS set, c_custkey AS id, c_acctbal AS w FROM customer WHERE c_acctbal > 0",
    "lang_vocab": "SELECT DISTINCT lang AS set, w AS id, length(w)::DOUBLE AS w FROM (SELECT lang, unnest(string_split(text, ' ')) AS w FROM documents) WHERE length(w) > 0",
    "role_vocab": "SELECT DISTINCT role AS set, w AS id, length(w)::DOUBLE AS w FROM (SELECT role, unnest(string_split(text, ' ')) AS w FROM conversations) WHERE length(w) > 0",
    "hosts": "SELECT DISTINCT list_extract(string_split(regexp_extract(url, '^https?://([^/]+)', 1), '.'), -1) AS set, regexp_extract(url, '/([0-9]+)', 1) AS id, 1::DOUBLE AS w FROM pages WHERE regexp_extract(url, '/([0-9]+)', 1) <> ''",
}
SPARK = {
    "orders_by_flag": orders_by_flag,
    "shifted": shifted,
    "parts_by_supplier": parts_by_supplier,
    "part_price": part_price,
    "quantity": quantity,
    "outlier": outlier,
    "event_values": event_values,
    "users_by_day": users_by_day,
    "users_by_type": users_by_type,
    "orders_by_priority": orders_by_priority,
    "all_orders": all_orders,
    "customers_by_nation": customers_by_nation,
    "lang_vocab": lambda s, d: vocabulary(s, d, "documents", "lang"),
    "role_vocab": lambda s, d: vocabulary(s, d, "conversations", "role"),
    "hosts": hosts,
}
