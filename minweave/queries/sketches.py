"""Queries on creation, totals, sweeps, set operations, expressions and moments."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions import algebra, estimators, expression, features, moments, theory
from minweave.plans import build, pairwise
from minweave.queries import sql
from minweave.sources import fixtures
from minweave.sources.tables import table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

M = 32


def query(name: str, oracle: str | None = None):
    def add(fn: Query) -> Query:
        QUERIES[name] = fn
        if oracle is not None:
            ORACLES[name] = oracle
        return fn

    return add


def spec(m: int = M, **more: object) -> SketchSpec:
    return SketchSpec(m=m, hash="md5", **more)


def rows(spark: SparkSession, sf_dir: str, source: str, m: int = M, by: str = "set", **more: object) -> DataFrame:
    """(set, regs) of a fixture, portable hash."""
    return build.row_of(fixtures.SPARK[source](spark, sf_dir), ["id"], spec(m, **more), [by], "w")


def rounded(c: Column, digits: int) -> Column:
    return F.round(c, digits)


# --- creation and totals -------------------------------------------------------------------------------------------

EXACT = "SELECT set, sum(w) AS exact FROM (SELECT set, id, max(w) AS w FROM fx GROUP BY ALL) GROUP BY set"


@query("weight_orders_by_flag", f"WITH {sql.registers('orders_by_flag', 64)}, x AS ({EXACT}) SELECT set, round(63 / sum(r0), 2) AS est, round(any_value(exact), 2) AS exact, (abs(63 / sum(r0) / any_value(exact) - 1) <= 3 * sqrt(1 / 62::DOUBLE))::INT AS within_3sigma FROM regs JOIN x USING (set) GROUP BY set")
def weight_orders_by_flag(spark, sf_dir):
    source = fixtures.orders_by_flag(spark, sf_dir)
    exact = source.groupBy("set", "id").agg(F.max("w").alias("w")).groupBy("set").agg(F.sum("w").alias("exact"))
    est = build.row_of(source, ["id"], spec(64), ["set"], "w").select("set", estimators.total(F.col("regs")).alias("est"))
    inside = (F.abs(F.col("est") / F.col("exact") - 1) <= 3 * theory.relative_sigma(64)).cast("int")
    return est.join(F.broadcast(exact), "set").select("set", rounded(F.col("est"), 2).alias("est"), rounded(F.col("exact"), 2).alias("exact"), inside.alias("within_3sigma"))


@query("distinct_orders_by_flag", f"WITH {sql.registers('orders_by_flag', M, {'r0': '1::DOUBLE'})} SELECT set, round({M - 1} / sum(r0), 4) AS est FROM regs GROUP BY set")
def distinct_orders_by_flag(spark, sf_dir):
    return build.row_of(fixtures.orders_by_flag(spark, sf_dir), ["id"], spec(), ["set"]).select("set", rounded(estimators.distinct(F.col("regs")), 4).alias("est"))


THREE = {"r0": "1::DOUBLE", "r1": "w", "r2": "w * w"}


@query("vector_totals_lineitem", f"WITH {sql.registers('quantity', 16, THREE, coupled=False)} SELECT set, round(15 / sum(r0), 2) AS n, round(15 / sum(r1), 2) AS s, round(15 / sum(r2), 2) AS q FROM regs GROUP BY set")
def vector_totals_lineitem(spark, sf_dir):
    got = build.sketch(fixtures.quantity(spark, sf_dir), ["id"], spec(16, coupled=False), ["set"], [features.ones(), F.col("w"), F.col("w") * F.col("w")])
    t = estimators.totals(F.col("regs"))
    return got.select("set", *[rounded(F.get(t, j), 2).alias(n) for j, n in enumerate("nsq")])


@query("registers_orders_long", f"WITH {sql.registers('all_orders', 16)} SELECT set, k, round(r0 * 1e9, 6) AS r FROM regs")
def registers_orders_long(spark, sf_dir):
    return build.registers(fixtures.all_orders(spark, sf_dir), ["id"], spec(16), ["set"], ["w"]).select("set", "k", F.round(F.col("r0") * 1e9, 6).alias("r"))


@query("sketch_update_incremental", f"WITH {sql.registers('all_orders', 16)} SELECT set, round(15 / sum(r0), 2) AS est FROM regs GROUP BY set")
def sketch_update_incremental(spark, sf_dir):
    source = fixtures.all_orders(spark, sf_dir)
    old = build.sketch(source.filter("id % 2 = 0"), ["id"], spec(16), ["set"], ["w"])
    new = build.update(old, source.filter("id % 2 <> 0"), ["id"], spec(16), ["set"], ["w"])
    return new.select("set", rounded(estimators.total(F.get("regs", 0)), 2).alias("est"))


@query("sketch_prefix_m", f"WITH {sql.registers('all_orders', 64)} SELECT set, m, round((m - 1) / sum(r0), 2) AS est FROM regs, (SELECT unnest([8, 16, 32, 64]) AS m) WHERE k <= m GROUP BY set, m")
def sketch_prefix_m(spark, sf_dir):
    got = rows(spark, sf_dir, "all_orders", 64)
    each = got.select("set", "regs", F.explode(F.array(*[F.lit(m) for m in (8, 16, 32, 64)])).alias("m"))
    return each.select("set", "m", rounded(estimators.total(F.slice("regs", F.lit(1), F.col("m"))), 2).alias("est"))


@query("salted_total_lineitem", f"WITH {sql.registers('SELECT l_returnflag AS set, l_orderkey AS id, l_quantity AS w FROM lineitem', 16, salt='(w::BIGINT)::VARCHAR')} SELECT set, round(15 / sum(r0), 3) AS est FROM regs GROUP BY set")
def salted_total_lineitem(spark, sf_dir):
    """(order, quantity) is the identity: the weight enters the hash, written as a whole number."""
    line = table(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("set"), "l_orderkey", "l_quantity")
    ids = [F.col("l_orderkey"), F.col("l_quantity").cast("long")]
    return build.row_of(line, ids, spec(16), ["set"], "l_quantity").select("set", rounded(estimators.total(F.col("regs")), 3).alias("est"))


Q999 = (theory.gamma_quantile(0.00135, 64), theory.gamma_quantile(0.99865, 64))


@query("total_interval_orders", f"WITH {sql.registers('all_orders', 64)} SELECT set, round(63 / sum(r0), 2) AS est, round({Q999[0]!r}::DOUBLE / sum(r0), 2) AS low, round({Q999[1]!r}::DOUBLE / sum(r0), 2) AS high FROM regs GROUP BY set")
def total_interval_orders(spark, sf_dir):
    low, high = theory.interval(F.col("regs"), 64, 0.9973, "gamma")
    return rows(spark, sf_dir, "all_orders", 64).select("set", rounded(estimators.total(F.col("regs")), 2).alias("est"), rounded(low, 2).alias("low"), rounded(high, 2).alias("high"))


# --- sweeps ----------------------------------------------------------------------------------------------------------

FIRST = "SELECT 'all' AS set, o_orderkey AS id, 1::DOUBLE AS w FROM (SELECT o_orderkey FROM orders ORDER BY 1 LIMIT 1000)"
SWEEP = (2, 5, 10, 20, 50, 100, 200, 500)


@query("total_vs_m_orders", f"WITH {sql.registers(FIRST, 500)} SELECT m, round((m - 1) / sum(r0) / 1000, 6) AS ratio, round(CASE WHEN m > 2 THEN 1 / sqrt(m - 2) END, 6) AS sigma FROM regs, (SELECT unnest({list(SWEEP)}) AS m) WHERE k <= m GROUP BY m")
def total_vs_m_orders(spark, sf_dir):
    got = build.row_of(fixtures.first_orders(spark, sf_dir, 1000), ["id"], spec(500), [])
    each = got.select("regs", F.explode(F.array(*[F.lit(m) for m in SWEEP])).alias("m"))
    return each.select("m", rounded(estimators.total(F.slice("regs", F.lit(1), F.col("m"))) / 1000.0, 6).alias("ratio"), rounded(F.when(F.col("m") > 2, 1 / F.sqrt(F.col("m") - 2.0)), 6).alias("sigma"))


RUNS = 100


@query("total_histogram_orders", f"WITH v AS (SELECT s, k, min(-ln({sql.uniform('id', 's', 'k')})) AS r FROM ({FIRST}), (SELECT unnest(range(0, {RUNS})) AS s), (SELECT unnest(range(1, 17)) AS k) GROUP BY s, k), t AS (SELECT s, 15 / sum(r) / 1000 AS x FROM v GROUP BY s) SELECT greatest(0, least(19, floor(x * 10)))::BIGINT AS bin, count(*) AS n FROM t GROUP BY 1")
def total_histogram_orders(spark, sf_dir):
    """Realisations of the normalised total under many seeds."""
    source = fixtures.first_orders(spark, sf_dir, 1000).withColumn("s", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(RUNS - 1).cast("long"))))
    got = build.row_of(source, ["id", "s"], spec(16), ["s"]).select((estimators.total(F.col("regs")) / 1000.0).alias("x"))
    from minweave.functions.metrics import histogram

    return histogram(got, "x", 0.0, 2.0, 20)


@query("memory_precision_sweep_orders", f"WITH {sql.registers('all_orders', 100)}, x AS ({EXACT}) SELECT set, m, m * 64 AS bits, round((m - 1) / sum(r0) / any_value(exact), 6) AS ratio FROM regs JOIN x USING (set), (SELECT unnest([10, 25, 50, 100]) AS m) WHERE k <= m GROUP BY set, m")
def memory_precision_sweep_orders(spark, sf_dir):
    source = fixtures.all_orders(spark, sf_dir)
    exact = source.groupBy("set").agg(F.sum("w").alias("exact"))
    got = rows(spark, sf_dir, "all_orders", 100).join(F.broadcast(exact), "set").withColumn("m", F.explode(F.array(*[F.lit(m) for m in (10, 25, 50, 100)])))
    return got.select("set", "m", (F.col("m") * 64).alias("bits"), rounded(estimators.total(F.slice("regs", F.lit(1), F.col("m"))) / F.col("exact"), 6).alias("ratio"))


BITS = (8, 16, 24, 32, 52)


def _bits_sql(b: int) -> str:
    return f"SELECT {b} AS bits, k, min(-ln((floor(h / {2 ** (52 - b)}) + 1)::DOUBLE / {2**b + 1}::DOUBLE)) AS r FROM h GROUP BY k"


@query("hash_bits_sweep_orders", f"WITH h AS (SELECT k, CAST(concat('0x', substr(md5(concat_ws(':', o_orderkey, k)), 1, 13)) AS BIGINT)::DOUBLE AS h FROM orders, (SELECT unnest(range(1, 17)) AS k)), r AS ({' UNION ALL '.join(map(_bits_sql, BITS))}) SELECT bits, round(15 / sum(r), 3) AS est FROM r GROUP BY bits")
def hash_bits_sweep_orders(spark, sf_dir):
    """Few hash bits make ids collide, and the count falls short."""
    source = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"))
    parts = [build.row_of(source, ["id"], spec(16, bits=b), []).select(F.lit(b).alias("bits"), rounded(estimators.distinct(F.col("regs")), 3).alias("est")) for b in BITS]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


# --- set operations ----------------------------------------------------------------------------------------------------

PAIR_COLUMNS: dict[str, Callable[[Column, Column], Column]] = {
    "union": estimators.union_total,
    "jaccard": estimators.jaccard,
    "intersection": estimators.intersection,
    "intersection_incl_excl": estimators.intersection_incl_excl,
    "partial_intersection": lambda a, b: estimators.partial_intersection(algebra.intersect_partial(a, b)),
    "difference_share": estimators.less_share,
    "difference": estimators.difference,
    "difference_naive": estimators.difference_naive,
    "difference_planned": estimators.difference_planned,
    "partial_difference": lambda a, b: estimators.partial_difference(algebra.difference_partial(a, b)),
    "symmetric_difference": estimators.symmetric_difference,
    "containment": estimators.containment,
}
DIGITS = {"jaccard": 6, "difference_share": 6, "containment": 6}


def _pair_query(name: str, source: str, metric: str, m: int, on: str | None = None, digits: int = 2) -> None:
    digits = DIGITS.get(metric, digits)

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        table_ = rows(spark, sf_dir, source, m)
        if on is None:
            both = pairwise.cross_metrics(table_, "set")
        else:
            left = table_.filter(F.col("set") == on).select(F.col("set").alias("a"), F.col("regs").alias("regs_a"))
            both = table_.filter(F.col("set") != on).select(F.col("set").alias("b"), F.col("regs").alias("regs_b")).join(F.broadcast(left))
        return both.select("a", "b", rounded(PAIR_COLUMNS[metric](F.col("regs_a"), F.col("regs_b")), digits).alias("est"))

    QUERIES[name] = run
    ORACLES[name] = sql.pair(source, metric, m, digits, "a.set < b.set" if on is None else f"a.set = '{on}' AND b.set <> '{on}'")


for _metric in PAIR_COLUMNS:
    _pair_query(f"{_metric}_orders_flags" if _metric in ("union", "jaccard", "intersection") else f"{_metric}_orders", "orders_by_flag", _metric, M)
for _metric in ("union", "intersection", "partial_intersection", "difference", "difference_naive", "partial_difference"):
    _pair_query(f"{_metric}_shift_orders", "shifted", _metric, 200, "A", 4)
for _name, _source, _metric in (("lang_vocab_overlap", "lang_vocab", "jaccard"), ("role_vocab_overlap", "role_vocab", "jaccard"), ("host_overlap_pages", "hosts", "jaccard"), ("two_node_intersection_events", "users_by_type", "intersection")):
    _pair_query(_name, _source, _metric, M, None, 4)

TRIPLE = "FROM regs a JOIN regs b ON a.k = b.k AND a.set < b.set JOIN regs c ON a.k = c.k AND b.set < c.set GROUP BY 1, 2, 3"


def _triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = rows(spark, sf_dir, "orders_by_flag", M)
    two = pairwise.cross_metrics(got, "set")
    third = got.select(F.col("set").alias("c"), F.col("regs").alias("regs_c"))
    return two.join(F.broadcast(third), F.col("b") < F.col("c"))


def _triple_query(name: str, column: Callable[..., Column], expr: str, digits: int) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _triples(spark, sf_dir).select("a", "b", "c", rounded(column(F.col("regs_a"), F.col("regs_b"), F.col("regs_c")), digits).alias("est"))

    QUERIES[name] = run
    ORACLES[name] = f"WITH {sql.registers('orders_by_flag', M)} SELECT a.set AS a, b.set AS b, c.set AS c, round({expr}, {digits}) AS est {TRIPLE}"


EQ3 = "sum(CASE WHEN a.r0 = b.r0 AND b.r0 = c.r0 THEN 1 ELSE 0 END)::DOUBLE"
MIN3 = "sum(least(a.r0, b.r0, c.r0))"
_triple_query("union_multiway_orders", estimators.union_total, f"{M - 1} / {MIN3}", 2)
_triple_query("jaccard_multiway_orders", estimators.jaccard, f"{EQ3} / {M}", 6)
_triple_query("intersection_multiway_orders", estimators.intersection, f"{EQ3} / {M} * {M - 1} / {MIN3}", 2)
_triple_query("partial_intersection_multiway", lambda a, b, c: estimators.partial_intersection(algebra.intersect_partial(a, b, c)), f"CASE WHEN {EQ3} >= 1 THEN {EQ3} / {M} * ({EQ3} - 1) / sum(CASE WHEN a.r0 = b.r0 AND b.r0 = c.r0 THEN a.r0 END) END", 2)
_triple_query("expr_lost_orders", lambda a, b, c: expression.estimate("A - (B | C)", {"A": a, "B": b, "C": c}), f"sum(CASE WHEN a.r0 < least(b.r0, c.r0) THEN 1 ELSE 0 END)::DOUBLE / {M} * {M - 1} / {MIN3}", 2)
_triple_query("expr_or_and_orders", lambda a, b, c: expression.estimate("(A | B) & C", {"A": a, "B": b, "C": c}), f"sum(CASE WHEN c.r0 = least(a.r0, b.r0, c.r0) AND (a.r0 = c.r0 OR b.r0 = c.r0) THEN 1 ELSE 0 END)::DOUBLE / {M} * {M - 1} / {MIN3}", 2)
_triple_query("expr_symmetric_difference", lambda a, b, c: expression.estimate("(A - B) | (B - A) | (C - C)", {"A": a, "B": b, "C": c}), f"sum(CASE WHEN a.r0 <> b.r0 THEN 1 ELSE 0 END)::DOUBLE / {M} * {M - 1} / sum(least(a.r0, b.r0))", 2)
_triple_query("expr_at_least_two", lambda a, b, c: expression.estimate("(A & B) | (A & C) | (B & C)", {"A": a, "B": b, "C": c}), f"sum(CASE WHEN (a.r0 = b.r0 AND a.r0 <= c.r0) OR (a.r0 = c.r0 AND a.r0 <= b.r0) OR (b.r0 = c.r0 AND b.r0 <= a.r0) THEN 1 ELSE 0 END)::DOUBLE / {M} * {M - 1} / {MIN3}", 2)


@query("partial_intersection_registers", f"WITH {sql.registers('orders_by_flag', M)} SELECT a.set AS a, b.set AS b, a.k AS k, round(CASE WHEN a.r0 = b.r0 THEN a.r0 * 1e9 END, 4) AS r FROM regs a JOIN regs b ON a.k = b.k AND a.set < b.set")
def partial_intersection_registers(spark, sf_dir):
    both = pairwise.cross_metrics(rows(spark, sf_dir, "orders_by_flag", M), "set")
    parts = both.select("a", "b", algebra.intersect_partial(F.col("regs_a"), F.col("regs_b")).alias("regs"))
    return algebra.unpack(parts, ["a", "b"]).select("a", "b", F.col("k").cast("long").alias("k"), F.round(F.col("r") * 1e9, 4).alias("r"))


@query("partial_difference_registers", f"WITH {sql.registers('orders_by_flag', M)} SELECT a.set AS a, b.set AS b, a.k AS k, (CASE WHEN a.r0 < b.r0 THEN -1 WHEN a.r0 > b.r0 THEN 1 ELSE 0 END)::INT AS tag, round(CASE WHEN a.r0 = b.r0 THEN a.r0 * 1e9 END, 4) AS r FROM regs a JOIN regs b ON a.k = b.k AND a.set < b.set")
def partial_difference_registers(spark, sf_dir):
    both = pairwise.cross_metrics(rows(spark, sf_dir, "orders_by_flag", M), "set")
    parts = both.select("a", "b", F.posexplode(algebra.difference_partial(F.col("regs_a"), F.col("regs_b"))).alias("k", "c"))
    return parts.select("a", "b", (F.col("k") + 1).cast("long").alias("k"), F.col("c.tag").cast("int").alias("tag"), F.round(F.col("c.value") * 1e9, 4).alias("r"))


@query("partial_intersection_agg_users", f"WITH {sql.registers('users_by_type', M)}, g AS (SELECT k, min(r0) AS lo, max(r0) AS hi FROM regs GROUP BY k) SELECT round(sum((lo = hi)::INT)::DOUBLE / {M} * (sum((lo = hi)::INT) - 1) / sum(CASE WHEN lo = hi THEN lo END), 4) AS est, sum((lo = hi)::INT)::INT AS survivors FROM g")
def partial_intersection_agg_users(spark, sf_dir):
    got = algebra.intersect_agg(rows(spark, sf_dir, "users_by_type"), [])
    return got.select(rounded(estimators.partial_intersection(F.col("regs")), 4).alias("est"), estimators.defined_positions(F.col("regs")).alias("survivors"))


@query("jaccard_pairs_suppliers", f"WITH {sql.registers('parts_by_supplier', 16)} SELECT a.set AS a, b.set AS b, count(*) AS matches, round(count(*) / 16::DOUBLE, 6) AS jaccard FROM regs a JOIN regs b ON a.k = b.k AND a.set < b.set AND a.r0 = b.r0 GROUP BY 1, 2 HAVING count(*) >= 4")
def jaccard_pairs_suppliers(spark, sf_dir):
    got = pairwise.pairs(rows(spark, sf_dir, "parts_by_supplier", 16), "set", min_matches=4)
    return got.select("a", "b", "matches", rounded(F.col("jaccard"), 6).alias("jaccard"))


@query("topk_similar_pairs", f"WITH {sql.registers('parts_by_supplier', 16)} SELECT a.set AS a, b.set AS b, count(*) AS matches FROM regs a JOIN regs b ON a.k = b.k AND a.set < b.set AND a.r0 = b.r0 GROUP BY 1, 2 ORDER BY matches DESC, a, b LIMIT 10")
def topk_similar_pairs(spark, sf_dir):
    return pairwise.pairs(rows(spark, sf_dir, "parts_by_supplier", 16), "set").select("a", "b", "matches").orderBy(F.desc("matches"), "a", "b").limit(10)


@query("multiway_parts_by_supplier", f"WITH {sql.registers('parts_by_supplier', 16)} SELECT round(15 / sum(r), 2) AS est FROM (SELECT k, min(r0) AS r FROM regs GROUP BY k)")
def multiway_parts_by_supplier(spark, sf_dir):
    return algebra.union_agg(rows(spark, sf_dir, "parts_by_supplier", 16), []).select(rounded(estimators.total(F.col("regs")), 2).alias("est"))


@query("multiway_orders_by_flag", f"WITH {sql.registers('orders_by_flag', M)}, g AS (SELECT k, min(r0) AS lo, max(r0) AS hi FROM regs GROUP BY k) SELECT round({M - 1} / sum(lo), 2) AS union_est, round(sum((lo = hi)::INT)::DOUBLE / {M}, 6) AS jaccard, round(sum((lo = hi)::INT)::DOUBLE / {M} * {M - 1} / sum(lo), 2) AS intersection_est FROM g")
def multiway_orders_by_flag(spark, sf_dir):
    long = algebra.unpack(rows(spark, sf_dir, "orders_by_flag"), ["set"]).groupBy("k").agg(F.min("r").alias("lo"), F.max("r").alias("hi"))
    equal = F.sum((F.col("lo") == F.col("hi")).cast("int")).cast("double") / float(M)
    union = float(M - 1) / F.sum("lo")
    return long.agg(rounded(union, 2).alias("union_est"), rounded(equal, 6).alias("jaccard"), rounded(equal * union, 2).alias("intersection_est"))


DAYS = f"WITH {sql.registers('users_by_day', M)}"


@query("multiway_users_by_day", f"{DAYS} SELECT set, round({M - 1} / sum(r0), 4) AS est FROM regs GROUP BY set")
def multiway_users_by_day(spark, sf_dir):
    return rows(spark, sf_dir, "users_by_day").select("set", rounded(estimators.distinct(F.col("regs")), 4).alias("est"))


@query("running_union_users_by_day", f"{DAYS}, w AS (SELECT set, k, min(r0) OVER (PARTITION BY k ORDER BY set) AS r FROM regs) SELECT set, round({M - 1} / sum(r), 4) AS est FROM w GROUP BY set")
def running_union_users_by_day(spark, sf_dir):
    from pyspark.sql import Window

    long = build.registers(fixtures.users_by_day(spark, sf_dir), ["id"], spec(), ["set"])
    ever = F.min("r0").over(Window.partitionBy("k").orderBy("set"))
    got = algebra.pack(long.select("set", "k", ever.alias("r")), ["set"])
    return got.select("set", rounded(estimators.distinct(F.col("regs")), 4).alias("est"))


@query("sketch_rollup_region_nation", f"WITH {sql.registers('customers_by_nation', 16)}, n AS (SELECT n_regionkey::BIGINT AS region, set AS nation, k, r0 FROM regs JOIN nation ON n_nationkey = set), g AS (SELECT region, nation, k, min(r0) AS r FROM n GROUP BY ROLLUP (region, nation), k) SELECT region, nation, round(15 / sum(r), 3) AS est FROM g GROUP BY region, nation")
def sketch_rollup_region_nation(spark, sf_dir):
    """Registers of nations roll up to regions and the world by minima; customers are hashed once."""
    long = build.registers(fixtures.customers_by_nation(spark, sf_dir), ["id"], spec(16), ["set"], ["w"])
    nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("set"), F.col("n_regionkey").cast("long").alias("region"))
    placed = long.join(F.broadcast(nation), "set").withColumnRenamed("set", "nation")
    sets = [["region", "nation", "k"], ["region", "k"], ["k"]]
    low = placed.groupingSets([[F.col(c) for c in g] for g in sets], "region", "nation", "k").agg(F.min("r0").alias("r"))
    return algebra.pack(low, ["region", "nation"]).select("region", "nation", rounded(estimators.total(F.col("regs")), 3).alias("est"))


# --- moments ---------------------------------------------------------------------------------------------------------------

MEANS = {"part_price": "part_price", "quantity": "quantity", "outlier": "outlier"}
TWO = {"r0": "1::DOUBLE", "r1": "w"}


def _matrix(spark: SparkSession, sf_dir: str, source: str, m: int, feats: list, coupled: bool) -> DataFrame:
    return build.sketch(fixtures.SPARK[source](spark, sf_dir), ["id"], spec(m, coupled=coupled), ["set"], feats)


def _mean_query(label: str, source: str, coupled: bool, m: int = 20) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        got = _matrix(spark, sf_dir, source, m, [F.lit(1.0), F.col("w")], coupled)
        return got.select("set", rounded((moments.mean_coupled if coupled else moments.mean)(F.col("regs")), 5).alias("est"))

    name = f"mean_{'coupled' if coupled else 'indep'}_{label}"
    QUERIES[name] = run
    factor = "" if coupled else f"{(m - 1) / m}::DOUBLE * "
    ORACLES[name] = f"WITH {sql.registers(source, m, TWO, coupled)} SELECT set, round({factor}sum(r0) / sum(r1), 5) AS est FROM regs GROUP BY set"


for _label, _source in MEANS.items():
    _mean_query(_label, _source, True)
    _mean_query(_label, _source, False)


@query("ratio_price_tax", f"WITH {sql.registers('SELECT p_brand AS set, p_partkey AS id, p_retailprice AS w, p_size::DOUBLE AS s FROM part', 20, {'r0': 's', 'r1': 'w'}, coupled=False)} SELECT set, round(0.95::DOUBLE * sum(r0) / sum(r1), 5) AS est FROM regs GROUP BY set")
def ratio_price_tax(spark, sf_dir):
    """Price for each unit of size."""
    part = table(spark, sf_dir, "part").select(F.col("p_brand").alias("set"), F.col("p_partkey").alias("id"), F.col("p_retailprice").alias("w"), F.col("p_size").cast("double").alias("s"))
    got = build.sketch(part, ["id"], spec(20, coupled=False), ["set"], ["s", "w"])
    return got.select("set", rounded(moments.ratio(F.col("regs"), 1, 0), 5).alias("est"))


@query("merged_features_lineitem", f"WITH {sql.registers('quantity', 16, {'r0': 'w', 'r1': '100 - w'}, coupled=False)} SELECT set, round(15 / sum(least(r0, r1)), 2) AS est FROM regs GROUP BY set")
def merged_features_lineitem(spark, sf_dir):
    """Two features that always add up to a hundred: the merged row totals a hundred for each line."""
    got = build.sketch(fixtures.quantity(spark, sf_dir), ["id"], spec(16, coupled=False), ["set"], [F.col("w"), F.lit(100.0) - F.col("w")])
    return got.select("set", rounded(moments.sum_of_features(F.col("regs"), 0, 1), 2).alias("est"))


@query("raw_moment3_quantity", f"WITH {sql.registers('quantity', 16, {'r0': '1::DOUBLE', 'r1': 'pow(w, 3)'})} SELECT set, round(sum(r0) / sum(r1), 2) AS est FROM regs GROUP BY set")
def raw_moment3_quantity(spark, sf_dir):
    got = _matrix(spark, sf_dir, "quantity", 16, [F.lit(1.0), features.power(F.col("w"), 3)], True)
    return got.select("set", rounded(moments.raw(F.col("regs"), 1), 2).alias("est"))


@query("variance_naive_events", f"WITH {sql.registers('event_values', M, THREE)} SELECT set, round(sum(r0) / sum(r2) - pow(sum(r0) / sum(r1), 2), 4) AS est FROM regs GROUP BY set")
def variance_naive_events(spark, sf_dir):
    got = _matrix(spark, sf_dir, "event_values", M, features.moments(F.col("w")), True)
    return got.select("set", rounded(moments.variance_naive(F.col("regs")), 4).alias("est"))


CENTRE = 50


@query("variance_centred_events", f"WITH {sql.registers('event_values', M, {'r0': '1::DOUBLE', 'r1': 'w', 'r2': f'pow(abs(w - {CENTRE}), 2)'})} SELECT set, round(sum(r0) / sum(r2) - pow(sum(r0) / sum(r1) - {CENTRE}, 2), 4) AS est FROM regs GROUP BY set")
def variance_centred_events(spark, sf_dir):
    got = _matrix(spark, sf_dir, "event_values", M, [F.lit(1.0), F.col("w"), features.centred(F.col("w"), float(CENTRE), 2)], True)
    return got.select("set", rounded(moments.variance_centred(F.col("regs"), F.lit(float(CENTRE))), 4).alias("est"))


@query("variance_sample_events", f"WITH fx AS ({fixtures.SQL['event_values']}), o AS (SELECT set, k, arg_min(w, -ln({sql.uniform('id', 'k')})) AS x FROM fx, (SELECT unnest(range(1, {M + 1})) AS k) GROUP BY set, k) SELECT set, round(var_samp(x), 4) AS est FROM o GROUP BY set")
def variance_sample_events(spark, sf_dir):
    """Owners of the count row's registers are a sample of distinct events."""
    got = build.owners(fixtures.event_values(spark, sf_dir), ["id"], spec(), [F.col("w").alias("x")], ["set"])
    packed = got.groupBy("set").agg(F.collect_list("x").alias("x"))
    return packed.select("set", rounded(moments.variance_sample(F.sort_array("x")), 4).alias("est"))


@query("tail_bound_events", f"WITH {sql.registers('event_values', M, THREE)}, v AS (SELECT set, sum(r0) / sum(r2) - pow(sum(r0) / sum(r1), 2) AS v FROM regs GROUP BY set) SELECT set, round(least(1, v / 40000), 6) AS both_sides, round(least(1, v / (v + 40000)), 6) AS one_side FROM v")
def tail_bound_events(spark, sf_dir):
    got = _matrix(spark, sf_dir, "event_values", M, features.moments(F.col("w")), True)
    v, mean = moments.variance_naive(F.col("regs")), moments.mean_coupled(F.col("regs"))
    return got.select("set", rounded(moments.tail_bound(mean, v, 200.0), 6).alias("both_sides"), rounded(moments.tail_bound(mean, v, 200.0, one_sided=True), 6).alias("one_side"))


CUTS = (10, 50, 100, 200)


@query("cdf_points_events", f"WITH {sql.registers('event_values', M, {'r0': '1::DOUBLE'} | {f'r{n + 1}': f'CASE WHEN w <= {c} THEN 1::DOUBLE ELSE 0::DOUBLE END' for n, c in enumerate(CUTS)})} SELECT set, " + ", ".join(f"round(sum(r0) / sum(r{n + 1}), 6) AS under_{c}" for n, c in enumerate(CUTS)) + " FROM regs GROUP BY set")
def cdf_points_events(spark, sf_dir):
    got = _matrix(spark, sf_dir, "event_values", M, [F.lit(1.0), *[features.indicator(F.col("w") <= float(c)) for c in CUTS]], True)
    points = moments.cdf_points(F.col("regs"), range(1, len(CUTS) + 1))
    return got.select("set", *[rounded(F.get(points, n), 6).alias(f"under_{c}") for n, c in enumerate(CUTS)])


@query("embedding_feature_totals", "WITH x AS (SELECT label, vec_id AS id, unnest(embedding)::DOUBLE AS w, generate_subscripts(embedding, 1) AS j FROM embeddings), v AS (SELECT label, j, k, min(CASE WHEN w > 0 THEN -ln(" + sql.uniform("id", "k") + ") / w ELSE 'infinity'::DOUBLE END) AS r FROM x, (SELECT unnest(range(1, 9)) AS k) WHERE j <= 64 GROUP BY ALL) SELECT label, j::INT AS j, round(7 / sum(r), 4) AS est FROM v GROUP BY label, j")
def embedding_feature_totals(spark, sf_dir):
    """Sixty-four features for each vector: the positive parts of its entries."""
    source = table(spark, sf_dir, "embeddings")
    got = build.sketch(source, ["vec_id"], spec(8), ["label"], features.vector(F.col("embedding"), 64))
    each = got.select("label", F.posexplode(estimators.totals(F.col("regs"))).alias("j", "est"))
    return each.select("label", (F.col("j") + 1).alias("j"), rounded(F.col("est"), 4).alias("est"))


@query("variance_online_events")
def variance_online_events(spark, sf_dir):
    """The running procedure over arrivals in order of time, one task for each type; repeats are removed first."""
    import numpy as np
    import pandas as pd

    m = 64
    source = table(spark, sf_dir, "events").select(F.col("event_type").alias("set"), "event_id", "ts", "value").dropDuplicates(["event_id"])
    seeds = build._mix(np.arange(1, m + 1, dtype=np.uint64) * build.GOLDEN)

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        online = moments.OnlineVariance(m)
        ordered = frame.sort_values(["ts", "event_id"])
        for key, x in zip(ordered["event_id"].to_numpy(np.int64).view(np.uint64), ordered["value"], strict=True):
            shared = -np.log(((build._mix(key ^ seeds) >> np.uint64(12)).astype(float) + 1) / (2.0**52 + 1))
            own = -np.log(((build._mix(key ^ ~seeds) >> np.uint64(12)).astype(float) + 1) / (2.0**52 + 1))
            online.add(shared, own, float(x))
        return pd.DataFrame({"set": [frame["set"].iloc[0]], "est": [round(online.variance(), 4)], "exact": [round(float(frame["value"].var(ddof=0)), 4)]})

    return source.groupBy("set").applyInPandas(run, "set string, est double, exact double")
