"""The published experiments at their published sizes, beside the truth and the predicted deviations.

Sweeps over nested sets do not build a sketch for each set: the registers of all prefixes are running minima over the element
number, so a sweep over n costs one pass for each experiment.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions import metrics, theory
from minweave.functions.hashing import exp_variate, uniform
from minweave.operators import relay
from minweave.queries import sql
from minweave.sources import workloads

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if oracle is not None:
            ORACLES[name] = oracle
        return fn

    return add


N, M, MEAN_M = 1000, 200, 100
PORTABLE = SketchSpec(hash="md5")


def experiments(m: int):
    return F.explode(F.sequence(F.lit(1).cast("long"), F.lit(m).cast("long")))


# --- means against the number of elements ---------------------------------------------------------------------------------


def mean_sweep(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """(n, independent, coupled) for n = 2..1000: mean of the first n elements, relative to the exact one."""
    source = workloads.carrier(spark, sf_dir, kind, N)
    e = lambda j: exp_variate(uniform([F.col("id")], j, F.col("k"), PORTABLE.with_(coupled=j is None)), F.lit(1.0))
    cells = source.withColumn("k", experiments(MEAN_M)).select("r", "w", "k", e(1).alias("c0"), e(2).alias("x"), e(None).alias("s"))
    cells = cells.select("r", "w", "k", "c0", (F.col("x") / F.col("w")).alias("c1"), "s", (F.col("s") / F.col("w")).alias("s1"))
    so_far = Window.partitionBy("k").orderBy("r")
    low = cells.select("r", "k", *[F.min(c).over(so_far).alias(c) for c in ("c0", "c1", "s", "s1")])
    sums = low.groupBy("r").agg(*[F.sum(c).alias(c) for c in ("c0", "c1", "s", "s1")])
    exact = source.select("r", F.avg("w").over(Window.orderBy("r")).alias("mean"))
    factor = (MEAN_M - 1.0) / MEAN_M
    both = sums.join(F.broadcast(exact), "r").filter("r >= 2")
    return both.select(F.col("r").alias("n"), (F.col("c0") / F.col("c1") * factor / F.col("mean")).alias("independent"), (F.col("s") / F.col("s1") / F.col("mean")).alias("coupled"))


def _mean_sql(kind: str) -> str:
    e = lambda *parts: f"-ln({sql.uniform(*parts)})"
    return (
        f"WITH src AS ({workloads.carrier_sql(kind, N)}), c AS (SELECT r, w, k, {e('id', '1', 'k')} AS c0, {e('id', '2', 'k')} / w AS c1, {e('id', 'k')} AS s, {e('id', 'k')} / w AS s1 FROM src, (SELECT unnest(range(1, {MEAN_M + 1})) AS k)), "
        f"l AS (SELECT r, k, {', '.join(f'min({x}) OVER w AS {x}' for x in ('c0', 'c1', 's', 's1'))} FROM c WINDOW w AS (PARTITION BY k ORDER BY r)), "
        f"t AS (SELECT r, sum(c0) AS c0, sum(c1) AS c1, sum(s) AS s, sum(s1) AS s1 FROM l GROUP BY r), x AS (SELECT r, avg(w) OVER (ORDER BY r) AS mean FROM src), "
        f"est AS (SELECT r AS n, c0 / c1 * {(MEAN_M - 1) / MEAN_M!r}::DOUBLE / mean AS independent, s / s1 / mean AS coupled FROM t JOIN x USING (r) WHERE r >= 2) "
    )


def _register_mean(kind: str) -> None:
    def run(spark, sf_dir):
        return mean_sweep(spark, sf_dir, kind).select("n", F.round("independent", 6).alias("independent"), F.round("coupled", 6).alias("coupled"))

    def bands(spark, sf_dir):
        got = mean_sweep(spark, sf_dir, kind)
        long = got.select(F.explode(F.array(F.struct(F.lit("independent").alias("plan"), F.col("independent").alias("ratio")), F.struct(F.lit("coupled").alias("plan"), F.col("coupled").alias("ratio")))).alias("x")).select("x.*")
        return metrics.within_band(long, "ratio", 0.1, ["plan"]).select("plan", F.round("within", 6).alias("within"))

    QUERIES[f"mean_sweep_{kind}"] = run
    ORACLES[f"mean_sweep_{kind}"] = _mean_sql(kind) + "SELECT n, round(independent, 6) AS independent, round(coupled, 6) AS coupled FROM est"
    QUERIES[f"mean_band_{kind}"] = bands
    ORACLES[f"mean_band_{kind}"] = _mean_sql(kind) + "SELECT 'independent' AS plan, round(avg((abs(independent - 1) <= 0.1::DOUBLE)::INT), 6) AS within FROM est UNION ALL SELECT 'coupled', round(avg((abs(coupled - 1) <= 0.1::DOUBLE)::INT), 6) FROM est"


for _kind in workloads.KINDS:
    _register_mean(_kind)


# --- totals -----------------------------------------------------------------------------------------------------------------

FIRST = f"SELECT o_orderkey AS id, row_number() OVER (ORDER BY o_orderkey) AS r FROM orders QUALIFY r <= {N}"


@query(
    "total_every_m_orders",
    f"WITH src AS ({FIRST}), c AS (SELECT k, min(-ln({sql.uniform('id', 'k')})) AS r FROM src, (SELECT unnest(range(1, {N + 1})) AS k) GROUP BY k), s AS (SELECT k AS m, sum(r) OVER (ORDER BY k) AS t FROM c) "
    f"SELECT m, round((m - 1) / t / (SELECT count(*) FROM src), 6) AS ratio, round(CASE WHEN m > 2 THEN 1 / sqrt(m - 2) END, 6) AS sigma FROM s WHERE m >= 2",
)
def total_every_m_orders(spark, sf_dir):
    """Every m from 2 to 1000 from one sketch: a prefix of a sketch is a sketch."""
    source = workloads.ranked_orders(spark, sf_dir, N)
    n = source.agg(F.count("*").alias("n"))
    low = source.withColumn("k", experiments(N)).groupBy("k").agg(F.min(exp_variate(uniform([F.col("id")], None, F.col("k"), PORTABLE), F.lit(1.0))).alias("r"))
    sums = low.select(F.col("k").alias("m"), F.sum("r").over(Window.orderBy("k")).alias("t")).join(F.broadcast(n)).filter("m >= 2")
    return sums.select("m", F.round((F.col("m") - 1) / F.col("t") / F.col("n"), 6).alias("ratio"), F.round(F.when(F.col("m") > 2, 1 / F.sqrt(F.col("m") - F.lit(2.0))), 6).alias("sigma"))


RUNS = 1000


def realisations(spark: SparkSession, runs: int = RUNS, n: int = N, m: int = M) -> DataFrame:
    """(s, ratio): the normalised total of n elements under each of so many hash seeds; a seed's registers meet in its own task."""
    long = spark.range(runs).withColumnRenamed("id", "s").withColumn("id", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(n).cast("long")))).withColumn("k", experiments(m))
    e = exp_variate(uniform([F.col("s"), F.col("id")], None, F.col("k"), SketchSpec()), F.lit(1.0))
    low = long.select("s", "k", e.alias("e")).groupBy("s", "k").agg(F.min("e").alias("r"))
    return low.groupBy("s").agg((F.lit((m - 1.0) / n) / F.sum("r")).alias("ratio"))


@query("total_histogram_full")
def total_histogram_full(spark, sf_dir):
    """1000 realisations at n = 1000 and m = 200, in forty bins around one."""
    return metrics.histogram(realisations(spark), "ratio", 0.7, 1.3, 40).orderBy("bin")


@query("total_normality_full")
def total_normality_full(spark, sf_dir):
    """What the 1000 realisations say of the estimate's law: deviation, sigma shares, distance from the normal and the inverse gamma law."""
    sample = np.array([r["ratio"] for r in realisations(spark).collect()])  # one number for each of the 1000 seeds
    return spark.createDataFrame([normality(sample, M)], "mean double, deviation double, predicted double, within_1s double, within_2s double, within_3s double, ks_normal double, ks_inverse_gamma double")


def normality(sample: np.ndarray, m: int) -> tuple[float, ...]:
    sigma = theory.relative_sigma(m)
    inside = [float((np.abs(sample - 1) <= k * sigma).mean()) for k in (1, 2, 3)]
    normal = metrics.ks_distance(sample, lambda x: 0.5 * (1 + math.erf((x - 1) / sigma / math.sqrt(2))))
    inverse = metrics.ks_distance(sample, lambda x: 1 - theory.gamma_cdf((m - 1) / x, m))
    return (float(sample.mean()), float(sample.std()), sigma, *inside, normal, inverse)


# --- set operations against the shift ---------------------------------------------------------------------------------------

SHIFT = """WITH src AS (SELECT o_orderkey AS id, row_number() OVER (ORDER BY o_orderkey) AS r FROM orders QUALIFY r <= {two}),
e AS (SELECT r, k, -ln({u}) AS e FROM src, (SELECT unnest(range(1, {m} + 1)) AS k)),
a AS (SELECT k, min(e) AS a FROM e WHERE r <= {n} GROUP BY k),
t AS (SELECT r - 1 AS j, k, min(e) OVER (PARTITION BY k ORDER BY r DESC) AS tail FROM e WHERE r <= {n}
 UNION ALL SELECT {n} AS j, unnest(range(1, {m} + 1)) AS k, 'infinity'::DOUBLE),
h AS (SELECT r - {n} AS j, k, min(e) OVER (PARTITION BY k ORDER BY r) AS head FROM e WHERE r > {n}),
x AS (SELECT j, k, a, least(tail, head) AS b FROM h JOIN t USING (j, k) JOIN a USING (k)),
s AS (SELECT j, sum(least(a, b)) AS g, sum(a) AS ga, sum((a = b)::INT)::DOUBLE AS e, sum((a < b)::INT)::DOUBLE AS lt, sum(CASE WHEN a = b THEN a END) AS ge FROM x GROUP BY j)
SELECT j, round(({m} - 1) / g / ({n} + j), 6) AS union_ratio, round(e / {m} * ({m} - 1) / g, 4) AS intersection, round(CASE WHEN e >= 1 THEN e / {m} * (e - 1) / ge END, 4) AS partial_intersection,
 round(lt / {m} * ({m} - 1) / g, 4) AS difference, round(({m} - 1) / ga - e / {m} * ({m} - 1) / g, 4) AS difference_naive, round(CASE WHEN e >= 1 THEN lt / {m} * (e - 1) / ge END, 4) AS partial_difference,
 round(sqrt(({n} - j)::DOUBLE * ({n} - j) / ({m} - 2) / {m} + ({m} - 1)::DOUBLE * ({n} - j) * ({n} + j) / ({m} - 2) / {m}), 4) AS intersection_sigma,
 round(sqrt(j::DOUBLE * j / ({m} - 2) / {m} + ({m} - 1)::DOUBLE * j * ({n} + j) / ({m} - 2) / {m}), 4) AS difference_sigma FROM s"""


def shift_sweep(spark: SparkSession, sf_dir: str, n: int = N, m: int = M) -> DataFrame:
    """Estimates for A = ranks 1..n and B_j = ranks j+1..n+j, for every j up to n.

    B_j is a tail of A and a head of what follows, so its registers are the lesser of a running minimum backwards and one forwards.
    """
    source = workloads.ranked_orders(spark, sf_dir, 2 * n)
    e = source.withColumn("k", experiments(m)).select("r", "k", exp_variate(uniform([F.col("id")], None, F.col("k"), PORTABLE), F.lit(1.0)).alias("e"))
    first, later = e.filter(F.col("r") <= n), e.filter(F.col("r") > n)
    a = first.groupBy("k").agg(F.min("e").alias("a"))
    tail = first.select((F.col("r") - 1).alias("j"), "k", F.min("e").over(Window.partitionBy("k").orderBy(F.desc("r"))).alias("tail"))
    tail = tail.unionByName(spark.range(1, m + 1).select(F.lit(n).cast("long").alias("j"), F.col("id").alias("k"), F.lit(float("inf")).alias("tail")))
    head = later.select((F.col("r") - n).alias("j"), "k", F.min("e").over(Window.partitionBy("k").orderBy("r")).alias("head"))
    x = head.join(tail, ["j", "k"]).join(F.broadcast(a), "k").select("j", "a", F.least("tail", "head").alias("b"))
    same, less = F.col("a") == F.col("b"), F.col("a") < F.col("b")
    s = x.groupBy("j").agg(F.sum(F.least("a", "b")).alias("g"), F.sum("a").alias("ga"), F.sum(same.cast("double")).alias("e"), F.sum(less.cast("double")).alias("lt"), F.sum(F.when(same, F.col("a"))).alias("ge"))
    g, eq, lt, ge, j = F.col("g"), F.col("e"), F.col("lt"), F.col("ge"), F.col("j").cast("double")
    union = (m - 1.0) / g

    def sigma(p, s_):
        return F.sqrt(p * p / (m - 2.0) / float(m) + (m - 1.0) * p * s_ / (m - 2.0) / float(m))

    return s.select(
        "j",
        (union / (n + j)).alias("union_ratio"),
        (eq / m * union).alias("intersection"),
        F.when(eq >= 1, eq / m * (eq - 1) / ge).alias("partial_intersection"),
        (lt / m * union).alias("difference"),
        ((m - 1.0) / F.col("ga") - eq / m * union).alias("difference_naive"),
        F.when(eq >= 1, lt / m * (eq - 1) / ge).alias("partial_difference"),
        sigma(n - j, n + j).alias("intersection_sigma"),
        sigma(j, n + j).alias("difference_sigma"),
    )


@query("shift_sweep_orders", SHIFT.format(two=2 * N, n=N, m=M, u=sql.uniform("id", "k")))
def shift_sweep_orders(spark, sf_dir):
    got = shift_sweep(spark, sf_dir)
    return got.select("j", *[F.round(c, 6 if c == "union_ratio" else 4).alias(c) for c in got.columns if c != "j"])


# --- memory against precision ---------------------------------------------------------------------------------------------------

SIZES = (10, 20, 50, 100, 200, 500, 1000)


@query(
    "memory_precision_full",
    f"WITH c AS (SELECT k, min(-ln({sql.uniform('o_orderkey', 'k')}) / o_totalprice) AS r FROM orders, (SELECT unnest(range(1, {SIZES[-1] + 1})) AS k) GROUP BY k) "
    f"SELECT m, m * 64 AS bits, round((m - 1) / sum(r) / (SELECT sum(o_totalprice) FROM orders), 6) AS ratio, round(1 / sqrt(m - 2), 6) AS sigma FROM c, (SELECT unnest({list(SIZES)}) AS m) WHERE k <= m GROUP BY m",
)
def memory_precision_full(spark, sf_dir):
    """Bits and relative error of the weight of all orders, m from 10 to 1000."""
    from minweave.plans import build
    from minweave.sources.tables import table

    orders = table(spark, sf_dir, "orders")
    exact = orders.agg(F.sum("o_totalprice").alias("exact"))
    low = build.portable_registers(orders, "o_orderkey", PORTABLE.with_(m=SIZES[-1]), "o_totalprice")
    each = low.withColumn("m", F.explode(F.array(*[F.lit(m) for m in SIZES]))).filter("k <= m").groupBy("m").agg(F.sum("r0").alias("t"))
    return each.join(F.broadcast(exact)).select("m", (F.col("m") * 64).alias("bits"), F.round((F.col("m") - 1) / F.col("t") / F.col("exact"), 6).alias("ratio"), F.round(1 / F.sqrt(F.col("m") - F.lit(2.0)), 6).alias("sigma"))


# --- the relay chain at its published size --------------------------------------------------------------------------------------


@query("relay_published_curves")
def relay_published_curves(spark, sf_dir):
    """Two sources of 10,000 packets with beta-distributed sizes, 30 layers, m = 200: every curve beside the exact one."""
    packets = relay.packets_synthetic(spark, 10_000)
    est = relay.curves(relay.node_registers(packets, SketchSpec(m=M)))
    real = relay.exact_curves(packets)
    return est.join(F.broadcast(real.select("layer", *[F.col(c).alias(f"exact_{c}") for c in real.columns if c != "layer"])), "layer").orderBy("layer")


@query("relay_loss_single_path", f"SELECT i::BIGINT AS layer, round(1 - pow({relay.STAY}::DOUBLE, i - 1), 9) AS single_path FROM (SELECT unnest(range(1, {relay.LAYERS + 1})) AS i)")
def relay_loss_single_path(spark, sf_dir):
    """What a single path would lose, for comparison with the chain's own loss."""
    rows = [(i, theory.single_path_loss(relay.STAY, i)) for i in range(1, relay.LAYERS + 1)]
    return spark.createDataFrame(rows, "layer long, x double").select("layer", F.round("x", 9).alias("single_path"))


# --- hash families, guards and intervals ------------------------------------------------------------------------------------------


@query("total_sha256_orders", f"WITH c AS (SELECT k, min(-ln({sql.uniform('o_orderkey', 'k', fn='sha256')}) / o_totalprice) AS r FROM orders, (SELECT unnest(range(1, 33)) AS k) GROUP BY k) SELECT round(31 / sum(r), 2) AS est FROM c")
def total_sha256_orders(spark, sf_dir):
    from minweave.plans import build
    from minweave.sources.tables import table

    low = build.registers(table(spark, sf_dir, "orders"), ["o_orderkey"], SketchSpec(m=32, hash="sha256"), [], ["o_totalprice"])
    return low.agg(F.round(31.0 / F.sum("r0"), 2).alias("est"))


@query("hash_families_orders", "SELECT f AS family, 1 AS within_4_sigma FROM (SELECT unnest(['md5', 'murmur32', 'murmur64', 'sha256', 'xx64']) AS f)")
def hash_families_orders(spark, sf_dir):
    """Count of all orders by every hash family at m = 64: the families differ, each stays within four predicted deviations."""
    from minweave.plans import build
    from minweave.sources.tables import table

    orders = table(spark, sf_dir, "orders").select("o_orderkey")
    n = orders.agg(F.countDistinct("o_orderkey").alias("n"))
    out = None
    for family in ("md5", "murmur32", "murmur64", "sha256", "xx64"):
        one = build.registers(orders, ["o_orderkey"], SketchSpec(m=64, hash=family), []).agg((63.0 / F.sum("r0")).alias("est")).select(F.lit(family).alias("family"), "est")
        out = one if out is None else out.unionByName(one)
    return out.join(F.broadcast(n)).select("family", (F.abs(F.col("est") / F.col("n") - 1) <= 4 * theory.relative_sigma(64)).cast("int").alias("within_4_sigma"))


GUARDS = (32, 52, 64)
COUNTED = {"events": ("event_id",), "lineitem": ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"), "orders": ("o_orderkey",)}
DISTINCT = " UNION ALL ".join(f"SELECT '{t}' AS source, count(*)::DOUBLE AS n FROM (SELECT DISTINCT {', '.join(c)} FROM {t})" for t, c in COUNTED.items())


@query("collision_guard", f"SELECT source, n, b::INT AS bits, round(1 - exp(-n * (n - 1) / 2 / pow(2, b)), 6) AS collision, round(pow(2, b / 2.0::DOUBLE), 3) AS safe_n FROM ({DISTINCT}), (SELECT unnest({list(GUARDS)}) AS b)")
def collision_guard(spark, sf_dir):
    """The chance that two of a table's distinct ids share a hash of so many bits, and the number of ids that is safe."""
    from minweave.sources.tables import table

    out = []
    for name, ids in COUNTED.items():
        n = table(spark, sf_dir, name).select(*ids).distinct().agg(F.count("*").cast("double").alias("n")).first()["n"]  # one number a table
        out += [(name, n, b, theory.collision_probability(n, b), theory.max_safe_n(b)) for b in GUARDS]
    return spark.createDataFrame(out, "source string, n double, bits int, c double, s double").select("source", "n", "bits", F.round("c", 6).alias("collision"), F.round("s", 3).alias("safe_n"))


Z3 = theory.normal_quantile(0.5 + 0.9973 / 2)
BOUND = theory.deviation_bounds(0.9973, 64)


@query(
    "interval_kinds_orders",
    f"WITH {sql.registers('all_orders', 64)}, t AS (SELECT set, sum(r0) AS t FROM regs GROUP BY set) SELECT set, 'sigma' AS kind, round(63 / t / {1 + Z3 / math.sqrt(62)!r}::DOUBLE, 2) AS low, round(63 / t / {1 - Z3 / math.sqrt(62)!r}::DOUBLE, 2) AS high FROM t "
    f"UNION ALL SELECT set, 'bound', round({64 * BOUND[0]!r}::DOUBLE / t, 2), round({64 * BOUND[1]!r}::DOUBLE / t, 2) FROM t",
)
def interval_kinds_orders(spark, sf_dir):
    """Bounds of a total by the normal law and by the large-deviation bound, which is wider and holds for any m."""
    from minweave.queries.sketches import rows

    got = rows(spark, sf_dir, "all_orders", 64)
    kinds = []
    for kind in ("sigma", "bound"):
        low, high = theory.interval(F.col("regs"), 64, 0.9973, kind)
        kinds.append(got.select("set", F.lit(kind).alias("kind"), F.round(low, 2).alias("low"), F.round(high, 2).alias("high")))
    return kinds[0].unionByName(kinds[1])


@query("sizing_table", "SELECT eps, (2 + ceil(1 / (eps * eps)))::BIGINT AS m, ((2 + ceil(1 / (eps * eps))) * 64)::BIGINT AS bits FROM (SELECT unnest([0.5, 0.25, 0.125, 0.0625]::DOUBLE[]) AS eps)")
def sizing_table(spark, sf_dir):
    """Registers and bits for a wanted relative deviation."""
    return spark.createDataFrame([(e, theory.size_for(e), theory.size_for(e) * 64) for e in (0.5, 0.25, 0.125, 0.0625)], "eps double, m long, bits long")
