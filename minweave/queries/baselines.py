"""Queries on baselines: exact answers and other synopses."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.baselines import bitpattern, exact, kmv, minhash

from minweave.functions import estimators
from minweave.plans import build
from minweave.queries.sketches import rounded, spec
from minweave.sources import fixtures
from minweave.sources.fixtures import SQL
from minweave.sources.tables import table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if oracle is not None:
            ORACLES[name] = oracle
        return fn

    return add


FX = f"fx AS ({SQL['orders_by_flag']})"


@query("exact_totals_orders", f"WITH {FX} SELECT set, count(DISTINCT id) AS n, round(sum(w), 2) AS total FROM fx GROUP BY set")
def exact_totals_orders(spark, sf_dir):
    return exact.totals(fixtures.orders_by_flag(spark, sf_dir)).select("set", "n", rounded(F.col("total"), 2).alias("total"))


@query("exact_pairs_orders", f"WITH {FX}, t AS (SELECT set, sum(w) AS t FROM fx GROUP BY set), i AS (SELECT a.set AS a, b.set AS b, sum(a.w) AS i FROM fx a JOIN fx b ON a.id = b.id AND a.set < b.set GROUP BY 1, 2) SELECT a, b, round(i, 2) AS intersection, round(x.t + y.t - i, 2) AS union, round(x.t - i, 2) AS difference, round(i / (x.t + y.t - i), 6) AS jaccard FROM i JOIN t x ON x.set = a JOIN t y ON y.set = b")
def exact_pairs_orders(spark, sf_dir):
    got = exact.pair_weights(fixtures.orders_by_flag(spark, sf_dir))
    return got.select("a", "b", *[rounded(F.col(c), 2).alias(c) for c in ("intersection", "union", "difference")], rounded(F.col("jaccard"), 6).alias("jaccard"))


def _flag_ids(spark: SparkSession, sf_dir: str, flag: str) -> DataFrame:
    return fixtures.orders_by_flag(spark, sf_dir).filter(F.col("set") == flag).select("id")


for _name, _op, _sql in (("exact_union_orders", "union", "UNION"), ("exact_intersect_orders", "intersect", "INTERSECT"), ("exact_except_orders", "subtract", "EXCEPT")):

    def _run(spark, sf_dir, op=_op):
        out = getattr(_flag_ids(spark, sf_dir, "AF"), op)(_flag_ids(spark, sf_dir, "RF"))
        return (out.distinct() if op == "union" else out).agg(F.count("*").alias("n"), F.sum("id").alias("s"))

    QUERIES[_name] = _run
    ORACLES[_name] = f"WITH {FX} SELECT count(*) AS n, sum(id)::BIGINT AS s FROM (SELECT id FROM fx WHERE set = 'AF' {_sql} SELECT id FROM fx WHERE set = 'RF')"


@query("exact_expression_orders", f"WITH {FX}, m AS (SELECT id, max(w) AS w, list(DISTINCT set) AS s FROM fx GROUP BY id) SELECT round(sum(w), 2) AS total FROM m WHERE list_contains(s, 'AF') AND NOT list_contains(s, 'NO') AND NOT list_contains(s, 'RF')")
def exact_expression_orders(spark, sf_dir):
    has = lambda x: F.array_contains("sets", x)
    got = exact.expression_weight(exact.memberships(fixtures.orders_by_flag(spark, sf_dir)), has("AF") & ~has("NO") & ~has("RF"))
    return got.select(rounded(F.col("total"), 2).alias("total"))


K = 64
H52 = "((CAST(concat('0x', substr(md5(id::VARCHAR), 1, 13)) AS BIGINT)::DOUBLE + 1) / 4503599627370497::DOUBLE)"
SYN = f"{FX}, h AS (SELECT DISTINCT set, {H52} AS h FROM fx), s AS (SELECT set, h, row_number() OVER (PARTITION BY set ORDER BY h) AS i FROM h QUALIFY i <= {K})"
SYN2 = f"{SYN}, u AS (SELECT a.set AS a, b.set AS b FROM (SELECT DISTINCT set FROM s) a, (SELECT DISTINCT set FROM s) b WHERE a.set < b.set), z AS (SELECT a, b, h, max(CASE WHEN s.set = a THEN 1 ELSE 0 END) AS ina, max(CASE WHEN s.set = b THEN 1 ELSE 0 END) AS inb FROM u JOIN s ON s.set IN (a, b) GROUP BY a, b, h), y AS (SELECT *, row_number() OVER (PARTITION BY a, b ORDER BY h) AS i FROM z QUALIFY i <= {K})"


def _synopses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kmv.build(fixtures.orders_by_flag(spark, sf_dir), ["set"], "id", K, "md5")


def _both(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _synopses(spark, sf_dir)
    return s.select(F.col("set").alias("a"), F.col("syn").alias("x")).join(F.broadcast(s.select(F.col("set").alias("b"), F.col("syn").alias("y"))), F.col("a") < F.col("b"))


@query("kmv_count", f"WITH {SYN} SELECT set, round({K - 1} / max(h), 4) AS est FROM s GROUP BY set")
def kmv_count(spark, sf_dir):
    return _synopses(spark, sf_dir).select("set", rounded(kmv.count(F.col("syn"), K), 4).alias("est"))


@query("kmv_union", f"WITH {SYN2} SELECT a, b, round({K - 1} / max(h), 4) AS est FROM y GROUP BY a, b")
def kmv_union(spark, sf_dir):
    return _both(spark, sf_dir).select("a", "b", rounded(kmv.count(kmv.union(F.col("x"), F.col("y"), k=K), K), 4).alias("est"))


@query("kmv_jaccard", f"WITH {SYN2} SELECT a, b, round(sum(ina * inb)::DOUBLE / {K}, 6) AS est FROM y GROUP BY a, b")
def kmv_jaccard(spark, sf_dir):
    return _both(spark, sf_dir).select("a", "b", rounded(kmv.jaccard(F.col("x"), F.col("y"), k=K), 6).alias("est"))


@query("kmv_intersection", f"WITH {SYN2} SELECT a, b, round(sum(ina * inb)::DOUBLE / {K} * ({K - 1} / max(h)), 4) AS est FROM y GROUP BY a, b")
def kmv_intersection(spark, sf_dir):
    return _both(spark, sf_dir).select("a", "b", rounded(kmv.intersection(F.col("x"), F.col("y"), k=K), 4).alias("est"))


@query("akmv_bag", f"WITH fx AS (SELECT l_returnflag AS set, l_orderkey AS id FROM lineitem), h AS (SELECT set, {H52} AS h, count(*) AS n FROM fx GROUP BY ALL), s AS (SELECT set, h, n, row_number() OVER (PARTITION BY set ORDER BY h) AS i FROM h QUALIFY i <= {K}) SELECT set, round(sum(n)::DOUBLE / {K} * ({K - 1} / max(h)), 3) AS occurrences FROM s GROUP BY set")
def akmv_bag(spark, sf_dir):
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("set"), F.col("l_orderkey").alias("id"))
    return kmv.build(lines, ["set"], "id", K, "md5", counts=True).select("set", rounded(kmv.bag_size(F.col("syn"), K), 3).alias("occurrences"))


P = 6
LOW = f"CASE WHEN (h >> {P}) = 0 THEN {52 - P} ELSE round(log2((((h >> {P}) & (-(h >> {P}))))::DOUBLE))::INT END + 1"
OBS = f"{FX}, w AS (SELECT set, CAST(concat('0x', substr(md5(id::VARCHAR), 1, 13)) AS BIGINT) AS h FROM fx), o AS (SELECT set, h & {(1 << P) - 1} AS bucket, max({LOW}) AS rho, bit_or((1::BIGINT << ({LOW} - 1)::BIGINT)) AS bits FROM w GROUP BY ALL)"


def _observed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bitpattern.observables(fixtures.orders_by_flag(spark, sf_dir), ["set"], "id", P, "md5")


@query("fm_count", f"WITH {OBS} SELECT set, round({1 << P} / {bitpattern.PHI}::DOUBLE * pow(2, sum(round(log2(((~bits) & (bits + 1))::DOUBLE))) / {1 << P}), 3) AS est FROM o GROUP BY set")
def fm_count(spark, sf_dir):
    return bitpattern.count_fm(_observed(spark, sf_dir), ["set"], P).select("set", rounded(F.col("est"), 3).alias("est"))


@query("loglog_count", f"WITH {OBS} SELECT set, round({bitpattern.LOGLOG * (1 << P)!r}::DOUBLE * pow(2, sum(rho) / {1 << P}::DOUBLE), 3) AS est FROM o GROUP BY set")
def loglog_count(spark, sf_dir):
    return bitpattern.count_loglog(_observed(spark, sf_dir), ["set"], P).select("set", rounded(F.col("est"), 3).alias("est"))


@query("hll_count", f"WITH {OBS}, e AS (SELECT set, {bitpattern.alpha(1 << P) * (1 << 2 * P)!r}::DOUBLE / (sum(pow(2, -rho)) + ({1 << P} - count(*))) AS raw, {1 << P} - count(*) AS z FROM o GROUP BY set) SELECT set, round(CASE WHEN raw <= {2.5 * (1 << P)} AND z > 0 THEN {1 << P}::DOUBLE * ln({1 << P}::DOUBLE / z) ELSE raw END, 3) AS est FROM e")
def hll_count(spark, sf_dir):
    return bitpattern.count_hll(_observed(spark, sf_dir), ["set"], P).select("set", rounded(F.col("est"), 3).alias("est"))


HLL = f"{bitpattern.alpha(1 << P) * (1 << 2 * P)!r}::DOUBLE / (sum(pow(2, -rho)) + ({1 << P} - count(*)))"


@query("hll_incl_excl", f"WITH {OBS}, c AS (SELECT set, {HLL} AS n FROM o GROUP BY set), q AS (SELECT a.set AS a, b.set AS b, o.bucket, max(o.rho) AS rho FROM c a JOIN c b ON a.set < b.set JOIN o ON o.set IN (a.set, b.set) GROUP BY ALL), u AS (SELECT a, b, {HLL} AS n FROM q GROUP BY a, b) SELECT u.a AS a, u.b AS b, round(x.n + y.n - u.n, 3) AS est FROM u JOIN c x ON x.set = u.a JOIN c y ON y.set = u.b")
def hll_incl_excl(spark, sf_dir):
    """Intersections by adding and subtracting counts; at these sizes no bucket is empty."""
    obs = _observed(spark, sf_dir)
    own = bitpattern.count_hll(obs, ["set"], P)
    sets = own.select("set")
    pairs = sets.select(F.col("set").alias("a")).join(F.broadcast(sets.select(F.col("set").alias("b"))), F.col("a") < F.col("b"))
    both = pairs.withColumn("set", F.explode(F.array("a", "b"))).join(obs, "set")
    union = bitpattern.count_hll(bitpattern.merge(both, ["a", "b"]), ["a", "b"], P).withColumnRenamed("est", "u")
    one = lambda c: F.broadcast(own.select(F.col("set").alias(c), F.col("est").alias(f"n{c}")))
    return union.join(one("a"), "a").join(one("b"), "b").select("a", "b", rounded(F.col("na") + F.col("nb") - F.col("u"), 3).alias("est"))


@query("minhash_jaccard", f"WITH {FX}, h AS (SELECT set, k, min(substr(md5(concat_ws(':', id, k)), 1, 13)) AS h FROM fx, (SELECT unnest(range(1, 33)) AS k) GROUP BY set, k) SELECT a.set AS a, b.set AS b, round(count(*) / 32::DOUBLE, 6) AS est FROM h a JOIN h b ON a.k = b.k AND a.h = b.h AND a.set < b.set GROUP BY 1, 2")
def minhash_jaccard(spark, sf_dir):
    s = minhash.signature(fixtures.orders_by_flag(spark, sf_dir), ["set"], "id", 32, "md5")
    return minhash.similarity(s, "set", 32).select("a", "b", rounded(F.col("est"), 6).alias("est"))


def _running(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kmv.running(fixtures.orders_by_flag(spark, sf_dir), "set", "id", K)


@query("skmv_count")
def skmv_count(spark, sf_dir):
    return _running(spark, sf_dir).select("set", F.col("total").alias("est"))


def _skmv_pairs(spark, sf_dir, fn):
    """Pairs of the few running synopses, estimated where they meet."""
    got = _running(spark, sf_dir)
    left = got.select(F.col("set").alias("a"), F.col("total").alias("ta"), F.col("held").alias("ha"))
    both = left.join(F.broadcast(got.select(F.col("set").alias("b"), F.col("total").alias("tb"), F.col("held").alias("hb"))), F.col("a") < F.col("b"))

    def state(total: float, held) -> kmv.Running:
        out = kmv.Running(K)
        out.total, out.held = float(total), np.array(held)
        return out

    def run(frames):
        for f in frames:
            made = [fn(state(ta, ha), state(tb, hb)) for ta, ha, tb, hb in zip(f["ta"], f["ha"], f["tb"], f["hb"], strict=True)]
            yield pd.DataFrame({"a": f["a"], "b": f["b"], "union_est": [x[0] for x in made], "intersection_est": [x[1] for x in made]})

    return both.mapInPandas(run, "a string, b string, union_est double, intersection_est double")


@query("skmv_avg")
def skmv_avg(spark, sf_dir):
    return _skmv_pairs(spark, sf_dir, kmv.average_estimate)


@query("skmv_ml")
def skmv_ml(spark, sf_dir):
    return _skmv_pairs(spark, sf_dir, kmv.likelihood_estimate)


SYN3 = f"{SYN}, n AS (SELECT DISTINCT set FROM s), z AS (SELECT a.set AS a, b.set AS b, c.set AS c, h, count(DISTINCT s.set) AS held FROM n a JOIN n b ON a.set < b.set JOIN n c ON b.set < c.set JOIN s ON s.set IN (a.set, b.set, c.set) GROUP BY 1, 2, 3, 4), y AS (SELECT *, row_number() OVER (PARTITION BY a, b, c ORDER BY h) AS i FROM z QUALIFY i <= {K})"


@query("kmv_multiway", f"WITH {SYN3} SELECT a, b, c, round({K - 1} / max(h), 4) AS union_est, round(sum((held = 3)::INT)::DOUBLE / {K}, 6) AS jaccard, round(sum((held = 3)::INT)::DOUBLE / {K} * ({K - 1} / max(h)), 4) AS intersection FROM y GROUP BY a, b, c")
def kmv_multiway(spark, sf_dir):
    """Three sets at once."""
    s = _synopses(spark, sf_dir)
    third = F.broadcast(s.select(F.col("set").alias("c"), F.col("syn").alias("z")))
    syns = [F.col(c) for c in "xyz"]
    got = _both(spark, sf_dir).join(third, F.col("b") < F.col("c"))
    return got.select("a", "b", "c", rounded(kmv.count(kmv.union(*syns, k=K), K), 4).alias("union_est"), rounded(kmv.jaccard(*syns, k=K), 6).alias("jaccard"), rounded(kmv.intersection(*syns, k=K), 4).alias("intersection"))


# methods side by side, each in 4096 bits for a set: 64 doubles, 64 hashes, or 512 buckets (whose numbers need 6 bits each)
EQUAL_P = 9
EQUAL_OBS = OBS.replace(f">> {P}", f">> {EQUAL_P}").replace(f"h & {(1 << P) - 1}", f"h & {(1 << EQUAL_P) - 1}").replace(f"THEN {52 - P} ", f"THEN {52 - EQUAL_P} ")
EQUAL_SUM = f"{bitpattern.alpha(1 << EQUAL_P) * (1 << 2 * EQUAL_P)!r}::DOUBLE / (sum(pow(2, -rho)) + ({1 << EQUAL_P} - count(*)))"


@query(
    "equal_storage_counts",
    f"WITH {EQUAL_OBS}, n AS (SELECT set, count(DISTINCT id) AS n FROM fx GROUP BY set), r AS (SELECT set, k, min(-ln((CAST(concat('0x', substr(md5(concat_ws(':', id, k)), 1, 13)) AS BIGINT)::DOUBLE + 1) / 4503599627370497::DOUBLE)) AS r FROM fx, (SELECT unnest(range(1, 65)) AS k) GROUP BY set, k), "
    f"hh AS (SELECT DISTINCT set, {H52} AS h FROM fx), s AS (SELECT set, h, row_number() OVER (PARTITION BY set ORDER BY h) AS i FROM hh QUALIFY i <= {K}), "
    f"e AS (SELECT set, {EQUAL_SUM} AS raw, {1 << EQUAL_P} - count(*) AS z FROM o GROUP BY set), "
    f"u AS (SELECT set, 'exponential minima' AS method, 4096 AS bits, 63 / sum(r) AS est FROM r GROUP BY set UNION ALL SELECT set, 'k smallest', {64 * K}, {K - 1} / max(h) FROM s GROUP BY set UNION ALL SELECT set, 'bit pattern', {6 << EQUAL_P}, CASE WHEN raw <= {2.5 * (1 << EQUAL_P)} AND z > 0 THEN {1 << EQUAL_P}::DOUBLE * ln({1 << EQUAL_P}::DOUBLE / z) ELSE raw END FROM e) "
    "SELECT set, method, bits::INT AS bits, round(est / n - 1, 6) AS error FROM u JOIN n USING (set)",
)
def equal_storage_counts(spark, sf_dir):
    """Relative errors of distinct counts at equal storage, method beside method."""
    source = fixtures.orders_by_flag(spark, sf_dir)
    exact_n = source.groupBy("set").agg(F.countDistinct("id").alias("n"))
    ones = source.select("set", "id", F.lit(1.0).alias("w"))
    ours = build.row_of(ones, ["id"], spec(64), ["set"]).select("set", F.lit("exponential minima").alias("method"), F.lit(4096).alias("bits"), estimators.distinct(F.col("regs")).alias("est"))
    least = _synopses(spark, sf_dir).select("set", F.lit("k smallest").alias("method"), F.lit(64 * K).alias("bits"), kmv.count(F.col("syn"), K).alias("est"))
    bits = bitpattern.count_hll(bitpattern.observables(source, ["set"], "id", EQUAL_P, "md5"), ["set"], EQUAL_P).select("set", F.lit("bit pattern").alias("method"), F.lit(6 << EQUAL_P).alias("bits"), "est")
    every = ours.unionByName(least).unionByName(bits)
    return every.join(F.broadcast(exact_n), "set").select("set", "method", "bits", rounded(F.col("est") / F.col("n") - 1, 6).alias("error"))


@query("hll_ml")
def hll_ml(spark, sf_dir):
    """Differences and intersection by likelihood from pairs of register arrays."""
    obs = bitpattern.observables(fixtures.orders_by_flag(spark, sf_dir), ["set"], "id", 8)
    regs = obs.groupBy("set").agg(F.map_from_entries(F.collect_list(F.struct("bucket", "rho"))).alias("r")).select("set", F.transform(F.sequence(F.lit(0), F.lit(255)), lambda b: F.coalesce(F.col("r")[b.cast("long")], F.lit(0))).alias("r"))
    both = regs.select(F.col("set").alias("a"), F.col("r").alias("x")).join(F.broadcast(regs.select(F.col("set").alias("b"), F.col("r").alias("y"))), F.col("a") < F.col("b"))

    def run(frames):
        for f in frames:
            got = [bitpattern.likelihood(np.array(x), np.array(y)) for x, y in zip(f["x"], f["y"], strict=True)]
            yield pd.DataFrame({"a": f["a"], "b": f["b"], "only_a": [g[0] for g in got], "only_b": [g[1] for g in got], "both": [g[2] for g in got]})

    return both.mapInPandas(run, "a string, b string, only_a double, only_b double, both double")


@query("weighted_minhash")
def weighted_minhash(spark, sf_dir):
    s = minhash.weighted_signature(fixtures.orders_by_flag(spark, sf_dir), "set", "id", "w", 128)
    return s.select(F.col("set").alias("a"), "k", "sig").join(s.select(F.col("set").alias("b"), "k", "sig"), ["k", "sig"]).filter("a < b").groupBy("a", "b").agg((F.count("*") / 128.0).alias("est"))


@query("builtin_hll")
def builtin_hll(spark, sf_dir):
    return fixtures.orders_by_flag(spark, sf_dir).groupBy("set").agg(F.hll_sketch_estimate(F.hll_sketch_agg("id", F.lit(12))).alias("est"))


@query("builtin_theta")
def builtin_theta(spark, sf_dir):
    s = fixtures.orders_by_flag(spark, sf_dir).groupBy("set").agg(F.theta_sketch_agg("id", F.lit(12)).alias("t"))
    both = s.select(F.col("set").alias("a"), F.col("t").alias("x")).join(F.broadcast(s.select(F.col("set").alias("b"), F.col("t").alias("y"))), F.col("a") < F.col("b"))
    est = F.theta_sketch_estimate
    return both.select("a", "b", est(F.theta_union("x", "y")).alias("union_est"), est(F.theta_intersection("x", "y")).alias("intersection_est"), est(F.theta_difference("x", "y")).alias("difference_est"))


@query("builtin_approx_distinct")
def builtin_approx_distinct(spark, sf_dir):
    return fixtures.orders_by_flag(spark, sf_dir).groupBy("set").agg(F.approx_count_distinct("id", 0.02).alias("est"))


@query("builtin_count_min", "WITH n AS (SELECT l_returnflag, l_orderkey, count(*) AS n FROM lineitem GROUP BY ALL) SELECT l_returnflag, count(*) AS ids, sum(n)::BIGINT AS occurrences, 0::BIGINT AS under, 1 AS mostly_within FROM n GROUP BY l_returnflag")
def builtin_count_min(spark, sf_dir):
    """Occurrences of each order's key read from a count-min sketch: never too few, and within the bound for nearly all keys."""
    lines = table(spark, sf_dir, "lineitem")
    eps = 0.001
    real = lines.groupBy("l_returnflag", "l_orderkey").agg(F.count("*").alias("n"))
    est = minhash.frequencies(minhash.frequency_sketch(lines, ["l_returnflag"], "l_orderkey", eps, 0.99), real, "l_returnflag", "l_orderkey")
    total = F.sum("n")
    sums = est.groupBy("l_returnflag").agg(F.count("*").alias("ids"), total.alias("occurrences"), F.sum((F.col("est") < F.col("n")).cast("long")).alias("under"), F.sum(((F.col("est") - F.col("n")) <= F.col("all") * eps).cast("long")).alias("inside"))
    return sums.select("l_returnflag", "ids", "occurrences", "under", (F.col("inside") >= 0.98 * F.col("ids")).cast("int").alias("mostly_within"))


LIMITS = {"builtin_approx_distinct": 0.08, "builtin_hll": 0.08, "hll_likelihood": 0.3, "running k smallest": 0.45, "theta": 0.08, "theta union": 0.08, "weighted minhash": 0.2}


@query("approximate_methods_within", "SELECT m AS method, 1 AS within FROM (SELECT unnest([" + ", ".join(f"'{m}'" for m in sorted(LIMITS)) + "]) AS m)")
def approximate_methods_within(spark, sf_dir):
    """Methods whose answers SQL cannot repeat, held against the exact ones: each within about four of its deviations for all sets or pairs."""
    source = fixtures.orders_by_flag(spark, sf_dir)
    n = source.groupBy("set").agg(F.countDistinct("id").cast("double").alias("n"))
    pairs = exact.pair_weights(source)
    both = exact.pair_weights(source.select("set", "id", F.lit(1.0).alias("w")))
    error = lambda est, real: F.abs(F.col(est) / F.col(real) - 1)

    def counts(name: str, made: DataFrame) -> DataFrame:
        return made.join(F.broadcast(n), "set").select(F.lit(name).alias("method"), error("est", "n").alias("error"))

    def paired(name: str, made: DataFrame, real: DataFrame, est: str, column: str) -> DataFrame:
        return made.join(F.broadcast(real.select("a", "b", F.col(column).alias("real"))), ["a", "b"]).select(F.lit(name).alias("method"), error(est, "real").alias("error"))

    theta = builtin_theta(spark, sf_dir)
    every = [
        counts("builtin_approx_distinct", builtin_approx_distinct(spark, sf_dir)),
        counts("builtin_hll", builtin_hll(spark, sf_dir)),
        counts("running k smallest", skmv_count(spark, sf_dir)),
        paired("theta", theta, both, "intersection_est", "intersection"),
        paired("theta union", theta, both, "union_est", "union"),
        paired("hll_likelihood", hll_ml(spark, sf_dir).withColumn("u", F.col("only_a") + F.col("only_b") + F.col("both")), both, "u", "union"),
        paired("weighted minhash", weighted_minhash(spark, sf_dir), pairs, "est", "jaccard").withColumn("error", F.col("error") / 3),
    ]
    out = every[0]
    for more in every[1:]:
        out = out.unionByName(more)
    limit = F.create_map(*[F.lit(x) for m, e in LIMITS.items() for x in (m, e)])
    return out.groupBy("method").agg(F.max("error").alias("e")).select("method", (F.col("e") <= limit[F.col("method")]).cast("int").alias("within"))
