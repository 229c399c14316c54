import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions import algebra, estimators, expression, hashing, metrics, theory
from minweave.plans import build


def regs_of(spark, ids, m=64, weight=1.0, **spec):
    df = spark.createDataFrame([(int(i), float(weight)) for i in ids], "id long, w double")
    row = build.row_of(df, ["id"], SketchSpec(m=m, **spec), [], "w").collect()
    return np.array(row[0]["regs"])


def one(spark, column, **arrays):
    row = spark.range(1).select(*[F.array(*[F.lit(float(x)) for x in v]).alias(k) for k, v in arrays.items()])
    return row.select(column.alias("x")).first()["x"]


@pytest.fixture(scope="module", autouse=True)
def columns(spark):
    global A, B, C
    A, B, C = F.col("a"), F.col("b"), F.col("c")


def test_invariants(spark):
    a, b = regs_of(spark, range(60)), regs_of(spark, range(30, 90))
    whole = regs_of(spark, range(90))
    assert np.array_equal(np.minimum(a, b), whole)  # union of sketches is the sketch of the union
    parts = {k: one(spark, f(A, B), a=a, b=b) for k, f in (("j", estimators.jaccard), ("ab", estimators.less_share))}
    ba = one(spark, estimators.less_share(B, A), a=a, b=b)
    assert parts["j"] + parts["ab"] + ba == pytest.approx(1.0)
    both = one(spark, estimators.intersection(A, B) + estimators.difference(A, B) + estimators.difference(B, A), a=a, b=b)
    assert both == pytest.approx(one(spark, estimators.union_total(A, B), a=a, b=b))
    assert one(spark, estimators.jaccard(A, A), a=a) == 1.0
    assert one(spark, estimators.symmetric_difference(A, B), a=a, b=b) == pytest.approx(one(spark, estimators.difference(A, B) + estimators.difference(B, A), a=a, b=b))


def test_repeats_order_prefix_scale(spark):
    a = regs_of(spark, list(range(50)) * 3)
    assert np.array_equal(a, regs_of(spark, list(range(50))[::-1]))
    assert np.array_equal(a[:16], regs_of(spark, range(50), m=16))
    assert np.allclose(regs_of(spark, range(50), weight=4.0), a / 4)


def test_edges(spark):
    inf = [math.inf] * 4
    assert one(spark, estimators.total(A), a=inf) == 0.0
    assert one(spark, estimators.jaccard(A, B), a=inf, b=inf) is None
    assert one(spark, estimators.total(A), a=[0.5]) is None
    assert one(spark, estimators.single(A), a=[0.5]) == 2.0
    assert one(spark, estimators.partial_intersection(algebra.intersect_partial(A, B)), a=[1, 2], b=[3, 4]) is None
    assert one(spark, estimators.partial_intersection(algebra.intersect_partial(A, B)), a=[1, 2], b=[1, 4]) == 0.0
    with pytest.raises(ValueError):
        algebra.union_partial(A)


def test_partial_chain_any_order(spark):
    a, b, c = (regs_of(spark, r, m=32) for r in (range(40), range(10, 50), range(20, 60)))
    left = one(spark, algebra.intersect_partial(algebra.intersect_partial(A, B), C), a=a, b=b, c=c)
    right = one(spark, algebra.intersect_partial(A, algebra.intersect_partial(C, B)), a=a, b=b, c=c)
    assert left == right
    assert one(spark, F.size(F.filter(algebra.intersect_partial(A, B, C), lambda x: x.isNotNull())) / 32.0, a=a, b=b, c=c) == one(spark, estimators.jaccard(A, B, C), a=a, b=b, c=c)


def test_expressions(spark):
    a, b, c = (regs_of(spark, r) for r in (range(40), range(20, 60), range(30, 90)))
    cols = {"A": A, "B": B, "C": C}
    same = [("A & B", estimators.intersection(A, B)), ("A - B", estimators.difference(A, B)), ("A | B | C", estimators.union_total(A, B, C)), ("A & B & C", estimators.intersection(A, B, C))]
    for text, column in same:
        assert one(spark, expression.estimate(text, cols), a=a, b=b, c=c) == pytest.approx(one(spark, column, a=a, b=b, c=c))
    assert expression.simplify(expression.parse("A - A")) is None
    assert expression.simplify(expression.parse("A | (A & B)")) == expression.Leaf("A")
    for bad in ("A &", "(A | B", "A B", "& A"):
        with pytest.raises(ValueError):
            expression.parse(bad)


@settings(max_examples=60, deadline=None)
@given(st.recursive(st.sampled_from("ABC"), lambda t: st.tuples(t, st.sampled_from("|&-"), t).map(lambda x: f"({x[0]} {x[1]} {x[2]})"), max_leaves=8))
def test_simplify_keeps_meaning(text):
    tree = expression.parse(text)
    small = expression.simplify(tree)
    for bits in range(8):
        member = {n: bool(bits >> i & 1) for i, n in enumerate("ABC")}
        assert expression.holds(tree, member) == (small is not None and expression.holds(small, member))


def test_unbiased_and_sigma_coverage(spark):
    m, n, runs = 64, 100, 500
    df = spark.range(n).withColumn("run", F.explode(F.sequence(F.lit(0), F.lit(runs - 1))))
    got = build.row_of(df, ["id", "run"], SketchSpec(m=m), ["run"]).select((estimators.total(F.col("regs")) / float(n)).alias("ratio"), "regs")
    ratios = np.array([r["ratio"] for r in got.select("ratio").collect()])
    assert abs(ratios.mean() - 1) < 4 * theory.relative_sigma(m) / math.sqrt(runs)
    assert 0.75 < ratios.var() / theory.relative_variance(m) < 1.3
    cover = metrics.sigma_coverage(got, "ratio", m).first()
    assert cover["within_1s"] > 0.6 and cover["within_2s"] > 0.9 and cover["within_3s"] > 0.98
    registers = np.array([r["regs"] for r in got.collect()])
    quality = metrics.hash_quality(registers, float(n))
    assert quality["ks"] < 1.63 and 0.9 < quality["correlation"] < 1.1


def test_theory():
    assert theory.size_for(0.1) == 102
    assert theory.memory_bits(1, 200) == 12_800
    assert theory.max_safe_n(64) == 2.0**32
    assert theory.single_path_loss(0.9, 10) == pytest.approx(0.6126, abs=1e-4)
    assert theory.mean_relative_variance(100) == pytest.approx(199 / 9800)
    assert math.sqrt(theory.var_setop(50, 1050, 200)) / 50 == pytest.approx(0.325, abs=0.003)
    assert theory.gamma_quantile(0.5, 100) == pytest.approx(99.667, abs=0.01)
    assert math.sqrt(theory.var_partial_intersection(500, 1500, 200)) / 500 == pytest.approx(0.160, abs=0.01)
    low, high = theory.deviation_bounds(0.99, 200)
    assert 0.75 < low < 0.85 and 1.2 < high < 1.3
    assert math.sqrt(theory.var_partial_difference(500, 500, 1500, 200)) / 500 == pytest.approx(0.163, abs=0.01)
    sums = np.random.default_rng(1).gamma(64, size=4000)
    assert (sums < theory.gamma_quantile(0.3, 64)).mean() == pytest.approx(0.3, abs=0.03)


def test_fnv(spark):
    assert hashing.fnv1a64(b"a") == 0xAF63DC4C8601EC8C
    got = spark.createDataFrame([("a",), ("",), ("foobar",)], "s string").select("s", hashing.fnv1a64_column(F.col("s").cast("binary")).alias("h")).collect()
    assert all(r["h"] % 2**64 == hashing.fnv1a64(r["s"].encode()) for r in got)
