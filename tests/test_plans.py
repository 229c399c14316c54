import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions import estimators
from minweave.plans import build, pairwise, planner


@pytest.fixture(scope="module")
def df(spark):
    rows = [(i % 3, i % 40, float(1 + i % 7)) for i in range(400)]
    return spark.createDataFrame(rows, "g int, id long, w double")


def matrix(frame):
    return {r["g"]: np.array(r["regs"]) for r in frame.collect()}


def test_long_equals_wide_and_dedupe(spark, df):
    spec = SketchSpec(m=12)
    feats = [F.lit(1.0), F.col("w")]
    long = matrix(build.sketch(df, ["id"], spec, ["g"], feats))
    wide = matrix(build.sketch(df, ["id"], spec, ["g"], feats, plan="wide"))
    first = matrix(build.sketch(df, ["id"], spec, ["g"], feats, dedupe=True))
    for g in long:
        assert np.array_equal(long[g], wide[g]) and np.array_equal(long[g], first[g])


def test_update_and_merge(spark, df):
    spec = SketchSpec(m=12)
    whole = matrix(build.sketch(df, ["id"], spec, ["g"], ["w"]))
    old = build.sketch(df.filter("id < 20"), ["id"], spec, ["g"], ["w"])
    new = matrix(build.update(old, df.filter("id >= 10"), ["id"], spec, ["g"], ["w"]))
    assert all(np.array_equal(whole[g], new[g]) for g in whole)
    other = build.sketch(df, ["id"], spec.with_(seed=3), ["g"], ["w"])
    with pytest.raises(Exception, match="different specs"):
        build.merge(old.unionByName(other), ["g"]).collect()
    partial = old.withColumn("kind", F.lit("partial_and"))
    with pytest.raises(Exception, match="only full"):
        build.merge(partial, ["g"]).collect()
    parts = [old, df.filter("id >= 20")]
    again = matrix(planner.sketch_of_union(parts, ["id"], spec, ["g"], ["w"]))
    assert all(np.array_equal(whole[g], again[g]) for g in whole)


@pytest.mark.parametrize("plan", ["arrow", "ascending"])
def test_kernels_estimate(spark, plan):
    df = spark.range(2000).select((F.col("id") % 2).alias("g"), "id", (1 + F.col("id") % 5).cast("double").alias("w"))
    got = build.sketch(df, ["id"], SketchSpec(m=256), ["g"], ["w"], plan=plan).select("g", "spec_id", estimators.total(F.get("regs", 0)).alias("est")).collect()
    for r in got:
        assert r["spec_id"].endswith(plan)
        assert abs(r["est"] / 3000 - 1) < 4 / math.sqrt(254)


def test_conflicts_and_weights(spark):
    df = spark.createDataFrame([(1, 2.0), (1, 5.0), (2, 0.0), (3, -1.0), (4, None), (None, 1.0)], "id long, w double")
    spec = SketchSpec(m=8)
    most = build.row_of(df, ["id"], spec, [], "w").first()["regs"]
    only = build.row_of(spark.createDataFrame([(1, 5.0)], "id long, w double"), ["id"], spec, [], "w").first()["regs"]
    assert most == only  # the largest weight wins; zero, negative, null weights and null ids take no part
    with pytest.raises(Exception, match="several weights"):
        build.row_of(df, ["id"], spec.with_(conflict="error"), [], "w").collect()
    with pytest.raises(Exception, match="negative or missing"):
        build.row_of(df, ["id"], spec.with_(nonpositive="error"), [], "w").collect()
    first = build.row_of(df, ["id"], spec.with_(conflict="first"), [], "w").first()["regs"]
    assert np.allclose(np.array(first) / 2.5, only)
    assert build.row_of(df.filter("id > 9"), ["id"], spec, ["id"], "w").count() == 0
    assert np.isinf(np.array(build.empty_sketch(spark, spec).first()["regs"])).all()


def test_banding_join_equals_all_pairs(spark):
    rows = [(s, i) for s in range(12) for i in range(s * 5, s * 5 + 30)]
    df = spark.createDataFrame(rows, "s long, id long")
    regs = build.row_of(df, ["id"], SketchSpec(m=32), ["s"])
    old, pairwise.DIRECT = pairwise.DIRECT, 2  # deal registers into blocks
    try:
        joined = {(r["a"], r["b"]): r["jaccard"] for r in pairwise.pairs(regs, "s").collect()}
    finally:
        pairwise.DIRECT = old
    every = pairwise.cross_metrics(regs, "s").select("a", "b", estimators.jaccard(F.col("regs_a"), F.col("regs_b")).alias("j")).collect()
    assert joined == {(r["a"], r["b"]): r["j"] for r in every if r["j"] > 0}


def test_planner():
    spec = SketchSpec(m=200)
    assert planner.choose(1e6, 1e6, 3, spec).plan == "long"
    assert planner.choose(1e7, 1e5, 3, spec).dedupe
    assert planner.choose(1e10, 1e10, 3, spec).plan == "arrow"


def test_plan_prunes_and_combines(spark):
    line = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").filter("l_quantity > 10")
    text = build.registers(line, ["l_orderkey"], SketchSpec(m=8), ["l_returnflag"], ["l_quantity"])._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity" in text
    assert "ReadSchema: struct<l_orderkey:bigint,l_quantity:double,l_returnflag:string>" in text
    assert "partial_min" in text and "Python" not in text
