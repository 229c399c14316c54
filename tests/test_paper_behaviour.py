"""Which method wins, and how measures move."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from minweave.baselines import bitpattern, kmv
from minweave.config import SketchSpec
from minweave.functions import moments, theory
from minweave.operators import relay
from minweave.plans import build

N, M, RUNS = 1000, 200, 120


def test_variants_order():
    rng = np.random.default_rng(7)
    out = {}
    for j in (50, 950):
        full, part, direct, naive, pdiff = [], [], [], [], []
        for _ in range(RUNS):
            e = rng.exponential(size=(N + j, M))
            a, b = e[:N].min(0), e[j : N + j].min(0)
            low = np.minimum(a, b)
            union = (M - 1) / low.sum()
            same = a == b
            full.append(same.mean() * union)
            part.append(same.mean() * (same.sum() - 1) / a[same].sum() if same.sum() > 1 else np.nan)
            direct.append((a < b).mean() * union)
            naive.append((M - 1) / a.sum() - full[-1])
            pdiff.append((a < b).mean() * (same.sum() - 1) / a[same].sum() if same.sum() > 1 else np.nan)
        out[j] = {k: np.nanstd(v) for k, v in (("full", full), ("part", part), ("direct", direct), ("naive", naive), ("pdiff", pdiff))}
    assert out[50]["direct"] < out[50]["naive"]  # small difference: direct wins
    assert out[950]["full"] < out[950]["part"]  # small intersection: the full estimator wins
    assert out[950]["direct"] < out[950]["pdiff"]  # large difference: the partial one is imprecise
    assert out[50]["direct"] == pytest.approx(math.sqrt(theory.var_setop(50, 1050, M)), rel=0.35)


def test_coupled_mean_is_tighter():
    rng = np.random.default_rng(3)
    for weights in (rng.normal(1, 0.1, N), rng.uniform(0, 1, N)):
        coupled, independent = [], []
        for _ in range(150):
            e, f = rng.exponential(size=(2, N, 100))
            count = e.min(0).sum()
            coupled.append(count / (e / weights[:, None]).min(0).sum() / weights.mean())
            independent.append(0.99 * count / (f / weights[:, None]).min(0).sum() / weights.mean())
        assert np.std(coupled) < 0.7 * np.std(independent)
        assert abs(np.mean(coupled) - 1) < 0.03 and abs(np.mean(independent) - 1) < 0.05


def test_online_variance_is_stable():
    rng = np.random.default_rng(5)
    x = np.concatenate([rng.beta(5, 5, 300), 1 + rng.beta(5, 5, 300)])
    online, naive = [], []
    for _ in range(12):
        state = moments.OnlineVariance(128)
        e, f = rng.exponential(size=(2, len(x), 128))
        order = rng.permutation(len(x))
        for i in order:
            state.add(e[i], f[i], x[i])
        online.append(state.variance() / x.var())
        g = rng.exponential(size=(3, len(x), 128))
        rows = [(g[r] / (x**r)[:, None]).min(0).sum() for r in range(3)]
        naive.append((rows[0] / rows[2] - (rows[0] / rows[1]) ** 2) / x.var())
    assert np.std(online) < np.std(naive)
    assert np.mean(online) == pytest.approx(1, abs=0.25)


def test_relay_chain(spark):
    packets = relay.packets_synthetic(spark, 3000).cache()
    exact = {r["layer"]: r for r in relay.exact_curves(packets, 10).collect()}
    est = {r["layer"]: r for r in relay.curves(relay.node_registers(packets, SketchSpec(m=200), 10)).collect()}
    assert exact[10]["lost_count"] / 3000 == pytest.approx(0.478, abs=0.03)  # about half is lost by layer ten
    assert exact[10]["lost_count"] / 3000 < theory.single_path_loss(0.9, 10)
    assert exact[10]["flow_from_b"] / 3000 == pytest.approx(0.447, abs=0.04)
    assert exact[10]["jaccard"] == pytest.approx(0.399, abs=0.04)
    assert exact[1]["jaccard"] == 0 and est[1]["jaccard"] == 0
    for layer in (1, 5, 10):
        assert est[layer]["mean"] == pytest.approx(exact[layer]["mean"], rel=0.15)
        assert est[layer]["jaccard"] == pytest.approx(exact[layer]["jaccard"], abs=0.12)
        sigma = math.sqrt(theory.var_setop(exact[layer]["flow_from_a"], 3000, 200))
        assert abs(est[layer]["flow_from_a"] - exact[layer]["flow_from_a"]) < 4 * sigma + 150
    survivors = [r["survivors"] for r in relay.chain_partial(relay.node_registers(packets, SketchSpec(m=64), 10)).orderBy("layer").collect()]
    assert survivors == sorted(survivors, reverse=True) and survivors[0] == 64


def test_baselines(spark):
    rng = np.random.default_rng(2)
    plain, running = [], []
    for _ in range(120):
        state = kmv.Running(64)
        h = rng.uniform(size=2000)
        for v in h:
            state.add(v)
        running.append(state.total / 2000)
        plain.append(63 / np.sort(h)[63] / 2000)
    assert np.var(running) < 0.75 * np.var(plain)  # the running count has about half the variance
    df = spark.range(3000).select(F.lit("x").alias("s"), "id")
    for fn in (bitpattern.count_fm, bitpattern.count_loglog, bitpattern.count_hll):
        est = fn(bitpattern.observables(df, ["s"], "id", 8), ["s"], 8).first()["est"]
        assert abs(est / 3000 - 1) < 0.3
    syn = kmv.build(df, ["s"], "id", 128)
    assert abs(syn.select(kmv.count(F.col("syn"), 128).alias("x")).first()["x"] / 3000 - 1) < 0.4


def test_likelihood_baselines():
    rng = np.random.default_rng(4)
    m = 256

    def regs(ids):
        out = np.zeros(m)
        for i in ids:
            g = np.random.default_rng(int(i))
            b, r = int(g.integers(m)), int(g.geometric(0.5))
            out[b] = max(out[b], r)
        return out

    a, b = regs(range(0, 3000)), regs(range(1000, 4000))
    only_a, only_b, both = bitpattern.likelihood(a, b)
    assert abs(only_a + both - 3000) < 700 and abs(both - 2000) < 900
    x, y = kmv.Running(128), kmv.Running(128)
    h = rng.uniform(size=4000)
    for v in h[:3000]:
        x.add(v)
    for v in h[1000:]:
        y.add(v)
    for union, inside in (kmv.average_estimate(x, y), kmv.likelihood_estimate(x, y)):
        assert abs(union / 4000 - 1) < 0.3 and abs(inside / 2000 - 1) < 0.5


def test_total_improves_with_m(spark):
    df = spark.range(1000)
    row = build.row_of(df, ["id"], SketchSpec(m=1000), []).first()["regs"]
    error = {m: abs((m - 1) / sum(row[:m]) / 1000 - 1) / theory.relative_sigma(m) for m in (10, 100, 1000)}
    assert max(error.values()) < 4
