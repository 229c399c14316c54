import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from minweave.apps import flood
from minweave.baselines import kmv, minhash
from minweave.config import SketchSpec
from minweave.operators import relay
from minweave.plans import pairwise
from minweave.queries import experiments

SF = "/root/testdata/sf0.01"


def test_realisations_follow_the_predicted_law(spark):
    ratio = np.array([r["ratio"] for r in experiments.realisations(spark, 400, 100, 100).collect()])
    mean, deviation, predicted, one, two, three, normal, inverse = experiments.normality(ratio, 100)
    assert abs(mean - 1) < 4 * predicted / math.sqrt(400) and abs(deviation / predicted - 1) < 0.15
    assert abs(one - 0.6827) < 0.08 and abs(two - 0.9545) < 0.04 and three > 0.98
    assert inverse < 1.63 / math.sqrt(400) and normal < 0.12


def test_shift_sweep_moves_as_published(spark):
    rows = {r["j"]: r for r in experiments.shift_sweep(spark, SF).collect()}
    assert len(rows) == 1000
    union = [r["union_ratio"] - 1 for r in rows.values()]
    assert max(map(abs, union)) < 0.25  # as close for every shift
    late = [rows[j] for j in range(900, 1000, 5)]
    full = np.mean([abs(r["intersection"] - (1000 - r["j"])) / (1000 - r["j"]) for r in late])
    part = np.mean([abs((r["partial_intersection"] or 0) - (1000 - r["j"])) / (1000 - r["j"]) for r in late])
    assert full < part  # the partial form is worse as the intersection vanishes
    early = [rows[j] for j in range(5, 100, 5)]
    direct = np.mean([abs(r["difference"] - r["j"]) for r in early])
    naive = np.mean([abs(r["difference_naive"] - r["j"]) for r in early])
    assert direct < naive
    inside = np.mean([abs(r["difference"] - j) <= 3 * r["difference_sigma"] for j, r in rows.items()])
    assert inside > 0.95


def test_coupled_means_are_closer(spark):
    got = experiments.mean_sweep(spark, SF, "normal").agg(F.avg(F.abs(F.col("coupled") - 1)), F.avg(F.abs(F.col("independent") - 1))).first()
    assert got[0] < got[1] / 2


def test_relay_chain_checkpoints(spark):
    packets = relay.packets_synthetic(spark, 10_000)
    real = {r["layer"]: r for r in relay.exact_curves(packets).collect()}
    assert abs(real[10]["lost_count"] / 10_000 - 0.5) < 0.05 and abs(real[10]["lost_size"] / real[10]["lost_count"] - 0.5) < 0.02
    assert abs(real[1]["flow_from_a"] - 5000) < 100 and abs(real[30]["flow_from_a"] - 500) < 200 and real[1]["flow_from_b"] == 0
    assert abs(max(r["flow_from_b"] for r in real.values()) - 4500) < 700 and abs(real[30]["always_present"] - 250) < 100
    assert abs(real[30]["jaccard"] - 0.45) < 0.12 and real[1]["total_variation"] == 1 and real[30]["total_variation"] < 0.1


def test_relay_packets_without_size(spark):
    packets = spark.createDataFrame([(i, "AB"[i % 2], 0.0 if i < 4 else float(i)) for i in range(40)], "id long, src string, w double")
    got = relay.curves(relay.node_registers(packets, SketchSpec(m=16), layers=3)).collect()
    assert len(got) == 3 and all(r["mean"] > 0 for r in got)
    none = packets.filter("w = 0")
    cells = relay.node_registers(none, SketchSpec(m=4), layers=2).collect()
    assert all(r["a1"] is None and r["b2"] is None for r in cells)


def test_flood_goes_on_past_infinite_registers(spark):
    inf = float("inf")
    nodes = spark.createDataFrame([(n, k, inf if k == 2 else float(n)) for n in range(1, 9) for k in (1, 2)], "node long, k long, r double")
    path = spark.createDataFrame([(n, n + 1) for n in range(1, 8)] + [(n + 1, n) for n in range(1, 8)], "src long, dst long")
    got, rounds = flood.spread(nodes, path)
    assert rounds == 7 and {(r["k"], r["r"]) for r in got.collect()} == {(1, 1.0), (2, inf)}
    with pytest.raises(RuntimeError):
        flood.spread(nodes, path, 3)
    assert [(r["k"], r["r"]) for r in flood.multipath(nodes, path, 8).orderBy("k").collect()] == [(1, 1.0), (2, inf)]


def test_least_hashes_do_not_depend_on_tasks(spark):
    rows = [(f"s{i % 3}", i // 2 % 700) for i in range(6000)] + [(None, 1), ("s1", None)]
    df = spark.createDataFrame(rows, "set string, id long")
    want = {}
    for s, i in rows:
        if i is not None:
            want.setdefault(s, set()).add(i)
    one, many = (kmv.build(df.repartition(n), ["set"], "id", 32, counts=True).collect() for n in (1, 7))
    assert sorted(map(str, one)) == sorted(map(str, many)) and len(one) == len(want)
    assert kmv.build(df.filter("id < 0"), ["set"], "id", 8).count() == 0


def test_thinned_running_synopsis_is_the_whole_streams(spark):
    df = spark.range(5000).select(F.lit("x").alias("set"), "id")
    got = kmv.running(df, "set", "id", 32).first()
    state = kmv.Running(32)
    for r in df.select("id", kmv.unit(F.col("id")).alias("h")).orderBy("id").collect():
        state.add(r["h"])
    assert got["total"] == state.total and got["held"] == state.held.tolist()


def test_count_min_reads_as_the_library_does(spark):
    df = spark.createDataFrame([("a", i * 7919 - 50, 1 + i % 5) for i in range(400)], "g string, id long, n long")
    long = df.withColumn("i", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n"))))
    sketch = minhash.frequency_sketch(long, ["g"], "id", 0.0005, 0.999)
    got = minhash.frequencies(sketch, df, "g", "id").collect()
    assert all(r["est"] >= r["n"] and r["all"] == long.count() for r in got) and sum(r["est"] == r["n"] for r in got) > 350


@pytest.mark.parametrize("least", [1, 3, 6])
def test_pairs_under_rare_registers_lose_none(spark, least, monkeypatch):
    monkeypatch.setattr(pairwise, "DIRECT", 3)
    rng = np.random.default_rng(5)
    rows = [(i, [float(x) for x in rng.integers(0, 4, 8)]) for i in range(60)]
    got = {(r["a"], r["b"], r["matches"]) for r in pairwise.pairs(spark.createDataFrame(rows, "key long, regs array<double>"), "key", min_matches=least).collect()}
    want = {(a, b, n) for a, x in rows for b, y in rows if a < b and (n := sum(p == q for p, q in zip(x, y, strict=True))) >= least}
    assert got == want


def test_document_pairs_by_brute_force(spark):
    from minweave.queries import QUERIES

    docs = [(r["doc_id"], r["text"] or "") for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]

    def words(text):
        return tuple(text.encode().lower().split())  # bytes: only ASCII counts

    def shingles(w):
        return {w[i : i + 5] for i in range(max(1, len(w) - 4))}

    first = {}
    for i, t in sorted(docs):
        first.setdefault(words(t), i)
    sets = {i: shingles(w) for w, i in first.items()}
    want = {(first[words(t)], i) for i, t in docs if first[words(t)] != i} | {(a, b) for a in sets for b in sets if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    assert {(r["a"], r["b"]) for r in QUERIES["doc_pairs_jaccard_verified"](spark, "/root/testdata/sf0.001").collect()} == want


def test_guards_and_carriers_come_from_tables(spark):
    from minweave.sources import workloads

    rows = {(r["source"], r["bits"]): r for r in experiments.collision_guard(spark, SF).collect()}
    assert rows["orders", 32]["n"] == 15_000 and rows["events", 64]["n"] == 10_000 and rows["lineitem", 32]["collision"] > rows["orders", 32]["collision"]
    laws = {}
    for kind, name in (("normal", "lineitem"), ("uniform", "orders"), ("outlier", "events")):
        source = workloads.carrier(spark, SF, kind)
        assert any(f"{name}.parquet" in f for f in source.inputFiles())
        laws[kind] = np.array([r["w"] for r in source.orderBy("r").collect()])
        assert len(laws[kind]) == 1000
    assert abs(laws["normal"].std() / laws["normal"].mean() - 0.1) < 0.02 and abs(laws["uniform"].std() / laws["uniform"].mean() - 1 / math.sqrt(3)) < 0.05
    assert laws["outlier"][0] == 1000 and (laws["outlier"][1:] == 1).all()
