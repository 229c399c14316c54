import hashlib

import numpy as np
import pyarrow as pa
import pytest

from minweave.config import SketchSpec
from minweave.functions import digest
from minweave.operators import relay
from minweave.plans import build
from minweave.queries import experiments, scenarios


@pytest.mark.parametrize("most", [64, 1 << 15])
def test_numbers_are_those_of_md5(monkeypatch, most):
    monkeypatch.setattr(digest, "CHUNK", most)
    texts = [str(i) for i in range(95, 700)] + ["", "é" * 31, "x" * 55, "y" * 130, "x" * 46] * 210
    endings = [":1", ":22", ":333:ab"]
    got = np.zeros((3, len(texts)), np.uint64)
    for rows, grid in digest.grids(pa.array(texts)):
        got[:, rows] = digest.Digests(grid).numbers(endings)
    assert got.tolist() == [[int(hashlib.md5((t + e).encode()).hexdigest()[:13], 16) for t in texts] for e in endings]


def test_portable_registers_are_those_of_the_long_plan(spark):
    df = spark.createDataFrame([(i, float(i % 7)) for i in range(300)] + [(None, 3.0), (5, None), (9, -1.0)], "id long, w double")
    spec = SketchSpec(m=130, hash="md5")
    want = {r["k"]: r["r0"] for r in build.registers(df, ["id"], spec, [], ["w"]).collect()}
    got = {r["k"]: r["r0"] for r in build.portable_registers(df, "id", spec, "w").collect()}
    assert got.keys() == want.keys() and all(abs(got[k] / want[k] - 1) < 1e-12 for k in want)
    with pytest.raises(ValueError):
        build.portable_registers(df, "id", SketchSpec(m=4), "w")


def test_lane_registers_are_those_of_the_nodes(spark):
    packets = spark.createDataFrame([(i, "AB"[i % 2], float(i % 5)) for i in range(400)] + [(None, "A", 1.0), (401, "A", None)], "id long, src string, w double")
    want = {(r["layer"], r["k"]): r for r in relay.node_registers(packets, SketchSpec(m=8, hash="md5"), layers=6).collect()}
    for lane in "AB":
        got = relay.lane_registers(packets, [np.ones_like, lambda w: w], 8, lane, 6).collect()
        x = lane.lower()
        assert {(r["layer"], r["k"]) for r in got} == {k for k, r in want.items() if r[f"{x}0"] is not None}
        assert all(abs(r[f"r{j}"] / want[r["layer"], r["k"]][f"{x}{j}"] - 1) < 1e-12 for r in got for j in range(2))


def test_hashing_is_dealt_over_tasks(spark):
    """A table of one file was hashed in one task, each variate of a packet once for each node."""
    for query in (experiments.memory_precision_full, scenarios.relay_variance_centred):
        plan = query(spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
        assert "RoundRobinPartitioning" in plan and "md5(" not in plan
