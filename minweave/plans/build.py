"""Building sketches: one row of registers for each group and feature.

``long`` explodes the experiments and takes minima by (group, experiment): Spark combines them before the shuffle, so what is
moved is bounded by tasks x groups x m whatever the input, and no group is ever gathered.  ``wide`` writes m minima in one
aggregate.  ``arrow`` keeps the registers of a task's groups in numpy and ships one partial sketch for each; ``ascending`` does so too and
draws each element's variates in rising order, stopping at the largest register.  arrow and ascending hash in numpy, so their
sketches have spec ids of their own.  ``portable_registers`` hashes in numpy too, but by the portable hash: the registers of ``long``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions.algebra import INFINITY, pack
from minweave.functions.digest import Digests, grids
from minweave.functions.hashing import exp_variate, uniform

PLANS = ("long", "wide", "arrow", "ascending")


def _columns(items: list[str | Column]) -> list[Column]:
    return [F.col(c) if isinstance(c, str) else c for c in items]


def prepared(df: DataFrame, ids: list[str | Column], features: list[str | Column], spec: SketchSpec, by: list[str]) -> DataFrame:
    """(by..., _i0.., _w0..): ids not null, at least one positive weight, conflicts handled as the spec says."""
    idc, weights = _columns(ids), [c.cast("double") for c in _columns(features)]
    rows = df.select(*by, *[c.alias(f"_i{n}") for n, c in enumerate(idc)], *[c.alias(f"_w{n}") for n, c in enumerate(weights)])
    names = [f"_i{n}" for n in range(len(idc))]
    for name in names:
        rows = rows.filter(F.col(name).isNotNull())
    positive = F.greatest(*[F.col(f"_w{n}") for n in range(len(weights))]) > 0 if len(weights) > 1 else F.col("_w0") > 0
    if spec.nonpositive == "error":
        wrong = F.coalesce(F.least(*[F.col(f"_w{n}") for n in range(len(weights))]) if len(weights) > 1 else F.col("_w0"), F.lit(-1.0)) < 0
        rows = rows.withColumn("_w0", F.when(wrong, F.raise_error(F.lit("an element has a negative or missing weight"))).otherwise(F.col("_w0")))
    rows = rows.filter(F.coalesce(positive, F.lit(False)))
    if spec.conflict == "error":
        checked = rows.groupBy(*by, *names).agg(F.min("_w0").alias("_lo"), *[F.max(f"_w{n}").alias(f"_w{n}") for n in range(len(weights))])
        rows = checked.withColumn("_w0", F.when(F.col("_lo") < F.col("_w0"), F.raise_error(F.lit("an id has several weights"))).otherwise(F.col("_w0"))).drop("_lo")
    elif spec.conflict == "first":
        rows = rows.groupBy(*by, *names).agg(F.min(F.struct(*[F.col(f"_w{n}") for n in range(len(weights))])).alias("_f")).select(*by, *names, "_f.*")
    return rows


def distinct_first(df: DataFrame, ids: list[str], features: list[str], by: list[str]) -> DataFrame:
    """One row for each id and group with its largest weights: pays where elements repeat often."""
    return df.groupBy(*by, *ids).agg(*[F.max(f).alias(f) for f in features])


def registers(df: DataFrame, ids: list[str | Column], spec: SketchSpec, by: list[str] | None = None, features: list[str | Column] | None = None) -> DataFrame:
    """(by..., k, r0, r1, ...): the registers of every group in long form, k from 1.

    Coupled specs draw one variate for each experiment and divide it by every weight, in a single aggregate.
    """
    by, features = list(by or []), list(features or [F.lit(1.0)])
    rows = prepared(df, ids, features, spec, by)
    idc = [F.col(f"_i{n}") for n in range(len(ids))]
    long = rows.withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(spec.m).cast("long"))))
    variates = []
    shared = -F.log(uniform(idc, None, F.col("k"), spec)) if spec.coupled and not spec.salted else None
    for n in range(len(features)):
        w = F.col(f"_w{n}")
        e = shared / w if shared is not None else exp_variate(uniform(idc, n + 1, F.col("k"), spec, w), w)
        variates.append(F.when(w > 0, e).otherwise(F.lit(INFINITY)).alias(f"v{n}"))
    return long.select(*by, "k", *variates).groupBy(*by, "k").agg(*[F.min(f"v{n}").alias(f"r{n}") for n in range(len(features))])


def dealt(df: DataFrame) -> DataFrame:
    """Rows over all cores: hashing costs far more than moving them, and a small file is one task."""
    return df.repartition(4 * df.sparkSession.sparkContext.defaultParallelism)


def portable_registers(df: DataFrame, id_: str | Column, spec: SketchSpec, weight: str | Column) -> DataFrame:
    """(k, r0): what ``registers`` gives of all rows for one id, one weight and md5; each task keeps m minima and ships them once."""
    if spec.hash != "md5" or spec.bits != 52 or spec.salted or not spec.coupled or spec.seed:
        raise ValueError("portable registers are those of plain md5")
    rows = dealt(prepared(df, [id_], [weight], spec, []).select(F.col("_i0").cast("string").alias("id"), "_w0"))
    m = spec.m

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        low = np.full(m, np.inf)
        for batch in batches:
            weights = batch.column(1).to_numpy()
            for part, grid in grids(batch.column(0)):
                texts, w = Digests(grid), weights[part]
                for at in range(0, m, 50):
                    some = low[at : at + 50]
                    np.minimum(some, (-np.log(texts.uniforms([f":{at + k + 1}" for k in range(len(some))])) / w).min(axis=1), out=some)
        yield pa.record_batch([pa.array(np.arange(1, m + 1)), pa.array(low)], names=["k", "r0"])

    return rows.mapInArrow(run, "k long, r0 double").groupBy("k").agg(F.min("r0").alias("r0"))


def _matrix(long: DataFrame, by: list[str], rows: int) -> DataFrame:
    """One array of register rows for each group; at most m cells meet for a group."""

    def pick(n: int) -> Column:
        return F.transform("_x", lambda x: x[f"r{n}"])

    cells = F.sort_array(F.collect_list(F.struct("k", *[f"r{n}" for n in range(rows)])))
    return long.groupBy(*by).agg(cells.alias("_x")).select(*by, F.array(*[pick(n) for n in range(rows)]).alias("regs"))


def sketch(df: DataFrame, ids: list[str | Column], spec: SketchSpec, by: list[str] | None = None, features: list[str | Column] | None = None, plan: str = "long", dedupe: bool = False) -> DataFrame:
    """Sketch rows: (by..., spec_id, kind, d, m, regs) with regs as array<array<double>>, one inner array for each feature.

    A group without elements gives no row; ``empty_sketch`` is its sketch.
    """
    by, features = list(by or []), list(features or [F.lit(1.0)])
    spec = spec.with_(rows=len(features))
    spec_id = spec.spec_id
    if dedupe:
        rows = prepared(df, ids, features, spec, by)
        names = [f"_i{n}" for n in range(len(ids))]
        df = distinct_first(rows, names, [f"_w{n}" for n in range(len(features))], by)
        ids, features = names, [f"_w{n}" for n in range(len(features))]
    if plan == "long":
        out = _matrix(registers(df, ids, spec, by, features), by, len(features))
    elif plan == "wide":
        out = _wide(df, ids, spec, by, features)
    elif plan in ("arrow", "ascending"):
        out = _matrix(_arrow(df, ids, spec, by, features, plan), by, len(features))
        spec_id = f"{spec_id}-{plan}"
    else:
        raise ValueError(f"plan must be one of {PLANS}")
    return out.select(*by, F.lit(spec_id).alias("spec_id"), F.lit("full").alias("kind"), F.lit(len(features)).alias("d"), F.lit(spec.m).alias("m"), "regs")


def _wide(df: DataFrame, ids: list, spec: SketchSpec, by: list[str], features: list) -> DataFrame:
    rows = prepared(df, ids, features, spec, by)
    idc = [F.col(f"_i{n}") for n in range(len(ids))]

    def cell(n: int, k: int) -> Column:
        w = F.col(f"_w{n}")
        e = exp_variate(uniform(idc, n + 1, k, spec, w), w)
        return F.min(F.when(w > 0, e).otherwise(F.lit(INFINITY)))

    return rows.groupBy(*by).agg(F.array(*[F.array(*[cell(n, k) for k in range(1, spec.m + 1)]) for n in range(len(features))]).alias("regs"))


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finalizer (shifts and odd multipliers of the published splitmix generator)."""
    with np.errstate(over="ignore"):
        x = (x ^ x >> np.uint64(30)) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ x >> np.uint64(27)) * np.uint64(0x94D049BB133111EB)
        return x ^ x >> np.uint64(31)


GOLDEN = np.uint64(0x9E3779B97F4A7C15)


def _arrow(df: DataFrame, ids: list, spec: SketchSpec, by: list[str], features: list, plan: str) -> DataFrame:
    """Long registers from one partial sketch for each task and group; a task holds groups x d x m doubles."""
    rows = prepared(df, ids, features, spec, by)
    d, m, coupled = len(features), spec.m, spec.coupled
    keyed = rows.select(*by, F.xxhash64(*[f"_i{n}" for n in range(len(ids))], F.lit(spec.seed)).alias("_h"), *[f"_w{n}" for n in range(d)])
    seeds = [_mix(np.arange(1, m + 1, dtype=np.uint64) * GOLDEN + np.uint64(0 if coupled else j + 1)) for j in range(d)]
    schema = df.select(*by).schema
    fields = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in schema] + ["k long"] + [f"r{j} double" for j in range(d)])

    def fold(state: np.ndarray, h: np.ndarray, w: np.ndarray) -> None:
        for j in range(d):
            for at in range(0, len(h), 4096):
                part, weight = h[at : at + 4096], w[j][at : at + 4096]
                live = weight > 0
                if not live.any():
                    continue
                bits = _mix(part[live][:, None] ^ seeds[j][None, :]) >> np.uint64(12)
                state[j] = np.minimum(state[j], (-np.log((bits.astype(np.float64) + 1.0) / (2.0**52 + 1)) / weight[live][:, None]).min(0))

    def climb(state: np.ndarray, h: np.ndarray, w: np.ndarray) -> None:
        # the i-th smallest of m exponentials is a sum of spacings; each goes to a register drawn without repetition
        for j in range(d):
            for key, weight in zip(h.tolist(), w[j].tolist(), strict=True):
                if not weight > 0:
                    continue
                draws = np.random.default_rng((key & (1 << 63) - 1, 0 if coupled else j))
                top, value, order = state[j].max(), 0.0, None
                for i in range(m):
                    value += draws.exponential() / ((m - i) * weight)
                    if value >= top:
                        break
                    if order is None:
                        order = {}
                    pick = int(draws.integers(i, m))
                    place = order.get(pick, pick)
                    order[pick] = order.get(i, i)
                    if value < state[j][place]:
                        state[j][place] = value
                        top = state[j].max()

    step = fold if plan == "arrow" else climb

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, np.ndarray] = {}
        for batch in batches:
            table = pa.Table.from_batches([batch])
            keys = list(zip(*[batch.column(n).to_pylist() for n in range(len(by))], strict=True)) if by else [()] * batch.num_rows
            number: dict[tuple, int] = {}
            group = np.array([number.setdefault(k, len(number)) for k in keys])
            h = table["_h"].to_numpy().view(np.uint64)
            w = [table[f"_w{j}"].to_numpy() for j in range(d)]
            for key, n in number.items():
                mine = group == n
                step(held.setdefault(key, np.full((d, m), np.inf)), h[mine], [x[mine] for x in w])
        for key, state in held.items():
            columns = [pa.array([part] * m, type=kind) for part, kind in zip(key, kinds, strict=True)]
            yield pa.record_batch([*columns, pa.array(np.arange(1, m + 1)), *[pa.array(state[j]) for j in range(d)]], names=[*by, "k", *[f"r{j}" for j in range(d)]])

    from pyspark.sql.pandas.types import to_arrow_type

    kinds = [to_arrow_type(f.dataType) for f in schema]
    parts = keyed.mapInArrow(run, fields)
    return parts.groupBy(*by, "k").agg(*[F.min(f"r{j}").alias(f"r{j}") for j in range(d)])


def empty_sketch(spark, spec: SketchSpec) -> DataFrame:
    """The one-row sketch of the empty set."""
    row = F.array(*[F.array_repeat(F.lit(INFINITY), spec.m) for _ in range(spec.rows)])
    return spark.range(1).select(F.lit(spec.spec_id).alias("spec_id"), F.lit("full").alias("kind"), F.lit(spec.rows).alias("d"), F.lit(spec.m).alias("m"), row.alias("regs"))


def merge(sketches: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Union of full sketches in rows, for each group of ``by``; refuses partial sketches and different specs."""
    by = list(by or [])
    guard = F.when(F.col("kind") != "full", F.raise_error(F.lit("only full sketches have a union"))).otherwise(F.col("m"))
    long = sketches.select(*by, "spec_id", "d", guard.alias("m"), F.posexplode("regs").alias("j", "row")).select(*by, "spec_id", "d", "m", "j", F.posexplode("row").alias("k", "r"))
    low = long.groupBy(*by, "j", "k").agg(F.min("r").alias("r"), F.min("spec_id").alias("a"), F.max("spec_id").alias("b"), F.max("d").alias("d"), F.max("m").alias("m"))
    same = F.when(F.col("a") != F.col("b"), F.raise_error(F.lit("sketches of different specs cannot be combined"))).otherwise(F.col("a"))
    rows = low.groupBy(*by, "j").agg(F.sort_array(F.collect_list(F.struct("k", "r"))).alias("x"), F.max(same).alias("spec_id"), F.max("d").alias("d"), F.max("m").alias("m"))
    whole = rows.groupBy(*by).agg(F.sort_array(F.collect_list(F.struct("j", F.transform("x", lambda c: c["r"]).alias("row")))).alias("x"), F.max("spec_id").alias("spec_id"), F.max("d").alias("d"), F.max("m").alias("m"))
    return whole.select(*by, "spec_id", F.lit("full").alias("kind"), "d", "m", F.transform("x", lambda c: c["row"]).alias("regs"))


def update(stored: DataFrame, df: DataFrame, ids: list[str | Column], spec: SketchSpec, by: list[str] | None = None, features: list[str | Column] | None = None) -> DataFrame:
    """Stored sketches with new rows taken in; only the new rows are hashed, and applying the same rows twice changes nothing."""
    return merge(stored.unionByName(sketch(df, ids, spec, by, features)), by)


def owners(df: DataFrame, ids: list[str | Column], spec: SketchSpec, carry: list[Column], by: list[str] | None = None, weight: str | Column | None = None) -> DataFrame:
    """(by..., k, r, carried): the minimum of each register with what its owner carries along (an id, a weight, a tag)."""
    by = list(by or [])
    feature = weight if weight is not None else F.lit(1.0)
    source = df.withColumn("_carry", F.struct(*carry))
    rows = prepared(source, ids, [feature], spec, [*by, "_carry"])
    idc = [F.col(f"_i{n}") for n in range(len(ids))]
    long = rows.withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(spec.m).cast("long"))))
    v = exp_variate(uniform(idc, 1, F.col("k"), spec, F.col("_w0")), F.col("_w0"))
    best = long.select(*by, "k", F.struct(v.alias("r"), F.col("_carry").alias("carried")).alias("_o")).groupBy(*by, "k").agg(F.min("_o").alias("_o"))
    return best.select(*by, "k", "_o.r", "_o.carried.*")


def shared_variates(df: DataFrame, id_col: str, set_col: str, spec: SketchSpec, weight: Column) -> DataFrame:
    """(set, k, r): registers where ids occur in several sets, each variate drawn once for an id and shared by its sets.

    Sets of an id are gathered by the id; use where an id is in few sets.
    """
    once = df.filter(F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("_id")).agg(F.max(weight.cast("double")).alias("_w"), F.collect_set(set_col).alias("_sets")).filter("_w > 0")
    long = once.withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(spec.m).cast("long"))))
    v = exp_variate(uniform([F.col("_id")], 1, F.col("k"), spec, F.col("_w")), F.col("_w"))
    return long.select(F.explode("_sets").alias(set_col), "k", v.alias("v")).groupBy(set_col, "k").agg(F.min("v").alias("r"))


def row_of(df: DataFrame, ids: list[str | Column], spec: SketchSpec, by: list[str], weight: str | Column | None = None) -> DataFrame:
    """(by..., regs): a single feature's registers as a flat array."""
    long = registers(df, ids, spec, by, [weight if weight is not None else F.lit(1.0)])
    return pack(long.select(*by, "k", F.col("r0").alias("r")), by)
