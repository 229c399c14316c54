"""A chain of relay layers with two lanes: packets, their presence at the nodes, and what sketches tell about them.

All hops of a packet fold inside its row, so propagation needs no shuffle; whether a link works for a packet is decided by a
hash of packet, layer and link, so that any engine replays the same traffic.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions.digest import Digests, grids
from minweave.functions.hashing import exp_variate, uniform
from minweave.plans.build import dealt
from minweave.sources.tables import table

LAYERS, STAY, CROSS = 30, 0.9, 0.1


def packets_from_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, src, w): even events come from source A, odd ones from B with three times the value as size."""
    e = table(spark, sf_dir, "events")
    even = F.col("event_id") % 2 == 0
    return e.select(F.col("event_id").alias("id"), F.when(even, "A").otherwise("B").alias("src"), F.when(even, F.col("value")).otherwise(F.col("value") * 3.0).alias("w"))


def packets_synthetic(spark: SparkSession, n: int = 10_000, seed: int = 0) -> DataFrame:
    """n packets from each source; sizes are the middle of nine uniforms (a symmetric beta law), one larger for B."""
    ids = spark.range(2 * n)
    draws = F.array_sort(F.array(*[uniform([F.col("id")], None, k, SketchSpec(seed=1000 + seed)) for k in range(9)]))
    size = F.get(draws, 4)
    return ids.select("id", F.when(F.col("id") < n, "A").otherwise("B").alias("src"), F.when(F.col("id") < n, size).otherwise(size + 1.0).alias("w"))


def _up(layer: Column, link: str, chance: float) -> Column:
    number = F.conv(F.substring(F.md5(F.concat_ws(":", F.col("id").cast("string"), layer.cast("string"), F.lit(link))), 1, 13), 16, 10).cast("double")
    return (number + 1.0) / F.lit(float(2**52 + 1)) < chance


def lane_states(layers: int = LAYERS, stay: float = STAY, cross: float = CROSS) -> Column:
    """array<struct<a, b>>: at which of a layer's nodes the packet of this row is, layer by layer."""
    start = F.struct((F.col("src") == "A").alias("a"), (F.col("src") == "B").alias("b"))

    def hop(states: Column, layer: Column) -> Column:
        last = F.element_at(states, -1)
        a = (last["a"] & _up(layer, "aa", stay)) | (last["b"] & _up(layer, "ba", cross))
        b = (last["b"] & _up(layer, "bb", stay)) | (last["a"] & _up(layer, "ab", cross))
        return F.concat(states, F.array(F.struct(a.alias("a"), b.alias("b"))))

    return F.aggregate(F.sequence(F.lit(2), F.lit(layers)), F.array(start), hop) if layers > 1 else F.array(start)


def presence(packets: DataFrame, layers: int = LAYERS, stay: float = STAY, cross: float = CROSS) -> DataFrame:
    """(lane, layer, id, src, w): one row for each node that a packet reaches."""
    seen = packets.select("id", "src", "w", F.posexplode(lane_states(layers, stay, cross)).alias("at", "s"))
    lanes = F.filter(F.array(F.when(F.col("s.a"), F.lit("A")), F.when(F.col("s.b"), F.lit("B"))), lambda x: x.isNotNull())
    return seen.select(F.explode(lanes).alias("lane"), (F.col("at") + 1).cast("long").alias("layer"), "id", "src", "w")


def node_registers(packets: DataFrame, spec: SketchSpec, layers: int = LAYERS, stay: float = STAY, cross: float = CROSS) -> DataFrame:
    """(layer, k, a0, a1, a2, b0, b1, b2): registers of count, size and squared size at both nodes of a layer.

    A variate depends on packet and experiment only, so it is drawn once for each and shared by all nodes the packet reaches.
    Packet and nodes stay in one row until the minima are taken, so the only shuffle moves tasks x layers x m rows.  A packet
    without size counts as a packet and holds no register of size.
    """
    alive = F.filter(F.transform(lane_states(layers, stay, cross), lambda s, i: F.struct((i + 1).cast("long").alias("layer"), s["a"].alias("a"), s["b"].alias("b"))), lambda n: n["a"] | n["b"])
    nodes = packets.select("id", F.col("w").cast("double").alias("w"), alive.alias("nodes")).filter("id is not null")
    long = nodes.withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(spec.m).cast("long"))))
    # each step is a projection of its own below the next explode, so a variate is hashed once for a packet and experiment
    drawn = long.select("k", "w", "nodes", exp_variate(uniform([F.col("id")], None, F.col("k"), spec), F.lit(1.0)).alias("e"))
    sized = drawn.select("k", "nodes", F.col("e").alias("v0"), *[F.when(F.col("w") > 0, F.col("e") / F.pow("w", F.lit(float(r)))).alias(f"v{r}") for r in (1, 2)])
    rows = sized.select("k", "v0", "v1", "v2", F.explode("nodes").alias("n"))
    cells = [F.min(F.when(F.col(f"n.{lane}"), F.col(f"v{r}"))).alias(f"{lane}{r}") for lane in "ab" for r in range(3)]
    return rows.groupBy(F.col("n.layer").alias("layer"), "k").agg(*cells)


def lane_registers(packets: DataFrame, features: list[Callable[[np.ndarray], np.ndarray]], m: int, lane: str = "A", layers: int = LAYERS, stay: float = STAY, cross: float = CROSS) -> DataFrame:
    """(layer, k, r0, r1, ...): registers of any features of the size at one lane's nodes, under the portable hash.

    Links and variates are hashed in numpy, once for each packet, and each task ships layers x m rows.  A feature that is zero, negative or
    missing holds no register.
    """
    rows = dealt(packets.filter("id is not null").select(F.col("id").cast("string").alias("id"), "src", F.col("w").cast("double").alias("w")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        low = np.full((layers, len(features), m), np.inf)
        seen = np.zeros(layers, bool)
        for batch in batches:
            sources = np.array(batch.column(1).to_pylist(), object)
            sizes = batch.column(2).to_numpy(zero_copy_only=False)
            for part, grid in grids(batch.column(0)):
                texts, w = Digests(grid), sizes[part]
                shared = -np.log(texts.uniforms([f":{k}" for k in range(1, m + 1)])).T
                weights = [f(w) for f in features]
                with np.errstate(divide="ignore", invalid="ignore"):
                    cells = [np.where((x > 0)[:, None], shared / x[:, None], np.inf) for x in weights]
                a, b = sources[part] == "A", sources[part] == "B"
                for layer in range(layers):
                    if layer:
                        up = texts.uniforms([f":{layer + 1}:{link}" for link in ("aa", "bb", "ba", "ab")])
                        (aa, bb), (ba, ab) = up[:2] < stay, up[2:] < cross
                        a, b = (a & aa) | (b & ba), (b & bb) | (a & ab)
                    here = a if lane == "A" else b
                    if here.any():
                        seen[layer] = True
                        for j, cell in enumerate(cells):
                            np.minimum(low[layer, j], cell[here].min(axis=0), out=low[layer, j])
        at = np.flatnonzero(seen)
        columns = [pa.array(np.repeat(at + 1, m)), pa.array(np.tile(np.arange(1, m + 1), len(at))), *[pa.array(low[at, j].ravel()) for j in range(len(features))]]
        yield pa.record_batch(columns, names=names)

    names = ["layer", "k", *[f"r{j}" for j in range(len(features))]]
    schema = ", ".join(["layer long", "k long", *[f"{name} double" for name in names[2:]]])
    return rows.mapInArrow(run, schema).groupBy("layer", "k").agg(*[F.min(name).alias(name) for name in names[2:]])


def with_context(regs: DataFrame) -> DataFrame:
    """Beside each layer's registers: the first layer's, and for lane A the smallest and largest so far."""
    first = regs.filter("layer = 1").select("k", *[F.col(f"{lane}{r}").alias(f"{lane}f{r}") for lane in "ab" for r in range(2)])
    so_far = Window.partitionBy("k").orderBy("layer")
    joined = regs.join(F.broadcast(first), "k")
    return joined.withColumns({"lo1": F.min("a1").over(so_far), "hi1": F.max("a1").over(so_far), "lo0": F.min("a0").over(so_far)})


def share_times_union(condition: Column, low: Column) -> Column:
    """The aggregate form of every estimate here: share of experiments won times the union's total."""
    m = F.count("*").cast("double")
    return F.sum(F.when(condition, 1.0).otherwise(0.0)) / m * (m - 1.0) / F.sum(low)


def curves(regs: DataFrame) -> DataFrame:
    """All curves of the chain, one row for each layer."""
    c = with_context(regs)
    col = F.col

    def lost(r: int) -> Column:
        return share_times_union(col(f"af{r}") < F.least(f"a{r}", f"b{r}"), F.least(f"af{r}", f"a{r}", f"b{r}"))

    def both(x: str, y: str) -> Column:
        return share_times_union(col(x) == col(y), F.least(x, y))

    m = F.count("*").cast("double")
    kept = F.sum(F.when(col("lo1") == col("hi1"), 1.0).otherwise(0.0))
    aa, ba, ab, bb = both("af1", "a1"), both("bf1", "a1"), both("af1", "b1"), both("bf1", "b1")
    pa, pb = aa / (aa + ba), ab / (ab + bb)
    return c.groupBy("layer").agg(
        (F.sum("a0") / F.sum("a1")).alias("mean"),
        (F.sum("a0") / F.sum("a2") - F.pow(F.sum("a0") / F.sum("a1"), F.lit(2.0))).alias("variance_naive"),
        lost(0).alias("lost_count"),
        lost(1).alias("lost_size"),
        aa.alias("flow_from_a"),
        ba.alias("flow_from_b"),
        share_times_union(F.least("af1", "bf1") == col("a1"), F.least("af1", "bf1", "a1")).alias("flow_both"),
        share_times_union(col("lo1") == col("hi1"), col("lo1")).alias("always_present"),
        F.when(kept >= 1, kept / m * (kept - 1.0) / F.sum(F.when(col("lo1") == col("hi1"), col("lo1")))).alias("always_partial"),
        share_times_union(col("bf1") == col("lo1"), F.least("bf1", "lo1")).alias("ever_present"),
        (F.sum(F.when(col("a1") == col("b1"), 1.0).otherwise(0.0)) / m).alias("jaccard"),
        F.when((aa + ba > 0) & (ab + bb > 0), (F.abs(pa - pb) + F.abs((1.0 - pa) - (1.0 - pb))) / 2.0).alias("total_variation"),
    )


def chain_partial(regs: DataFrame) -> DataFrame:
    """(layer, survivors, est): the partial sketch handed from node to node along lane A, and what each node reads from it."""
    c = with_context(regs)
    n = F.sum((F.col("lo1") == F.col("hi1")).cast("int"))
    m = F.count("*").cast("double")
    return c.groupBy("layer").agg(n.alias("survivors"), F.when(n >= 1, n / m * (n - 1.0) / F.sum(F.when(F.col("lo1") == F.col("hi1"), F.col("lo1")))).alias("est"))


def exact_curves(packets: DataFrame, layers: int = LAYERS, stay: float = STAY, cross: float = CROSS) -> DataFrame:
    """The same curves from the packets themselves: one row for each packet and layer, sums by layer."""
    seen = presence(packets, layers, stay, cross)
    node = seen.groupBy("id", "src", "w").agg(F.collect_set(F.when(F.col("lane") == "A", F.col("layer"))).alias("in_a"), F.collect_set(F.when(F.col("lane") == "B", F.col("layer"))).alias("in_b"))
    rows = node.withColumn("layer", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(layers).cast("long"))))
    a, b, w, src = F.array_contains("in_a", F.col("layer")), F.array_contains("in_b", F.col("layer")), F.col("w"), F.col("src")
    upto = F.size(F.filter("in_a", lambda x: x <= F.col("layer")))
    total = lambda cond, x=w: F.coalesce(F.sum(F.when(cond, x)), F.lit(0.0))
    is_a, is_b = src == "A", src == "B"
    aa, ba, ab, bb = total(is_a & a), total(is_b & a), total(is_a & b), total(is_b & b)
    return rows.groupBy("layer").agg(
        (aa + ba).alias("at_a"),
        F.avg(F.when(a, w)).alias("mean"),
        F.var_pop(F.when(a, w)).alias("variance"),
        total(is_a & ~a & ~b, F.lit(1.0)).alias("lost_count"),
        total(is_a & ~a & ~b).alias("lost_size"),
        aa.alias("flow_from_a"),
        ba.alias("flow_from_b"),
        total(upto == F.col("layer")).alias("always_present"),
        total(is_b & (upto > 0)).alias("ever_present"),
        (total(a & b) / total(a | b)).alias("jaccard"),
        F.abs(aa / (aa + ba) - ab / (ab + bb)).alias("total_variation"),
    )


def link_bytes(layers: int, rows: int, m: int, bytes_each: int = 8) -> list[tuple[int, int, int]]:
    """(layer, bytes of handing one partial sketch on, bytes of shipping all sketches so far to one place)."""
    one = rows * m * bytes_each
    return [(i, one, i * one) for i in range(1, layers + 1)]
