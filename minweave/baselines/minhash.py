"""MinHash for unweighted, consistent sampling for weighted similarity, and frequency sketches for bags."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minweave.plans.build import GOLDEN, _mix


def signature(df: DataFrame, by: list[str], id_col: str, m: int, fn: str = "xx64") -> DataFrame:
    """(by..., k, h): the smallest hash of each of m permutations."""
    long = df.select(*by, F.col(id_col).alias("_id"), F.explode(F.sequence(F.lit(1).cast("long"), F.lit(m).cast("long"))).alias("k"))
    h = F.substring(F.md5(F.concat_ws(":", F.col("_id").cast("string"), "k")), 1, 13) if fn == "md5" else F.xxhash64("_id", "k")
    return long.groupBy(*by, "k").agg(F.min(h).alias("h"))


def similarity(signatures: DataFrame, by: str, m: int) -> DataFrame:
    """(a, b, est) by joining equal minima: pairs without any never meet."""
    left = signatures.select(F.col(by).alias("a"), "k", "h")
    right = signatures.select(F.col(by).alias("b"), "k", "h")
    return left.join(right, ["k", "h"]).filter("a < b").groupBy("a", "b").agg((F.count("*") / float(m)).alias("est"))


def weighted_signature(df: DataFrame, set_col: str, id_col: str, weight: str, m: int) -> DataFrame:
    """(set, k, sig): consistent weighted sampling; equal signatures with the weighted Jaccard's chance.

    Each task keeps the smallest score of its sets and ships m rows for each; the shuffle merges them.
    """
    rows = df.select(F.col(set_col).cast("string").alias("set"), F.xxhash64(id_col).alias("h"), F.col(weight).cast("double").alias("w")).filter("w > 0")
    seeds = [_mix(np.arange(1, m + 1, dtype=np.uint64) * GOLDEN + np.uint64(s)) for s in range(5)]

    def u(h: np.ndarray, s: int) -> np.ndarray:
        return ((_mix(h[:, None] ^ seeds[s][None, :]) >> np.uint64(12)).astype(float) + 1) / (2.0**52 + 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[str, tuple[np.ndarray, np.ndarray]] = {}
        for batch in batches:
            sets = np.array(batch.column(0).to_pylist(), object)
            hashes, weights = batch.column(1).to_numpy().view(np.uint64), batch.column(2).to_numpy()
            for name in dict.fromkeys(sets.tolist()):
                mine = np.flatnonzero(sets == name)
                for at in range(0, len(mine), 2048):
                    rows_ = mine[at : at + 2048]
                    h, w = hashes[rows_], np.log(weights[rows_])[:, None]
                    r, c, beta = -np.log(u(h, 0) * u(h, 1)), -np.log(u(h, 2) * u(h, 3)), u(h, 4)
                    t = np.floor(w / r + beta)
                    score = np.log(c) - r * (t - beta) - r
                    pick = score.argmin(0)
                    low, sig = score[pick, np.arange(m)], (_mix(h[pick] ^ t[pick, np.arange(m)].astype(np.int64).view(np.uint64) * GOLDEN)).view(np.int64)
                    if name in best:
                        old, before = best[name]
                        take = low < old
                        best[name] = np.where(take, low, old), np.where(take, sig, before)
                    else:
                        best[name] = low, sig
        for name, (low, sig) in best.items():
            yield pa.record_batch([pa.array([name] * m), pa.array(np.arange(1, m + 1)), pa.array(low), pa.array(sig)], names=["set", "k", "score", "sig"])

    parts = rows.mapInArrow(run, "set string, k long, score double, sig long")
    return parts.groupBy("set", "k").agg(F.min_by("sig", "score").alias("sig"))


def frequency_sketch(df: DataFrame, by: list[str], id_col: str, eps: float = 0.01, confidence: float = 0.95, seed: int = 7) -> DataFrame:
    """Count-min sketches: what a synopsis of occurrences holds; they add, and they know nothing of distinct weight."""
    return df.groupBy(*by).agg(F.count_min_sketch(F.col(id_col), F.lit(eps), F.lit(confidence), F.lit(seed)).alias("cms"))


def read_count_min(data: bytes) -> tuple[int, np.ndarray, np.ndarray]:
    """(total, multipliers, table) of a serialized count-min sketch: big-endian version, total, depth, width, multipliers, rows."""
    total = int.from_bytes(data[4:12], "big", signed=True)
    depth, width = (int.from_bytes(data[at : at + 4], "big") for at in (12, 16))
    numbers = np.frombuffer(data, ">i8", depth + depth * width, 20).astype(np.int64)
    return total, numbers[:depth], numbers[depth:].reshape(depth, width)


def count_min_lookup(sketch: tuple[int, np.ndarray, np.ndarray], ids: np.ndarray) -> np.ndarray:
    """Estimated occurrences of whole-number ids: the least of their cells, each row hashed by a multiplier modulo 2^31 - 1."""
    _, multipliers, cells = sketch
    least = np.full(len(ids), np.iinfo(np.int64).max)
    with np.errstate(over="ignore"):
        for a, row in zip(multipliers, cells, strict=True):
            h = ids.astype(np.int64) * a
            h = (h + (h >> 32)) & ((1 << 31) - 1)
            least = np.minimum(least, row[h % len(row)])
    return least


def frequencies(sketches: DataFrame, ids: DataFrame, by: str, id_col: str) -> DataFrame:
    """ids with ``est``, the occurrences their group's sketch tells, and ``all``, those of the whole group; a sketch's size is fixed by its error."""
    joined = ids.join(F.broadcast(sketches.select(by, "cms")), by)
    schema = ids.schema.simpleString()[len("struct<") : -1]

    def run(frames):
        held: dict[bytes, tuple] = {}
        for f in frames:
            est, every = np.zeros(len(f), np.int64), np.zeros(len(f), np.int64)
            for data, rows in f.groupby("cms", sort=False).indices.items():
                if data not in held:
                    held[data] = read_count_min(data)
                sketch = held[data]
                est[rows] = count_min_lookup(sketch, f[id_col].to_numpy()[rows])
                every[rows] = sketch[0]
            yield f.drop(columns="cms").assign(est=est, all=every)

    return joined.select(*ids.columns, "cms").mapInPandas(run, f"{schema}, est long, all long")


def jaccard_exact(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b))
