"""The k smallest hashes: counts, unions, similarities and intersections of unweighted sets; with counters for bags; streaming.

At scale the k smallest are taken in steps, within each task before anything is shuffled, within salted parts of what the tasks
send, and then among their winners, so that what moves is tasks x groups x k and no set is gathered.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PARTS = 16


def unit(ids: Column, fn: str = "xx64") -> Column:
    """A uniform hash of an id in (0, 1): 52 bits."""
    if fn == "md5":
        number = F.conv(F.substring(F.md5(ids.cast("string")), 1, 13), 16, 10).cast("double")
    else:
        number = F.shiftrightunsigned(F.xxhash64(ids), 12).cast("double")
    return (number + 1.0) / F.lit(float(2**52 + 1))


def least_of_tasks(hashed: DataFrame, by: list[str], k: int) -> DataFrame:
    """(by..., h, n): the k smallest distinct hashes of every group in each task, with how often the task met them.

    A hash among a group's k smallest is among the k smallest of every task that meets it, so its count is whole.
    """
    names = [*by, "h", "n"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            rows = pa.Table.from_batches([batch]).append_column("n", pa.array(np.ones(batch.num_rows, np.int64)))
            rows = rows if held is None else pa.concat_tables([held, rows])
            summed = rows.group_by([*by, "h"]).aggregate([("n", "sum")]).rename_columns(names).sort_by([(c, "ascending") for c in (*by, "h")])
            # rank within the group: a new group starts where any of its columns changes
            size = summed.num_rows
            code = np.zeros(size, np.int64)
            for c in by:
                code = code * (size + 1) + summed[c].combine_chunks().dictionary_encode("encode").indices.to_numpy(zero_copy_only=False)
                code = np.unique(code, return_inverse=True)[1]
            start = np.flatnonzero(np.r_[True, code[1:] != code[:-1]]) if size else np.zeros(0, np.int64)
            rank = np.arange(size) - np.repeat(start, np.diff(np.r_[start, size]))
            held = summed.filter(pa.array(rank < k))
        if held is not None:
            yield from held.combine_chunks().to_batches()

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in hashed.select(*by).schema) + (", " if by else "") + "h double, n long"
    return hashed.select(*by, "h").mapInArrow(run, schema)


def build(df: DataFrame, by: list[str], id_col: str, k: int, fn: str = "xx64", counts: bool = False) -> DataFrame:
    """(by..., syn): sorted array of the k smallest distinct hashes, or of struct<h, n> with multiplicities."""
    hashed = df.filter(F.col(id_col).isNotNull()).select(*by, unit(F.col(id_col), fn).alias("h"))
    merged = least_of_tasks(hashed, by, k).groupBy(*by, "h").agg(F.sum("n").alias("n"))
    part = F.pmod(F.hash(F.col("h").cast("string")), F.lit(PARTS))
    own = Window.partitionBy(*by, "part").orderBy("h")
    low = merged.withColumn("part", part).withColumn("i", F.row_number().over(own)).filter(F.col("i") <= k)
    entry = F.struct("h", "n") if counts else F.col("h")
    return low.groupBy(*by).agg(F.slice(F.sort_array(F.collect_list(entry)), 1, k).alias("syn"))


def count(syn: Column, k: int) -> Column:
    """(k - 1) over the k-th smallest; the exact count of a synopsis that is not full."""
    return F.when(F.size(syn) < k, F.size(syn).cast("double")).otherwise(F.lit(k - 1.0) / F.element_at(syn, -1))


def union(*syns: Column, k: int) -> Column:
    """The k smallest of any number of synopses."""
    return F.slice(F.array_sort(F.array_distinct(F.flatten(F.array(*syns)))), 1, k)


def jaccard(*syns: Column, k: int) -> Column:
    """Share of the union's synopsis that all of them hold."""
    u = union(*syns, k=k)
    shared = u
    for s in syns:
        shared = F.array_intersect(shared, s)
    return F.size(shared) / F.size(u)


def intersection(*syns: Column, k: int) -> Column:
    return jaccard(*syns, k=k) * count(union(*syns, k=k), k)


def bag_union(a: Column, b: Column, k: int) -> Column:
    """Bags: (hash, multiplicity) entries, multiplicities add."""
    merged = F.map_zip_with(F.map_from_entries(a), F.map_from_entries(b), lambda _, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))
    return F.slice(F.array_sort(F.transform(F.map_entries(merged), lambda e: F.struct(e["key"].alias("h"), e["value"].alias("n")))), 1, k)


def bag_intersection(a: Column, b: Column) -> Column:
    """Entries of both, the smaller multiplicity."""
    merged = F.map_zip_with(F.map_from_entries(a), F.map_from_entries(b), lambda _, x, y: F.least(F.when(y.isNotNull(), x), F.when(x.isNotNull(), y)))
    return F.array_sort(F.filter(F.transform(F.map_entries(merged), lambda e: F.struct(e["key"].alias("h"), e["value"].alias("n"))), lambda e: e["n"].isNotNull()))


def bag_size(syn: Column, k: int) -> Column:
    """Occurrences: mean multiplicity in the synopsis times the distinct count."""
    hashes = F.transform(syn, lambda e: e["h"])
    total = F.aggregate(syn, F.lit(0.0), lambda a, e: a + e["n"])
    return total / F.size(syn) * count(hashes, k)


class Running:
    """A synopsis with a running count: each new small hash adds the inverse of the threshold it beat, halving the variance.

    The running count belongs to one stream's order and does not merge; unions use the synopsis for shares and the counts for size.
    """

    def __init__(self, k: int):
        self.k, self.held, self.total = k, np.zeros(0), 0.0

    def add(self, h: float) -> bool:
        """Take a hash in; whether it was new and small enough."""
        full = len(self.held) == self.k
        if full and h >= self.held[-1]:
            return False
        at = int(np.searchsorted(self.held, h))
        if at < len(self.held) and self.held[at] == h:
            return False
        self.total += 1 / self.held[-1] if full else 1.0
        self.held = np.insert(self.held, at, h)[: self.k]
        return True


def running(df: DataFrame, by: str, id_col: str, k: int) -> DataFrame:
    """(by, total, held): running synopses over each group's ids in rising order.

    What a running synopsis of one stretch of the stream turns away, that of the whole turns away too: its threshold is no higher.
    So tasks hold sorted stretches and pass on only what their own synopses took in, about k (1 + ln(n / k)) rows for a group,
    and one task for each group replays these in order.
    """
    hashed = df.filter(F.col(id_col).isNotNull()).select(F.col(by).cast("string").alias("g"), F.col(id_col).cast("long").alias("id"), unit(F.col(id_col)).alias("h"))

    def thin(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        states: dict[str, Running] = {}
        for batch in batches:
            taken = [states.setdefault(g, Running(k)).add(h) for g, h in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield batch.filter(pa.array(taken, pa.bool_()))

    def replay(frame):
        import pandas as pd

        state = Running(k)
        for h in frame.sort_values("id")["h"]:
            state.add(float(h))
        return pd.DataFrame({"g": [frame["g"].iloc[0]], "total": [float(state.total)], "held": [state.held.tolist()]})

    stretches = hashed.repartitionByRange("g", "id").sortWithinPartitions("g", "id").mapInArrow(thin, "g string, id long, h double")
    return stretches.groupBy("g").applyInPandas(replay, "g string, total double, held array<double>").withColumnRenamed("g", by)


def shares(a: np.ndarray, b: np.ndarray, k: int) -> tuple[float, float, float, int]:
    """Shares of the union's synopsis that lie in a, in b, in both, and its size."""
    u = np.union1d(a, b)[:k]
    in_a, in_b = np.isin(u, a), np.isin(u, b)
    n = max(1, len(u))
    return in_a.sum() / n, in_b.sum() / n, (in_a & in_b).sum() / n, len(u)


def average_estimate(a: Running, b: Running) -> tuple[float, float]:
    """Union and intersection from several unbiased estimates: each running count over its share, and the synopsis' own."""
    sa, sb, both, n = shares(a.held, b.held, min(a.k, b.k))
    u = np.union1d(a.held, b.held)[: min(a.k, b.k)]
    own = (n - 1) / u[-1] if n >= min(a.k, b.k) else float(n)
    union = float(np.mean([x for x in (a.total / sa if sa else None, b.total / sb if sb else None, own) if x is not None]))
    return union, float(both) * union


def likelihood_estimate(a: Running, b: Running, rounds: int = 60) -> tuple[float, float]:
    """Union and intersection that make shares (multinomial) and running counts (normal) likeliest, by coordinate search."""
    k = min(a.k, b.k)
    sa, sb, both, n = shares(a.held, b.held, k)
    seen = np.array([max(0.0, sa - both), max(0.0, sb - both), both]) * n
    union, inside = average_estimate(a, b)
    parts = np.maximum([union * (sa - both), union * (sb - both), inside], 1e-3)

    def loss(x: np.ndarray) -> float:
        p = x / x.sum()
        value = -(seen * np.log(np.maximum(p, 1e-12))).sum()
        for total, size in ((a.total, x[0] + x[2]), (b.total, x[1] + x[2])):
            value += (total / size - 1) ** 2 * k  # relative variance 1 / (2 k)
        return value

    step = 0.5
    for _ in range(rounds):
        moved = False
        for i in range(3):
            for f in (1 + step, 1 / (1 + step)):
                trial = parts.copy()
                trial[i] *= f
                if loss(trial) < loss(parts):
                    parts, moved = trial, True
        step = step if moved else step / 2
    return float(parts.sum()), float(parts[2])


def standard_error(k: int) -> float:
    return 1 / math.sqrt(k - 2)
