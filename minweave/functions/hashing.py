"""Uniform and exponential variates from (id, row, experiment), as Column expressions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from minweave.config import SketchSpec


def identity(ids: list[Column], parts: bool = False) -> Column:
    """One string for an id of one or more columns.

    A single column is its own text; several are joined with their lengths, so that no two ids give the same string.
    """
    text = [F.coalesce(c.cast("string"), F.lit("")) for c in ids]
    if len(text) == 1 and not parts:
        return text[0]
    return F.concat_ws("", *[x for c in text for x in (F.length(c).cast("string"), F.lit("."), c)])


def uniform(ids: list[Column], row: Column | int | None, experiment: Column | int, spec: SketchSpec, weight: Column | None = None) -> Column:
    """A double strictly between 0 and 1 for the id, row and experiment.

    Coupled specs leave the row out; salted specs put the weight in.  ``xx64`` and the Murmur variants hash typed columns;
    ``md5`` and ``sha256`` hash text joined by colons, which any SQL engine can repeat.
    """
    lit = lambda x: x if isinstance(x, Column) else F.lit(x)
    k = lit(experiment).cast("long")
    j = [] if spec.coupled or row is None else [lit(row).cast("long")]
    salt = [weight.cast("double")] if spec.salted and weight is not None else []
    top = 1 << spec.bits
    if spec.hash in ("md5", "sha256"):
        seed = [F.lit(f"s{spec.seed}")] if spec.seed else []
        text = F.concat_ws(":", *seed, *[c.cast("string") for c in (*ids, *salt, *j, k)])
        digest = F.md5(text) if spec.hash == "md5" else F.sha2(text, 256)
        number = F.conv(F.substring(digest, 1, 13), 16, 10).cast("long")
    elif spec.hash == "xx64":
        number = F.shiftrightunsigned(F.xxhash64(*ids, *salt, *j, k, F.lit(spec.seed)), 12)
    elif spec.hash == "murmur32":
        number = F.shiftleft(F.hash(*ids, *salt, *j, k, F.lit(spec.seed)).cast("long").bitwiseAND(F.lit(0xFFFFFFFF)), 20)
    else:
        high = F.hash(*ids, *salt, *j, k, F.lit(spec.seed)).cast("long").bitwiseAND(F.lit(0xFFFFFFFF))
        low = F.hash(F.lit(spec.seed + 0x5BD1E995), *ids, *salt, *j, k).cast("long").bitwiseAND(F.lit(0xFFFFF))
        number = F.shiftleft(high, 20).bitwiseOR(low)
    if spec.hash == "murmur32" and spec.bits > 32:
        top, number = 1 << 32, F.shiftrightunsigned(number, 20)
    elif spec.bits < 52:
        number = F.shiftrightunsigned(number, 52 - spec.bits)
    return (number.cast("double") + F.lit(1.0)) / F.lit(float(top + 1))


def exp_variate(u: Column, weight: Column) -> Column:
    """Exponential variate with the weight as its rate; the smaller the weight, the larger the variate, infinite at zero."""
    rate = weight.cast("double")
    return F.when(rate > 0, -F.log(u) / rate).otherwise(F.lit(float("inf")))


def fnv1a64(data: bytes) -> int:
    """The FNV-1a hash of 64 bits, for comparing hash families."""
    value = 0xCBF29CE484222325
    for byte in data:
        value = (value ^ byte) * 0x100000001B3 & (1 << 64) - 1
    return value


@F.pandas_udf(LongType())
def fnv1a64_column(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
    """FNV-1a of binary values as signed longs; columns of bytes are folded together for all rows of equal length."""
    for values in batches:
        out = np.zeros(len(values), np.uint64)
        sizes = values.map(len).to_numpy()
        for size in np.unique(sizes):
            rows = np.flatnonzero(sizes == size)
            grid = np.frombuffer(b"".join(values.iloc[rows]), np.uint8).reshape(len(rows), size).astype(np.uint64)
            state = np.full(len(rows), 0xCBF29CE484222325, np.uint64)
            with np.errstate(over="ignore"):
                for k in range(size):
                    state = (state ^ grid[:, k]) * np.uint64(0x100000001B3)
            out[rows] = state
        yield pd.Series(out.view(np.int64))
