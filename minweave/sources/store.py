"""A store of sketches: Parquet, partitioned by spec, read back with the spec checked."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.plans.build import merge


def write_sketches(sketches: DataFrame, path: str, extra: list[str] | None = None, mode: str = "append") -> None:
    """Append sketch rows; since minima are idempotent, a batch that is written twice does no harm."""
    sketches.write.mode(mode).partitionBy("spec_id", *(extra or [])).parquet(path)


def read_sketches(spark: SparkSession, path: str, spec: SketchSpec) -> DataFrame:
    """Sketches of one spec; other specs' folders are not read."""
    return spark.read.parquet(path).filter(F.col("spec_id") == spec.spec_id)


def compact(spark: SparkSession, path: str, spec: SketchSpec, by: list[str]) -> DataFrame:
    """One sketch for each group, of all that were appended."""
    return merge(read_sketches(spark, path, spec), by)


def foreach_batch(path: str, extra: list[str] | None = None):
    """A sink for streams of sketch rows; replays of a batch leave the store's meaning unchanged."""

    def run(batch: DataFrame, _: int) -> None:
        write_sketches(batch, path, extra)

    return run


def pack_regs(regs: Column, bits: int = 32) -> Column:
    """Registers as bytes of single or half precision: for estimates only, since equality tests need all bits."""
    kind = {16: "<f2", 32: "<f4", 64: "<f8"}[bits]

    @F.pandas_udf("binary")
    def encode(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for values in batches:
            yield values.map(lambda v: None if v is None else scaled(np.asarray(v, float), kind))

    return encode(regs)


def scaled(values: np.ndarray, kind: str) -> bytes:
    """A common exponent, then the values divided by it."""
    finite = values[np.isfinite(values)]
    exponent = int(np.floor(np.log2(finite.max()))) if len(finite) and finite.max() > 0 else 0
    return np.int16(exponent).tobytes() + (values / 2.0**exponent).astype(kind).tobytes()


def unpack_regs(data: Column, bits: int = 32) -> Column:
    kind = {16: "<f2", 32: "<f4", 64: "<f8"}[bits]

    @F.pandas_udf("array<double>")
    def decode(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for values in batches:
            yield values.map(lambda b: None if b is None else (np.frombuffer(b[2:], kind).astype(float) * 2.0 ** int(np.frombuffer(b[:2], np.int16)[0])).tolist())

    return decode(data)
