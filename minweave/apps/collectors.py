"""Collectors that overhear overlapping readings and send sketches to a sink."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions.hashing import exp_variate, uniform
from minweave.plans import build


def collect(readings: DataFrame, ids: list[str], spec: SketchSpec, features: list, collector: str = "collector") -> DataFrame:
    """One sketch for each collector, without any coordination between them."""
    return build.sketch(readings, ids, spec, [collector], features)


def deliver(sketches: DataFrame, present: DataFrame, collector: str = "collector") -> DataFrame:
    """The sink's union of the sketches of those collectors that reached it."""
    return build.merge(sketches.join(present, collector, "left_semi"))


def naive_sum(readings: DataFrame, weight: str) -> DataFrame:
    """Adding up what each collector heard: readings heard twice count twice."""
    return readings.agg(F.sum(weight).alias("total"))


def tag(key: Column, ids: list[Column], weight: Column) -> Column:
    """What a source signs a reading with: a digest under its own key."""
    return F.sha2(F.concat_ws("|", key, *[c.cast("string") for c in ids], F.round(weight, 6).cast("string")), 256)


def tagged(readings: DataFrame, id_col: str, weight: str, tag_col: str, spec: SketchSpec, by: list[str]) -> DataFrame:
    """(by..., k, r, id, w, tag): each register with its owner's id, weight and tag."""
    carry = [F.col(id_col).alias("id"), F.col(weight).alias("w"), F.col(tag_col).alias("tag")]
    return build.owners(readings, [id_col], spec, carry, by, weight)


def verify(registers: DataFrame, keys: DataFrame, spec: SketchSpec) -> DataFrame:
    """registers with ``ok``: whether the tag is the source's own and the register is the variate that id and weight give.

    keys: (id, key).  A register below every honest minimum needs an owner whose tag holds, so totals cannot be raised.
    """
    joined = registers.join(keys, "id", "left")
    expected = exp_variate(uniform([F.col("id")], 1, F.col("k"), spec, F.col("w")), F.col("w"))
    genuine = F.col("tag") == tag(F.col("key"), [F.col("id")], F.col("w"))
    return joined.withColumn("ok", F.coalesce(genuine & (F.abs(F.col("r") / expected - 1) < 1e-12), F.lit(False))).drop("key")


def honest_minima(registers: DataFrame) -> DataFrame:
    """(k, r): minima over the registers that passed; a forged one gives way to the next honest collector's."""
    return registers.filter("ok").groupBy("k").agg(F.min("r").alias("r"))
