"""What sketches give away, hidden weights, signatures, and a noisy total for contrast."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions.hashing import exp_variate, uniform
from minweave.plans import build


def exposure(df: DataFrame, id_col: str, weight: str, spec: SketchSpec, by: list[str] | None = None) -> DataFrame:
    """(by..., elements, owners, share): how many elements own a register at all; at most m of them."""
    by = list(by or [])
    owned = build.owners(df, [id_col], spec, [F.col(id_col).alias("owner")], by, weight).groupBy(*by).agg(F.countDistinct("owner").alias("owners"))
    every = df.groupBy(*by).agg(F.countDistinct(id_col).alias("elements"))
    joined = every.join(owned, by) if by else every.join(F.broadcast(owned))
    return joined.withColumn("share", F.col("owners") / F.col("elements"))


def client_variates(df: DataFrame, ids: list[str], weight: str, spec: SketchSpec) -> DataFrame:
    """(k, c): what sources send, with the weight inside the hash; aggregators see minima of c and never a weight.

    A salted spec puts the weight into the hash itself; otherwise the weight is to be among the ids.
    """
    if not spec.salted and weight not in ids:
        raise ValueError("the weight must enter the hash: by a salted spec, or among the ids")
    long = df.filter(F.col(weight) > 0).withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(spec.m).cast("long"))))
    return long.select("k", exp_variate(uniform([F.col(c) for c in ids], None, F.col("k"), spec, F.col(weight)), F.col(weight)).alias("c"))


def aggregate_clients(sent: DataFrame) -> DataFrame:
    return sent.groupBy("k").agg(F.min("c").alias("r"))


def flow(df: DataFrame, id_col: str, place: Column, window: Column, spec: SketchSpec) -> DataFrame:
    """(place, window, k, r0): registers by place and window; any of them can be merged later without the ids."""
    return build.registers(df.select(place.alias("place"), window.alias("window"), F.col(id_col).alias("id")), ["id"], spec, ["place", "window"])


def sign(sketches: DataFrame, key: str) -> DataFrame:
    """Sketch rows with a signature that ties them to their submitter."""
    return sketches.withColumn("signature", F.sha2(F.concat_ws("|", F.to_json(F.struct(*[c for c in sketches.columns])), F.lit(key)), 256))


def signed_by(signed: DataFrame, key: str) -> DataFrame:
    """The rows whose signature is the key's."""
    plain = [c for c in signed.columns if c != "signature"]
    return signed.filter(F.col("signature") == F.sha2(F.concat_ws("|", F.to_json(F.struct(*plain)), F.lit(key)), 256))


def noisy_total(df: DataFrame, weight: str, sensitivity: float, epsilon: float, seed: int) -> DataFrame:
    """A total with Laplace noise: private, but it does not merge over overlapping sets."""
    u = F.rand(seed) - 0.5
    noise = -F.signum(u) * F.log(1 - 2 * F.abs(u)) * (sensitivity / epsilon)
    return df.agg(F.sum(weight).alias("total")).select((F.col("total") + noise).alias("est"))
