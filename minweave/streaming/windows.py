"""Sketches of streaming tables: by window and group, with bounded state.

State is one double for each window, group, feature and experiment, whatever the number of elements; repeats and replays leave minima
unchanged, so results are exactly-once in effect.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.config import SketchSpec
from minweave.functions.hashing import exp_variate, uniform
from minweave.plans.iteration import new_path


def sketch_stream(events: DataFrame, ids: list[str], spec: SketchSpec, window: Column, watermark: tuple[str, str] | None = None, by: list[str] | None = None, weight: Column | None = None) -> DataFrame:
    """(window, by..., k, r): registers in long form; works on streams and on batches alike."""
    source = events.withWatermark(*watermark) if watermark else events
    w = weight if weight is not None else F.lit(1.0)
    long = source.filter(w > 0).withColumn("_w", w.cast("double")).withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(spec.m).cast("long"))))
    v = exp_variate(uniform([F.col(c) for c in ids], 1, F.col("k"), spec, F.col("_w")), F.col("_w"))
    return long.withColumn("_v", v).groupBy(window.alias("window"), *(by or []), "k").agg(F.min("_v").alias("r"))


def run_to_end(stream: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """All that is available now, into a memory table of that name; for results of bounded size."""
    spark = stream.sparkSession
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", new_path(spark, name)).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def run_to_files(stream: DataFrame, name: str, mode: str = "update") -> DataFrame:
    """All that is available now, batch by batch into a folder; nothing passes through the driver.

    A batch that runs twice writes the same folder twice.  complete: the rows of the last batch; update: the rows of every batch
    with its number in ``batch``, of which registers keep the minimum.
    """
    spark, path, last = stream.sparkSession, new_path(stream.sparkSession, name), []

    def keep(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/batch={batch}")
        last[:] = [batch]

    query = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", new_path(spark, f"{name}-log")).trigger(availableNow=True).start()
    query.awaitTermination()
    if mode == "complete":
        return spark.read.parquet(f"{path}/batch={last[0]}") if last else spark.createDataFrame([], stream.schema)
    return spark.read.parquet(path) if last else spark.createDataFrame([], stream.schema.add("batch", "int"))


def rate_stream(spark: SparkSession, rows: int) -> DataFrame:
    """(timestamp, value): a generated stream of so many rows a batch."""
    return spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows).option("numPartitions", 4).load()


def events_stream(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events table as a stream of its files, time as a timestamp."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    source = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", files).parquet(sf_dir)
    return source.withColumn("ts", F.col("ts").cast("timestamp"))


def running_distinct(stream: DataFrame, group: str, id_col: str, k: int = 64) -> DataFrame:
    """A stateful operator: for each group the k smallest hashes and a running count that halves the variance."""
    hashed = stream.select(group, ((F.shiftrightunsigned(F.xxhash64(id_col), 12).cast("double") + 1.0) / F.lit(float(2**52 + 1))).alias("h"))

    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        from minweave.baselines.kmv import Running

        run = Running(k)
        if state.exists:
            held, total = state.get
            import numpy as np

            run.held, run.total = np.array(held), total
        for frame in frames:
            for h in frame["h"]:
                run.add(float(h))
        state.update(([float(x) for x in run.held], float(run.total)))
        yield pd.DataFrame({group: [key[0]], "est": [float(run.total)]})

    return hashed.groupBy(group).applyInPandasWithState(update, f"{group} string, est double", "held array<double>, total double", "update", "NoTimeout")
