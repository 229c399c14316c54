"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from minweave.baselines import exact
from minweave.config import SketchSpec
from minweave.functions import estimators
from minweave.operators import relay
from minweave.plans import build, pairwise
from minweave.sources import fixtures
from minweave.sources.tables import table

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
XX = SketchSpec(m=200)
LINE = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]


def total(df):
    return df.select(estimators.totals(F.col("regs")).alias("t")).collect()


def cases(spark: SparkSession) -> dict:
    line = table(spark, SF_DIR, "lineitem")
    by, weight = ["l_returnflag"], ["l_quantity"]
    orders = fixtures.all_orders(spark, SF_DIR)
    suppliers = fixtures.parts_by_supplier(spark, SF_DIR)
    packets = relay.packets_from_events(spark, SF_DIR)
    return {
        "build_long_m200": lambda: total(build.sketch(line, LINE, XX, by, weight)),
        "build_wide_m64": lambda: total(build.sketch(line, LINE, XX.with_(m=64), by, weight, plan="wide")),
        "build_long_m64": lambda: total(build.sketch(line, LINE, XX.with_(m=64), by, weight)),
        "build_arrow_m200": lambda: total(build.sketch(line, LINE, XX, by, weight, plan="arrow")),
        "build_coupled_d3_m200": lambda: total(build.sketch(line, LINE, XX, by, [F.lit(1.0), F.col("l_quantity"), F.col("l_quantity") ** 2])),
        "build_distinct_first_parts": lambda: total(build.sketch(line, ["l_partkey"], XX, by, weight, dedupe=True)),
        "orders_by_flag_m200": lambda: total(build.sketch(fixtures.orders_by_flag(spark, SF_DIR), ["id"], XX, ["set"], ["w"])),
        "pairs_of_suppliers_m64": lambda: pairwise.pairs(build.row_of(suppliers, ["id"], XX.with_(m=64), ["set"], "w"), "set", min_matches=16).count(),
        "relay_curves_m200": lambda: relay.curves(relay.node_registers(relay.packets_synthetic(spark, 10_000), XX)).collect(),
        "relay_curves_events_m32": lambda: relay.curves(relay.node_registers(packets, XX.with_(m=32))).collect(),
        "exact_totals_orders": lambda: exact.totals(orders).collect(),
        "exact_distinct_lines": lambda: line.groupBy("l_returnflag").agg(F.countDistinct(*LINE)).collect(),
        "builtin_hll_lines": lambda: line.groupBy("l_returnflag").agg(F.approx_count_distinct(F.struct(*LINE))).collect(),
    }


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", "16")
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.files.maxPartitionBytes", "2m")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    table(spark, SF_DIR, "lineitem").count()
    times = {}
    failed = {}
    for name, run in cases(spark).items():
        began = time.perf_counter()
        try:
            run()
        except Exception as error:  # the other cases keep their figures
            failed[name] = str(error).splitlines()[0][:200]
            print(name, "failed:", failed[name], file=sys.stderr, flush=True)
            continue
        times[name] = round(time.perf_counter() - began, 3)
        print(name, times[name], file=sys.stderr, flush=True)
    rows = table(spark, SF_DIR, "lineitem").count()
    rate = round(rows * 200 / times["build_long_m200"]) if "build_long_m200" in times else None
    out = {"metric": "headline_total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(SF_DIR.rstrip("/")), "variates_per_second": rate}
    print(json.dumps(out | ({"failed": failed} if failed else {})))


if __name__ == "__main__":
    main()
