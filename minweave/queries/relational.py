"""Queries of the relational operators, streams, the SQL surface and the sketch store."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from minweave import sql as surface
from minweave.functions import estimators
from minweave.plans import build, planner
from minweave.plans.iteration import new_path
from minweave.queries import sql
from minweave.queries.sketches import rounded, rows, spec
from minweave.sources import fixtures, store, tables
from minweave.sources.tables import table
from minweave.streaming import windows

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if oracle is not None:
            ORACLES[name] = oracle
        return fn

    return add


for _t, _c in (("region", "r_regionkey"), ("nation", "n_nationkey"), ("customer", "c_custkey"), ("supplier", "s_suppkey"), ("part", "p_partkey"), ("orders", "o_orderkey"), ("lineitem", "l_orderkey"), ("events", "event_id"), ("documents", "doc_id"), ("embeddings", "vec_id"), ("pages", "page_id"), ("benchmark", "item_id"), ("labels", "doc_id"), ("conversations", "conv_id")):

    def _scan(spark, sf_dir, t=_t, c=_c):
        return table(spark, sf_dir, t).agg(F.count("*").alias("n"), F.sum(F.col(c).cast("long")).alias("s"))

    QUERIES[f"scan_{_t}"] = _scan
    ORACLES[f"scan_{_t}"] = f"SELECT count(*) AS n, sum({_c})::BIGINT AS s FROM {_t}"


@query("project_lineitem_net", "SELECT l_orderkey, l_linenumber, l_partkey, round(l_extendedprice * (1 - l_discount), 4) AS net FROM lineitem")
def project_lineitem_net(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", rounded(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("net"))


@query("filter_lineitem_ship", "SELECT l_orderkey, l_linenumber, l_partkey, l_quantity FROM lineitem WHERE l_shipdate BETWEEN TIMESTAMP '1995-01-01' AND TIMESTAMP '1996-12-31' AND l_quantity > 40 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_discount IS NOT NULL")
def filter_lineitem_ship(spark, sf_dir):
    line = table(spark, sf_dir, "lineitem")
    kept = line.filter(F.col("l_shipdate").between(F.lit("1995-01-01").cast("timestamp_ntz"), F.lit("1996-12-31").cast("timestamp_ntz")) & (F.col("l_quantity") > 40) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").like("F%") & F.col("l_discount").isNotNull())
    return kept.select("l_orderkey", "l_linenumber", "l_partkey", "l_quantity")


@query("join_orders_customer", "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def join_orders_customer(spark, sf_dir):
    joined = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return joined.groupBy("c_mktsegment").agg(F.count("*").alias("n"), rounded(F.sum("o_totalprice"), 2).alias("total"))


@query("semi_orders_lineitem", "SELECT count(*) AS n FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45)")
def semi_orders_lineitem(spark, sf_dir):
    line = table(spark, sf_dir, "lineitem").filter("l_quantity > 45")
    return table(spark, sf_dir, "orders").join(line, F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").agg(F.count("*").alias("n"))


@query("anti_customer_orders", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def anti_customer_orders(spark, sf_dir):
    return table(spark, sf_dir, "customer").join(table(spark, sf_dir, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@query("outer_nation_supplier", "SELECT n_name, count(s_suppkey) AS n FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY n_name")
def outer_nation_supplier(spark, sf_dir):
    return table(spark, sf_dir, "nation").join(table(spark, sf_dir, "supplier"), F.col("s_nationkey") == F.col("n_nationkey"), "left").groupBy("n_name").agg(F.count("s_suppkey").alias("n"))


@query("full_customer_supplier_nations", "SELECT coalesce(a.k, b.k)::BIGINT AS k, coalesce(a.n, 0) AS customers, coalesce(b.n, 0) AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def full_customer_supplier_nations(spark, sf_dir):
    a = table(spark, sf_dir, "customer").groupBy(F.col("c_nationkey").cast("long").alias("k")).agg(F.count("*").alias("customers"))
    b = table(spark, sf_dir, "supplier").groupBy(F.col("s_nationkey").cast("long").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full").select("k", F.coalesce("customers", F.lit(0)).alias("customers"), F.coalesce("suppliers", F.lit(0)).alias("suppliers"))


BANDS = 10


@query("range_part_price", "WITH b AS (SELECT unnest(range(0, 10)) AS band) SELECT band, count(*) AS n FROM part JOIN b ON p_retailprice >= 900 + band * 10 AND p_retailprice < 910 + band * 10 GROUP BY band")
def range_part_price(spark, sf_dir):
    """A range join as an equality on the band that a price falls in, verified by the range itself."""
    bands = spark.range(BANDS).select(F.col("id").alias("band"), (900.0 + F.col("id") * 10).alias("low"))
    parts = table(spark, sf_dir, "part").withColumn("slot", F.floor((F.col("p_retailprice") - 900) / 10))
    near = bands.withColumn("slot", F.explode(F.array(F.col("band") - 1, "band", F.col("band") + 1)))
    hit = parts.join(F.broadcast(near), "slot").filter("p_retailprice >= low and p_retailprice < low + 10")
    return hit.groupBy("band").agg(F.count("*").alias("n"))


@query("asof_events", "WITH l AS (SELECT * FROM events WHERE event_type = 'purchase'), r AS (SELECT * FROM events WHERE event_type = 'click') SELECT l.event_id, (SELECT max(r.ts) FROM r WHERE r.user_id = l.user_id AND r.ts <= l.ts) IS NOT NULL AS has_click, date_sub('second', (SELECT max(r.ts) FROM r WHERE r.user_id = l.user_id AND r.ts <= l.ts), l.ts)::BIGINT AS wait FROM l")
def asof_events(spark, sf_dir):
    """Each purchase with the user's latest click: one sorted pass over both, no range join."""
    e = table(spark, sf_dir, "events").filter(F.col("event_type").isin("purchase", "click"))
    before = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1)).rowsBetween(Window.unboundedPreceding, 0)
    click = F.last(F.when(F.col("event_type") == "click", F.col("ts")), ignorenulls=True).over(before)
    got = e.withColumn("click", click).filter("event_type = 'purchase'")
    return got.select("event_id", F.col("click").isNotNull().alias("has_click"), F.timestamp_diff("second", F.col("click"), F.col("ts")).alias("wait"))


@query("interval_events", "SELECT count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def interval_events(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("user_id", "event_type", "ts")
    hour = lambda c: F.date_trunc("hour", c)
    a = e.filter("event_type = 'click'").select("user_id", F.col("ts").alias("at"), F.explode(F.array(hour("ts"), hour(F.col("ts")) + F.expr("interval 1 hour"))).alias("slot"))
    b = e.filter("event_type = 'purchase'").select("user_id", F.col("ts").alias("bt"), hour("ts").alias("slot"))
    return a.join(b, ["user_id", "slot"]).filter((F.col("bt") > F.col("at")) & (F.col("bt") <= F.col("at") + F.expr("interval 1 hour"))).agg(F.count("*").alias("n"))


@query("cross_region_segments", "SELECT r_name, s AS segment FROM region, (SELECT DISTINCT c_mktsegment AS s FROM customer)")
def cross_region_segments(spark, sf_dir):
    segments = table(spark, sf_dir, "customer").select(F.col("c_mktsegment").alias("segment")).distinct()
    return table(spark, sf_dir, "region").select("r_name").crossJoin(F.broadcast(segments))


@query("agg_pricing", "SELECT l_returnflag, l_linestatus, sum(l_quantity) AS qty, round(sum(l_extendedprice * (1 - l_discount)), 2) AS net, round(avg(l_discount), 6) AS disc, count(*) AS n, count(*) FILTER (WHERE l_quantity > 25) AS big FROM lineitem GROUP BY 1, 2")
def agg_pricing(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("qty"), rounded(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("net"), rounded(F.avg("l_discount"), 6).alias("disc"), F.count("*").alias("n"), F.count_if(F.col("l_quantity") > 25).alias("big"))


@query("cube_flags", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube_flags(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("rollup_region", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_region(spark, sf_dir):
    joined = table(spark, sf_dir, "customer").join(F.broadcast(table(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("pivot_status_priority", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS F, count(*) FILTER (WHERE o_orderstatus = 'O') AS O FROM orders GROUP BY 1")
def pivot_status_priority(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@query("distinct_parts", "SELECT l_suppkey, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1")
def distinct_parts(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("n"))


@query("win_rank_parts", "SELECT p_brand, p_partkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS q FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey)")
def win_rank_parts(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return table(spark, sf_dir, "part").select("p_brand", "p_partkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("q"))


@query("win_running_events", "SELECT event_id, round(sum(value) OVER w, 4) AS running, round(lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id), 4) AS before, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS smooth FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)")
def win_running_events(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf_dir, "events").select("event_id", rounded(F.sum("value").over(w.rowsBetween(Window.unboundedPreceding, 0)), 4).alias("running"), rounded(F.lag("value").over(w), 4).alias("before"), rounded(F.avg("value").over(w.rowsBetween(-2, 0)), 4).alias("smooth"))


@query("topk_orders", "SELECT o_custkey, o_orderkey, i FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS i FROM orders) WHERE i <= 2")
def topk_orders(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf_dir, "orders").withColumn("i", F.row_number().over(w)).filter("i <= 2").select("o_custkey", "o_orderkey", "i")


@query("string_pages_host", "SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, upper(substr(url, 1, 4)) AS scheme, length(html) AS size, md5(url) AS digest FROM pages")
def string_pages_host(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"^https?://([^/?#]+)", 1).alias("host"), F.upper(F.substring("url", 1, 4)).alias("scheme"), F.length("html").alias("size"), F.md5("url").alias("digest"))


@query("date_events_daily", "SELECT date_part('day', ts)::BIGINT AS day, date_part('hour', ts)::BIGINT AS hour, count(*) AS n FROM events GROUP BY 1, 2")
def date_events_daily(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy(F.dayofmonth("ts").cast("long").alias("day"), F.hour("ts").cast("long").alias("hour")).agg(F.count("*").alias("n"))


@query("math_lineitem", "SELECT l_returnflag, round(sum(ln(l_quantity)), 4) AS a, round(sum(sqrt(l_extendedprice)), 4) AS b, round(max(greatest(l_discount, l_tax)), 4) AS c FROM lineitem GROUP BY 1")
def math_lineitem(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(rounded(F.sum(F.log("l_quantity")), 4).alias("a"), rounded(F.sum(F.sqrt("l_extendedprice")), 4).alias("b"), rounded(F.max(F.greatest("l_discount", "l_tax")), 4).alias("c"))


@query("json_events_props", "SELECT event_type, sum(CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS s FROM events GROUP BY 1")
def json_events_props(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("s"))


@query("setops_all_nations", "SELECT c_nationkey::BIGINT AS k FROM customer INTERSECT ALL SELECT s_nationkey::BIGINT FROM supplier")
def setops_all_nations(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").cast("long").alias("k")).intersectAll(table(spark, sf_dir, "supplier").select(F.col("s_nationkey").cast("long").alias("k")))


# --- store, formats, SQL surface, planner --------------------------------------------------------------------------------

FLAGS = f"WITH {sql.registers('all_orders', 16)} SELECT set, round(15 / sum(r0), 2) AS est FROM regs GROUP BY set"


@query("roundtrip_sketch_store", FLAGS)
def roundtrip_sketch_store(spark, sf_dir):
    """Two appends of overlapping rows, one sketch for each group back."""
    source, path = fixtures.all_orders(spark, sf_dir), new_path(spark, "store")
    for part in (source.filter("id % 3 < 2"), source.filter("id % 3 > 0")):
        store.write_sketches(build.sketch(part, ["id"], spec(16), ["set"], ["w"]), path)
    return store.compact(spark, path, spec(16), ["set"]).select("set", rounded(estimators.total(F.get("regs", 0)), 2).alias("est"))


@query("packed_registers", FLAGS.replace(", 2) AS est", ", -3) AS est"))
def packed_registers(spark, sf_dir):
    """Registers in single precision: good for estimates, not for equality."""
    packed = rows(spark, sf_dir, "all_orders", 16).select("set", store.pack_regs(F.col("regs"), 32).alias("b"))
    return packed.select("set", store.unpack_regs(F.col("b"), 32).alias("regs")).select("set", rounded(estimators.total(F.col("regs")), -3).alias("est"))


def _format(kind: str):
    def run(spark, sf_dir):
        path = new_path(spark, kind)
        nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("k"), F.col("n_name").alias("name"))
        (nation.select(F.concat_ws("|", "k", "name").alias("value")) if kind == "text" else nation).write.format(kind).save(path)
        got = tables.read(spark, path, kind, "k long, name string" if kind in ("json", "csv") else None)
        return got.select(F.split("value", r"\|")[0].cast("long").alias("k"), F.split("value", r"\|")[1].alias("name")) if kind == "text" else got.select("k", "name")

    return run


for _kind in tables.FORMATS:
    QUERIES[f"format_{_kind}"] = _format(_kind)
    ORACLES[f"format_{_kind}"] = "SELECT n_nationkey::BIGINT AS k, n_name AS name FROM nation"


@query("sql_surface_totals", FLAGS)
def sql_surface_totals(spark, sf_dir):
    surface.register(spark)
    rows(spark, sf_dir, "all_orders", 16).createOrReplaceTempView("_ws_rows")
    return spark.sql("SELECT set, round(ws_total(regs), 2) AS est FROM _ws_rows")


@query("sql_surface_pairs", f"WITH {sql.registers('all_orders', 16)}, {sql.PAIR.format(on='a.set < b.set')} SELECT a, b, round({sql.METRICS['union']}, 2) AS u, round({sql.METRICS['intersection']}, 2) AS i, round({sql.METRICS['difference']}, 2) AS d FROM p")
def sql_surface_pairs(spark, sf_dir):
    surface.register(spark)
    rows(spark, sf_dir, "all_orders", 16).createOrReplaceTempView("_ws_rows")
    return spark.sql("SELECT a.set AS a, b.set AS b, round(ws_total(ws_union(a.regs, b.regs)), 2) AS u, round(ws_intersection(a.regs, b.regs), 2) AS i, round(ws_difference(a.regs, b.regs), 2) AS d FROM _ws_rows a JOIN _ws_rows b ON a.set < b.set")


@query("sql_surface_explode", f"WITH {sql.registers('all_orders', 16)} SELECT set, k, round(r0 * 1e9, 6) AS r FROM regs")
def sql_surface_explode(spark, sf_dir):
    surface.register(spark)
    rows(spark, sf_dir, "all_orders", 16).createOrReplaceTempView("_ws_rows")
    return spark.sql("SELECT set, k, round(r * 1e9, 6) AS r FROM _ws_rows, LATERAL ws_explode(regs)")


@query("sketch_frame_expression", f"WITH {sql.registers('orders_by_flag', 16)}, x AS (SELECT a.k AS k, a.r0 AS a, b.r0 AS b, c.r0 AS c FROM regs a JOIN regs b ON a.k = b.k JOIN regs c ON a.k = c.k WHERE a.set = 'AF' AND b.set = 'NO' AND c.set = 'RF') SELECT round(sum(CASE WHEN a < least(b, c) THEN 1 ELSE 0 END)::DOUBLE / 16 * 15 / sum(least(a, b, c)), 2) AS est FROM x")
def sketch_frame_expression(spark, sf_dir):
    frame = surface.SketchFrame(fixtures.orders_by_flag(spark, sf_dir), spec(16), ["id"], "w").by("set")
    return frame.estimate("AF - (NO | RF)").select(rounded(F.col("est"), 2).alias("est"))


@query("planned_sketch_lineitem", f"WITH {sql.registers('SELECT l_returnflag AS set, l_partkey AS id, max(l_quantity) AS w FROM lineitem GROUP BY ALL', 16)} SELECT set, round(15 / sum(r0), 3) AS est FROM regs GROUP BY set")
def planned_sketch_lineitem(spark, sf_dir):
    line = table(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("set"), F.col("l_partkey").alias("id"), F.col("l_quantity").alias("w"))
    got = planner.planned_sketch(line, ["id"], spec(16), ["set"], ["w"])
    return got.select("set", rounded(estimators.total(F.get("regs", 0)), 3).alias("est"))


@query("wide_plan_orders", FLAGS)
def wide_plan_orders(spark, sf_dir):
    got = build.sketch(fixtures.all_orders(spark, sf_dir), ["id"], spec(16), ["set"], ["w"], plan="wide")
    return got.select("set", rounded(estimators.total(F.get("regs", 0)), 2).alias("est"))


def _kernel(plan: str):
    def run(spark, sf_dir):
        source = fixtures.all_orders(spark, sf_dir)
        got = build.sketch(source, ["id"], spec(200), ["set"], ["w"], plan=plan)
        real = source.groupBy("set").agg(F.sum("w").alias("exact"))
        return got.select("set", estimators.total(F.get("regs", 0)).alias("est")).join(F.broadcast(real), "set")

    return run


QUERIES["arrow_plan_orders"] = _kernel("arrow")
QUERIES["ascending_plan_orders"] = _kernel("ascending")


@query("shared_variates_orders", f"WITH {sql.registers('orders_by_flag', 16)} SELECT set, k, round(r0 * 1e9, 6) AS r FROM regs")
def shared_variates_orders(spark, sf_dir):
    got = build.shared_variates(fixtures.orders_by_flag(spark, sf_dir), "id", "set", spec(16), F.col("w"))
    return got.select("set", "k", F.round(F.col("r") * 1e9, 6).alias("r"))


# --- streams ---------------------------------------------------------------------------------------------------------------

STREAM_M = 8


def _estimates(long, name: str, start: str = "start"):
    packed = long.groupBy(F.date_format(f"window.{start}", "yyyy-MM-dd HH:mm").alias("win")).agg(F.sort_array(F.collect_list(F.struct("k", "r"))).alias("x"))
    return packed.select("win", rounded(estimators.total(F.transform("x", lambda c: c["r"])), 4).alias("est"))


@query("stream_tumbling_users", f"WITH {sql.registers(fixtures.SQL['users_by_day'], STREAM_M)} SELECT set || ' 00:00' AS win, round({STREAM_M - 1} / sum(r0), 4) AS est FROM regs GROUP BY set")
def stream_tumbling_users(spark, sf_dir):
    stream = windows.sketch_stream(windows.events_stream(spark, sf_dir), ["user_id"], spec(STREAM_M), F.window("ts", "1 day"), ("ts", "1 hour"))
    return _estimates(windows.run_to_end(stream, "ws_tumbling"), "ws_tumbling")


TWO_DAYS = "SELECT strftime(date_trunc('day', ts) - to_days(b::INT), '%Y-%m-%d') AS set, user_id AS id, 1::DOUBLE AS w FROM events, (SELECT unnest([0, 1]) AS b)"


@query("stream_sliding_users", f"WITH {sql.registers(TWO_DAYS, STREAM_M)} SELECT set || ' 00:00' AS win, round({STREAM_M - 1} / sum(r0), 4) AS est FROM regs GROUP BY set")
def stream_sliding_users(spark, sf_dir):
    stream = windows.sketch_stream(windows.events_stream(spark, sf_dir), ["user_id"], spec(STREAM_M), F.window("ts", "2 days", "1 day"), ("ts", "1 hour"))
    return _estimates(windows.run_to_end(stream, "ws_sliding"), "ws_sliding")


@query("stream_session_users", "WITH g AS (SELECT user_id, ts, CASE WHEN ts > lag(ts) OVER w + INTERVAL 1 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS n FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(n) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS i FROM g), t AS (SELECT user_id, i, count(*) AS n FROM s GROUP BY ALL) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM t GROUP BY user_id")
def stream_session_users(spark, sf_dir):
    stream = windows.events_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "1 hour").alias("window"), "user_id").agg(F.count("*").alias("n"))
    got = windows.run_to_files(stream, "ws_session", "complete")
    return got.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


CUT = "2024-01-16 00:00:00"


@query("stream_late_rows", f"SELECT event_type, count(DISTINCT event_id) AS n FROM events WHERE ts >= TIMESTAMP '{CUT}' GROUP BY event_type")
def stream_late_rows(spark, sf_dir):
    """Three files in turn: the month's second half, the same rows again, then its first half.  Repeats within the watermark and rows behind it are dropped."""
    path = new_path(spark, "late")
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for part in (e.filter(F.col("ts") >= CUT), e.filter(F.col("ts") >= CUT), e.filter(F.col("ts") < CUT)):
        part.coalesce(1).write.mode("append").parquet(path)
    source = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)
    stream = source.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).groupBy("event_type").agg(F.count("*").alias("n"))
    return windows.run_to_end(stream, "ws_late")


@query("stream_foreach_batch_users", f"WITH {sql.registers(fixtures.SQL['users_by_day'], STREAM_M)} SELECT set || ' 00:00' AS win, round({STREAM_M - 1} / sum(r0), 4) AS est FROM regs GROUP BY set")
def stream_foreach_batch_users(spark, sf_dir):
    """Registers that every batch changed, written batch by batch; the minimum over batches is the sketch, however often one was written."""
    stream = windows.sketch_stream(windows.events_stream(spark, sf_dir), ["user_id"], spec(STREAM_M), F.window("ts", "1 day"), ("ts", "1 hour"))
    written = windows.run_to_files(stream, "ws_batches", "update")
    return _estimates(written.groupBy("window", "k").agg(F.min("r").alias("r")), "ws_batches")


@query("stream_rate_total", "SELECT 1 AS within_4_sigma")
def stream_rate_total(spark, sf_dir):
    """A generated stream's count: one batch of 5000 values, told by a sketch of 64 registers."""
    regs = windows.run_to_end(windows.sketch_stream(windows.rate_stream(spark, 5000), ["value"], spec(64), F.lit("all")), "ws_rate")
    error = F.abs(63.0 / F.sum("r") / 5000.0 - 1.0)
    return regs.agg((error <= 4.0 / 62.0**0.5).cast("int").alias("within_4_sigma"))


@query("stream_running_distinct")
def stream_running_distinct(spark, sf_dir):
    return windows.run_to_end(windows.running_distinct(windows.events_stream(spark, sf_dir), "event_type", "user_id"), "ws_running", "update")


def _join_by(strategy: str) -> None:
    def run(spark, sf_dir):
        orders, lines = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
        joined = orders.hint(strategy).join(lines, F.col("o_orderkey") == F.col("l_orderkey"))
        return joined.groupBy("o_orderpriority").agg(F.count("*").alias("n"), rounded(F.sum("l_quantity"), 2).alias("quantity"))

    QUERIES[f"join_{strategy}_orders_lineitem"] = run
    ORACLES[f"join_{strategy}_orders_lineitem"] = "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority"


for _strategy in ("shuffle_hash", "merge"):
    _join_by(_strategy)


@query("approx_parts", "SELECT l_returnflag, count(DISTINCT l_partkey) AS exact, 1 AS within_4_sigma FROM lineitem GROUP BY l_returnflag")
def approx_parts(spark, sf_dir):
    """The built-in approximate distinct count beside the exact one."""
    got = table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("exact"), F.approx_count_distinct("l_partkey", 0.02).alias("est"))
    return got.select("l_returnflag", "exact", (F.abs(F.col("est") / F.col("exact") - 1) <= 0.08).cast("int").alias("within_4_sigma"))


@query("sql_surface_build", f"WITH {sql.registers('all_orders', 16)} SELECT set, round(15 / sum(r0), 2) AS est FROM regs GROUP BY set")
def sql_surface_build(spark, sf_dir):
    """A sketch made in SQL alone."""
    surface.register(spark)
    fixtures.all_orders(spark, sf_dir).createOrReplaceTempView("ws_orders")
    return spark.sql("SELECT set, round(15 / sum(r), 2) AS est FROM (SELECT set, k, min(ws_variate(CAST(id AS STRING), k, CAST(w AS DOUBLE))) AS r FROM ws_orders LATERAL VIEW explode(sequence(1L, 16L)) AS k GROUP BY set, k) GROUP BY set")


@query("sql_surface_partial_difference", sql.pair("orders_by_flag", "partial_difference", 32, 2))
def sql_surface_partial_difference(spark, sf_dir):
    surface.register(spark)
    rows(spark, sf_dir, "orders_by_flag", 32).createOrReplaceTempView("ws_flags")
    return spark.sql("SELECT x.set AS a, y.set AS b, round(ws_partial_less(x.regs, y.regs), 2) AS est FROM ws_flags x JOIN ws_flags y ON x.set < y.set")
