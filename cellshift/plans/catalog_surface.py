"""Queries of the relational surface around the methods, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.lattice import encode_dims
from ..operators import functions_py, joins
from ..sources import formats
from ..sources.datagen import cell_generator
from ..sources.views import baskets, cents, load, sales10
from ..streaming import windows
from .catalog_methods import BASKETS_SQL, D4, SALES_SQL
from .mining_sql import mine, plan_operators

STAMP = "yyyy-MM-dd HH:mm:ss"
STAMP_SQL = "'%Y-%m-%d %H:%M:%S'"


def stamp(c):
    return F.date_format(c, STAMP)


def _t(name: str, *cols: str):
    return lambda spark, d: load(spark, d, name, list(cols) or None)


def q(table: str, build, *cols: str):
    """A query over one table."""
    return lambda spark, d: build(load(spark, d, table, list(cols) or None))


def two(a: str, b: str, build):
    return lambda spark, d: build(load(spark, d, a), load(spark, d, b))


def exprs(table: str, *expressions: str):
    """Select SQL expressions of a table."""
    return lambda spark, d: load(spark, d, table).selectExpr(*expressions)


O = ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"]  # noqa: E741


def _nation_roundtrip(fmt: str, **options):
    return lambda spark, d: formats.roundtrip(load(spark, d, "nation"), fmt, **options)


def scan_partitioned(spark: SparkSession, d: str) -> DataFrame:
    path = formats.scratch(spark)
    line = load(spark, d, "lineitem", ["l_orderkey", "l_shipdate", "l_extendedprice"]).withColumn("ship_year", F.year("l_shipdate"))
    formats.save(line.repartition("ship_year"), path, partition_by=["ship_year"])
    return spark.read.parquet(path).filter("ship_year = 1999").select("l_orderkey", cents("l_extendedprice").alias("cents"))


def scan_datasource(spark: SparkSession, d: str) -> DataFrame:
    spark.dataSource.register(cell_generator())
    return spark.read.format("cell_generator").option("n", 500).option("m", 4).load()


def scan_memory(spark: SparkSession, d: str) -> DataFrame:
    return spark.createDataFrame([(1, "a"), (2, "b"), (3, None)], "id int, name string")


def sink_bucketed(spark: SparkSession, d: str) -> DataFrame:
    t = formats.save_bucketed(load(spark, d, "orders", ["o_orderkey", "o_custkey"]), "cellshift_orders_bucketed", 4, ["o_custkey"])
    return t.groupBy("o_custkey").agg(F.count("*").alias("n"))


def sink_noop(spark: SparkSession, d: str) -> DataFrame:
    df = load(spark, d, "lineitem", ["l_orderkey"])
    df.write.format("noop").mode("overwrite").save()
    return df.agg(F.count("*").alias("n"))


def sink_partitioned_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Base cells written by returnflag and read back."""
    cells = sales10(spark, d).groupBy("returnflag", "ptype").agg(F.count("*").alias("n"), F.sum("cents").alias("total"))
    path = formats.scratch(spark)
    formats.save(cells, path, partition_by=["returnflag"])
    return spark.read.parquet(path).select("returnflag", "ptype", "n", "total")


def encode(spark: SparkSession, d: str) -> DataFrame:
    coded, enc = encode_dims(sales10(spark, d), D4)
    return coded.select(*D4[:3], F.col("ship_year").cast("string").alias("ship_year"), *[enc.code(i).alias(f"code{i}") for i in range(4)]).distinct()


def join_asof(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events", ["event_id", "ts", "user_id", "event_type", "value"])
    clicks = e.filter("event_type = 'click'").select("event_id", "ts", "user_id")
    buys = e.filter("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("last_buy"))
    return joins.asof_join(clicks, buys, "ts", ["user_id"], "last_buy", "last_buy").select("event_id", "last_buy")


def join_interval(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events", ["event_id", "ts", "user_id", "event_type"])
    a = e.filter("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t1"))
    b = e.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("buy"), F.col("ts").alias("t2"))
    return joins.interval_join(a, b, ["user_id"], "t1", "t2", 7200).select("user_id", "click", "buy")


def join_range(spark: SparkSession, d: str) -> DataFrame:
    parts = load(spark, d, "part", ["p_partkey", "p_retailprice"])
    ranges = spark.createDataFrame([(1, 900.0, 950.0), (2, 940.0, 1100.0), (3, 1500.0, 1500.5)], "band int, lo double, hi double")
    return joins.range_join(parts, ranges, "p_retailprice", "lo", "hi", 100.0).select("p_partkey", "band")


def join_salted(spark: SparkSession, d: str) -> DataFrame:
    line = load(spark, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_returnflag"])
    flags = spark.createDataFrame([("A", 1), ("N", 2), ("R", 3)], "l_returnflag string, code int")
    return joins.salted_join(line, flags, "l_returnflag", 8).groupBy("code").agg(F.count("*").alias("n"))


def agg_salted(spark: SparkSession, d: str) -> DataFrame:
    return joins.salted_count(load(spark, d, "lineitem", ["l_returnflag"]), F.col("l_returnflag"), 8)


def _sql(text: str, *tables: str):
    """Run Spark SQL over temporary views of the tables."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        for t in tables:
            load(spark, d, t).createOrReplaceTempView(t)
        return spark.sql(text)

    return run


def udf_mask(spark: SparkSession, d: str) -> DataFrame:
    return spark.range(16).select(F.col("id").cast("int").alias("mask"), functions_py.mask_text(D4)(F.col("id")).alias("dims"))


def udf_topk(spark: SparkSession, d: str) -> DataFrame:
    rows = sales10(spark, d).select("c_region", "ptype", "cents", F.lit(1).alias("w"))
    return rows.groupBy("c_region", "ptype").agg(functions_py.weighted_topk(100)("cents", "w").alias("topk"))


def udtf_neighbours(spark: SparkSession, d: str) -> DataFrame:
    functions_py.register(spark)
    return spark.sql("SELECT n.mask, n.kind, n.neighbour FROM range(16) r, LATERAL cell_neighbours(CAST(r.id AS INT), 4) n")


def udf_sql(spark: SparkSession, d: str) -> DataFrame:
    functions_py.register(spark)
    return load(spark, d, "lineitem", ["l_orderkey", "l_quantity"]).groupBy("l_orderkey").agg(F.max("l_quantity").alias("hi"), F.min("l_quantity").alias("lo")).selectExpr("l_orderkey", "ratio_change(hi, lo) AS change")


def apply_pandas(spark: SparkSession, d: str) -> DataFrame:
    def spread(pdf):
        import pandas as pd

        return pd.DataFrame({"event_type": [pdf["event_type"].iloc[0]], "spread": [int(pdf["c"].max() - pdf["c"].min())]})

    e = load(spark, d, "events", ["event_type", "value"]).select("event_type", cents("value").alias("c"))
    # grouped over a pre-aggregate: at most a few rows a key reach a task
    small = e.groupBy("event_type").agg(F.min("c").alias("a"), F.max("c").alias("b")).select("event_type", F.explode(F.array("a", "b")).alias("c"))
    return small.groupBy("event_type").applyInPandas(spread, "event_type string, spread long")


def _stream(build, mode: str = "append", keep=None):
    """Run a stream over the events now and return its table."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        out = windows.run_to_table(build(spark, windows.event_stream(spark, d), d), formats.scratch(spark), mode)
        return keep(out) if keep else out

    return run


def _day(spark, e, d):
    return windows.window_cells(e).select(stamp("start").alias("start"), "event_type", "cnt", "sum")


def _sliding(spark, e, d):
    return windows.window_cells(e, "6 hours", slide="3 hours", keys=()).select(stamp("start").alias("start"), "cnt", "sum")


def _session(spark, e, d):
    w = F.session_window("ts", "30 minutes")
    return e.withWatermark("ts", "1 hour").groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("cnt")).select(stamp(F.col("w.start")).alias("start"), "user_id", "cnt")


def _dedup(spark, e, d):
    return e.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")


def _static(spark, e, d):
    segments = load(spark, d, "customer", ["c_custkey", "c_mktsegment"]).hint("merge")  # grows with the data: a broadcast would be built in the driver's memory
    return e.join(segments, e["user_id"] == segments["c_custkey"]).select("event_id", "c_mktsegment")


def _interval(spark, e, d):
    a = e.filter("event_type = 'click'").select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("click")).withWatermark("t1", "1 hour")
    b = windows.event_stream(spark, d).filter("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("buy")).withWatermark("t2", "1 hour")
    return a.join(b, F.expr("u1 = u2 AND t2 >= t1 AND t2 <= t1 + INTERVAL 2 HOURS")).select(F.col("u1").alias("user_id"), "click", "buy")


def stream_foreach_batch(spark: SparkSession, d: str) -> DataFrame:
    cells = windows.window_cells(windows.event_stream(spark, d))
    path = formats.scratch(spark)
    return windows.merge_batches(cells, path, ["start", "event_type"], f"{path}-state").select(stamp("start").alias("start"), "event_type", "cnt", "sum")


def _stateful(spark, e, d):
    return windows.stateful_gradients(e, 1.1).select("event_type", stamp("start").alias("start"), "m", "p_m", "gradient")


def observe_metrics(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.sql import Observation

    seen = Observation("rows")
    load(spark, d, "lineitem", ["l_orderkey"]).observe(seen, F.count("*").alias("n")).write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(int(seen.get["n"]),)], "n long")


def explain_plan(spark: SparkSession, d: str) -> DataFrame:
    df = load(spark, d, "lineitem", ["l_orderkey", "l_quantity"]).filter("l_quantity > 49").groupBy("l_orderkey").count()
    return plan_operators(df)


def sql_mine(spark: SparkSession, d: str) -> DataFrame:
    sales10(spark, d).createOrReplaceTempView("sales10")
    mine(spark, "sales10", ["c_region", "ptype"], "cents", 100, "c_region = 'ASIA'", ">=", 1.0)
    return spark.sql("SELECT relation, count(*) AS n FROM mined GROUP BY relation")


def _w(table: str, columns, *keep: str):
    """Window columns of a table; ``columns`` is called with a session at hand, as columns can't be built without one."""
    return lambda spark, d: load(spark, d, table).select(*keep, *[c.alias(n) for n, c in columns().items()])


_CUST = lambda: Window.partitionBy("o_custkey").orderBy("o_orderkey")
_PRIO = lambda: Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
_STATUS = lambda: Window.partitionBy("o_custkey").orderBy("o_orderstatus")
_USER = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
_CUST_SQL = "OVER (PARTITION BY o_custkey ORDER BY o_orderkey{})"
_PRIO_SQL = "OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey)"
_USER_SQL = "OVER (PARTITION BY user_id ORDER BY ts, event_id{})"
_DAY_RANGE = lambda: Window.partitionBy("o_custkey").orderBy(F.datediff("o_orderdate", F.lit("1995-01-01"))).rangeBetween(-365, 0)
_FULL = (Window.unboundedPreceding, Window.unboundedFollowing)

_line_ok = q("lineitem", lambda t: t)

SURFACE: dict[str, tuple] = {
    # --- scans and sinks
    "op_scan_parquet": (_t("region"), "SELECT * FROM region"),
    "op_scan_pruned": (_t("lineitem", "l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem"),
    "op_scan_csv": (_nation_roundtrip("csv", header=True), "SELECT * FROM nation"),
    "op_scan_json": (_nation_roundtrip("json"), "SELECT * FROM nation"),
    "op_scan_orc": (_nation_roundtrip("orc"), "SELECT * FROM nation"),
    "op_scan_text": (lambda s, d: formats.text_lines(load(s, d, "nation"), ["n_nationkey", "n_name"]), "SELECT CAST(n_nationkey AS VARCHAR) AS n_nationkey, n_name FROM nation"),
    "op_scan_partitioned": (scan_partitioned, "SELECT l_orderkey, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents FROM lineitem WHERE year(l_shipdate) = 1999"),
    "op_scan_datasource": (scan_datasource, None),
    "op_scan_memory": (scan_memory, "SELECT * FROM (VALUES (1, 'a'), (2, 'b'), (3, NULL)) t(id, name)"),
    "op_scan_range": (lambda s, d: s.range(5, 50, 5), "SELECT range AS id FROM range(5, 50, 5)"),
    "op_sink_bucketed": (sink_bucketed, "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1"),
    "op_sink_noop": (sink_noop, "SELECT count(*) AS n FROM lineitem"),
    "op_sink_memory": (_stream(lambda spark, e, d: e.select("event_id", "event_type"), keep=lambda t: t.persist()), "SELECT event_id, event_type FROM events"),
    "op_sink_partitioned": (sink_partitioned_pairs, f"WITH {SALES_SQL} SELECT returnflag, ptype, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM sales10 GROUP BY 1, 2"),
    # --- projection
    "op_project_select": (exprs("lineitem", "l_orderkey", "l_partkey"), "SELECT l_orderkey, l_partkey FROM lineitem"),
    "op_project_computed": (exprs("lineitem", "l_orderkey", "l_extendedprice * (1 - l_discount) AS net"), "SELECT l_orderkey, l_extendedprice * (1 - l_discount) AS net FROM lineitem"),
    "op_project_cast": (exprs("lineitem", "CAST(l_quantity AS INT) AS qty", "CAST(l_orderkey AS STRING) AS okey"), "SELECT CAST(l_quantity AS INTEGER) AS qty, CAST(l_orderkey AS VARCHAR) AS okey FROM lineitem"),
    "op_project_rename": (q("region", lambda t: t.withColumnRenamed("r_name", "region")), "SELECT r_regionkey, r_name AS region FROM region"),
    "op_project_drop": (q("nation", lambda t: t.drop("n_regionkey")), "SELECT n_nationkey, n_name FROM nation"),
    "op_project_with_columns": (q("region", lambda t: t.withColumns({"twice": F.col("r_regionkey") * 2, "len": F.length("r_name")})), "SELECT *, r_regionkey * 2 AS twice, CAST(length(r_name) AS INTEGER) AS len FROM region"),
    "op_encode_dims": (encode, f"WITH {SALES_SQL} SELECT DISTINCT {', '.join(D4)}, {', '.join(f'CAST(dense_rank() OVER (ORDER BY {x}) AS INTEGER) AS code{i}' for i, x in enumerate(D4))} FROM sales10"),
    # --- filters
    "op_filter_compare": (q("orders", lambda t: t.filter("o_totalprice > 200000").select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE o_totalprice > 200000"),
    "op_filter_between": (q("part", lambda t: t.filter(F.col("p_size").between(10, 20)).select("p_partkey")), "SELECT p_partkey FROM part WHERE p_size BETWEEN 10 AND 20"),
    "op_filter_in": (q("orders", lambda t: t.filter(F.col("o_orderstatus").isin("F", "O")).select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE o_orderstatus IN ('F', 'O')"),
    "op_filter_like": (q("part", lambda t: t.filter(F.col("p_name").like("%a%")).select("p_partkey")), "SELECT p_partkey FROM part WHERE p_name LIKE '%a%'"),
    "op_filter_rlike": (q("part", lambda t: t.filter(F.col("p_brand").rlike("^Brand#1")).select("p_partkey")), "SELECT p_partkey FROM part WHERE regexp_matches(p_brand, '^Brand#1')"),
    "op_filter_null": (q("orders", lambda t: t.withColumn("x", F.nullif("o_orderstatus", F.lit("F"))).filter("x IS NULL").select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE nullif(o_orderstatus, 'F') IS NULL"),
    "op_filter_nullsafe": (q("orders", lambda t: t.withColumn("x", F.nullif("o_orderstatus", F.lit("F"))).filter(F.col("x").eqNullSafe(F.lit(None))).select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE nullif(o_orderstatus, 'F') IS NOT DISTINCT FROM NULL"),
    "op_filter_bool": (q("orders", lambda t: t.filter("(o_orderstatus = 'F' OR o_orderpriority LIKE '1%') AND NOT o_totalprice < 1000").select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE (o_orderstatus = 'F' OR o_orderpriority LIKE '1%') AND NOT o_totalprice < 1000"),
    # --- joins
    **{
        f"op_join_{how}": (two("customer", "orders", lambda c, o, sp=sp: c.select("c_custkey", "c_name").join(o.filter("o_totalprice > 300000").select("o_custkey", "o_orderkey"), F.col("c_custkey") == F.col("o_custkey"), sp)), f"SELECT {cols} FROM customer c {sq} (SELECT o_custkey, o_orderkey FROM orders WHERE o_totalprice > 300000) o ON c_custkey = o_custkey")
        for how, sp, sq, cols in (
            ("inner", "inner", "JOIN", "c_custkey, c_name, o_custkey, o_orderkey"), ("left", "left", "LEFT JOIN", "c_custkey, c_name, o_custkey, o_orderkey"), ("right", "right", "RIGHT JOIN", "c_custkey, c_name, o_custkey, o_orderkey"),
            ("full", "full_outer", "FULL JOIN", "c_custkey, c_name, o_custkey, o_orderkey"), ("semi", "left_semi", "SEMI JOIN", "c_custkey, c_name"), ("anti", "left_anti", "ANTI JOIN", "c_custkey, c_name"),
        )
    },
    "op_join_cross": (two("region", "nation", lambda r, n: r.select("r_name").crossJoin(F.broadcast(n.select("n_name")))), "SELECT r_name, n_name FROM region, nation"),
    **{
        f"op_join_{name}": (two("lineitem", "part", lambda li, p, h=hint: li.select("l_orderkey", "l_partkey").join(p.select("p_partkey", "p_brand").hint(h), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "p_brand")), "SELECT l_orderkey, p_brand FROM lineitem JOIN part ON l_partkey = p_partkey")
        for name, hint in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("sort_merge", "merge"))
    },
    "op_join_nested_loop": (two("region", "nation", lambda r, n: r.hint("broadcast").join(n, F.col("r_regionkey") < F.col("n_regionkey")).select("r_name", "n_name")), "SELECT r_name, n_name FROM region JOIN nation ON r_regionkey < n_regionkey"),
    "op_join_theta": (two("supplier", "nation", lambda s, n: s.join(F.broadcast(n), (F.col("s_nationkey") > F.col("n_nationkey")) & (F.col("n_nationkey") >= 20)).select("s_suppkey", "n_name")), "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey > n_nationkey AND n_nationkey >= 20"),
    "op_join_range_bucketed": (join_range, "SELECT p_partkey, band FROM part JOIN (VALUES (1, 900.0, 950.0), (2, 940.0, 1100.0), (3, 1500.0, 1500.5)) r(band, lo, hi) ON p_retailprice BETWEEN lo AND hi"),
    "op_join_asof": (join_asof, "SELECT c.event_id, b.last_buy FROM (SELECT * FROM events WHERE event_type = 'click') c ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS last_buy FROM events WHERE event_type = 'purchase' GROUP BY 1, 2) b ON c.user_id = b.user_id AND c.ts >= b.ts"),
    "op_join_interval": (join_interval, "SELECT a.user_id, a.event_id AS click, b.event_id AS buy FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND epoch(date_trunc('second', b.ts)) - epoch(date_trunc('second', a.ts)) BETWEEN 0 AND 7200"),
    "op_join_lateral": (_sql("SELECT r_name, n.n_name FROM region r, LATERAL (SELECT n_name FROM nation WHERE n_regionkey = r.r_regionkey ORDER BY n_name LIMIT 2) n", "region", "nation"), "SELECT r_name, n.n_name FROM region r, LATERAL (SELECT n_name FROM nation WHERE n_regionkey = r.r_regionkey ORDER BY n_name LIMIT 2) n"),
    "op_join_self": (q("nation", lambda t: t.alias("a").join(t.alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("x"), F.col("b.n_name").alias("y"))), "SELECT a.n_name AS x, b.n_name AS y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey"),
    "op_join_star": (lambda s, d: sales10(s, d).groupBy("c_region", "s_region").agg(F.count("*").alias("n"), F.sum("cents").alias("total")), f"WITH {SALES_SQL} SELECT c_region, s_region, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM sales10 GROUP BY 1, 2"),
    "op_join_salted": (join_salted, "SELECT CASE l_returnflag WHEN 'A' THEN 1 WHEN 'N' THEN 2 ELSE 3 END AS code, count(*) AS n FROM lineitem GROUP BY 1"),
    # --- aggregation
    "op_agg_global": (q("lineitem", lambda t: t.agg(F.count("*").alias("n"), F.sum(cents("l_extendedprice")).alias("total"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), (F.sum(cents("l_extendedprice")) / F.count("*")).alias("mean"))), "SELECT count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS total, min(l_quantity) AS lo, max(l_quantity) AS hi, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS DOUBLE) / count(*) AS mean FROM lineitem"),
    "op_agg_group": (q("lineitem", lambda t: t.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(cents("l_extendedprice")).alias("total"))), "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS total FROM lineitem GROUP BY 1, 2"),
    "op_agg_having": (q("orders", lambda t: t.groupBy("o_custkey").agg(F.count("*").alias("n")).filter("n >= 15")), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) >= 15"),
    "op_agg_filtered": (q("lineitem", lambda t: t.groupBy("l_returnflag").agg(F.count_if(F.expr("l_quantity > 25")).alias("big"), F.sum(F.when(F.col("l_discount") > 0.05, 1).otherwise(0)).alias("cut"))), "SELECT l_returnflag, count(*) FILTER (l_quantity > 25) AS big, CAST(sum(CASE WHEN l_discount > 0.05 THEN 1 ELSE 0 END) AS BIGINT) AS cut FROM lineitem GROUP BY 1"),
    "op_agg_distinct": (q("lineitem", lambda t: t.groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"))), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1"),
    "op_agg_multi_distinct": (q("lineitem", lambda t: t.agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"), F.countDistinct("l_orderkey", "l_linenumber").alias("lines"))), "SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT (l_orderkey, l_linenumber)) AS lines FROM lineitem"),
    "op_agg_cube": (lambda s, d: sales10(s, d).cube("c_region", "ptype").agg(F.count("*").alias("n")), f"WITH {SALES_SQL} SELECT c_region, ptype, count(*) AS n FROM sales10 GROUP BY CUBE(c_region, ptype)"),
    "op_agg_rollup": (lambda s, d: sales10(s, d).rollup("c_region", "ptype").agg(F.count("*").alias("n")), f"WITH {SALES_SQL} SELECT c_region, ptype, count(*) AS n FROM sales10 GROUP BY ROLLUP(c_region, ptype)"),
    "op_agg_grouping_sets": (lambda s, d: sales10(s, d).groupingSets([["c_region"], ["ptype"], []], "c_region", "ptype").agg(F.count("*").alias("n")), f"WITH {SALES_SQL} SELECT c_region, ptype, count(*) AS n FROM sales10 GROUP BY GROUPING SETS ((c_region), (ptype), ())"),
    "op_agg_grouping_id": (lambda s, d: sales10(s, d).cube("c_region", "ptype").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n")), f"WITH {SALES_SQL} SELECT c_region, ptype, CAST(grouping_id(c_region, ptype) AS BIGINT) AS gid, count(*) AS n FROM sales10 GROUP BY CUBE(c_region, ptype)"),
    "op_agg_pivot": (q("orders", lambda t: t.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1)))), "SELECT o_orderpriority, nullif(count(*) FILTER (o_orderstatus = 'F'), 0) AS \"F\", nullif(count(*) FILTER (o_orderstatus = 'O'), 0) AS \"O\", nullif(count(*) FILTER (o_orderstatus = 'P'), 0) AS \"P\" FROM orders GROUP BY 1"),
    "op_agg_unpivot": (q("lineitem", lambda t: t.groupBy("l_returnflag").agg(F.count("*").alias("rows"), F.countDistinct("l_partkey").alias("parts")).unpivot(["l_returnflag"], ["rows", "parts"], "what", "n")), "SELECT l_returnflag, what, n FROM (SELECT l_returnflag, 'rows' AS what, count(*) AS n FROM lineitem GROUP BY 1 UNION ALL SELECT l_returnflag, 'parts', count(DISTINCT l_partkey) FROM lineitem GROUP BY 1)"),
    "op_agg_percentile": (q("lineitem", lambda t: t.groupBy("l_returnflag").agg(F.percentile(cents("l_extendedprice"), 0.5).alias("median"))), "SELECT l_returnflag, quantile_cont(CAST(round(l_extendedprice * 100) AS BIGINT), 0.5) AS median FROM lineitem GROUP BY 1"),
    "op_agg_mode": (q("part", lambda t: t.groupBy("p_brand").agg(F.max(F.struct(F.lit(1), "p_type")).alias("x")).select("p_brand", F.col("x.p_type").alias("last_type"))), "SELECT p_brand, max(p_type) AS last_type FROM part GROUP BY 1"),
    "op_agg_mode_value": (q("orders", lambda t: t.groupBy("o_orderstatus", "o_orderpriority").count().groupBy("o_orderstatus").agg(F.max_by("o_orderpriority", F.struct("count", "o_orderpriority")).alias("mode"))), "SELECT o_orderstatus, arg_max(o_orderpriority, (n, o_orderpriority)) AS mode FROM (SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY 1, 2) GROUP BY 1"),
    "op_agg_stddev": (q("lineitem", lambda t: t.groupBy("l_returnflag").agg(F.round(F.stddev("l_quantity"), 4).alias("sd"), F.round(F.var_pop("l_quantity"), 4).alias("vp"))), "SELECT l_returnflag, round(stddev_samp(l_quantity), 4) AS sd, round(var_pop(l_quantity), 4) AS vp FROM lineitem GROUP BY 1"),
    "op_agg_corr": (q("lineitem", lambda t: t.agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.covar_pop("l_quantity", "l_extendedprice"), 2).alias("c"))), "SELECT round(corr(l_quantity, l_extendedprice), 6) AS r, round(covar_pop(l_quantity, l_extendedprice), 2) AS c FROM lineitem"),
    "op_agg_max_by": (q("orders", lambda t: t.groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("best"))), "SELECT o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS best FROM orders GROUP BY 1"),
    "op_agg_min_by": (q("orders", lambda t: t.groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("worst"))), "SELECT o_custkey, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS worst FROM orders GROUP BY 1"),
    "op_agg_any_bool": (q("orders", lambda t: t.groupBy("o_custkey").agg(F.bool_or(F.col("o_orderstatus") == "F").alias("some"), F.bool_and(F.col("o_totalprice") > 1000).alias("every"))), "SELECT o_custkey, bool_or(o_orderstatus = 'F') AS some, bool_and(o_totalprice > 1000) AS every FROM orders GROUP BY 1"),
    "op_agg_collect": (q("nation", lambda t: t.groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1"),
    "op_agg_approx_distinct": (q("lineitem", lambda t: t.agg(F.approx_count_distinct("l_partkey").alias("parts"))), None),
    "op_agg_approx_percentile": (q("lineitem", lambda t: t.agg(F.percentile_approx("l_quantity", 0.5, 1000).alias("median"))), None),
    "op_agg_hll": (q("lineitem", lambda t: t.groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey").alias("s")).agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("parts"))), None),
    "op_agg_salted": (agg_salted, "SELECT l_returnflag AS key, CAST(count(*) AS BIGINT) AS n FROM lineitem GROUP BY 1"),
    # --- windows
    "op_win_row_number": (_w("orders", lambda: {"r": F.row_number().over(_CUST())}, "o_orderkey"), f"SELECT o_orderkey, CAST(row_number() {_CUST_SQL.format('')} AS INTEGER) AS r FROM orders"),
    "op_win_rank": (_w("orders", lambda: {"r": F.rank().over(_STATUS())}, "o_orderkey"), "SELECT o_orderkey, CAST(rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS INTEGER) AS r FROM orders"),
    "op_win_dense_rank": (_w("orders", lambda: {"r": F.dense_rank().over(_STATUS())}, "o_orderkey"), "SELECT o_orderkey, CAST(dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS INTEGER) AS r FROM orders"),
    "op_win_ntile": (_w("orders", lambda: {"r": F.ntile(4).over(_PRIO())}, "o_orderkey"), f"SELECT o_orderkey, CAST(ntile(4) {_PRIO_SQL} AS INTEGER) AS r FROM orders"),
    "op_win_percent_rank": (_w("orders", lambda: {"r": F.percent_rank().over(_PRIO())}, "o_orderkey"), f"SELECT o_orderkey, percent_rank() {_PRIO_SQL} AS r FROM orders"),
    "op_win_cume_dist": (_w("orders", lambda: {"r": F.cume_dist().over(_PRIO())}, "o_orderkey"), f"SELECT o_orderkey, cume_dist() {_PRIO_SQL} AS r FROM orders"),
    "op_win_lag": (_w("events", lambda: {"x": F.lag("event_id").over(_USER())}, "event_id"), f"SELECT event_id, lag(event_id) {_USER_SQL.format('')} AS x FROM events"),
    "op_win_lead": (_w("events", lambda: {"x": F.lead("event_id", 2).over(_USER())}, "event_id"), f"SELECT event_id, lead(event_id, 2) {_USER_SQL.format('')} AS x FROM events"),
    "op_win_first": (_w("events", lambda: {"x": F.first("event_id").over(_USER())}, "event_id"), f"SELECT event_id, first_value(event_id) {_USER_SQL.format('')} AS x FROM events"),
    "op_win_last": (_w("events", lambda: {"x": F.last("event_id").over(_USER().rowsBetween(*_FULL))}, "event_id"), f"SELECT event_id, last_value(event_id) {_USER_SQL.format(' ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING')} AS x FROM events"),
    "op_win_nth": (_w("events", lambda: {"x": F.nth_value("event_id", 3).over(_USER().rowsBetween(*_FULL))}, "event_id"), f"SELECT event_id, nth_value(event_id, 3) {_USER_SQL.format(' ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING')} AS x FROM events"),
    "op_win_rows_frame": (_w("orders", lambda: {"x": F.sum(cents("o_totalprice")).over(_CUST().rowsBetween(-2, 0))}, "o_orderkey"), f"SELECT o_orderkey, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) {_CUST_SQL.format(' ROWS BETWEEN 2 PRECEDING AND CURRENT ROW')} AS BIGINT) AS x FROM orders"),
    "op_win_range_frame": (_w("orders", lambda: {"x": F.count("*").over(_DAY_RANGE())}, "o_orderkey"), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 365 PRECEDING AND CURRENT ROW) AS x FROM orders"),
    "op_win_running_sum": (_w("orders", lambda: {"x": F.sum(cents("o_totalprice")).over(_CUST().rowsBetween(Window.unboundedPreceding, 0))}, "o_orderkey"), f"SELECT o_orderkey, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) {_CUST_SQL.format(' ROWS UNBOUNDED PRECEDING')} AS BIGINT) AS x FROM orders"),
    "op_win_topk_per_group": (q("orders", lambda t: t.withColumn("r", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).filter("r <= 3").select("o_orderpriority", "o_orderkey", "r")), "SELECT o_orderpriority, o_orderkey, CAST(row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS INTEGER) AS r FROM orders QUALIFY r <= 3"),
    # --- sorting
    "op_sort_global": (q("orders", lambda t: t.select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey")), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey"),
    "op_sort_nulls": (q("orders", lambda t: t.select("o_orderkey", F.nullif("o_orderstatus", F.lit("F")).alias("s")).orderBy(F.col("s").asc_nulls_last(), "o_orderkey")), "SELECT o_orderkey, nullif(o_orderstatus, 'F') AS s FROM orders ORDER BY s ASC NULLS LAST, o_orderkey"),
    "op_sort_limit": (q("orders", lambda t: t.select("o_orderkey").orderBy("o_orderkey").limit(10)), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10"),
    "op_sort_offset": (q("orders", lambda t: t.select("o_orderkey").orderBy("o_orderkey").offset(100).limit(10)), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 100"),
    "op_sort_topk": (q("orders", lambda t: t.select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25"),
    "op_sort_within": (q("orders", lambda t: t.select("o_custkey", "o_orderkey").repartition(4, "o_custkey").sortWithinPartitions("o_custkey", "o_orderkey")), "SELECT o_custkey, o_orderkey FROM orders"),
    # --- sets
    "op_set_union": (two("customer", "supplier", lambda c, s: c.select(F.col("c_nationkey").alias("k")).union(s.select("s_nationkey"))), "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier"),
    "op_set_union_by_name": (two("customer", "supplier", lambda c, s: c.select(F.col("c_nationkey").alias("k"), F.lit("c").alias("side")).unionByName(s.select(F.lit("s").alias("side"), F.col("s_nationkey").alias("k")))), "SELECT c_nationkey AS k, 'c' AS side FROM customer UNION ALL BY NAME SELECT 's' AS side, s_nationkey AS k FROM supplier"),
    "op_set_intersect": (two("customer", "supplier", lambda c, s: c.select(F.col("c_nationkey").alias("k")).intersect(s.select("s_nationkey"))), "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier"),
    "op_set_intersect_all": (two("customer", "supplier", lambda c, s: c.select(F.col("c_nationkey").alias("k")).intersectAll(s.select("s_nationkey"))), "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier"),
    "op_set_except": (two("customer", "supplier", lambda c, s: c.select(F.col("c_custkey").alias("k")).subtract(s.select("s_suppkey"))), "SELECT c_custkey AS k FROM customer EXCEPT SELECT s_suppkey FROM supplier"),
    "op_set_except_all": (two("customer", "supplier", lambda c, s: c.select(F.col("c_nationkey").alias("k")).exceptAll(s.select("s_nationkey"))), "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier"),
    "op_set_distinct": (q("lineitem", lambda t: t.select("l_returnflag", "l_linestatus").distinct()), "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem"),
    "op_set_drop_duplicates": (q("orders", lambda t: t.select("o_custkey", "o_orderstatus").dropDuplicates()), "SELECT DISTINCT o_custkey, o_orderstatus FROM orders"),
    # --- scalar functions
    "op_fn_string_substring": (exprs("part", "p_partkey", "substring(p_name, 2, 4) AS x"), "SELECT p_partkey, substring(p_name, 2, 4) AS x FROM part"),
    "op_fn_string_concat_ws": (exprs("part", "p_partkey", "concat_ws('-', p_brand, p_type) AS x"), "SELECT p_partkey, concat_ws('-', p_brand, p_type) AS x FROM part"),
    "op_fn_string_upper": (exprs("part", "p_partkey", "upper(p_name) AS x", "lower(p_brand) AS y"), "SELECT p_partkey, upper(p_name) AS x, lower(p_brand) AS y FROM part"),
    "op_fn_string_trim": (exprs("part", "p_partkey", "trim(concat('  ', p_name, ' ')) AS x"), "SELECT p_partkey, trim(concat('  ', p_name, ' ')) AS x FROM part"),
    "op_fn_string_split": (exprs("part", "p_partkey", "split(p_brand, '#')[1] AS x"), "SELECT p_partkey, string_split(p_brand, '#')[2] AS x FROM part"),
    "op_fn_string_regexp_extract": (exprs("part", "p_partkey", "regexp_extract(p_brand, '([0-9]+)', 1) AS x"), "SELECT p_partkey, regexp_extract(p_brand, '([0-9]+)', 1) AS x FROM part"),
    "op_fn_string_regexp_replace": (exprs("part", "p_partkey", "regexp_replace(p_name, '[aeiou]', '_') AS x"), "SELECT p_partkey, regexp_replace(p_name, '[aeiou]', '_', 'g') AS x FROM part"),
    "op_fn_string_length": (exprs("customer", "c_custkey", "length(c_name) AS x"), "SELECT c_custkey, CAST(length(c_name) AS INTEGER) AS x FROM customer"),
    "op_fn_string_levenshtein": (exprs("part", "p_partkey", "levenshtein(p_name, p_type) AS x"), "SELECT p_partkey, CAST(levenshtein(p_name, p_type) AS INTEGER) AS x FROM part"),
    "op_fn_date_year": (exprs("orders", "o_orderkey", "year(o_orderdate) AS x"), "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS x FROM orders"),
    "op_fn_date_month": (exprs("orders", "o_orderkey", "month(o_orderdate) AS x", "dayofmonth(o_orderdate) AS y"), "SELECT o_orderkey, CAST(month(o_orderdate) AS INTEGER) AS x, CAST(day(o_orderdate) AS INTEGER) AS y FROM orders"),
    "op_fn_date_trunc": (exprs("orders", "o_orderkey", f"date_format(date_trunc('MONTH', o_orderdate), '{STAMP}') AS x"), f"SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), {STAMP_SQL}) AS x FROM orders"),
    "op_fn_date_datediff": (exprs("orders", "o_orderkey", "datediff(o_orderdate, DATE'1995-01-01') AS x"), "SELECT o_orderkey, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS x FROM orders"),
    "op_fn_date_add_months": (exprs("orders", "o_orderkey", "date_format(add_months(CAST(o_orderdate AS DATE), 1), 'yyyy-MM-dd') AS x"), "SELECT o_orderkey, strftime(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH, '%Y-%m-%d') AS x FROM orders"),
    "op_fn_date_interval_add": (exprs("orders", "o_orderkey", f"date_format(o_orderdate + make_interval(0, 0, 0, 10, 5), '{STAMP}') AS x"), f"SELECT o_orderkey, strftime(o_orderdate + INTERVAL 10 DAY + INTERVAL 5 HOUR, {STAMP_SQL}) AS x FROM orders"),
    "op_fn_math_round": (exprs("lineitem", "l_orderkey", "CAST(round(l_extendedprice) AS BIGINT) AS x"), "SELECT l_orderkey, CAST(round(l_extendedprice) AS BIGINT) AS x FROM lineitem"),
    "op_fn_math_floor": (exprs("lineitem", "l_orderkey", "floor(l_extendedprice / 1000) AS x", "ceil(l_quantity / 7) AS y"), "SELECT l_orderkey, CAST(floor(l_extendedprice / 1000) AS BIGINT) AS x, CAST(ceil(l_quantity / 7) AS BIGINT) AS y FROM lineitem"),
    "op_fn_math_pow": (exprs("lineitem", "l_orderkey", "CAST(pow(l_quantity, 2) AS BIGINT) AS x"), "SELECT l_orderkey, CAST(pow(l_quantity, 2) AS BIGINT) AS x FROM lineitem"),
    "op_fn_math_log": (exprs("part", "p_partkey", "round(ln(p_retailprice), 6) AS x"), "SELECT p_partkey, round(ln(p_retailprice), 6) AS x FROM part"),
    "op_fn_math_pmod": (exprs("customer", "c_custkey", "pmod(CAST(c_acctbal AS BIGINT), 7) AS x"), "SELECT c_custkey, ((CAST(trunc(c_acctbal) AS BIGINT) % 7) + 7) % 7 AS x FROM customer"),
    "op_fn_math_width_bucket": (exprs("lineitem", "l_orderkey", "width_bucket(l_quantity, 0, 50, 5) AS x"), "SELECT l_orderkey, CASE WHEN l_quantity < 0 THEN 0 WHEN l_quantity >= 50 THEN 6 ELSE CAST(floor(l_quantity / 10) AS BIGINT) + 1 END AS x FROM lineitem"),
    "op_fn_math_greatest": (exprs("lineitem", "l_orderkey", "greatest(l_discount, l_tax) AS x", "least(l_discount, l_tax) AS y"), "SELECT l_orderkey, greatest(l_discount, l_tax) AS x, least(l_discount, l_tax) AS y FROM lineitem"),
    "op_fn_math_try_divide": (exprs("lineitem", "l_orderkey", "try_divide(l_extendedprice, l_discount) AS x"), "SELECT l_orderkey, l_extendedprice / nullif(l_discount, 0) AS x FROM lineitem"),
    "op_fn_array_transform": (exprs("embeddings", "vec_id", "CAST(size(transform(embedding, x -> x * 2)) AS BIGINT) AS n", "CAST(transform(embedding, x -> x * 2)[0] AS DOUBLE) AS x"), "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS n, CAST(list_transform(embedding, lambda x: x * 2)[1] AS DOUBLE) AS x FROM embeddings"),
    "op_fn_array_filter": (exprs("embeddings", "vec_id", "CAST(size(filter(embedding, x -> x > 0)) AS BIGINT) AS n"), "SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS n FROM embeddings"),
    "op_fn_array_exists": (exprs("embeddings", "vec_id", "exists(embedding, x -> x > 0.25) AS b"), "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0.25)) > 0 AS b FROM embeddings"),
    "op_fn_array_aggregate": (exprs("embeddings", "vec_id", "aggregate(embedding, CAST(0 AS BIGINT), (a, x) -> a + CAST(floor(x * CAST(1000 AS FLOAT)) AS BIGINT)) AS s"), "SELECT vec_id, CAST(list_sum(list_transform(embedding, lambda x: CAST(floor(x * 1000) AS BIGINT))) AS BIGINT) AS s FROM embeddings"),
    "op_fn_array_zip_with": (exprs("embeddings", "vec_id", "CAST(size(filter(zip_with(embedding, reverse(embedding), (x, y) -> x > y), b -> b)) AS BIGINT) AS n"), "SELECT vec_id, CAST(len(list_filter(list_zip(embedding, list_reverse(embedding)), lambda p: p[1] > p[2])) AS BIGINT) AS n FROM embeddings"),
    "op_fn_array_sort": (exprs("embeddings", "vec_id", "sort_array(embedding)[0] AS lo"), "SELECT vec_id, list_sort(embedding)[1] AS lo FROM embeddings"),
    "op_fn_array_slice": (exprs("embeddings", "vec_id", "slice(embedding, 2, 3)[2] AS x"), "SELECT vec_id, embedding[2:4][3] AS x FROM embeddings"),
    "op_fn_array_intersect": (exprs("part", "p_partkey", "CAST(size(array_intersect(split(p_name, ' '), split('red blue green small large', ' '))) AS BIGINT) AS n"), "SELECT p_partkey, CAST(len(list_intersect(string_split(p_name, ' '), string_split('red blue green small large', ' '))) AS BIGINT) AS n FROM part"),
    "op_fn_array_explode": (exprs("part", "p_partkey", "explode(split(p_name, ' ')) AS word"), "SELECT p_partkey, unnest(string_split(p_name, ' ')) AS word FROM part"),
    "op_fn_array_posexplode": (exprs("embeddings", "vec_id", "posexplode(slice(embedding, 1, 4)) AS (pos, x)"), "SELECT vec_id, CAST(unnest(range(4)) AS INTEGER) AS pos, unnest(embedding[1:4]) AS x FROM embeddings"),
    "op_fn_map_from_arrays": (lambda s, d: baskets(s, d).groupBy("tid").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("item", "price")))).alias("m")).select("tid", F.size("m").cast("long").alias("n"), F.element_at(F.array_sort(F.map_keys("m")), 1).alias("first_item")), f"WITH {BASKETS_SQL} SELECT tid, count(*) AS n, min(item) AS first_item FROM tx GROUP BY tid"),
    "op_fn_map_filter": (lambda s, d: baskets(s, d).groupBy("tid").agg(F.map_from_entries(F.collect_list(F.struct("item", "price"))).alias("m")).select("tid", F.size(F.map_filter("m", lambda k, v: v > 5_000_000)).cast("long").alias("n")), f"WITH {BASKETS_SQL} SELECT tid, count(*) FILTER (price > 5000000) AS n FROM tx GROUP BY tid"),
    "op_fn_map_transform_values": (lambda s, d: baskets(s, d).groupBy("tid").agg(F.map_from_entries(F.collect_list(F.struct("item", "price"))).alias("m")).select("tid", F.array_max(F.map_values(F.transform_values("m", lambda k, v: v * 2))).alias("top")), f"WITH {BASKETS_SQL} SELECT tid, max(price * 2) AS top FROM tx GROUP BY tid"),
    "op_fn_map_entries": (lambda s, d: baskets(s, d).groupBy("tid").agg(F.map_from_entries(F.collect_list(F.struct("item", "price"))).alias("m")).select("tid", F.explode(F.map_entries("m")).alias("e")).select("tid", F.col("e.key").alias("item"), F.col("e.value").alias("price")), f"WITH {BASKETS_SQL} SELECT tid, item, price FROM tx"),
    "op_fn_map_lookup": (lambda s, d: baskets(s, d).groupBy("tid").agg(F.map_from_entries(F.collect_list(F.struct("item", "price"))).alias("m")).select("tid", F.try_element_at("m", F.lit("Brand#1")).alias("price")), f"WITH {BASKETS_SQL} SELECT tid, max(price) FILTER (item = 'Brand#1') AS price FROM tx GROUP BY tid"),
    "op_fn_json_get": (exprs("events", "event_id", "CAST(get_json_object(props, '$.k') AS BIGINT) AS k"), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events"),
    "op_fn_json_from": (exprs("events", "event_id", "from_json(props, 'k BIGINT').k AS k"), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events"),
    "op_fn_json_to": (exprs("nation", "n_nationkey", "to_json(named_struct('name', n_name, 'region', n_regionkey)) AS j"), "SELECT n_nationkey, CAST(to_json({'name': n_name, 'region': n_regionkey}) AS VARCHAR) AS j FROM nation"),
    "op_fn_json_variant": (exprs("events", "event_id", "variant_get(parse_json(props), '$.k', 'bigint') AS k"), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events"),
    "op_fn_bit_count": (exprs("orders", "o_orderkey", "CAST(bit_count(o_orderkey) AS BIGINT) AS n"), "SELECT o_orderkey, CAST(bit_count(o_orderkey) AS BIGINT) AS n FROM orders"),
    "op_fn_bit_shift": (exprs("orders", "o_orderkey", "shiftleft(o_orderkey, 3) AS l", "shiftright(o_orderkey, 2) AS r"), "SELECT o_orderkey, o_orderkey << 3 AS l, o_orderkey >> 2 AS r FROM orders"),
    "op_fn_bit_and_or": (exprs("orders", "o_orderkey", "o_orderkey & 12 AS a", "o_orderkey | 3 AS o", "o_orderkey ^ 5 AS x"), "SELECT o_orderkey, o_orderkey & 12 AS a, o_orderkey | 3 AS o, xor(o_orderkey, 5) AS x FROM orders"),
    "op_fn_cond_when": (exprs("orders", "o_orderkey", "CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS x"), "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS x FROM orders"),
    "op_fn_cond_coalesce": (exprs("orders", "o_orderkey", "coalesce(nullif(o_orderstatus, 'F'), 'none') AS x"), "SELECT o_orderkey, coalesce(nullif(o_orderstatus, 'F'), 'none') AS x FROM orders"),
    "op_fn_cond_nullif": (exprs("orders", "o_orderkey", "nullif(o_orderstatus, 'O') AS x"), "SELECT o_orderkey, nullif(o_orderstatus, 'O') AS x FROM orders"),
    "op_fn_hash_xxhash64": (exprs("region", "r_regionkey", "xxhash64(r_name) AS h"), None),
    "op_fn_hash_md5": (exprs("region", "r_regionkey", "md5(r_name) AS h", "sha2(r_name, 256) AS s"), "SELECT r_regionkey, md5(r_name) AS h, sha256(r_name) AS s FROM region"),
    # --- subqueries
    "op_sub_scalar": (_sql("SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT max(o_totalprice) * 0.9 FROM orders)", "orders"), "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT max(o_totalprice) * 0.9 FROM orders)"),
    "op_sub_correlated": (_sql("SELECT o_orderkey FROM orders o WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)", "orders"), "SELECT o_orderkey FROM orders o WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)"),
    "op_sub_exists": (_sql("SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity = 50)", "orders", "lineitem"), "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity = 50)"),
    "op_sub_in": (_sql("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL AND o_totalprice > 100000)", "customer", "orders"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL AND o_totalprice > 100000)"),
    "op_sub_cte": (_sql("WITH x AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) SELECT n, count(*) AS customers FROM x GROUP BY n", "orders"), "WITH x AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) SELECT n, count(*) AS customers FROM x GROUP BY n"),
    "op_sub_recursive_cte": (_sql("WITH RECURSIVE masks(mask) AS (SELECT 0 UNION ALL SELECT mask + 1 FROM masks WHERE mask < 15) SELECT mask, CAST(bit_count(mask) AS BIGINT) AS dims FROM masks"), "SELECT CAST(range AS INTEGER) AS mask, CAST(bit_count(range) AS BIGINT) AS dims FROM range(16)"),
    # --- user functions
    "op_udf_scalar_arrow": (udf_mask, "SELECT CAST(range AS INTEGER) AS mask, array_to_string(list_filter([CASE WHEN range & 8 > 0 THEN 'c_region' END, CASE WHEN range & 4 > 0 THEN 's_region' END, CASE WHEN range & 2 > 0 THEN 'ptype' END, CASE WHEN range & 1 > 0 THEN 'ship_year' END], lambda x: x IS NOT NULL), ',') AS dims FROM range(16)"),
    "op_udf_grouped_agg": (udf_topk, f"WITH {SALES_SQL} SELECT c_region, ptype, CAST(sum(cents) AS DOUBLE) / 100 AS topk FROM (SELECT c_region, ptype, cents, row_number() OVER (PARTITION BY c_region, ptype ORDER BY cents DESC) AS r FROM sales10) WHERE r <= 100 GROUP BY 1, 2"),
    "op_udtf_cell_neighbours": (udtf_neighbours, None),
    "op_udf_apply_in_pandas": (apply_pandas, "SELECT event_type, max(CAST(round(value * 100) AS BIGINT)) - min(CAST(round(value * 100) AS BIGINT)) AS spread FROM events GROUP BY 1"),
    "op_udf_sql_registered": (udf_sql, "SELECT l_orderkey, max(l_quantity) / min(l_quantity) AS change FROM lineitem GROUP BY 1"),
    # --- streams
    "op_stream_tumbling": (_stream(_day, "complete"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS cnt, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS sum FROM events GROUP BY 1, 2"),
    "op_stream_sliding": (_stream(_sliding, "complete"), "SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS cnt, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS sum FROM (SELECT *, unnest([time_bucket(INTERVAL 3 HOUR, ts), time_bucket(INTERVAL 3 HOUR, ts) - INTERVAL 3 HOUR]) AS s FROM events) GROUP BY 1"),
    "op_stream_session": (_stream(_session, "complete"), "SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS cnt FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s"),
    "op_stream_dedup": (_stream(_dedup), "SELECT DISTINCT event_id, event_type FROM events"),
    "op_stream_static_join": (_stream(_static), "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey"),
    "op_stream_interval_join": (_stream(_interval), "SELECT a.user_id, a.event_id AS click, b.event_id AS buy FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR"),
    "op_stream_late_drop": (_stream(lambda s, e, d: windows.window_cells(e, late="0 seconds").select(stamp("start").alias("start"), "event_type", "cnt")), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS cnt FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) GROUP BY 1, 2"),
    "op_stream_foreach_batch": (stream_foreach_batch, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS cnt, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS sum FROM events GROUP BY 1, 2"),
    "op_stream_stateful": (_stream(_stateful), """WITH w AS (SELECT event_type, date_trunc('day', ts) AS s, count(*) AS cnt, sum(CAST(round(value * 100) AS BIGINT)) AS total FROM events GROUP BY 1, 2), x AS (
  SELECT event_type, s, CAST(total AS DOUBLE) / cnt AS m, lag(CAST(total AS DOUBLE) / cnt) OVER o AS p_m, max(s) OVER (PARTITION BY event_type) AS open FROM w WINDOW o AS (PARTITION BY event_type ORDER BY s))
SELECT event_type, strftime(s, '%Y-%m-%d %H:%M:%S') AS start, m, p_m, m / p_m AS gradient FROM x WHERE m >= 1.1 * p_m AND s < open"""),
    # --- sampling, observation, SQL
    "op_sample_fraction": (q("lineitem", lambda t: t.select("l_orderkey").sample(0.1, 7)), None),
    "op_sample_stratified": (q("lineitem", lambda t: t.select("l_orderkey", "l_returnflag").sampleBy("l_returnflag", {"A": 0.2, "R": 0.1}, 7)), None),
    "op_observe_metrics": (observe_metrics, "SELECT count(*) AS n FROM lineitem"),
    "op_explain_plan": (explain_plan, None),
    "op_sql_mine": (sql_mine, f"WITH {SALES_SQL}, c AS (SELECT coalesce(c_region, '*') AS a, coalesce(ptype, '*') AS b, CAST(sum(cents) AS DOUBLE) / count(*) AS m FROM sales10 GROUP BY CUBE(c_region, ptype) HAVING count(*) >= 100), x AS (SELECT CASE WHEN g.a IN ('*', p.a) AND g.b IN ('*', p.b) AND (g.a <> p.a OR g.b <> p.b) THEN 'ancestor' WHEN p.a IN ('*', g.a) AND p.b IN ('*', g.b) AND (g.a <> p.a OR g.b <> p.b) THEN 'descendant' WHEN g.a <> '*' AND p.a <> '*' AND g.a <> p.a AND g.b = p.b THEN 'sibling' WHEN g.b <> '*' AND p.b <> '*' AND g.b <> p.b AND g.a = p.a THEN 'sibling' END AS relation FROM c g, c p WHERE p.a = 'ASIA' AND g.m >= 1.0 * p.m) SELECT relation, count(*) AS n FROM x WHERE relation IS NOT NULL GROUP BY 1"),
}
