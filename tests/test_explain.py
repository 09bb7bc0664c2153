"""The plan query runs the plan it shows: the rows are those of the given table."""

import pytest
from pyspark.sql import functions as F

from cellshift.plans.catalog_surface import SURFACE
from cellshift.plans.mining_sql import plan_operators
from tests.conftest import SF


def shown(df):
    return {r["operator"]: (r["n"], r["rows"]) for r in df.collect()}


def test_explained_plan_reads_its_table(spark):
    got = shown(SURFACE["op_explain_plan"][0](spark, SF))
    line = spark.read.parquet(f"{SF}/lineitem.parquet")
    kept = line.filter("l_quantity > 49")
    assert got["Scan parquet"] == (1, line.count()) and got["Filter"] == (1, kept.count())
    assert got["HashAggregate"] == (2, got["Exchange"][1] + kept.select("l_orderkey").distinct().count())
    assert {k: n for k, (n, _) in got.items()} == {"AdaptiveSparkPlan": 1, "Exchange": 1, "Filter": 1, "HashAggregate": 2, "Project": 1, "Scan parquet": 1}


@pytest.mark.parametrize("adaptive", ["true", "false"])
def test_rows_of_a_plan_are_those_of_one_run(spark, adaptive):
    """Broadcasts and subqueries are part of the plan; what ran before does not count."""
    spark.conf.set("spark.sql.adaptive.enabled", adaptive)
    try:
        n, r = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("nation", "region"))
        n.createOrReplaceTempView("explained")
        df = n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).filter("n_nationkey < (SELECT max(n_nationkey) FROM explained)")
        df.count()
        got = [shown(plan_operators(df)) for _ in range(2)]
        assert got[0] == got[1] and got[0]["BroadcastHashJoin"] == (1, 24) and got[0]["BroadcastExchange"] == (1, 5) and got[0]["Scan parquet"] == (3, 25 + 5 + 25)
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
