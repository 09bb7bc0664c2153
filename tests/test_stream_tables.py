"""Streams land in files that executors write: no row of theirs reaches the driver, and all files of a table count."""

from cellshift.plans.catalog_surface import SURFACE, _static
from cellshift.plans.mining_sql import formatted_plan
from cellshift.streaming.windows import event_stream
from tests.conftest import SF


def plan(df):
    return df._jdf.queryExecution().analyzed().toString()


def test_memory_sink_rows_stay_with_executors(spark):
    df = SURFACE["op_sink_memory"][0](spark, SF)
    assert "MemoryPlan" not in plan(df) and "parquet" in plan(df)
    assert df.count() == df.distinct().count() == spark.read.parquet(f"{SF}/events.parquet").count()


def test_stream_dedup_of_several_files_loses_no_late_row(spark, tmp_path):
    """A table of several files, the latest events first: none may count as late."""
    e = spark.read.parquet(f"{SF}/events.parquet")
    e.repartitionByRange(4, e.ts.desc()).write.parquet(f"{tmp_path}/events.parquet")
    df = SURFACE["op_stream_dedup"][0](spark, str(tmp_path))
    assert "MemoryPlan" not in plan(df)
    assert df.count() == e.count() and df.exceptAll(e.select("event_id", "event_type")).count() == 0


def test_stream_static_join_rows_stay_with_executors(spark):
    df = SURFACE["op_stream_static_join"][0](spark, SF)
    users, customers = spark.read.parquet(f"{SF}/events.parquet"), spark.read.parquet(f"{SF}/customer.parquet")
    assert "MemoryPlan" not in plan(df) and df.count() == users.join(customers, users.user_id == customers.c_custkey).count()


def test_stream_static_join_broadcasts_no_table(spark):
    """The static side grows with the data, so no size of it may be gathered on the driver."""
    text = formatted_plan(_static(spark, event_stream(spark, SF), SF))
    assert "SortMergeJoin" in text and "Broadcast" not in text


def test_complete_results_are_files_of_the_last_batch(spark):
    df = SURFACE["op_stream_session"][0](spark, SF)
    assert "MemoryPlan" not in plan(df) and df.agg({"cnt": "sum"}).first()[0] == spark.read.parquet(f"{SF}/events.parquet").count()


def test_complete_result_of_no_event(spark, tmp_path):
    spark.read.parquet(f"{SF}/events.parquet").limit(0).write.parquet(f"{tmp_path}/events.parquet")
    assert SURFACE["op_stream_session"][0](spark, str(tmp_path)).count() == 0
