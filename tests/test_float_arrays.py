"""Arithmetic on arrays of floats stays in floats, as in the SQL twins."""

import duckdb

from cellshift.plans.catalog_surface import SURFACE


def test_array_aggregate_at_the_edge_of_a_float(spark, tmp_path):
    """-0.061 is a little less as a float: times 1000 it is -61 in floats and below -61 in doubles."""
    build, sql = SURFACE["op_fn_array_aggregate"]
    spark.createDataFrame([(1, [-0.061, 0.5], 0), (2, [0.0319999, 0.25], 0)], "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet'")
    assert sorted(map(tuple, build(spark, str(tmp_path)).collect())) == sorted(con.sql(sql).fetchall())
