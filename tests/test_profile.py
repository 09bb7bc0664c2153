"""The profile is that of the given sales, not of made-up rows."""

from cellshift.plans.catalog_methods import METHODS
from tests.conftest import SF


def test_profile_reads_the_given_tables(spark):
    got = METHODS["generator_profile"][0](spark, SF).first()
    assert got["rows"] == spark.read.parquet(f"{SF}/lineitem.parquet").count()
    assert [got[f"card{i}"] for i in range(1, 11)] == [2, 3, 3, 5, 5, 5, 5, 6, 7, 7]
