"""Readers and writers of file formats, with round trips in a shared folder."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lineage import shared_folder


def scratch(spark: SparkSession) -> str:
    """A new folder below the checkpoint folder, which all executors share."""
    return f"{shared_folder(spark)}/scratch-{uuid.uuid4().hex}"


def save(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None, mode: str = "overwrite", **options) -> None:
    writer = df.write.mode(mode).format(fmt).options(**options)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def roundtrip(df: DataFrame, fmt: str, path: str | None = None, **options) -> DataFrame:
    """Write and read back with the schema declared, never inferred."""
    path = path or scratch(df.sparkSession)
    save(df, path, fmt, **options)
    reader = df.sparkSession.read.format(fmt).options(**options)
    return (reader if fmt in ("parquet", "orc") else reader.schema(df.schema)).load(path)


def text_lines(df: DataFrame, columns: list[str], path: str | None = None) -> DataFrame:
    """Rows as tab-joined lines of text, read back and split."""
    path = path or scratch(df.sparkSession)
    df.select(F.concat_ws("\t", *[F.col(c).cast("string") for c in columns]).alias("value")).write.mode("overwrite").text(path)
    parts = F.split("value", "\t")
    return df.sparkSession.read.text(path).select(*[parts[i].alias(c) for i, c in enumerate(columns)])


def save_bucketed(df: DataFrame, name: str, buckets: int, keys: list[str]) -> DataFrame:
    """A table bucketed and sorted by ``keys``: joins and group-bys on them need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
    return df.sparkSession.table(name)


def jdbc_options(url: str, table: str, column: str, low: int, high: int, partitions: int, fetch: int = 10_000) -> dict[str, str]:
    """Options of a partitioned JDBC read (``spark.read.format('jdbc').options(**...)``)."""
    return {"url": url, "dbtable": table, "partitionColumn": column, "lowerBound": str(low), "upperBound": str(high), "numPartitions": str(partitions), "fetchsize": str(fetch)}
