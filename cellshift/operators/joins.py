"""Joins that Spark has no operator for: as-of, interval and range joins by equi-joins and windows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, on: str, by: list[str], value: str, name: str) -> DataFrame:
    """Each left row with the ``value`` of the last right row of its group at or before it: one union, one window, no pair expansion.

    At equal times right rows count as earlier. The window sorts by (group, time), so a group is one task: give it a finer group if one is hot.
    """
    a = left.withColumn("_side", F.lit(1)).withColumn("_v", F.lit(None).cast(dict(right.dtypes)[value]))
    b = right.select(*[F.col(x) for x in by], F.col(on), F.lit(0).alias("_side"), F.col(value).alias("_v"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(*by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(name, F.last("_v", ignorenulls=True).over(w)).filter("_side = 1").drop("_side", "_v")


def range_join(points: DataFrame, ranges: DataFrame, x: str, low: str, high: str, width: float) -> DataFrame:
    """Points inside [low, high] of ranges: both fall into bands of ``width`` and meet in an equi-join; the residual test is exact."""
    a = points.withColumn("_band", F.floor(F.col(x) / width))
    b = ranges.withColumn("_band", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return a.join(b, "_band").filter((F.col(x) >= F.col(low)) & (F.col(x) <= F.col(high))).drop("_band")


def interval_join(left: DataFrame, right: DataFrame, keys: list[str], lt: str, rt: str, seconds: int) -> DataFrame:
    """Pairs of equal keys where the right time lies within ``seconds`` after the left one; time bands keep a hot key's pairs apart."""
    sec = lambda c: F.unix_timestamp(F.col(c).cast("timestamp"))
    a = left.withColumn("_band", F.floor(sec(lt) / seconds)).withColumn("_band", F.explode(F.array(F.col("_band"), F.col("_band") + 1)))
    b = right.withColumn("_band", F.floor(sec(rt) / seconds))
    gap = sec(rt) - sec(lt)
    return a.join(b, [*keys, "_band"]).filter((gap >= 0) & (gap <= seconds)).drop("_band")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int, how: str = "inner") -> DataFrame:
    """Join a large side with hot keys to a side of few rows a key: the large side is dealt over ``salts``, the other repeated."""
    a = left.withColumn("_salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))
    b = right.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return a.join(b, [key, "_salt"], how).drop("_salt")


def salted_count(df: DataFrame, key: Column, salts: int, name: str = "n") -> DataFrame:
    """Two-step count of a hot key: by (key, salt), then by key."""
    first = df.select(key.alias("key"), (F.monotonically_increasing_id() % salts).alias("_salt")).groupBy("key", "_salt").agg(F.count("*").alias("_n"))
    return first.groupBy("key").agg(F.sum("_n").alias(name))
