"""Synthetic base tables with planted changes: runs of rows share some of their values and a measure mean, and some rows are noise.

Every value is a hash of (seed, row, column) or (seed, run, column), so a table of any size is generated in parallel, the same every time.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

MEASURE_RANGE = (100.0, 1000.0)


def _unit(*parts) -> Column:
    """Uniform number in [0, 1) from a hash."""
    return F.shiftrightunsigned(F.xxhash64(*[p if isinstance(p, Column) else F.lit(p) for p in parts]), 11) / float(1 << 53)


def generate_cells(spark: SparkSession, n: int, m: int = 10, card: int = 10, m_min: float = MEASURE_RANGE[0], m_max: float = MEASURE_RANGE[1], repeat: int = 200, noise: float = 0.2, seed: int = 1, spread: float = 0.05, integer: bool = True) -> DataFrame:
    """Columns ``d1 .. dm`` (1 .. card) and ``measure`` of ``n`` rows.

    Runs have a uniform length below ``repeat``. They are cut from blocks of ``repeat`` rows at a hashed place, which gives lengths with that
    range and mean and needs no sequential pass. A run fixes a random number of random dimensions; its measure is normal around a mean
    uniform in the range, with ``spread`` of the range as deviation. A ``noise`` share of rows is uniform in everything.
    """
    block = F.floor(F.col("id") / repeat)
    place = F.floor(_unit(seed, "cut", block) * repeat)
    run = 2 * block + (F.col("id") % repeat >= place).cast("int")
    rows = spark.range(n).withColumn("run", run.cast("long")).withColumn("noisy", _unit(seed, "noise", F.col("id")) < noise)
    fixed = F.floor(_unit(seed, "fixed", F.col("run")) * m)
    dims = []
    for i in range(1, m + 1):
        # the run's dimensions are those with the smallest hashes
        own = _unit(seed, "order", F.col("run"), i)
        smaller = sum((_unit(seed, "order", F.col("run"), j) < own).cast("int") for j in range(1, m + 1) if j != i)
        of_run = F.floor(_unit(seed, "value", F.col("run"), i) * card)
        of_row = F.floor(_unit(seed, "free", F.col("id"), i) * card)
        dims.append((F.when(~F.col("noisy") & (smaller < fixed), of_run).otherwise(of_row) + 1).cast("int").alias(f"d{i}"))
    mean = m_min + _unit(seed, "mean", F.col("run")) * (m_max - m_min)
    normal = F.sqrt(-2 * F.log(1 - _unit(seed, "n1", F.col("id")))) * F.cos(2 * F.pi() * _unit(seed, "n2", F.col("id")))
    value = F.when(F.col("noisy"), m_min + _unit(seed, "noisy", F.col("id")) * (m_max - m_min)).otherwise(mean + normal * spread * (m_max - m_min))
    value = F.greatest(F.lit(0.0), value)
    return rows.select(*dims, (F.round(value * 100).cast("long") if integer else value).alias("measure"))


def cell_generator() -> type[DataSource]:
    """A Python data source of uniform rows: register it, then ``spark.read.format("cell_generator").option("n", 1000).load()``. Its classes are
    defined here in whole, so that workers need no import of this package."""

    class CellReader(DataSourceReader):
        def __init__(self, options):
            self.n, self.m, self.card = int(options.get("n", 1000)), int(options.get("m", 4)), int(options.get("card", 10))
            self.seed, self.parts = int(options.get("seed", 1)), int(options.get("partitions", 4))

        def partitions(self):
            return [InputPartition(i) for i in range(self.parts)]

        def read(self, partition):
            import random

            rng = random.Random(f"{self.seed}-{partition.value}")
            for _ in range(partition.value, self.n, self.parts):
                yield tuple(rng.randint(1, self.card) for _ in range(self.m)) + (rng.randint(10_000, 100_000),)

    class CellGenerator(DataSource):
        @classmethod
        def name(cls) -> str:
            return "cell_generator"

        def schema(self) -> str:
            m = int(self.options.get("m", 4))
            return ", ".join([*[f"d{i} int" for i in range(1, m + 1)], "measure long"])

        def reader(self, schema) -> DataSourceReader:
            return CellReader(self.options)

    return CellGenerator
