"""Shared helpers: table access, Arrow batch sizing, lineage cuts and rank assignment without a task per group."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Rows handed to Python at once; texts may be long, so batches are short.
ARROW_ROWS = 256
ARROW_BYTES = 16 << 20

#: Bits of a hash filter (bitmaps of the engine, BITMAP bits each) for a value, and the most in all: 8 MB, however many values there are.
FILTER_BITS, MOST_FILTER_BITS, BITMAP = 16, 1 << 26, 1 << 15

#: White space of the word definition used by every operator: space and \t \n \v \f \r.
WORD = "[^\\x20\\x09-\\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def short_batches(spark: SparkSession) -> None:
    """Bound the memory of a Python worker: at most ARROW_ROWS rows and ARROW_BYTES bytes of text in a batch.

    These are runtime settings of the session, read when a plan runs; they are only ever lowered.
    """
    for key, limit in (("spark.sql.execution.arrow.maxRecordsPerBatch", ARROW_ROWS), ("spark.sql.execution.arrow.maxBytesPerBatch", ARROW_BYTES)):
        now = spark.conf.get(key, None)
        try:
            value = int(now) if now is not None else 0
        except ValueError:  # a size with a unit
            value = 0
        if value <= 0 or value > limit:
            spark.conf.set(key, str(limit))


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder of the session. A temporary one is made only for a local master (tests): on a cluster every executor would write
    it to its own disk, so there it is an error."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
        if not folder:
            if not sc.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            folder = tempfile.mkdtemp(prefix="checkpoints")
        sc.setCheckpointDir(folder)
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` as a table in the shared checkpoint folder and read it back.

    A table has true sizes. A checkpointed frame keeps the estimates of its plan, which joins multiply: in a loop they grow without bound.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/cut-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.parquet(path)


def maybe_among(df: DataFrame, key: Column, hashes: DataFrame) -> DataFrame:
    """``df`` with ``_maybe``: false if the 64-bit hash ``key`` of a row is surely not in the one column of ``hashes`` (a table), else true.

    A filter of bounded size goes to every task, so that wide rows which a join would drop, or keep, need no shuffle. It decides
    nothing by itself: rows that may be among the hashes (all of them, where the filter is too small) take the exact join.
    """
    (name,) = hashes.columns
    wanted, bits = FILTER_BITS * hashes.count(), BITMAP
    while bits < wanted and bits < MOST_FILTER_BITS:
        bits *= 2

    def slot(h: Column) -> list[Column]:
        at = F.pmod(h, F.lit(bits))
        return [F.shiftright(at, 15).cast("int").alias("_bucket"), at.bitwiseAND(F.lit(BITMAP - 1)).alias("_pos")]

    # dealt by bucket first: a partial aggregate would send a bitmap from every task
    maps = cut(hashes.select(*slot(F.col(name))).repartition("_bucket").groupBy("_bucket").agg(F.bitmap_construct_agg("_pos").alias("_bits")))
    bucket, pos = slot(key)
    byte = F.conv(F.hex(F.substr("_bits", F.shiftright("_pos", 3).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    seen = F.coalesce(F.getbit(byte, F.col("_pos").bitwiseAND(F.lit(7)).cast("int")) == 1, F.lit(False))
    return df.select("*", bucket, pos).join(F.broadcast(maps), "_bucket", "left").withColumn("_maybe", seen).drop("_bucket", "_pos", "_bits")


def copies(df: DataFrame, block: int = 1 << 16) -> DataFrame:
    """Rows of a narrow ``df`` with ``_copy``, which tells equal rows apart (0, 1, ...): the same on every run, and no task holds all copies of a row."""
    cols = df.columns
    counted = df.groupBy(*cols).agg(F.count("*").alias("_n"))
    blocks = counted.withColumn("_b", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("_n") - 1) / block).cast("long"))))
    # blocks of a much repeated row go to different tasks
    spread = blocks.filter(F.col("_n") > block).repartition(*cols, "_b").unionByName(blocks.filter(F.col("_n") <= block))
    last = F.least(F.lit(block), F.col("_n") - F.col("_b") * block) - 1
    single = spread.select(*cols, "_b", F.explode(F.sequence(F.lit(0).cast("long"), last.cast("long"))).alias("_i"))
    return single.select(*cols, (F.col("_b") * block + F.col("_i")).alias("_copy"))


def ranked(df: DataFrame, group: list[str], key: Column, tie: list[Column], chunks: int, name: str) -> DataFrame:
    """0-based gapless position of each row in its group, in the order of a hash ``key``, without one task per group.

    A group is cut into ``chunks`` ranges of the hash; rows are numbered inside (group, chunk) and shifted by the number of rows of the
    chunks before. A hot group thus spreads over ``chunks`` window partitions. Only counts per (group, chunk) meet per group.
    """
    width = (1 << 62) // chunks + 1
    keyed = df.withColumn("_k", key).withColumn("_c", F.floor((F.shiftright("_k", 1) + F.lit(1 << 62)) / F.lit(2 * width)).cast("int"))
    counts = keyed.groupBy(*group, "_c").agg(F.count("*").alias("_n"))
    before = Window.partitionBy(*group).orderBy("_c").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*[F.col(g).alias(f"_g{i}") for i, g in enumerate(group)], F.col("_c").alias("_oc"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_o"))
    inside = Window.partitionBy(*group, "_c").orderBy("_k", *tie)
    numbered = keyed.withColumn("_r", F.row_number().over(inside) - 1)
    on = F.col("_c") == F.col("_oc")
    for i, g in enumerate(group):
        on = on & F.col(g).eqNullSafe(F.col(f"_g{i}"))
    joined = numbered.join(offsets, on, "left")
    return joined.withColumn(name, (F.col("_o") + F.col("_r")).cast("long")).drop("_k", "_c", "_oc", "_o", "_r", *[f"_g{i}" for i in range(len(group))])
