"""Cutting the lineage of iterative plans in the shared checkpoint folder, so that lost executors cost no more than their own step."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names. A temporary one is made only for a local master (tests, a laptop); on a cluster executors
    would write it to their own disks, so there it is an error."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
        if not folder:
            if not sc.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            folder = tempfile.mkdtemp(prefix="cellshift-checkpoints")
            atexit.register(shutil.rmtree, folder, True)
        sc.setCheckpointDir(folder)
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` as a table in the shared folder and read it back.

    A table has true sizes, so the next join is planned on facts. A checkpointed frame keeps the estimates of its plan instead, which joins
    multiply from level to level.
    """
    path = f"{shared_folder(df.sparkSession)}/cut-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def cut_counted(df: DataFrame, *counts: Column) -> tuple[DataFrame, dict]:
    """``cut``, and aggregates of the rows that are taken while they are written."""
    seen = Observation()
    table = cut(df.observe(seen, *counts))
    return table, seen.get


def remove_cuts(spark: SparkSession) -> None:
    """Delete the tables that this session has cut; frames that read them can no longer be used."""
    folder = spark.sparkContext.getCheckpointDir()
    if folder is None:
        return
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    fs = path.getFileSystem(spark._jsc.hadoopConfiguration())
    for f in fs.listStatus(path):
        if f.getPath().getName().startswith(("cut-", "scratch-")):
            fs.delete(f.getPath(), True)
