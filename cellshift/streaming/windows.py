"""Streams: summaries of window cells, and gradients between a window and the one before."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.constraints import Gradient


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int | None = None) -> DataFrame:
    """The events as a stream, all there is in one batch unless ``files_per_trigger`` cuts it (then a file's events may come late after those of
    another); their clock has no zone, so it is read as session time."""
    path = f"{sf_dir}/events.parquet"
    reader = spark.readStream.schema(spark.read.parquet(path).schema)
    raw = (reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader).parquet(f"{path[:-1]}[t]")  # a pattern: a stream of a plain path must be a folder
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def window_cells(events: DataFrame, width: str = "1 day", late: str = "2 hours", slide: str | None = None, keys: tuple[str, ...] = ("event_type",)) -> DataFrame:
    """Cells of time windows and keys with a mergeable summary in exact cents; works on streams and on tables."""
    x = F.round(F.col("value") * 100).cast("long")
    source = events.withWatermark("ts", late) if events.isStreaming else events
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    grouped = source.groupBy(w.alias("w"), *keys).agg(F.count("*").alias("cnt"), F.sum(x).alias("sum"), F.min(x).alias("mn"), F.max(x).alias("mx"))
    return grouped.select(F.col("w.start").alias("start"), *keys, "cnt", "sum", "mn", "mx")


def window_gradients(cells: DataFrame, grad: Gradient, k: int = 1, keys: tuple[str, ...] = ("event_type",)) -> DataFrame:
    """Each window against the previous one of its key (a sibling along time): means that pass the gradient, both with at least k units."""
    before = Window.partitionBy(*keys).orderBy("start")
    m = F.col("sum").cast("double") / F.col("cnt")
    rows = cells.filter(F.col("cnt") >= k).withColumn("m", m).withColumn("p_start", F.lag("start").over(before)).withColumn("p_m", F.lag("m").over(before))
    return rows.filter(F.col("p_m").isNotNull() & grad.test(F.col("m"), F.col("p_m"))).select(*keys, "start", "p_start", "cnt", "m", "p_m", grad.value(F.col("m"), F.col("p_m")).alias("gradient"))


def run_to_table(stream: DataFrame, path: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over all it has now into files below ``path``, which executors write, and return them as a table: no row reaches the driver.

    ``append`` uses the file sink. A ``complete`` result comes whole with every batch: each is written as a folder of its own, the last is the table.
    """
    spark = stream.sparkSession
    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint or f"{path}-state")
    if mode == "append":
        writer.format("parquet").start(path).awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    last = []

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")
        last[:] = [batch_id]

    writer.foreachBatch(put).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/batch={last[0]}") if last else spark.createDataFrame([], stream.schema)


def merge_batches(stream: DataFrame, path: str, keys: list[str], checkpoint: str | None = None) -> DataFrame:
    """Merge mergeable summaries batch by batch: every micro-batch is written as its own partition (so a replay overwrites itself), and the
    running cells are their merge on read."""
    spark = stream.sparkSession

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    writer = stream.writeStream.foreachBatch(put).outputMode("update").trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    writer.start().awaitTermination()
    parts = spark.read.option("basePath", path).parquet(path)
    last = Window.partitionBy(*keys).orderBy(F.desc("batch"))
    # update mode repeats a group whenever it changes: its latest row holds the merged summary
    return parts.withColumn("_r", F.row_number().over(last)).filter("_r = 1").drop("_r", "batch")


def stateful_gradients(events: DataFrame, low: float, width: str = "1D", key: str = "event_type") -> DataFrame:
    """Keyed state over raw events: the open window of each key (units and sum in cents) and the mean of the last closed one.

    An event of a later window closes the open one, which is then paired with the closed window before it; pairs whose ratio reaches ``low`` come
    out. Events of windows already closed are late and dropped. A batch is folded frame by frame, so memory holds windows, not events.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(k, frames, state: GroupState):
        import pandas as pd

        start, cnt, total, last = state.get if state.exists else (None, 0, 0, None)
        fresh: dict[int, list[int]] = {}
        for f in frames:
            cents = (f["value"] * 100).round().astype("int64")
            by = cents.groupby(f["ts"].dt.floor(width)).agg(["size", "sum"])
            for at, n, t in by.itertuples():
                add = fresh.setdefault(int(at.value // 1000), [0, 0])
                add[0], add[1] = add[0] + int(n), add[1] + int(t)
        out = []
        for at in sorted(fresh):
            n, t = fresh[at]
            if start is not None and at < start:
                continue
            if at == start:
                cnt, total = cnt + n, total + t
                continue
            if start is not None:
                m = float(total) / cnt
                if last is not None and m >= low * last:
                    out.append((k[0], pd.Timestamp(start, unit="us"), m, float(last), m / last))
                last = m
            start, cnt, total = at, n, t
        if start is not None:
            state.update((start, cnt, total, last))
        yield pd.DataFrame(out, columns=[key, "start", "m", "p_m", "gradient"])

    return events.select(key, "ts", "value").groupBy(key).applyInPandasWithState(step, f"{key} string, start timestamp, m double, p_m double, gradient double", "start long, cnt long, total long, last double", "append", GroupStateTimeout.NoTimeout)
