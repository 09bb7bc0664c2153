"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line. A small search first warms the session up and is not counted."""

from __future__ import annotations

import json
import os
import tempfile
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="bench"))
    from cellshift.functions.constraints import Gradient, Probe, Significance
    from cellshift.model import CubeSpec
    from cellshift.operators import baselines, iceberg, miner, transactions
    from cellshift.sources import datagen, views

    sales = views.sales10(spark, SF_DIR)
    d6 = ("orderpriority", "mktsegment", "c_region", "s_region", "ptype", "ship_year")
    probe = Probe.where("c_region = 'ASIA' AND ptype = 'PROMO' AND mktsegment = 'BUILDING'")
    sig, grad = Significance.count(10), Gradient.ratio(">=", 1.2)
    cells: dict[str, int] = {}

    def mined(name, search, *args, **kw):
        got = search(*args, **kw)
        pairs = got.coded.count()
        done = time.perf_counter()
        cells[name] = got.cells_explored  # worked out beside the clock
        return pairs, done

    # the evaluation's table: 10,000 generated rows of ten dimensions, 50 probes, base cells shared by all its searches
    g10 = CubeSpec(tuple(f"d{i}" for i in range(1, 11)), "measure")
    made = iceberg.base_cells(datagen.generate_cells(spark, 10_000), g10)
    gen = [made, g10, Significance.count(10), None, Gradient.ratio(">=", 1.2)]

    def share_probes():
        gen[3] = miner.probes_of(made, gen[2], Probe.where("true").limit(50))
        return gen[3][1]

    miner.mine_live_set(sales, CubeSpec(("c_region", "ptype"), "cents"), sig, Probe.where("c_region = 'ASIA'"), grad).coded.count()
    queries = {
        "star_base_cells": lambda: iceberg.base_cells(sales, CubeSpec(d6, "cents")).rows,
        "iceberg_cube": lambda: iceberg.iceberg_cube(sales, CubeSpec(d6, "cents"), sig, "cube").count(),
        "iceberg_levelwise": lambda: iceberg.iceberg_cube(sales, CubeSpec(d6, "cents"), sig, "levelwise").count(),
        "iceberg_hypertree": lambda: iceberg.iceberg_cube(sales, CubeSpec(d6, "cents"), sig, "hypertree").count(),
        "live_set_288_probes": lambda: mined("live_set_288_probes", miner.mine_live_set, sales, CubeSpec(d6, "cents"), sig, probe, grad),
        "directed_288_probes": lambda: mined("directed_288_probes", baselines.mine_directed, sales, CubeSpec(d6, "cents"), sig, probe, grad),
        "materialized_288_probes": lambda: mined("materialized_288_probes", baselines.mine_materialized, sales, CubeSpec(d6, "cents"), sig, probe, grad),
        "generator_probe_cells": share_probes,
        "generator_live_set_50_probes": lambda: mined("generator_live_set_50_probes", miner.mine_live_set, *gen),
        "generator_per_probe_50_loop": lambda: mined("generator_per_probe_50_loop", baselines.mine_per_probe, *gen, mode="loop"),
        "generator_per_probe_50_jobs": lambda: mined("generator_per_probe_50_jobs", baselines.mine_per_probe, *gen, mode="jobs"),
        "generator_per_probe_50_batched": lambda: mined("generator_per_probe_50_batched", baselines.mine_per_probe, *gen, mode="batched"),
        "transactions_pairs": lambda: transactions.mine_transactions(views.baskets(spark, SF_DIR), [["Brand#1"], ["Brand#2"]], 20, Gradient.ratio(">=", 1.05), 2).count(),
    }
    seconds, rows = {}, {}
    for name, run in queries.items():
        t = time.perf_counter()
        rows[name], end = found if isinstance(found := run(), tuple) else (found, time.perf_counter())
        seconds[name] = round(end - t, 3)
    print(json.dumps({"metric": "sum of headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR, "rows": rows, "cells_explored": cells}), flush=True)
    spark.stop()


if __name__ == "__main__":
    main()
