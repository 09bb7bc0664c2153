"""The parameter sweeps of the evaluation: the set search against the per-probe search while one parameter moves.

``python -m cellshift.plans.experiments probes --values 1 10 50`` prints a table for the generator. All searches of a setting start from the same base
cells and the same probe cells (the first step of both methods); ``probe_seconds`` is the time of that step, ``seconds`` that of the search.
"""

from __future__ import annotations

import argparse
import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession

from ..functions.constraints import Gradient, Probe, Significance
from ..model import CubeSpec
from ..operators import baselines, iceberg, miner
from ..sources import datagen
from .lineage import cut

SEARCHES = {
    "set": miner.mine_live_set,
    "per_probe": lambda *args: baselines.mine_per_probe(*args, mode="batched"),
    "per_probe_loop": lambda *args: baselines.mine_per_probe(*args, mode="loop"),
    "directed": baselines.mine_directed,
    "materialized": baselines.mine_materialized,
}


@dataclass(frozen=True)
class Sweep:
    """What moves (``probes``, ``k``, ``v`` or ``rows``), over which values, and where the others stand. A None ``k`` is 1 % of the rows."""

    moves: str
    values: tuple
    rows: int = 10_000
    probes: int = 50
    k: int | None = 10
    v: float = 1.2

    def at(self, value) -> Sweep:
        return replace(self, **{self.moves: value})


# Settings of the evaluation (bins are three throughout).
SWEEPS = {
    "probes": Sweep("probes", (1, 10, 50, 100, 500, 1000), v=2.0),
    "significance": Sweep("k", (10, 25, 50, 100, 250, 500, 1000)),
    "gradient": Sweep("v", (1.1, 1.2, 1.4, 1.6, 2.0, 3.0)),
    "tuples": Sweep("rows", (5_000, 10_000, 15_000, 20_000), probes=100, k=None),
}
SCHEMA = "experiment string, moves string, setting double, search string, rows long, probes long, k long, v double, pairs long, cells_explored long, probe_seconds double, seconds double"


def run_sweep(spark: SparkSession, name: str, table: Callable[[int], DataFrame], spec: CubeSpec, values: Sequence | None = None, searches: Sequence[str] = ("set", "per_probe"), probe: Probe | None = None, sweep: Sweep | None = None) -> DataFrame:
    """One row per setting and search. ``table`` gives the base rows for a number of rows (it may ignore it); a few rows of counts are all that
    reaches the driver."""
    sweep = sweep or SWEEPS[name]
    out = []
    bases: dict[int, iceberg.BaseCells] = {}
    shared: dict[tuple, tuple] = {}
    for value in sweep.values if values is None else values:
        here = sweep.at(value)
        if here.rows not in bases:
            bases[here.rows] = iceberg.base_cells(table(here.rows), spec)
        base = bases[here.rows]
        k = max(1, base.rows // 100) if here.k is None else here.k
        if (here.rows, k, here.probes) not in shared:
            began = time.perf_counter()
            shared[here.rows, k, here.probes] = miner.probes_of(base, Significance.count(k), (probe or Probe.where("true")).limit(here.probes)), time.perf_counter() - began
        probes, probe_seconds = shared[here.rows, k, here.probes]
        for search in searches:
            began = time.perf_counter()
            got = SEARCHES[search](base, spec, Significance.count(k), probes, Gradient.ratio(">=", here.v))
            pairs = got.coded.count()
            seconds = time.perf_counter() - began
            out.append((name, sweep.moves, float(value), search, base.rows, probes[1], k, float(here.v), pairs, got.cells_explored, probe_seconds, seconds))
    return spark.createDataFrame(out, SCHEMA)


def generated(spark: SparkSession, m: int = 10, seed: int = 1) -> tuple[Callable[[int], DataFrame], CubeSpec]:
    """Generator of the evaluation: ``m`` dimensions of ten values, stored as a table before a search reads it."""
    return lambda n: cut(datagen.generate_cells(spark, n, m=m, seed=seed)), CubeSpec(tuple(f"d{i}" for i in range(1, m + 1)), "measure")


def main() -> None:
    parser = argparse.ArgumentParser(description=__doc__)
    parser.add_argument("experiment", choices=sorted(SWEEPS))
    parser.add_argument("--values", nargs="*", type=float)
    parser.add_argument("--dims", type=int, default=10)
    parser.add_argument("--searches", nargs="*", default=["set", "per_probe"], choices=sorted(SEARCHES))
    args = parser.parse_args()
    spark = SparkSession.builder.appName("experiments").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    table, spec = generated(spark, args.dims)
    whole = SWEEPS[args.experiment].moves != "v"
    values = [int(x) if whole else x for x in args.values] if args.values else None
    run_sweep(spark, args.experiment, table, spec, values, args.searches).show(100, False)


if __name__ == "__main__":
    main()
