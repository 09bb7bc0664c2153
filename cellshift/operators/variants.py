"""Around the miner: similar cells as range joins, strongest changes per probe, inspection of one cell, cost measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import quantinfo as Q
from ..functions.constraints import Gradient, Probe, Significance
from ..functions.lattice import Encoding, lattice_size, small
from ..model import CubeSpec
from ..plans.lineage import cut
from .baselines import mine_per_probe
from .iceberg import BaseCells, base_cells, roll_up, significant_cells, with_shape
from .miner import Comparison, MineResult, PruneFlags, mine_live_set, named_pairs, pair_relation
from .probes import probe_cells


def similar_range_join(df, spec: CubeSpec, sig: Significance, probe: Probe, delta: float) -> MineResult:
    """Related cells whose measure is within ``delta`` of the probe's, by one range query per probe: measures fall into bands as wide as
    ``delta``, and a probe meets the cells of its own band and the two beside it in an equi-join."""
    if delta <= 0:
        raise ValueError("delta must be positive")
    base = df if isinstance(df, BaseCells) else base_cells(df, spec)
    enc, keys = base.enc, base.enc.keys
    probes = cut(probe_cells(base, sig, probe))
    cells = significant_cells(base, sig)
    g = cells.select(*[F.col(k).alias(f"g_{k}") for k in keys], F.col("cnt").alias("g_cnt"), Q.measure(spec.agg).alias("g_m")).withColumn("band", F.floor(F.col("g_m") / delta))
    p = probes.select("pid", *[F.col(k).alias(f"p_{k}") for k in keys], F.col("cnt").alias("p_cnt"), F.col("m").alias("p_m"))
    p = p.withColumn("band", F.explode(F.transform(F.array(F.lit(-1), F.lit(0), F.lit(1)), lambda i: F.floor(F.col("p_m") / delta) + i)))
    grad = Gradient.similar_abs(delta)
    near = g.join(p, "band").filter(grad.test(F.col("g_m"), F.col("p_m"))).withColumn("relation", pair_relation(enc, Comparison())).filter(F.col("relation").isNotNull())
    coded = near.withColumn("gradient", grad.value(F.col("g_m"), F.col("p_m"))).withColumn("passed", F.lit(1)).drop("band")
    return MineResult(coded, [], base, probes, [grad])


def top_gradients(pairs: DataFrame, n: int, per: list[str], order: str = "desc") -> DataFrame:
    """The ``n`` strongest (``desc``) or weakest (``asc``) pairs of each probe, ties by the names of the gradient cell."""
    names = [c for c in pairs.columns if c.startswith("g_") and c not in ("g_cnt", "g_m")]
    first = F.desc("gradient") if order == "desc" else F.asc("gradient")
    return pairs.withColumn("rank", F.row_number().over(Window.partitionBy(*per).orderBy(first, *names))).filter(F.col("rank") <= n)


def _cell_rows(base: BaseCells, cell: dict[str, str]) -> DataFrame:
    rows = base.cells
    for d, v in cell.items():
        pos = base.enc.dims.index(d)
        code = base.enc.dictionary.filter((F.col("pos") == pos) & F.col("value").eqNullSafe(F.lit(v))).select(F.col("code").alias("_code"))
        rows = rows.join(F.broadcast(code), base.enc.code(pos) == F.col("_code"), "left_semi")
    return rows


def _mask(enc: Encoding, dims) -> int:
    return sum(enc.bit(enc.dims.index(d)) for d in dims)


def _show(base: BaseCells, cells: DataFrame) -> DataFrame:
    spec = base.spec
    return base.enc.decode(cells).select(*spec.dims, F.col("cnt").cast("long").alias("cnt"), Q.measure(spec.agg).alias("m"))


def drill(base: BaseCells, cell: dict[str, str], dim: str) -> DataFrame:
    """The cell split by one more dimension."""
    return _show(base, roll_up(_cell_rows(base, cell), base.enc, base.spec, [_mask(base.enc, [*cell, dim])]))


def roll_up_cell(base: BaseCells, cell: dict[str, str], dim: str) -> DataFrame:
    """The cell with one of its values rolled up."""
    rest = {d: v for d, v in cell.items() if d != dim}
    return _show(base, roll_up(_cell_rows(base, rest), base.enc, base.spec, [_mask(base.enc, rest)]))


def mutate(base: BaseCells, cell: dict[str, str], dim: str) -> DataFrame:
    """The cell's siblings along one of its dimensions."""
    rest = {d: v for d, v in cell.items() if d != dim}
    named = _show(base, roll_up(_cell_rows(base, rest), base.enc, base.spec, [_mask(base.enc, cell)]))
    return named.filter(~F.col(dim).eqNullSafe(F.lit(cell[dim])))


def sparsity(base: BaseCells, sig: Significance) -> DataFrame:
    """``lattice_cells`` (text: an exact integer of any size), ``significant_cells`` and ``base_cells``."""
    n = significant_cells(base, sig).agg(F.count("*").alias("significant_cells"))
    return n.select(F.lit(str(lattice_size(list(base.enc.cards)))).alias("lattice_cells"), "significant_cells", F.lit(base.rows).cast("long").alias("base_cells"))


def bound_tightness(df: DataFrame, spec: CubeSpec, k: int) -> DataFrame:
    """For each cell of at least k units: bin bound over exact top-k mean (1 is tight)."""
    base = base_cells(df, spec)
    from ..functions.lattice import submasks
    from .iceberg import mask_table

    masks = sorted(submasks(base.enc.full))
    cells = with_shape(roll_up(base.cells, base.enc, spec, masks), base.enc).filter(F.col("cnt") >= k).withColumn("bound", Q.topk_bin_bound(k, spec.bins))
    rows = Q.base_rows(df, spec)
    for i, d in enumerate(spec.dims):
        side = base.enc.dictionary.filter(F.col("pos") == i).select(F.col("value").alias("_v"), F.col("code").alias(f"_c{i}"))
        rows = rows.join(small(side, base.enc.cards[i]), F.col(f"`{d}`").cast("string").eqNullSafe(F.col("_v"))).drop("_v")
    coded = rows.select("x", "w", *base.enc.packed([F.col(f"_c{i}") for i in range(base.enc.m)]), F.explode(mask_table(base.enc, masks)).alias("_m"))
    keyed = coded.select("x", "w", *[F.col(c).bitwiseAND(F.col(f"_m.v{i}")).alias(c) for i, c in enumerate(base.enc.keys)])
    exact = Q.topk_average(keyed, base.enc.keys, k, True, "exact")
    return base.enc.decode(cells.join(exact, base.enc.keys)).select(*spec.dims, "bound", "exact", (F.col("bound") / F.col("exact")).alias("ratio"))


def exactness(found: DataFrame, truth: DataFrame) -> DataFrame:
    """``precision``, ``recall`` and ``pairs`` of coded pairs against those of another search; both are 1 where the answer is complete and exact."""
    on = [c for c in truth.columns if c.startswith(("g_k", "p_k"))]
    both = found.select(*on).distinct().withColumn("_f", F.lit(1)).join(truth.select(*on).distinct().withColumn("_t", F.lit(1)), on, "full_outer")
    n = both.agg(F.count("_f").alias("f"), F.count("_t").alias("t"), F.count_if(F.col("_f").isNotNull() & F.col("_t").isNotNull()).alias("b"))
    share = lambda x: F.when(F.col(x) > 0, F.col("b") / F.col(x)).otherwise(1.0)
    return n.select(share("f").alias("precision"), share("t").alias("recall"), F.col("f").alias("pairs"))


def spent(spark: SparkSession) -> dict[str, int]:
    """Totals of the application's stages so far: bytes shuffled, bytes spilled, CPU nanoseconds, and the largest execution memory of a task."""
    jvm, gateway = spark._jvm, spark.sparkContext._gateway
    none = jvm.java.util.ArrayList()
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(none, False, False, gateway.new_array(jvm.double, 0), none)
    total = {"shuffle_read": 0, "shuffle_write": 0, "spilled": 0, "cpu_ns": 0, "peak_task_memory": 0}
    for i in range(stages.size()):
        x = stages.apply(i)
        total["shuffle_read"] += x.shuffleReadBytes()
        total["shuffle_write"] += x.shuffleWriteBytes()
        total["spilled"] += x.diskBytesSpilled()
        total["cpu_ns"] += x.executorCpuTime()
        total["peak_task_memory"] = max(total["peak_task_memory"], x.peakExecutionMemory())
    return total


def cost_resources(spark: SparkSession, run) -> dict[str, int]:
    """What a search costs in shuffle, spill, CPU and memory: ``run`` is called, its coded pairs are counted, and the totals are subtracted."""
    before = spent(spark)
    pairs = run().coded.count()
    after = spent(spark)
    return {"pairs": pairs} | {k: v - before[k] if k != "peak_task_memory" else v for k, v in after.items()}


def quick_look(df: DataFrame, spec: CubeSpec, k: int, probe: Probe, grad: Gradient, fraction: float, seed: int = 1) -> MineResult:
    """The live-set search on a random sample of the rows with the count threshold scaled down: an approximate answer, for a first look."""
    return mine_live_set(df.sample(fraction, seed), spec, Significance.count(max(1, round(k * fraction))), probe, grad)


def cost_comparison(df, spec: CubeSpec, sig: Significance, probe: Probe, grad: Gradient, **options) -> dict:
    """Cost model of the two searches: cells explored, revisits ``rp`` of the per-probe search, overhead ``ovhd`` of set processing per cell, and
    the predicted (rp / (1 + ovhd)) and measured speed-up. Times are of whole calls to a count of the pairs."""
    base = df if isinstance(df, BaseCells) else base_cells(df, spec)

    def timed(f):
        t = time.perf_counter()
        r = f()
        n = r.coded.count()
        return r, n, time.perf_counter() - t

    one, _, one_s = timed(lambda: mine_live_set(base, spec, sig, probe.limit(1), grad, **options))
    mined, pairs, set_s = timed(lambda: mine_live_set(base, spec, sig, probe, grad, **options))
    loop, loop_pairs, loop_s = timed(lambda: mine_per_probe(base, spec, sig, probe, grad, "loop", **options))
    assert pairs == loop_pairs
    rp = loop.cells_explored / max(1, mined.cells_explored)
    per_cell, per_cell_one = set_s / max(1, mined.cells_explored), one_s / max(1, one.cells_explored)
    ovhd = max(0.0, per_cell / per_cell_one - 1)
    return {"probes": mined.probes.count(), "pairs": pairs, "cells_set": mined.cells_explored, "cells_loop": loop.cells_explored, "rp": rp, "ovhd": ovhd, "seconds_set": set_s, "seconds_loop": loop_s, "speedup_predicted": rp / (1 + ovhd), "speedup_measured": loop_s / set_s}


__all__ = ["PruneFlags", "bound_tightness", "cost_comparison", "cost_resources", "drill", "exactness", "mutate", "named_pairs", "quick_look", "roll_up_cell", "similar_range_join", "sparsity", "top_gradients"]
