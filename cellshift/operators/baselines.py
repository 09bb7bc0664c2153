"""What the live-set miner is compared with: a search per probe, a search directed by each probe's own neighbourhood, and the full cube."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import lattice as L
from ..functions import quantinfo as Q
from ..functions.constraints import Gradient, Probe, Significance
from ..model import CubeSpec
from ..plans.lineage import cut, cut_counted
from . import branches
from .iceberg import BaseCells, base_cells, mask_table, roll_up, significant_cells, with_shape
from .miner import Comparison, MineResult, PruneFlags, probes_of, search, tested

LOOP_PROBES = 10_000  #: the loop over jobs runs some for each probe, so it takes no more of them


def _start(df, spec: CubeSpec, sig: Significance, probe: Probe, relations, arity, within, edge_kind):
    base = df if isinstance(df, BaseCells) else base_cells(df, spec, edge_kind)
    return base, *probes_of(base, sig, probe), Comparison(L.normal_relations(relations), arity, within=tuple(within) if within else None)


def mine_per_probe(df, spec: CubeSpec, sig: Significance, probe: Probe, grad: Gradient, mode: str = "loop", relations=None, mutation_arity: int | None = None, within_dims=None, prune: PruneFlags | None = None, edge_kind: str = "width") -> MineResult:
    """One bound-pruned search for each probe cell, as the plain method does.

    ``loop`` runs them one after another: inside tasks that share the probes out where the base cells fit a task, else by the jobs of one
    search after another (``jobs``). ``batched`` runs the same work, with its repeats, inside the jobs of one search."""
    base, probes, n, how = _start(df, spec, sig, probe, relations, mutation_arity, within_dims, edge_kind)
    if mode not in ("loop", "jobs", "batched"):
        raise ValueError(f"unknown mode {mode!r}")
    if mode == "batched":
        return MineResult(*search(base, sig, probes, [grad], how, prune, owned=True, n_probes=n), base, probes, [grad])
    if mode == "loop" and base.rows <= branches.SHIP_ROWS and n <= branches.SHIP_LIVE:
        return MineResult(*search(base, sig, probes, [grad], how, prune, n_probes=n, each=True), base, probes, [grad])
    if n > LOOP_PROBES:
        raise ValueError("too many probes for a loop of jobs; use mode='batched'")
    found = [search(base, sig, probes.filter(F.col("pid") == r["pid"]), [grad], how, prune, n_probes=1) for r in probes.select("pid").orderBy("pid").collect()]
    found = found or [search(base, sig, probes, [grad], how, prune, n_probes=0)]
    out = found[0][0]
    for p, _ in found[1:]:
        out = out.unionByName(p)

    def levels() -> list[dict]:
        total: dict[int, dict] = {}
        for _, count in found:
            for x in count():
                at = total.setdefault(x["level"], {"level": x["level"]})
                for k, v in x.items():
                    if k != "level":
                        at[k] = at.get(k, 0) + v
        return [total[k] for k in sorted(total)]

    return MineResult(out, levels, base, probes, [grad])


def _joined_pairs(base: BaseCells, cells: DataFrame, probes: DataFrame, grad: Gradient, how: Comparison, n_probes: int) -> DataFrame:
    """Relation and gradient test of every cell with every probe: a theta join with the probes broadcast (their number is checked)."""
    keys = base.enc.keys
    g = cells.select(*[F.col(k).alias(f"g_{k}") for k in keys], F.col("cnt").alias("g_cnt"), Q.measure(base.spec.agg).alias("g_m"))
    p = probes.select("pid", *[F.col(k).alias(f"p_{k}") for k in keys], F.col("cnt").alias("p_cnt"), F.col("m").alias("p_m"))
    return tested(base, g.crossJoin(L.small(p, n_probes)), [grad], how)


def mine_materialized(df, spec: CubeSpec, sig: Significance, probe: Probe, grad: Gradient, relations=None, mutation_arity: int | None = None, comparable: str | None = None, within_dims=None, edge_kind: str = "width") -> MineResult:
    """Compute the whole iceberg cube, then test its pairs: the reference answer."""
    base, probes, n_probes, how = _start(df, spec, sig, probe, relations, mutation_arity, within_dims, edge_kind)
    how.custom = comparable
    allowed = base.enc.full if how.within is None else sum(base.enc.bit(base.enc.dims.index(d)) for d in how.within)
    cells, seen = cut_counted(significant_cells(base, sig, "cube", allowed), F.count(F.lit(1)).alias("n"))
    coded = _joined_pairs(base, cells, probes, grad, how, n_probes)
    return MineResult(coded, [{"level": 0, "cells_visited": seen["n"], "cells_significant": seen["n"]}], base, probes, [grad])


def neighbour_keys(base: BaseCells, probes: DataFrame, n: int, relations: tuple[str, ...]) -> DataFrame:
    """(pid, key words) of the non-empty neighbours of each probe.

    Ancestors drop values of the probe, so they come from the probe alone. Siblings and descendants come from the base cells that agree with the
    probe on all but one value, or on all of them; probes are grouped by mask, so these are equi-joins on masked keys.
    """
    enc, keys = base.enc, base.enc.keys
    parts = []
    masks = sorted(r["mask"] for r in probes.select("mask").distinct().collect())
    p = probes.select("pid", "mask", *[F.col(k).alias(f"p_{k}") for k in keys])
    if "ancestor" in relations:
        table = F.array(*[F.struct(F.lit(x).alias("mask"), F.lit(s).alias("sub"), *[F.lit(v).cast("long").alias(f"v{w}") for w, v in enumerate(enc.word_masks(s))]) for x in masks for s in L.submasks(x) if s != x])
        subs = p.withColumn("_m", F.explode(F.filter(table, lambda t: t["mask"] == F.col("mask"))))
        parts.append(subs.select("pid", *[F.col(f"p_{k}").bitwiseAND(F.col(f"_m.v{w}")).alias(k) for w, k in enumerate(keys)]))
    for want in ("sibling", "descendant"):
        if want not in relations:
            continue
        # (probe mask, mask to agree on, masks of the neighbours)
        if want == "sibling":
            steps = [(x, x & ~enc.bit(i), [x]) for x in masks for i in range(enc.m) if x & enc.bit(i)]
        else:
            steps = [(x, x, [x | s for s in L.submasks(enc.full & ~x) if s]) for x in masks]
        steps = [s for s in steps if s[2]]
        if not steps:
            continue
        words = lambda x, n: [F.lit(v).cast("long").alias(f"{n}{w}") for w, v in enumerate(enc.word_masks(x))]
        agree = F.array(*[F.struct(F.lit(a).alias("mask"), F.lit(b).alias("on"), *words(b, "v")) for a, b, _ in steps])
        rows = base.cells.select(*keys, F.explode(agree).alias("_m")).select(*keys, F.col("_m.mask").alias("mask"), F.col("_m.on").alias("on"), *[F.col(k).bitwiseAND(F.col(f"_m.v{w}")).alias(f"a_{k}") for w, k in enumerate(keys)])
        side = p.withColumn("_m", F.explode(F.filter(agree, lambda t: t["mask"] == F.col("mask")))).select("pid", F.col("mask").alias("_mask"), F.col("_m.on").alias("_on"), *[F.col(f"p_{k}").bitwiseAND(F.col(f"_m.v{w}")).alias(f"b_{k}") for w, k in enumerate(keys)])
        met = rows.join(L.small(side, n * enc.m), [F.col("mask") == F.col("_mask"), F.col("on") == F.col("_on"), *[F.col(f"a_{k}") == F.col(f"b_{k}") for k in keys]])
        outs = F.array(*[F.struct(F.lit(a).alias("mask"), F.lit(b).alias("on"), *words(x, "v")) for a, b, to in steps for x in to])
        grown = met.withColumn("_o", F.explode(F.filter(outs, lambda t: (t["mask"] == F.col("mask")) & (t["on"] == F.col("on")))))
        parts.append(grown.select("pid", *[F.col(k).bitwiseAND(F.col(f"_o.v{w}")).alias(k) for w, k in enumerate(keys)]).distinct())
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def mine_directed(df, spec: CubeSpec, sig: Significance, probe: Probe, grad: Gradient, relations=None, edge_kind: str = "width") -> MineResult:
    """Visit only the cells that stand in a relation to some probe; each is aggregated once."""
    base, probes, n_probes, how = _start(df, spec, sig, probe, relations, None, None, edge_kind)
    enc, keys = base.enc, base.enc.keys
    if not n_probes:
        return MineResult(_joined_pairs(base, significant_cells(base, sig, "cube", 0), probes, grad, how, 0), [], base, probes, [grad])
    shaped = with_shape(neighbour_keys(base, probes, n_probes, how.relations), enc).drop("lead")
    wanted, seen = cut_counted(shaped, F.collect_set("mask").alias("masks"))
    cells_wanted, counted = cut_counted(wanted.select(*keys).distinct(), F.count(F.lit(1)).alias("n"))
    rows = base.cells.select(*keys, *Q.columns(spec), F.explode(mask_table(enc, sorted(seen["masks"]))).alias("_m"))
    keyed = rows.select(*[F.col(k).bitwiseAND(F.col(f"_m.v{w}")).alias(k) for w, k in enumerate(keys)], *Q.columns(spec))
    n = counted["n"]
    cells = keyed.join(L.small(cells_wanted, n), keys, "left_semi").groupBy(*keys).agg(*Q.merge(spec)).filter(sig.exact())
    g = cells.select(*[F.col(k).alias(f"g_{k}") for k in keys], F.col("cnt").alias("g_cnt"), Q.measure(spec.agg).alias("g_m"))
    p = probes.select("pid", *[F.col(k).alias(f"p_{k}") for k in keys], F.col("cnt").alias("p_cnt"), F.col("m").alias("p_m"))
    met = wanted.select(F.col("pid"), *[F.col(k).alias(f"g_{k}") for k in keys]).join(L.small(p, n_probes), "pid").join(g, [f"g_{k}" for k in keys])
    return MineResult(tested(base, met, [grad], how), [{"level": 0, "cells_visited": n}], base, probes, [grad])


def mine_upward(df, spec: CubeSpec, sig: Significance, probe: Probe, grad: Gradient, edge_kind: str = "width") -> MineResult:
    """Ancestors of the probes whose measure is small enough, for measures that only grow upwards (count, sums of non-negative values).

    The search climbs from each probe one value at a time. A cell above the limit has no ancestor below it, so nothing is climbed beyond it; and
    every cell between a probe and an ancestor that passes, passes too, so none is missed.
    """
    if spec.agg not in ("count", "sum") or grad.high is None or grad.expected:
        raise ValueError("climbing needs count or sum and an upper limit of the gradient")
    base, probes, n_probes, how = _start(df, spec, sig, probe, ["ancestor"], None, None, edge_kind)
    if spec.agg == "sum" and (base.cells.agg(F.min("mn")).first()[0] or 0) < 0:
        raise ValueError("climbing needs values that are not negative")
    enc, keys = base.enc, base.enc.keys
    p = probes.select("pid", *[F.col(k).alias(f"p_{k}") for k in keys], F.col("cnt").alias("p_cnt"), F.col("m").alias("p_m"))
    at, parts, counts = p.select("*", *[F.col(f"p_{k}").alias(k) for k in keys]), [], []
    drops = F.array(*[F.struct(F.lit(enc.bit(i)).alias("bit"), *[F.lit(v).cast("long").alias(f"v{w}") for w, v in enumerate(enc.word_masks(enc.full & ~enc.bit(i)))]) for i in range(enc.m)])
    for _ in range(enc.m):
        shaped = with_shape(at, enc).withColumn("_d", F.explode(F.filter(drops, lambda d: F.col("mask").bitwiseAND(d["bit"]) != 0)))
        above = with_shape(shaped.select("pid", *[f"p_{k}" for k in keys], "p_cnt", "p_m", *[F.col(k).bitwiseAND(F.col(f"_d.v{w}")).alias(k) for w, k in enumerate(keys)]).distinct(), enc).drop("lead")
        above, seen = cut_counted(above, F.count(F.lit(1)).alias("n"), F.collect_set("mask").alias("masks"))
        if not seen["n"]:
            break
        wanted = above.select(*keys).distinct()
        rows = base.cells.select(*keys, *Q.columns(spec), F.explode(mask_table(enc, sorted(seen["masks"]))).alias("_m"))
        keyed = rows.select(*[F.col(k).bitwiseAND(F.col(f"_m.v{w}")).alias(k) for w, k in enumerate(keys)], *Q.columns(spec))
        cells = keyed.join(L.small(wanted, seen["n"]), keys, "left_semi").groupBy(*keys).agg(*Q.merge(spec))
        met = above.drop("mask").join(cells.select(*keys, F.col("cnt").alias("g_cnt"), Q.measure(spec.agg).alias("g_m"), sig.exact().alias("_sig")), keys)
        limit = Gradient(grad.kind, high=grad.high, high_strict=grad.high_strict)
        at = cut(met.filter(limit.test(F.col("g_m"), F.col("p_m"))))
        counts.append({"level": len(counts), "cells_visited": seen["n"]})
        parts.append(at.filter("_sig").select("*", *[F.col(k).alias(f"g_{k}") for k in keys]))
        at = at.drop("g_cnt", "g_m", "_sig")
    out = None
    for x in parts:
        out = x if out is None else out.unionByName(x)
    if out is None:
        return MineResult(_joined_pairs(base, significant_cells(base, sig, "cube", 0), probes.limit(0), grad, how, 0), [], base, probes, [grad])
    return MineResult(tested(base, out, [grad], how), counts, base, probes, [grad])


__all__ = ["mine_directed", "mine_materialized", "mine_per_probe", "mine_upward", "neighbour_keys", "roll_up"]
