"""The live-set miner: one search over the lattice for all probes at once.

A visited cell inherits the probes of its tree parent that can still match it (dimension pruning), is paired with those it is related to and
whose gradient passes, and then drops the probes that the bounds of its measure rule out for all its significant descendants (gradient
pruning). A cell without probes left is not expanded. Pruning information only flows from parent to child, so levels and depth-first branches
visit the same cells.

Cells with many base rows below them are handled a level at a time by joins and group-bys; a cell whose base rows fit a task hands all that
lies below it to the depth-first search of ``branches``. A small table is one branch, a large one has a few distributed levels first. Live sets
are rows (cell, probe) on the distributed levels; the layouts ``array`` and ``bitmap`` keep them in the cell's row (``compact``).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import lattice as L
from ..functions import quantinfo as Q
from ..functions.constraints import Gradient, Probe, Significance
from ..model import CubeSpec
from ..plans.lineage import cut, cut_counted
from . import branches
from .iceberg import BaseCells, apex, base_cells, level_step, with_shape
from .probes import probe_cells


@dataclass(frozen=True)
class PruneFlags:
    """Which prunings are on: bounds, dimension matching, its tree-restricted form, bounds for the live set as a whole only, exact bounds, and the
    threshold of the weakest live probe before single probes are looked at (in branches)."""

    gradient: bool = True
    dimension: bool = True
    tree: bool = True
    setwide: bool = False
    exact_bound: bool = False
    threshold: bool = True


@dataclass
class Comparison:
    """What may be paired: relations, or mutations of some arity, or a user's condition (with an optional live condition)."""

    relations: tuple[str, ...] = L.RELATIONS
    arity: int | None = None
    custom: str | None = None
    live: str | None = None
    within: tuple[str, ...] | None = None


@dataclass
class MineResult:
    """Coded pairs, counts a level (worked out when asked for), and what is needed to name the pairs."""

    coded: DataFrame
    counts: list[dict] | Callable[[], list[dict]]
    base: BaseCells
    probes: DataFrame
    gradients: list[Gradient] = field(default_factory=list)

    @property
    def levels(self) -> list[dict]:
        if callable(self.counts):
            self.counts = self.counts()
        return self.counts

    @property
    def pairs(self) -> DataFrame:
        """Pairs by name: ``g_<dim>``, ``p_<dim>``, counts, measures, relation, gradient (and ``passed`` for several gradients)."""
        return named_pairs(self.coded, self.base.enc, len(self.gradients) > 1)

    @property
    def stats(self) -> DataFrame:
        """Counts a level: visited, significant, inherited live pairs, those dropped by the set-wide threshold, by dimension matching and by
        bounds, those live in between, and the pairs found."""
        spark = self.coded.sparkSession
        schema = "level int, " + ", ".join(f"{n} long" for n in branches.STATS)
        return spark.createDataFrame([tuple(x.get(n.split()[0], 0) for n in schema.split(", ")) for x in self.levels], schema)

    @property
    def cells_explored(self) -> int:
        return sum(x["cells_visited"] for x in self.levels)


def named_pairs(coded: DataFrame, enc: L.Encoding, tagged: bool = False) -> DataFrame:
    out = enc.decode(enc.decode(coded, "g_"), "p_")
    cols = [f"{s}_{d}" for d in enc.dims for s in "gp"]
    extra = ["passed"] if tagged else []
    return out.select(*cols, F.col("g_cnt").cast("long").alias("g_cnt"), F.col("p_cnt").cast("long").alias("p_cnt"), "g_m", "p_m", "relation", "gradient", *extra)


def pair_relation(enc: L.Encoding, how: Comparison) -> Column:
    """Relation of an emitted pair under a comparison, null if the two are not comparable."""
    if how.custom:
        return F.when(F.expr(how.custom), "custom")
    if how.arity is not None:
        return L.mutation(enc, how.arity)
    got = L.relation(enc)
    return got if set(how.relations) == set(L.RELATIONS) else F.when(got.isin(*how.relations), got)


def live_condition(enc: L.Encoding, how: Comparison, flags: PruneFlags, lead: Column, within: int) -> Column:
    """Dimension test of a probe at a cell."""
    if how.custom:
        return F.expr(how.live) if how.live and flags.dimension else F.lit(True)
    if not flags.dimension:
        return F.lit(True)
    if flags.tree:
        return L.tree_live(enc, lead, how.relations, how.arity, within)
    return L.lattice_live(enc, how.relations, how.arity)


def gradient_columns(gradients: list[Gradient], base: BaseCells, agg: str, shares: DataFrame | None) -> tuple[Column, Column, Column]:
    """(passes, value of the first gradient, bits of those that pass) over ``g_m``, ``p_m``, ``g_cnt``, ``p_cnt``."""
    tests, bits = F.lit(False), F.lit(0)
    for i, grad in enumerate(gradients):
        g, p = F.col("g_m"), F.col("p_m")
        if grad.expected:
            p = expected_measure(agg)
        ok = grad.test(g, p) & grad.size_test(F.col("g_cnt"), F.col("p_cnt"))
        if grad.extra:
            ok = ok & F.expr(grad.extra)
        ok = F.coalesce(ok, F.lit(False))
        tests = tests | ok
        bits = bits + F.when(ok, 1 << i).otherwise(0)
    first = gradients[0]
    value = first.value(F.col("g_m"), expected_measure(agg) if first.expected else F.col("p_m"))
    return tests, value, bits


def expected_measure(agg: str) -> Column:
    """What the probe lets expect of the gradient cell: a sum in proportion to the units; a count in proportion to marginal shares."""
    if agg == "count":
        return F.col("p_m") * F.col("g_share") / F.col("p_share")
    return F.col("p_m") * F.col("g_cnt") / F.col("p_cnt")


def marginal_shares(base: BaseCells) -> DataFrame:
    """Share of the units of each value of each dimension (pos, code, share)."""
    enc = base.enc
    codes = F.explode(F.array(*[F.struct(F.lit(i).alias("pos"), enc.code(i).alias("code")) for i in range(enc.m)])).alias("v")
    n = base.cells.agg(F.sum("cnt").alias("all"))
    return base.cells.select("cnt", codes).groupBy("v.pos", "v.code").agg(F.sum("cnt").alias("n")).crossJoin(F.broadcast(n)).select("pos", "code", (F.col("n") / F.col("all")).alias("share"))


def with_shares(pairs: DataFrame, base: BaseCells) -> DataFrame:
    """Add ``g_share`` and ``p_share``: products of the marginal shares of a cell's values."""
    enc = base.enc
    rows = marginal_shares(base).collect() if sum(enc.cards) <= L.LITERAL_LABELS else None
    if rows is None:
        raise ValueError("expected counts need dimensions of at most 20,000 values in all")
    table = [[1.0] * (c + 1) for c in enc.cards]
    for r in rows:
        table[r["pos"]][r["code"]] = r["share"]
    for side in "gp":
        share = F.lit(1.0)
        for i in range(enc.m):
            share = share * F.element_at(F.array(*[F.lit(x) for x in table[i]]), enc.code(i, f"{side}_") + 1)
        pairs = pairs.withColumn(f"{side}_share", share)
    return pairs


def _bounds(spec: CubeSpec, sig: Significance) -> tuple[Column, Column]:
    return Q.upper(spec, sig.k), Q.lower(spec, sig.k)


def tested(base: BaseCells, pairs: DataFrame, gradients: list[Gradient], how: Comparison, related: bool = False) -> DataFrame:
    """Coded pairs of those rows (g and p words, pid, counts, measures) that are comparable and whose gradient passes. ``related``: a column
    ``relation`` is there already."""
    enc, keys = base.enc, base.enc.keys
    if how.custom or any(g.extra for g in gradients):  # conditions in the user's own words need the values
        pairs = enc.decode(enc.decode(pairs, "g_"), "p_")
    if not related or how.custom:
        pairs = pairs.withColumn("relation", pair_relation(enc, how)).filter(F.col("relation").isNotNull())
    if any(g.expected for g in gradients) and base.spec.agg == "count":
        pairs = with_shares(pairs, base)
    ok, value, bits = gradient_columns(gradients, base, base.spec.agg, None)
    passed = pairs.withColumn("_ok", ok).withColumn("gradient", value).withColumn("passed", bits.cast("int")).filter("_ok")
    return passed.select(*[f"g_{k}" for k in keys], *[f"p_{k}" for k in keys], "pid", "g_cnt", "p_cnt", "g_m", "p_m", "relation", "gradient", "passed")


def _live_rows(live: DataFrame, keys: list[str]) -> list[Column]:
    return [F.col("pid").cast("long").alias("pid"), *[F.col(f"p_{k}") for k in keys], F.col("p_cnt"), F.col("p_m")]


def _buckets(base: BaseCells, work: int) -> tuple[int, int]:
    """(tasks, buckets) for so many row entries: some buckets a task, so that uneven branches even out."""
    tasks = max(base.cells.sparkSession.sparkContext.defaultParallelism, -(-work // branches.BUCKET_WORK))
    return tasks, 4 * tasks


def search(
    base: BaseCells,
    sig: Significance,
    probes: DataFrame,
    gradients: list[Gradient],
    how: Comparison | None = None,
    flags: PruneFlags | None = None,
    owned: bool = False,
    n_probes: int | None = None,
    each: bool = False,
    ship_rows: int | None = None,
    tree: DataFrame | None = None,
) -> tuple[DataFrame, Callable[[], list[dict]]]:
    """Coded pairs, and the counts of each level when called. ``owned`` runs a separate search for every probe inside the same jobs (the
    baseline's work with its multiplicity); ``each`` runs them one after another inside tasks; otherwise all probes share one search.
    ``tree`` gives the rows of the root's branches where they come from a prefix tree."""
    enc, spec = base.enc, base.spec
    how, flags = how or Comparison(), flags or PruneFlags()
    allowed = enc.full if how.within is None else sum(enc.bit(enc.dims.index(d)) for d in how.within)
    keys = enc.keys
    n_probes = probes.count() if n_probes is None else n_probes
    ship_rows = branches.SHIP_ROWS if ship_rows is None else ship_rows
    side = probes.select("pid", *[F.col(k).alias(f"p_{k}") for k in keys], F.col("cnt").alias("p_cnt"), F.col("m").alias("p_m"))
    # a live condition in the user's words needs the values of cells, which branches don't have
    ships = not (how.custom and how.live) and n_probes <= branches.SHIP_LIVE and bool(allowed)
    fits = ships and base.rows <= ship_rows
    if each and not fits:
        raise ValueError("searches inside tasks need a base table that fits one")
    tiny = fits and tree is None and n_probes <= branches.TINY_LIVE and base.rows * (n_probes if owned else 1) << bin(allowed).count("1") <= branches.TINY_WORK
    flagged = tree is not None and "topk_ok" in tree.columns
    task = branches.task_of(base, sig, gradients, how, flags, allowed, owned=owned, each=each, flagged=flagged, apex=fits and not each and not tiny)
    zero = [F.lit(0).cast("long").alias(f"q_{k}") for k in keys]
    parts: list[DataFrame] = []
    counted: list[Callable[[], list[dict]]] = []
    shipped: list[tuple[DataFrame, DataFrame]] = []
    if each:
        copies = max(1, min(n_probes, 4 * base.cells.sparkSession.sparkContext.defaultParallelism))
        live = side.select(*zero, *_live_rows(side, keys), F.pmod(F.xxhash64("pid"), F.lit(copies)).cast("int").alias("bucket"))
        shipped.append((branches.root_rows(base, copies), live))
        tasks = copies
    elif tiny:
        shipped.append((branches.root_rows(base), side.select(*zero, *_live_rows(side, keys), F.lit(0).alias("bucket"))))
        tasks = 1
    elif fits:
        # every task gets the root's summary and all probes, and settles the root's live set for itself; one of them reports it
        tasks, buckets = _buckets(base, base.rows * enc.m)
        rows = branches.with_bucket(tree, enc, buckets) if tree is not None else branches.child_rows(base, [0], None, 1, allowed, buckets, not flags.exact_bound)
        root = branches.apex_row(base, flagged).withColumn("bucket", F.explode(F.sequence(F.lit(-1), F.lit(buckets - 1))))
        live = side.select(*zero, *_live_rows(side, keys), F.explode(F.sequence(F.lit(-1), F.lit(buckets - 1))).alias("bucket"))
        shipped.append((rows.unionByName(root), live))
    else:
        tasks = _levels(base, sig, gradients, how, flags, owned, allowed, side, n_probes, ship_rows if ships else 0, parts, counted, shipped)
    if shipped:
        rows = shipped[0][0]
        live = shipped[0][1]
        for r, x in shipped[1:]:
            rows, live = rows.unionByName(r), live.unionByName(x)
        if tasks > 1:
            rows, live = rows.repartition(tasks, "bucket"), live.repartition(tasks, "bucket")
        found = cut(branches.run(task, rows, live))
        pairs = found.filter("level is null").drop("level", "counts")
        parts.append(tested(base, pairs, gradients, how, related=True))
        counted.append(lambda: [r.asDict() for r in found.filter("level is not null").groupBy("level").agg(*branches.total_of(F.col("counts"))).collect()])
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)

    def levels() -> list[dict]:
        total: dict[int, dict] = {}
        for count in counted:
            for x in count():
                at = total.setdefault(x["level"], {"level": x["level"]} | dict.fromkeys(branches.STATS, 0))
                for k in branches.STATS:
                    at[k] += x.get(k) or 0
        return [total[k] for k in sorted(total)]

    return out, levels


def _levels(base, sig, gradients, how, flags, owned, allowed, side, n_probes, ship_rows, parts, counted, shipped) -> int:
    """Levels by joins and group-bys until what is left fits tasks: adds pairs to ``parts``, counts to ``counted`` and branches to ``shipped``, and
    returns the number of tasks for these."""
    enc, spec = base.enc, base.spec
    spark = base.cells.sparkSession
    keys, owner = enc.keys, ["own"] if owned else []
    live_columns = [*owner, *keys, "pid", *[f"p_{k}" for k in keys], "p_cnt", "p_m"]
    ub, lb = _bounds(spec, sig)
    by_name = bool(how.custom or any(g.extra for g in gradients))
    names = [f"{x}_{d}" for x in "gp" for d in enc.dims] if by_name else []
    one = apex(base.cells, enc, spec).withColumn("_rows", F.lit(base.rows).cast("long"))
    # the root is one row
    level = spark.createDataFrame(one.collect(), one.schema)
    if owned:
        owners = side.select(F.col("pid").alias("own"))
        level = level.crossJoin(F.broadcast(owners) if n_probes <= L.BROADCAST_ROWS else owners)
    parent_live: DataFrame | None = None
    parent_rows = n_probes
    work = 0
    masks_shipped: list[tuple[list[int], DataFrame, DataFrame, int]] = []
    for depth in range(enc.m + 1):
        cells = with_shape(level, enc).withColumn("_sig", sig.exact()).withColumn("_grow", sig.prune(spec)).withColumn("g_m", Q.measure(spec.agg)).withColumn("_ub", ub).withColumn("_lb", lb)
        cells = cells.select(*owner, *keys, "mask", "lead", "cnt", "_sig", "_grow", "g_m", "_ub", "_lb", "_rows")
        if flags.exact_bound and spec.agg == "avg":
            cells = _exact_bounds(base, cells, owner, sig.k)
        visited = {"v": n_probes if owned else 1, "s": None}
        if depth:
            cells, visited = cut_counted(cells, F.count(F.lit(1)).alias("v"), F.count_if("_sig").alias("s"))
        growing = cells.filter("_grow").select(*owner, *[F.col(k).alias(f"g_{k}") for k in keys], "mask", "lead", F.col("cnt").alias("g_cnt"), "_sig", "g_m", "_ub", "_lb", "_rows")
        if parent_live is None:
            joined = growing.join(L.small(side.withColumn("own", F.col("pid")), n_probes), "own") if owned else growing.crossJoin(L.small(side, n_probes))
        else:
            parent = growing.select("*", *[c.alias(f"q_{k}") for k, c in zip(keys, enc.parent_keys(F.col("lead"), "g_"))])
            live = parent_live.select(*[F.col(c).alias(f"_{c}") if c in (*keys, *owner) else F.col(c) for c in live_columns])
            on = [F.col(f"q_{k}") == F.col(f"_{k}") for k in keys] + [F.col(o) == F.col(f"_{o}") for o in owner]
            joined = parent.join(L.small(live, parent_rows), on)
        if by_name:
            joined = enc.decode(enc.decode(joined, "g_"), "p_")
        matched = joined.withColumn("_match", F.coalesce(live_condition(enc, how, flags, F.col("lead"), allowed), F.lit(False)))
        # bounds: a probe stays if some gradient may still pass below this cell
        possible = F.lit(not flags.gradient)
        if flags.gradient:
            for grad in gradients:
                possible = possible | F.coalesce(grad.possible(F.col("_ub"), F.col("_lb"), F.col("p_m")) & grad.size_possible(F.col("g_cnt"), F.col("p_cnt")), F.lit(False))
        state = matched.withColumn("_possible", possible)
        state = state.select(*owner, *[f"g_{k}" for k in keys], "mask", "lead", "g_cnt", "_sig", "g_m", "_rows", "pid", *[f"p_{k}" for k in keys], "p_cnt", "p_m", "_possible", "_match", *names)
        tally = [F.count(F.lit(1)).alias("i"), F.count_if("_match").alias("n"), F.count_if(F.col("_match") & F.col("_possible")).alias("p")]
        if depth:
            state, kept = cut_counted(state, *tally)
        else:  # one cell and the probes: cheap to derive again
            kept = state.agg(*tally).first().asDict()
        state = state.filter("_match").drop("_match")
        # emission with the live set before its own bounds
        pair_part = tested(base, state.filter("_sig"), gradients, how)
        parts.append(pair_part)
        gradient_drops = kept["n"] - kept["p"] if flags.gradient else 0

        def count(depth=depth, cells=cells, visited=visited, kept=kept, drops=gradient_drops, pair_part=pair_part) -> list[dict]:
            s = visited["s"] if visited["s"] is not None else cells.filter("_sig").count()
            return [{"level": depth, "cells_visited": visited["v"], "cells_significant": s, "inherited": kept["i"], "dropped_dimension": kept["i"] - kept["n"], "live_total": kept["n"], "dropped_gradient": drops, "pairs": pair_part.count()}]

        counted.append(count)
        if flags.setwide and flags.gradient:
            some = state.groupBy(*owner, *[f"g_{k}" for k in keys]).agg(F.max("_possible").alias("_some"))
            after = state.join(some.filter("_some").drop("_some"), [*owner, *[f"g_{k}" for k in keys]], "left_semi")
        else:
            after = state.filter("_possible")
        parent_rows = kept["n"] if flags.setwide else kept["p"]
        if depth == enc.m or not parent_rows:
            break
        live = after.select(*owner, *[F.col(f"g_{k}").alias(k) for k in keys], "mask", "lead", "_rows", "pid", *[f"p_{k}" for k in keys], "p_cnt", "p_m")
        # cells whose base rows and live probes fit a task go there; the others are grown here
        grown = live.groupBy(*owner, *keys, "mask", "lead").agg(F.first("_rows").alias("_rows"), F.count("*").alias("_n"))
        small = (F.col("_rows") <= ship_rows) & (F.col("_n") <= branches.SHIP_LIVE)
        grown = cut(grown.withColumn("_small", small & (F.lit(depth) > 0)))
        groups = grown.groupBy("mask", "_small").agg(F.count("*").alias("n"), F.sum("_n").alias("p"), F.sum(F.col("_rows") * F.col("lead")).alias("w")).collect()
        left = lambda x: any(allowed & 1 << b for b in range(x.bit_length(), enc.m))
        here = [r for r in groups if r["_small"] and left(r["mask"])]
        if here:
            work += sum(r["w"] for r in here)
            cells_here = sum(r["n"] for r in here)
            small_live = live.join(L.small(grown.filter("_small").select(*owner, *keys), cells_here), [*owner, *keys], "left_semi")
            chosen = grown.filter("_small").select(*keys).distinct()
            masks_shipped.append((sorted({r["mask"] for r in here}), chosen, small_live, cells_here))
        parents = sorted({r["mask"] for r in groups if not r["_small"] and left(r["mask"])})
        if not parents:
            break
        big = grown.filter(~F.col("_small")).select(*owner, *keys)
        big_rows = sum(r["n"] for r in groups if not r["_small"])
        parent_rows = sum(r["p"] for r in groups if not r["_small"])
        parent_live = live.join(L.small(big, big_rows), [*owner, *keys], "left_semi").drop("mask", "lead", "_rows")
        level = level_step(base.cells, enc, spec, big, parents, big_rows, allowed, owned, count_rows=True)
    tasks, buckets = _buckets(base, work)
    merge = not flags.exact_bound
    for masks, chosen, live, n in masks_shipped:
        rows = branches.child_rows(base, masks, chosen, n, allowed, buckets, merge)
        q = live.select(*[F.col(k).alias(f"q_{k}") for k in keys], *_live_rows(live, keys))
        live_rows = rows.select("bucket", *[f"q_{k}" for k in keys]).distinct().join(q, [f"q_{k}" for k in keys]).select(*q.columns, "bucket")
        shipped.append((rows, live_rows))
    return tasks


def _exact_bounds(base: BaseCells, cells: DataFrame, owner: list[str], k: int) -> DataFrame:
    """Replace the bin bounds by exact top-k and bottom-k means. Only where base cells hold single units or one value can this be read off the
    base cells; it is meant for validation and ablation on raw detail."""
    enc = base.enc
    from .iceberg import mask_table

    masks = sorted(r["mask"] for r in cells.select("mask").distinct().collect())

    if not masks:
        return cells
    rows = base.cells.select(*enc.keys, (F.col("sum").cast("double") / F.col("cnt")).alias("x"), F.col("cnt").alias("w"), F.col("mx"), F.col("mn"), F.explode(mask_table(enc, masks)).alias("_m"))
    keyed = rows.select(*[F.col(c).bitwiseAND(F.col(f"_m.v{w}")).alias(c) for w, c in enumerate(enc.keys)], "x", "w", "mx", "mn")
    up = Q.topk_average(keyed.withColumn("x", F.col("mx").cast("double")), enc.keys, k, True, "_u")
    lo = Q.topk_average(keyed.withColumn("x", F.col("mn").cast("double")), enc.keys, k, False, "_l")
    out = cells.join(up, enc.keys, "left").join(lo, enc.keys, "left")
    return out.withColumn("_ub", F.least(F.coalesce("_u", "_ub"), F.col("_ub"))).withColumn("_lb", F.greatest(F.coalesce("_l", "_lb"), F.col("_lb"))).drop("_u", "_l")


def probes_of(base: BaseCells, sig: Significance, probe: Probe | tuple[DataFrame, int]) -> tuple[DataFrame, int]:
    """Probe cells as a table, and their number; what an earlier call gave is taken as it is, so several searches can share it."""
    if isinstance(probe, tuple):
        return probe
    table, seen = cut_counted(probe_cells(base, sig, probe), F.count(F.lit(1)).alias("n"))
    return table, seen["n"]


def mine_live_set(
    df: DataFrame | BaseCells,
    spec: CubeSpec,
    sig: Significance,
    probe: Probe | tuple[DataFrame, int],
    grad: Gradient | list[Gradient],
    relations=None,
    within_dims: list[str] | None = None,
    mutation_arity: int | None = None,
    comparable: str | None = None,
    live: str | None = None,
    prune: PruneFlags | None = None,
    layout: str = "rows",
    edge_kind: str = "width",
    strategy: str = "branches",
    ship_rows: int | None = None,
) -> MineResult:
    """All pairs of a probe cell and a related significant cell whose gradient passes.

    ``strategy`` ``hypertree`` takes the branches from a prefix tree that is cut one dimension after another, with the shortcut flag;
    ``levels`` grows every level by joins and group-bys (no branch is handed to a task)."""
    base = df if isinstance(df, BaseCells) else base_cells(df, spec, edge_kind)
    probes, n = probes_of(base, sig, probe)
    how = Comparison(L.normal_relations(relations), mutation_arity, comparable, live, tuple(within_dims) if within_dims is not None else None)
    grads = list(grad) if isinstance(grad, (list, tuple)) else [grad]
    if strategy not in ("branches", "hypertree", "levels"):
        raise ValueError(f"unknown strategy {strategy!r}")
    if layout != "rows":
        from .compact import search_compact

        coded, levels = search_compact(base, sig, probes, grads, how, prune, layout)
    else:
        tree = None
        if strategy == "hypertree":
            from .hypertree import branch_rows

            allowed = base.enc.full if how.within is None else sum(base.enc.bit(base.enc.dims.index(d)) for d in how.within)
            tree = branch_rows(base, sig, probes, grads, allowed, shortcut=not (prune and (not prune.gradient or prune.setwide)))
        coded, levels = search(base, sig, probes, grads, how, prune, n_probes=n, ship_rows=0 if strategy == "levels" else ship_rows, tree=tree)
    return MineResult(coded, levels, base, probes, grads)
