"""Compact live sets: the probes are a literal table in the plan, and a cell's row carries its live set as an array of probe numbers or as
a bit set of as many words as it takes. No join derives a child's live set; higher-order functions filter the parent's. One job a level."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import lattice as L
from ..functions import quantinfo as Q
from ..functions.constraints import Gradient, Significance
from ..plans.lineage import cut_counted
from .iceberg import BaseCells, apex, level_step, with_shape
from .miner import Comparison, PruneFlags, tested

MAX_LITERAL_PROBES = 10_000  #: probes that may stand in a plan; more have live sets of rows
WORD = 62


class _Row:
    """An encoding whose codes come from a struct column instead of prefixed columns."""

    def __init__(self, enc: L.Encoding, of: dict[str, Column]):
        self.enc, self.of = enc, of
        self.m, self.bit = enc.m, enc.bit

    def code(self, pos: int, prefix: str = "") -> Column:
        word, shift, bits = self.enc.places[pos]
        return F.shiftright(self.of[prefix][f"k{word}"], shift).bitwiseAND(F.lit((1 << bits) - 1)).cast("int")


def search_compact(base: BaseCells, sig: Significance, probes: DataFrame, gradients: list[Gradient], how: Comparison, flags: PruneFlags | None, layout: str) -> tuple[DataFrame, list[dict]]:
    """The search of ``miner.search`` with compact live sets; the same pairs and counts."""
    enc, spec = base.enc, base.spec
    flags = flags or PruneFlags()
    if layout not in ("array", "bitmap") or how.custom or any(g.extra for g in gradients):
        raise ValueError("compact live sets: layout array or bitmap, comparisons by relation or arity")
    rows = probes.orderBy("m", *enc.keys).limit(MAX_LITERAL_PROBES + 1).collect()
    if len(rows) > MAX_LITERAL_PROBES:
        raise ValueError("too many probes for literals; use live sets of rows")
    within = enc.full if how.within is None else sum(enc.bit(enc.dims.index(d)) for d in how.within)
    keys = enc.keys
    if not rows:
        return _none(base), []
    fields = [(k, "long") for k in keys] + [("m", "double"), ("cnt", "long"), ("pid", "long")]
    record = lambda i, r: F.struct(F.lit(i).alias("i"), F.lit(1 << i % WORD).cast("long").alias("bit"), *[F.lit(r[n]).cast(t).alias(n) for n, t in fields])
    table = F.array(*[record(i, r) for i, r in enumerate(rows)])
    words = F.array(*[F.array(*[record(i, rows[i]) for i in range(x, min(x + WORD, len(rows)))]) for x in range(0, len(rows), WORD)])

    def held(live: Column) -> Column:
        """Probes of a bit set."""
        return F.flatten(F.zip_with(live, words, lambda w, own: F.filter(own, lambda p: w.bitwiseAND(p["bit"]) != 0)))

    def keep(live: Column, test) -> Column:
        """Live set of the probes of ``live`` that pass ``test``."""
        if layout == "array":
            return F.transform(F.filter(F.transform(live, lambda i: F.element_at(table, i + 1)), test), lambda p: p["i"])
        passing = lambda w, own: F.filter(own, lambda p: (w.bitwiseAND(p["bit"]) != 0) & test(p))
        return F.zip_with(live, words, lambda w, own: F.aggregate(passing(w, own), F.lit(0).cast("long"), lambda a, p: a.bitwiseOR(p["bit"])))

    size = F.size if layout == "array" else (lambda live: F.aggregate(live, F.lit(0), lambda a, w: a + F.bit_count(w).cast("int")))
    everyone = F.array(*[F.lit(i) for i in range(len(rows))]) if layout == "array" else F.array(*[F.lit((1 << min(WORD, len(rows) - x)) - 1).cast("long") for x in range(0, len(rows), WORD)])

    def matches(p: Column) -> Column:
        if not flags.dimension:
            return F.lit(True)
        pair = _Row(enc, {"g_": {k: F.col(k) for k in keys}, "p_": {k: p[k] for k in keys}})
        return L.tree_live(pair, F.col("lead"), how.relations, how.arity, within) if flags.tree else L.lattice_live(pair, how.relations, how.arity)

    def possible(p: Column) -> Column:
        out = F.lit(not flags.gradient)
        if flags.gradient:
            for g in gradients:
                out = out | F.coalesce(g.possible(F.col("_ub"), F.col("_lb"), p["m"]) & g.size_possible(F.col("cnt"), p["cnt"]), F.lit(False))
        return out

    level, parent, parts, levels, parent_rows = apex(base.cells, enc, spec), None, [], [], 0
    some = lambda c: F.coalesce(size(F.col(c)), F.lit(0)) > 0
    for depth in range(enc.m + 1):
        cells = with_shape(level, enc).withColumn("_sig", sig.exact()).withColumn("_grow", sig.prune(spec)).withColumn("g_m", Q.measure(spec.agg)).withColumn("_ub", Q.upper(spec, sig.k)).withColumn("_lb", Q.lower(spec, sig.k))
        if parent is None:
            cells = cells.withColumn("_from", everyone)
        else:
            cells = cells.select("*", *[c.alias(f"q_{k}") for k, c in zip(keys, enc.parent_keys(F.col("lead")))])
            cells = cells.join(L.small(parent, parent_rows), [F.col(f"q_{k}") == F.col(f"s_{k}") for k in keys], "left")
        cells = cells.withColumn("live", F.when(F.col("_grow"), keep(F.col("_from"), matches)))
        cells = cells.withColumn("after", F.when(some("live"), keep(F.col("live"), possible)))
        if flags.setwide:
            cells = cells.withColumn("after", F.when(some("after"), F.col("live")))
        counts = [F.count(F.lit(1)).alias("v"), F.count_if("_sig").alias("s"), F.sum(F.coalesce(size(F.col("live")), F.lit(0))).alias("n"), F.sum(F.coalesce(size(F.col("after")), F.lit(0))).alias("p"), F.count_if(some("after")).alias("rows"), F.collect_set(F.when(some("after"), F.col("mask"))).alias("masks")]
        state, seen = cut_counted(cells.select(*keys, "mask", "lead", "cnt", "_sig", "g_m", "live", "after"), *counts)
        found = F.transform("live", lambda i: F.element_at(table, i + 1)) if layout == "array" else held(F.col("live"))
        wide = state.filter(F.col("_sig") & some("live")).withColumn("_p", F.explode(found))
        pairs = wide.select(*[F.col(k).alias(f"g_{k}") for k in keys], *[F.col(f"_p.{k}").alias(f"p_{k}") for k in keys], F.col("_p.pid").alias("pid"), F.col("cnt").alias("g_cnt"), F.col("_p.cnt").alias("p_cnt"), "g_m", F.col("_p.m").alias("p_m"))
        parts.append(tested(base, pairs, gradients, how))
        n, p = seen["n"] or 0, seen["p"] or 0
        levels.append({"level": depth, "cells_visited": seen["v"], "cells_significant": seen["s"], "live_total": n, "dropped_gradient": n - p})
        parents = sorted(x for x in seen["masks"] if any(within & 1 << b for b in range(x.bit_length(), enc.m)))
        if depth == enc.m or not parents:
            break
        grown = state.filter(some("after"))
        parent_rows = seen["rows"]
        parent = grown.select(*[F.col(k).alias(f"s_{k}") for k in keys], F.col("after").alias("_from"))
        level = level_step(base.cells, enc, spec, grown.select(*keys), parents, parent_rows, within)
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out, levels


def _none(base: BaseCells) -> DataFrame:
    keys = base.enc.keys
    schema = ", ".join([*[f"{s}_{k} long" for s in "gp" for k in keys], "pid long, g_cnt long, p_cnt long, g_m double, p_m double, relation string, gradient double, passed int"])
    return base.cells.sparkSession.createDataFrame([], schema)
