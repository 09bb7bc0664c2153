"""Iceberg cubes: all group-by cells that pass a significance constraint.

``cube``       one Spark ``GROUPING SETS`` over the base cells, then the test.
``levelwise``  levels of group-bys from few to many dimensions; base cells are only rolled up below cells that passed (antimonotone pruning).
``hypertree``  the prefix tree of operators.hypertree: group-bys that end in dimension j come from the tree cut after j, one level after another.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import quantinfo as Q
from ..functions.constraints import Significance
from ..functions.lattice import Encoding, encode_dims, small
from ..model import CubeSpec
from ..plans.lineage import cut, cut_counted

#: ``auto`` uses one GROUPING SETS job while base cells times masks stay below this.
ONE_SHOT_ROWS = 50_000_000
#: Masks expanded by one job of a level; wider levels run in batches.
MASK_BATCH = 512


@dataclass
class BaseCells:
    """Base cells of a table: key words and summaries, one row per distinct dimension tuple."""

    cells: DataFrame
    enc: Encoding
    spec: CubeSpec
    edges: tuple[float, ...]
    rows: int


def base_cells(df: DataFrame, spec: CubeSpec, edge_kind: str = "width", keep: bool = True) -> BaseCells:
    """Roll raw (or pre-aggregated, weighted) rows up to their distinct dimension tuples.

    Two scans of the rows: one for the values of all dimensions and the ends of the measure, one for the cells.
    """
    rows = Q.base_rows(df, spec)
    wide = spec.edges is None and spec.bins >= 2 and edge_kind == "width"
    coded, enc = encode_dims(rows, spec.dims, "x" if wide else None)
    edges = Q.equal_widths(spec, *enc.ends) if wide else Q.bin_edges(df, spec, edge_kind)
    cells = coded.groupBy(*enc.keys).agg(*Q.summarise(spec, edges))
    if not keep:
        return BaseCells(cells, enc, spec, edges, -1)
    cells, seen = cut_counted(cells, F.count(F.lit(1)).alias("n"))
    return BaseCells(cells, enc, spec, edges, seen["n"])


def with_shape(df: DataFrame, enc: Encoding) -> DataFrame:
    """Add ``mask`` and ``lead`` of the key words."""
    return df.withColumn("mask", enc.mask_of()).withColumn("lead", enc.lead_of(F.col("mask")))


def mask_table(enc: Encoding, masks: list[int]):
    """Array literal of (mask, word masks) for exploding rows into group-bys."""
    return F.array(*[F.struct(F.lit(x).alias("mask"), *[F.lit(v).cast("long").alias(f"v{w}") for w, v in enumerate(enc.word_masks(x))]) for x in masks])


def roll_up(base: DataFrame, enc: Encoding, spec: CubeSpec, masks: list[int]) -> DataFrame:
    """Cells of the given masks from base cells: mask the keys, then group."""
    values = [c for c in Q.columns(spec)]
    wide = base.select(*enc.keys, *values, F.explode(mask_table(enc, masks)).alias("_m"))
    keyed = wide.select(*[F.col(k).bitwiseAND(F.col(f"_m.v{w}")).alias(k) for w, k in enumerate(enc.keys)], *values)
    return keyed.groupBy(*enc.keys).agg(*Q.merge(spec))


def level_step(base: DataFrame, enc: Encoding, spec: CubeSpec, survivors: DataFrame, parents: list[int], rows: int, allowed: int, own: bool = False, count_rows: bool = False) -> DataFrame:
    """Visited cells of the next level: base cells below a surviving parent, grouped by the parent's values and one more to their left.

    The base is masked to the parents' group-bys and joined with the survivors before it fans out. ``own`` keeps a search owner in the key,
    ``count_rows`` adds the number of base rows as ``_rows``.
    """
    values = Q.columns(spec)
    keys = enc.keys
    owner = ["own"] if own else []
    out = None
    for i in range(0, len(parents), MASK_BATCH):
        part = parents[i : i + MASK_BATCH]
        wide = base.select(*keys, *values, F.explode(mask_table(enc, part)).alias("_m"))
        wide = wide.select(*keys, *values, F.col("_m.mask").alias("_mask"), *[F.col(k).bitwiseAND(F.col(f"_m.v{w}")).alias(f"q_{k}") for w, k in enumerate(keys)])
        side = survivors.select(*owner, *[F.col(k).alias(f"s_{k}") for k in keys])
        on = [F.col(f"q_{k}") == F.col(f"s_{k}") for k in keys]
        kept = wide.join(small(side, rows), on, "inner" if own else "left_semi")
        # one more value at each allowed place left of the leftmost
        new = F.array(*[F.struct(F.lit(enc.bit(p)).alias("bit"), *[F.lit(v).cast("long").alias(f"v{w}") for w, v in enumerate(enc.word_masks(enc.bit(p)))]) for p in range(enc.m) if allowed & enc.bit(p)])
        grown = kept.withColumn("_new", F.explode(F.filter(new, lambda b: b["bit"] > F.col("_mask"))))
        child = grown.select(*owner, *[F.col(f"q_{k}").bitwiseOR(F.col(k).bitwiseAND(F.col(f"_new.v{w}"))).alias(k) for w, k in enumerate(keys)], *values)
        out = child if out is None else out.unionByName(child)
    return out.groupBy(*owner, *keys).agg(*Q.merge(spec), *([F.count("*").alias("_rows")] if count_rows else []))


def apex(base: DataFrame, enc: Encoding, spec: CubeSpec) -> DataFrame:
    """The 0-d cell (no row for an empty table)."""
    return base.agg(*Q.merge(spec)).filter(F.col("cnt") > 0).select(*[F.lit(0).cast("long").alias(k) for k in enc.keys], *Q.columns(spec))


def levelwise(base: BaseCells, sig: Significance, allowed: int | None = None) -> DataFrame:
    """Cells that pass the significance test, level by level; parts in the checkpoint folder, one count and one list of masks a level on the driver."""
    enc, spec = base.enc, base.spec
    allowed = enc.full if allowed is None else allowed
    parts = []
    level = apex(base.cells, enc, spec)
    for depth in range(enc.m + 1):
        kept = cut(with_shape(level.filter(sig.prune(spec)), enc))
        parts.append(kept)
        found = kept.groupBy("mask").agg(F.count("*").alias("n")).collect()
        parents = sorted(r["mask"] for r in found if any(allowed & 1 << b for b in range(r["mask"].bit_length(), enc.m)))
        if depth == enc.m or not parents:
            break
        level = level_step(base.cells, enc, spec, kept, parents, sum(r["n"] for r in found), allowed)
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.filter(sig.exact())


def choose_strategy(base: BaseCells) -> str:
    return "cube" if base.rows >= 0 and base.rows << base.enc.m <= ONE_SHOT_ROWS else "levelwise"


def significant_cells(base: BaseCells, sig: Significance, strategy: str = "auto", allowed: int | None = None) -> DataFrame:
    """Coded significant cells: key words, ``mask``, ``lead`` and summary."""
    strategy = choose_strategy(base) if strategy == "auto" else strategy
    if strategy == "cube":
        from ..functions.lattice import submasks

        masks = sorted(submasks(base.enc.full if allowed is None else allowed))
        return with_shape(roll_up(base.cells, base.enc, base.spec, masks).filter(F.col("cnt") > 0).filter(sig.exact()), base.enc)
    if strategy == "levelwise":
        return levelwise(base, sig, allowed)
    if strategy == "hypertree":
        from .hypertree import hypertree_cells

        return hypertree_cells(base, sig, allowed)
    raise ValueError(f"unknown strategy {strategy!r}")


def iceberg_cube(df: DataFrame, spec: CubeSpec, sig: Significance, strategy: str = "auto") -> DataFrame:
    """Significant cells with their dimension values (``*`` where rolled up), ``mask``, ``cnt``, ``sum``, ``mn``, ``mx`` and the measure ``m``."""
    if strategy == "grouping_sets":
        return iceberg_grouping_sets(df, spec, sig)
    base = base_cells(df, spec)
    cells = significant_cells(base, sig, strategy)
    return base.enc.decode(cells).select(*spec.dims, "mask", F.col("cnt").cast("long"), "sum", "mn", "mx", Q.measure(spec.agg).alias("m"))


def iceberg_grouping_sets(df: DataFrame, spec: CubeSpec, sig: Significance) -> DataFrame:
    """The same cells by Spark's own ``cube``: a real NULL is told from ``*`` by the grouping id."""
    rows = Q.base_rows(df, spec)
    dims = [F.col(f"`{d}`").cast("string").alias(d) for d in spec.dims]
    plain = rows.select(*dims, "x", "w")
    full = (1 << len(spec.dims)) - 1
    cells = plain.cube(*spec.dims).agg(F.grouping_id().alias("_gid"), *Q.summarise(spec, Q.bin_edges(df, spec))).filter(F.col("cnt") > 0).filter(sig.exact())
    stars = [F.when(F.col("_gid").bitwiseAND(F.lit(1 << (len(spec.dims) - 1 - i))) != 0, "*").otherwise(F.col(d)).alias(d) for i, d in enumerate(spec.dims)]
    return cells.select(*stars, (F.lit(full) - F.col("_gid")).cast("int").alias("mask"), F.col("cnt").cast("long"), "sum", "mn", "mx", Q.measure(spec.agg).alias("m"))
