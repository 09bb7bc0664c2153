"""Probe cells: the significant cells a user's flat selection chooses."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import quantinfo as Q
from ..functions.constraints import Probe, Significance
from .iceberg import BaseCells, significant_cells, with_shape

_EQUAL = re.compile(r"\s*`?(\w+)`?\s*=\s*'((?:[^']|'')*)'\s*", re.S)


def pushed_constants(condition: str | None, dims: tuple[str, ...]) -> dict[str, str]:
    """Equalities ``dim = 'value'`` of a plain conjunction; an empty dict where the condition is anything else."""
    if not condition or re.search(r"\b(or|not|between)\b", condition, re.I):
        return {}
    found = {}
    for part in re.split(r"\band\b", condition, flags=re.I):
        if (m := _EQUAL.fullmatch(part)) and m[1] in dims and m[2] != "*":
            found[m[1]] = m[2].replace("''", "'")
    return found


def _constant_rows(base: BaseCells, fixed: dict[str, str]) -> DataFrame:
    cells = base.cells
    for d, v in fixed.items():
        pos = base.enc.dims.index(d)
        if base.enc.labels is not None:
            known = base.enc.labels[pos]
            cells = cells.filter(base.enc.code(pos) == (known.index(v) + 1 if v in known else -1))
            continue
        code = base.enc.dictionary.filter((F.col("pos") == pos) & (F.col("value") == v)).select(F.col("code").alias("_code"))
        cells = cells.join(F.broadcast(code), base.enc.code(pos) == F.col("_code"), "left_semi")
    return cells


def probe_cells(base: BaseCells, sig: Significance, probe: Probe, strategy: str = "auto") -> DataFrame:
    """``pid``, key words, ``mask``, ``cnt``, ``sum``, ``mn``, ``mx``, ``m`` of the probe cells.

    Constants of the selection filter the base cells first, and only group-bys that keep those dimensions are computed. ``pid`` tells probes
    apart once the frame is written; with a limit the probes of the smallest measures are taken and numbered in that order.
    """
    enc, spec = base.enc, base.spec
    fixed = probe.constants() | pushed_constants(probe.condition, spec.dims)
    allowed = enc.full
    for d in probe.rolled_up():
        allowed &= ~enc.bit(enc.dims.index(d))
    rows = BaseCells(_constant_rows(base, fixed), enc, spec, base.edges, base.rows)
    cells = significant_cells(rows, sig, strategy, allowed)
    need = sum(enc.bit(enc.dims.index(d)) for d in fixed)
    cells = cells.filter(F.col("mask").bitwiseAND(F.lit(need)) == need).withColumn("m", Q.measure(spec.agg))
    if probe.condition:
        named = enc.decode(cells)
        cells = named.filter(F.expr(probe.condition)).drop(*spec.dims)
    if probe.listed is not None:
        named, listed = enc.decode(cells), probe.listed.select(*[F.col(d).cast("string").alias(f"_l{i}") for i, d in enumerate(spec.dims)])
        on = [named[d].eqNullSafe(F.col(f"_l{i}")) for i, d in enumerate(spec.dims)]
        cells = named.join(listed, on, "left_semi").drop(*spec.dims)
    known = cells.filter(F.col("m").isNotNull())
    if probe.first is not None:
        # a top-k merge of few rows, then numbers for these alone
        few = known.orderBy("m", *enc.keys).limit(probe.first)
        numbered = few.withColumn("pid", F.row_number().over(Window.orderBy("m", *enc.keys)).cast("long"))
    else:
        numbered = known.withColumn("pid", F.monotonically_increasing_id())
    return numbered.select("pid", *enc.keys, "mask", F.col("cnt").cast("long"), "sum", "mn", "mx", "m")


__all__ = ["probe_cells", "pushed_constants", "with_shape"]
