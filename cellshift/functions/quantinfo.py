"""Measure summaries of cells (mergeable, fixed size) and the bounds they give.

A summary holds the units, sum, least and largest value, the sums of positive and negative parts, and for each of a few value ranges shared by
all cells its units, sum, largest and least value. Bounds speak of every significant descendant-or-self of a cell, that is of every part of it
that holds at least k units.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import CubeSpec

CORE = ("cnt", "sum", "mn", "mx", "pos", "neg")


def bin_columns(bins: int) -> list[str]:
    return [f"{n}{j}" for j in range(bins) for n in ("bc", "bs", "bh", "bl")]


def columns(spec: CubeSpec) -> list[str]:
    return [*CORE, *bin_columns(spec.bins)]


def bin_edges(df: DataFrame, spec: CubeSpec, kind: str = "width") -> tuple[float, ...]:
    """Inner borders of the value ranges: equal widths, or ``quantile`` for equal shares (approximate)."""
    if spec.edges is not None or spec.bins < 2:
        return tuple(spec.edges or ())
    x = F.expr(spec.measure).cast("double")
    if kind == "quantile":
        got = df.agg(F.percentile_approx(x, [j / spec.bins for j in range(1, spec.bins)], 10_000).alias("q")).first()["q"]
        return tuple(got or [0.0] * (spec.bins - 1))
    return equal_widths(spec, *df.agg(F.min(x), F.max(x)).first())


def equal_widths(spec: CubeSpec, lo: float | None, hi: float | None) -> tuple[float, ...]:
    lo, hi = lo or 0.0, hi or 0.0
    return tuple(lo + (hi - lo) * j / spec.bins for j in range(1, spec.bins))


def summarise(spec: CubeSpec, edges: tuple[float, ...]) -> list[Column]:
    """Aggregates of base rows with columns ``x`` (value) and ``w`` (units). Values are kept in their own exact type."""
    x, w = F.col("x"), F.col("w")
    zero = F.lit(0)
    out = [F.sum(w).alias("cnt"), F.sum(x * w).alias("sum"), F.min(x).alias("mn"), F.max(x).alias("mx"), F.sum(F.greatest(x, zero) * w).alias("pos"), F.sum(F.least(x, zero) * w).alias("neg")]
    for j in range(spec.bins):
        inside = F.lit(True)
        if j:
            inside = inside & (x >= F.lit(edges[j - 1]))
        if j < spec.bins - 1:
            inside = inside & (x < F.lit(edges[j]))
        out += [F.coalesce(F.sum(F.when(inside, w)), zero).alias(f"bc{j}"), F.coalesce(F.sum(F.when(inside, x * w)), zero).alias(f"bs{j}"), F.max(F.when(inside, x)).alias(f"bh{j}"), F.min(F.when(inside, x)).alias(f"bl{j}")]
    return out


def merge(spec: CubeSpec) -> list[Column]:
    """Aggregates of summaries into the summary of their union."""
    out = [F.sum("cnt").alias("cnt"), F.sum("sum").alias("sum"), F.min("mn").alias("mn"), F.max("mx").alias("mx"), F.sum("pos").alias("pos"), F.sum("neg").alias("neg")]
    for j in range(spec.bins):
        out += [F.sum(f"bc{j}").alias(f"bc{j}"), F.sum(f"bs{j}").alias(f"bs{j}"), F.max(f"bh{j}").alias(f"bh{j}"), F.min(f"bl{j}").alias(f"bl{j}")]
    return out


def measure(agg: str, prefix: str = "") -> Column:
    """Exact measure of a cell as a double."""
    c = lambda n: F.col(f"{prefix}{n}").cast("double")
    return {"avg": c("sum") / c("cnt"), "sum": c("sum"), "count": c("cnt"), "max": c("mx"), "min": c("mn")}[agg]


def topk_bin_bound(k: int, bins: int, largest: bool = True, prefix: str = "") -> Column:
    """Bound of the mean of the k largest (or smallest) units from the value ranges.

    Ranges are taken from the extreme one on; a range that fits whole gives its sum. From the range that holds the last of the k units, the
    units still wanted count with its extreme value, or with its sum less the other units at the opposite extreme, whichever is tighter.
    """
    c = lambda n: F.col(f"{prefix}{n}").cast("double")
    rest: Column = F.lit(float(k))
    got: Column = F.lit(0.0)
    for j in range(bins - 1, -1, -1) if largest else range(bins):
        n, s = c(f"bc{j}"), c(f"bs{j}")
        near, far = (c(f"bh{j}"), c(f"bl{j}")) if largest else (c(f"bl{j}"), c(f"bh{j}"))
        part = (F.least if largest else F.greatest)(rest * near, s - (n - rest) * far)
        got = got + F.when(n <= rest, s).when(rest > 0, part).otherwise(0.0)
        rest = F.greatest(rest - n, F.lit(0.0))
    return got / float(k)


def upper(spec: CubeSpec, k: int, prefix: str = "") -> Column:
    """Upper bound of the measure over the cell and its significant descendants; k is the count floor (1 if there is none)."""
    c = lambda n: F.col(f"{prefix}{n}").cast("double")
    if spec.agg == "avg":
        return c("mx") if k <= 1 or not spec.bins else F.when(c("cnt") >= k, topk_bin_bound(k, spec.bins, True, prefix)).otherwise(c("mx"))
    return {"sum": c("pos"), "count": c("cnt"), "max": c("mx"), "min": c("mx")}[spec.agg]


def lower(spec: CubeSpec, k: int, prefix: str = "") -> Column:
    """Lower bound of the measure over the cell and its significant descendants."""
    c = lambda n: F.col(f"{prefix}{n}").cast("double")
    if spec.agg == "avg":
        return c("mn") if k <= 1 or not spec.bins else F.when(c("cnt") >= k, topk_bin_bound(k, spec.bins, False, prefix)).otherwise(c("mn"))
    # a sum of k units at least: with no negative value it is no less than k times the least
    return {"sum": F.when(c("mn") >= 0, c("mn") * k).otherwise(c("neg")), "count": F.lit(float(max(1, k))), "max": c("mn"), "min": c("mn")}[spec.agg]


def topk_average(rows: DataFrame, group: list[str], k: int, largest: bool = True, name: str = "topk") -> DataFrame:
    """Exact mean of the k largest (smallest) units of each group; rows have ``x`` and ``w``, and the row that reaches k units counts in part.

    A group with fewer than k units has no value. A row is one unit at least, so the k extreme units lie in its first k rows: each task keeps as
    many before the shuffle, and the running sum goes over these alone. The miner prunes by the mergeable bin bound.
    """
    order = F.col("x").desc() if largest else F.col("x").asc()
    by = Window.partitionBy(*group).orderBy(order, "w")
    first = rows.withColumn("_rn", F.row_number().over(by)).filter(F.col("_rn") <= k).drop("_rn")
    run = first.withColumn("_run", F.sum("w").over(by.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    part = run.withColumn("_take", F.greatest(F.lit(0), F.least(F.col("w"), F.lit(k) - (F.col("_run") - F.col("w")))))
    sums = part.groupBy(*group).agg(F.sum(F.col("_take")).alias("_units"), F.sum(F.col("_take") * F.col("x")).alias("_total"))
    return sums.filter(F.col("_units") >= k).select(*group, (F.col("_total").cast("double") / k).alias(name))


def base_rows(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Columns ``x`` and ``w`` beside the dimensions; rows without a value or with no units are no tuples."""
    w = F.lit(1).cast("long") if spec.weight is None else F.expr(spec.weight).cast("long")
    out = df.select(*[F.col(f"`{d}`") for d in spec.dims], F.expr(spec.measure).alias("x"), w.alias("w"))
    return out.filter(F.col("x").isNotNull() & (F.col("w") > 0))
