"""Significance, probe and gradient constraints, compiled to column expressions."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import CubeSpec
from . import quantinfo as Q

ANY, ALL = object(), object()  #: any value or ``*``; only ``*``


@dataclass(frozen=True)
class Test:
    kind: str
    limit: float
    signed: bool = False


@dataclass(frozen=True)
class Significance:
    """A conjunction of threshold tests on a cell. ``k`` is the count floor that bounds of means may rely on."""

    tests: tuple[Test, ...] = ()
    k: int = 1

    @staticmethod
    def count(k: int, strict: bool = False) -> Significance:
        k = int(k) + bool(strict)
        return Significance((Test("count", k),), max(1, k))

    @staticmethod
    def sum(t: float, signed: bool = False) -> Significance:
        return Significance((Test("sum", t, signed),))

    @staticmethod
    def avg(t: float, k: int) -> Significance:
        return Significance((Test("count", k), Test("avg", t)), max(1, int(k)))

    @staticmethod
    def max(t: float) -> Significance:
        return Significance((Test("max", t),))

    @staticmethod
    def min(t: float) -> Significance:
        return Significance((Test("min", t),))

    def __and__(self, other: Significance) -> Significance:
        return Significance(self.tests + other.tests, max(self.k, other.k))

    def exact(self) -> Column:
        """Whether a cell is significant. ``max`` asks for a largest value of at least t, ``min`` for a least value of at most t."""
        c = F.col
        forms = {"count": lambda t: c("cnt") >= t.limit, "sum": lambda t: c("sum") >= t.limit, "avg": lambda t: Q.measure("avg") >= t.limit, "max": lambda t: c("mx") >= t.limit, "min": lambda t: c("mn") <= t.limit}
        out = F.lit(True)
        for t in self.tests:
            out = out & forms[t.kind](t)
        return out

    def prune(self, spec: CubeSpec) -> Column:
        """Antimonotone weakening: false only if neither the cell nor any descendant is significant."""
        c = F.col
        out = F.lit(True)
        for t in self.tests:
            if t.kind == "sum":
                out = out & ((c("pos") if t.signed else c("sum")) >= t.limit)
            elif t.kind == "avg":
                out = out & (Q.upper(replace(spec, agg="avg"), self.k) >= t.limit)
            else:
                out = out & Significance((t,)).exact()
        return out


@dataclass(frozen=True)
class Probe:
    """Which significant cells are probes: a flat condition over dimensions (text, ``*`` where rolled up), ``cnt`` and ``m``; per-dimension
    choices; an explicit list of cells; and a limit on the sorted probes for experiments."""

    condition: str | None = None
    fixed: dict = field(default_factory=dict)
    listed: DataFrame | None = None
    first: int | None = None

    @staticmethod
    def where(condition: str) -> Probe:
        return Probe(condition)

    @staticmethod
    def of(**choices) -> Probe:
        """``dim=value``, ``dim=ANY`` or ``dim=ALL``."""
        return Probe(fixed=choices)

    @staticmethod
    def cells(df: DataFrame) -> Probe:
        return Probe(listed=df)

    def limit(self, n: int) -> Probe:
        return replace(self, first=n)

    def constants(self) -> dict[str, str]:
        """Dimensions fixed to a value: rows of other values can be filtered out before cubing."""
        return {d: str(v) for d, v in self.fixed.items() if v is not ANY and v is not ALL}

    def rolled_up(self) -> list[str]:
        return [d for d, v in self.fixed.items() if v is ALL]


@dataclass(frozen=True)
class Gradient:
    """A condition on (gradient cell, probe cell): limits of m(g) given m(p), and further conditions.

    ``kind`` is ratio or difference; ``low`` and ``high`` are the ends (None: open). For a ratio with m(p) < 0 the ends change sides, and with
    m(p) = 0 there is no pair.
    """

    kind: str = "ratio"
    low: float | None = None
    high: float | None = None
    low_strict: bool = False
    high_strict: bool = False
    prune: str = "both"
    extra: str | None = None
    size_band: float | None = None
    expected: str | None = None

    @staticmethod
    def _one(kind: str, theta: str, v: float) -> Gradient:
        if theta in (">=", ">"):
            return Gradient(kind, low=v, low_strict=theta == ">")
        if theta in ("<=", "<"):
            return Gradient(kind, high=v, high_strict=theta == "<")
        raise ValueError("theta must be one of <, >, <=, >=")

    @staticmethod
    def ratio(theta: str, v: float) -> Gradient:
        return Gradient._one("ratio", theta, v)

    @staticmethod
    def difference(theta: str, v: float) -> Gradient:
        return Gradient._one("difference", theta, v)

    @staticmethod
    def interval(lo: float, hi: float, kind: str = "ratio", prune: str = "both") -> Gradient:
        return Gradient(kind, low=lo, high=hi, prune=prune)

    @staticmethod
    def similar_abs(delta: float) -> Gradient:
        return Gradient("difference", low=-delta, high=delta)

    @staticmethod
    def similar_rel(eps: float) -> Gradient:
        return Gradient("ratio", low=1 - eps, high=1 + eps)

    @staticmethod
    def vs_expected(theta: str, v: float) -> Gradient:
        """Sum or count against what the probe's level and the size of g let expect: the measure of g over that expectation.

        For sums the expectation is ``sum(p) * cnt(g) / cnt(p)``. For counts it is ``cnt(p)`` times the marginal shares of the values in which g
        goes beyond p, over those in which p goes beyond g (shares of independent dimensions).
        """
        return replace(Gradient._one("ratio", theta, v), expected="size")

    def and_where(self, condition: str) -> Gradient:
        """A further condition over the columns ``g_*`` and ``p_*``."""
        return replace(self, extra=condition if self.extra is None else f"({self.extra}) AND ({condition})")

    def with_size_band(self, rho: float) -> Gradient:
        """Only cells whose units are within ``1 -+ rho`` times the probe's."""
        return replace(self, size_band=rho)

    def _ends(self, g: Column | None, p: Column) -> tuple[Column | None, Column | None]:
        at = (lambda v: p * F.lit(float(v))) if self.kind == "ratio" else (lambda v: p + F.lit(float(v)))
        return (None if self.low is None else at(self.low)), (None if self.high is None else at(self.high))

    def value(self, g: Column, p: Column) -> Column:
        return F.try_divide(g, p) if self.kind == "ratio" else g - p

    def test(self, g: Column, p: Column) -> Column:
        """Exact condition on two measures."""
        low, high = self._ends(g, p)
        ge = lambda x, y: (x > y) if self.low_strict else (x >= y)
        le = lambda x, y: (x < y) if self.high_strict else (x <= y)
        up = F.lit(True)
        if low is not None:
            up = up & ge(g, low)
        if high is not None:
            up = up & le(g, high)
        if self.kind != "ratio":
            return up
        down = F.lit(True)
        if low is not None:
            down = down & ((g < low) if self.low_strict else (g <= low))
        if high is not None:
            down = down & ((g > high) if self.high_strict else (g >= high))
        return F.when(p > 0, up).when(p < 0, down).otherwise(False)

    def possible(self, ub: Column, lb: Column, p: Column) -> Column:
        """Whether some measure between ``lb`` and ``ub`` can pass: the test of the pruned ends."""
        if self.expected:
            return F.lit(True)
        low, high = self._ends(None, p)
        use_low, use_high = low is not None and self.prune in ("both", "lower"), high is not None and self.prune in ("both", "upper")
        up = F.lit(True)
        if use_low:
            up = up & ((ub > low) if self.low_strict else (ub >= low))
        if use_high:
            up = up & ((lb < high) if self.high_strict else (lb <= high))
        if self.kind != "ratio":
            return up
        down = F.lit(True)
        if use_low:
            down = down & ((lb < low) if self.low_strict else (lb <= low))
        if use_high:
            down = down & ((ub > high) if self.high_strict else (ub >= high))
        return F.when(p > 0, up).when(p < 0, down).otherwise(False)

    def cell_threshold(self, p_min: float, p_max: float) -> tuple[float | None, float | None]:
        """What a gradient cell must reach (lower, upper end) to pair with any probe whose measure lies in [p_min, p_max]."""
        ends = lambda v: [p * v for p in (p_min, p_max)] if self.kind == "ratio" else [p + v for p in (p_min, p_max)]
        return (None if self.low is None else min(ends(self.low))), (None if self.high is None else max(ends(self.high)))

    def size_test(self, g: Column, p: Column) -> Column:
        if self.size_band is None:
            return F.lit(True)
        return (g >= (1 - self.size_band) * p) & (g <= (1 + self.size_band) * p)

    def size_possible(self, g: Column, p: Column) -> Column:
        """Descendants only get smaller: a cell below the band of a probe is out, with all its descendants."""
        return F.lit(True) if self.size_band is None else g >= (1 - self.size_band) * p
