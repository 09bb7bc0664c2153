"""Declarations: what a cube is made of."""

from __future__ import annotations

from dataclasses import dataclass

AGGREGATES = ("avg", "sum", "count", "max", "min")
STAR = "*"
#: Columns of the engine's own tables.
RESERVED = frozenset("x w cnt sum mn mx pos neg m pid mask lead start bucket".split())


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions and measure of a base table.

    ``measure`` is a column or SQL expression over the base rows, ``weight`` the units a row stands for (1 if None; a pre-aggregated row
    carries its value once for each unit). ``bins`` is the number of value ranges in a cell's summary, ``edges`` their inner borders
    (equal widths between the extremes if None).
    """

    dims: tuple[str, ...]
    measure: str = "1"
    agg: str = "avg"
    weight: str | None = None
    bins: int = 3
    edges: tuple[float, ...] | None = None

    def __post_init__(self):
        object.__setattr__(self, "dims", tuple(self.dims))
        if not self.dims or len(set(self.dims)) != len(self.dims):
            raise ValueError("dimensions must be distinct and at least one")
        if RESERVED & set(self.dims):
            raise ValueError(f"rename the dimensions {sorted(RESERVED & set(self.dims))}: the engine uses these names")
        if self.agg not in AGGREGATES:
            raise ValueError(f"agg must be one of {AGGREGATES}")
        if self.bins < 0 or (self.edges is not None and len(self.edges) != max(0, self.bins - 1)):
            raise ValueError("edges are the inner borders: one fewer than bins")
