"""Depth-first search of whole branches of the lattice inside tasks.

A branch is what lies below a cell whose base rows are few enough for one task (SHIP_ROWS, counted before it is sent). Its rows come rolled up to
the prefix of dimensions that the branch can still vary, so they are the leaves of the cut prefix tree that carry one label, and its live probes
come with them, sorted by measure. Inside the task cells, rows and live pairs are arrays; a level is one pass over them, and levels are cut into
blocks that are searched depth first, so memory stays bounded by the blocks.

For each child cell: units first (iceberg test), then the threshold that the weakest live probe sets for the whole live set, then dimension
matching by counters that only look at the positions that became fixed, then the cut of the sorted live set by the cell's bounds.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import lattice as L
from ..functions import quantinfo as Q
from ..functions.constraints import Gradient, Significance
from ..model import CubeSpec
from .iceberg import BaseCells, mask_table

SHIP_ROWS = 200_000  #: base rows below a cell that one task may search
SHIP_LIVE = 100_000  #: live probes of a cell that one task may search
TINY_WORK = 1 << 24  #: base rows times group-bys up to which the whole lattice is one branch,
TINY_LIVE = 2_000  #: for so many probes
BUCKET_WORK = 1 << 18  #: shipped rows, times the dimensions left to vary, aimed at in a task
EXPAND = 1 << 20  #: row entries of one block of children
PAIRS = 1 << 21  #: live pairs of one block

STATS = ("cells_visited", "cells_significant", "inherited", "dropped_setwide", "dropped_dimension", "live_total", "dropped_gradient", "pairs")


@dataclass(frozen=True)
class Task:
    """What a task needs to know: layout of the keys, constraints and prunings."""

    dims: int
    places: tuple[tuple[int, int, int], ...]
    words: int
    cards: tuple[int, ...]
    allowed: int  # mask of the dimensions that gradient cells may vary
    spec: CubeSpec
    sig: Significance
    gradients: tuple[Gradient, ...]
    relations: tuple[str, ...] = L.RELATIONS
    arity: int | None = None
    custom: bool = False
    gradient: bool = True
    dimension: bool = True
    tree: bool = True
    setwide: bool = False
    threshold: bool = True
    exact_bound: bool = False
    owned: bool = False
    each: bool = False  # one search after another for every probe of the task
    flagged: bool = False  # rows carry the shortcut flag
    apex: bool = False  # the root is one row of its own, and branches start at its children

    def is_allowed(self, pos: int) -> bool:
        return bool(self.allowed >> (self.dims - 1 - pos) & 1)


# --- constraints on arrays: the same arithmetic as the column forms -------------------------------------------------------------------


def _ends(grad: Gradient, p: np.ndarray):
    at = (lambda v: p * v) if grad.kind == "ratio" else (lambda v: p + v)
    return None if grad.low is None else at(float(grad.low)), None if grad.high is None else at(float(grad.high))


def passes(grad: Gradient, g: np.ndarray, p: np.ndarray) -> np.ndarray:
    """``Gradient.test`` on arrays; without an expectation (those are tested on columns)."""
    if grad.expected:
        return np.ones(len(g), bool)
    low, high = _ends(grad, p)
    up, down = np.ones(len(g), bool), np.ones(len(g), bool)
    if low is not None:
        up &= (g > low) if grad.low_strict else (g >= low)
        down &= (g < low) if grad.low_strict else (g <= low)
    if high is not None:
        up &= (g < high) if grad.high_strict else (g <= high)
        down &= (g > high) if grad.high_strict else (g >= high)
    return up if grad.kind != "ratio" else np.where(p > 0, up, (p < 0) & down)


def possible(grad: Gradient, ub: np.ndarray, lb: np.ndarray, p: np.ndarray) -> np.ndarray:
    """``Gradient.possible`` on arrays."""
    if grad.expected:
        return np.ones(len(p), bool)
    low, high = _ends(grad, p)
    up, down = np.ones(len(p), bool), np.ones(len(p), bool)
    if low is not None and grad.prune in ("both", "lower"):
        up &= (ub > low) if grad.low_strict else (ub >= low)
        down &= (lb < low) if grad.low_strict else (lb <= low)
    if high is not None and grad.prune in ("both", "upper"):
        up &= (lb < high) if grad.high_strict else (lb <= high)
        down &= (ub > high) if grad.high_strict else (ub >= high)
    return up if grad.kind != "ratio" else np.where(p > 0, up, (p < 0) & down)


def reachable(grad: Gradient, ub: np.ndarray, lb: np.ndarray, p_min: np.ndarray, p_max: np.ndarray) -> np.ndarray:
    """Whether a cell with these bounds may pair with some probe whose measure lies in [p_min, p_max]: the gradient-cell threshold of the set.

    Only called where the threshold moves one way with the probe's measure (differences, or ratios of positive probes).
    """
    if grad.expected:
        return np.ones(len(ub), bool)
    out = np.ones(len(ub), bool)
    (low_a, high_a), (low_b, high_b) = _ends(grad, p_min), _ends(grad, p_max)
    if low_a is not None and grad.prune in ("both", "lower"):
        need = np.minimum(low_a, low_b)
        out &= (ub > need) if grad.low_strict else (ub >= need)
    if high_a is not None and grad.prune in ("both", "upper"):
        need = np.maximum(high_a, high_b)
        out &= (lb < need) if grad.high_strict else (lb <= need)
    return out


def _ranges(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Concatenation of the ranges start .. start + size."""
    total = int(size.sum())
    return np.repeat(start - (np.cumsum(size) - size), size) + np.arange(total)


def _offsets(size: np.ndarray) -> np.ndarray:
    return np.concatenate([[0], np.cumsum(size)]).astype(np.int64)


@dataclass
class Frontier:
    """Cells to grow: keys, first fixed position, live pairs (probe and counters) and rows, both as offsets and flat lists."""

    key: np.ndarray
    lead: np.ndarray
    depth: int
    live_at: np.ndarray
    live: np.ndarray
    s: np.ndarray
    a: np.ndarray
    b: np.ndarray
    row_at: np.ndarray
    row: np.ndarray


@dataclass
class Branches:
    """The rows and probes of one task, and what the search found there."""

    task: Task
    codes: np.ndarray  # dimensions x rows
    sums: np.ndarray  # rows x (units, sum, positive part, negative part, units and sums of the ranges)
    highs: np.ndarray  # rows x (largest value, that of the ranges, flag)
    lows: np.ndarray
    probes: np.ndarray  # probes x dimensions, by measure
    p_cnt: np.ndarray
    p_m: np.ndarray
    stats: np.ndarray = field(init=False)
    found: list = field(default_factory=list, init=False)

    def __post_init__(self):
        t = self.task
        free = np.array([t.is_allowed(i) for i in range(t.dims)], bool)
        self.stats = np.zeros((t.dims + 1, len(STATS)), np.int64)
        self.nonstar = np.zeros((len(self.probes), t.dims + 1), np.int16)
        np.cumsum((self.probes != 0) & free, axis=1, out=self.nonstar[:, 1:])
        self.n_free = np.concatenate([[0], np.cumsum(free)])
        self.filled = (self.probes != 0).sum(axis=1)
        self.positions = [i for i in range(t.dims) if free[i]]
        self.units = [x.limit for x in t.sig.tests if x.kind == "count"]
        self.least = int(np.ceil(max(self.units))) if self.units else 0
        # one-way thresholds let the sorted live set be cut, and one number stand for all its probes
        self.one_way = all(g.kind == "difference" or not len(self.p_m) or self.p_m[0] > 0 for g in t.gradients)
        self.sorted_ends = [self._sorted_ends(g) for g in t.gradients]

    def _sorted_ends(self, g: Gradient):
        """Limits of the probes in their order where they ascend, else None."""
        if g.expected or not self.one_way or (g.kind == "ratio" and any(x is not None and x < 0 for x in (g.low, g.high))):
            return None
        return _ends(g, self.p_m)

    # --- summaries

    def _measure(self, n, hi, lo) -> np.ndarray:
        agg = self.task.spec.agg
        if agg == "avg":
            return n[:, 1].astype(float) / n[:, 0]
        return {"sum": n[:, 1], "count": n[:, 0], "max": hi[:, 0], "min": lo[:, 0]}[agg].astype(float)

    def _topk(self, n, hi, lo, largest: bool) -> np.ndarray:
        bins, k = self.task.spec.bins, self.task.sig.k
        rest, got = np.full(len(n), float(k)), np.zeros(len(n))
        with np.errstate(invalid="ignore"):
            for j in range(bins - 1, -1, -1) if largest else range(bins):
                units, total = n[:, 4 + 2 * j].astype(float), n[:, 5 + 2 * j].astype(float)
                near, far = (hi[:, 1 + j], lo[:, 1 + j]) if largest else (lo[:, 1 + j], hi[:, 1 + j])
                part = (np.minimum if largest else np.maximum)(rest * near, total - (units - rest) * far)
                got += np.where(units <= rest, total, np.where(rest > 0, part, 0.0))
                rest = np.maximum(rest - units, 0.0)
        return got / k

    def _bounds(self, n, hi, lo, row_at, row) -> tuple[np.ndarray, np.ndarray]:
        t, k = self.task, self.task.sig.k
        agg = t.spec.agg
        if agg == "avg":
            ub, lb = hi[:, 0].astype(float), lo[:, 0].astype(float)
            if k > 1 and t.spec.bins:
                big = n[:, 0] >= k
                ub, lb = np.where(big, self._topk(n, hi, lo, True), ub), np.where(big, self._topk(n, hi, lo, False), lb)
            if t.exact_bound:
                ub, lb = np.minimum(ub, self._exact(row_at, row, True)), np.maximum(lb, self._exact(row_at, row, False))
        elif agg == "sum":
            least = lo[:, 0]
            ub, lb = n[:, 2].astype(float), np.where(least >= 0, least * k, n[:, 3].astype(float))
        elif agg == "count":
            ub, lb = n[:, 0].astype(float), np.full(len(n), float(max(1, k)))
        else:
            ub, lb = hi[:, 0].astype(float), lo[:, 0].astype(float)
        if t.flagged:
            on = hi[:, -1] > 0
            ub, lb = np.where(on, np.inf, ub), np.where(on, -np.inf, lb)
        return ub, lb

    def _exact(self, row_at, row, largest: bool) -> np.ndarray:
        """Mean of the k extreme units of each cell, a row standing for its units at its extreme value (infinite below k units)."""
        k = self.task.sig.k
        size = np.diff(row_at)
        cell = np.repeat(np.arange(len(size)), size)
        value = self.highs[row, 0] if largest else self.lows[row, 0]
        order = np.lexsort((-value if largest else value, cell))
        units, x = self.sums[row[order], 0], value[order]
        run = np.cumsum(units)
        before = run - units - np.repeat((run - units)[row_at[:-1]], size)
        take = np.clip(k - before, 0, units)
        total, got = np.add.reduceat(take * x, row_at[:-1]), np.add.reduceat(take, row_at[:-1])
        return np.where(got >= k, total / k, np.inf if largest else -np.inf)

    def _tests(self, n, hi, lo, m, top) -> tuple[np.ndarray, np.ndarray]:
        """(significant, may have significant descendants)."""
        sig = grow = np.ones(len(n), bool)
        for x in self.task.sig.tests:
            if x.kind == "count":
                ok = weak = n[:, 0] >= x.limit
            elif x.kind == "sum":
                ok = n[:, 1] >= x.limit
                weak = (n[:, 2] if x.signed else n[:, 1]) >= x.limit
            elif x.kind == "avg":
                ok = n[:, 1].astype(float) / n[:, 0] >= x.limit
                weak = top >= x.limit
            elif x.kind == "max":
                ok = weak = hi[:, 0] >= x.limit
            else:
                ok = weak = lo[:, 0] <= x.limit
            sig, grow = sig & ok, grow & weak
        return sig, grow

    # --- one level

    def _blocks(self, f: Frontier) -> Iterator[tuple]:
        """Children of the cells of a frontier, in blocks of bounded size: parent, position, code, row offsets, rows."""
        size = np.diff(f.row_at)
        work = np.cumsum(size * self.n_free[f.lead])
        first = 0
        while first < len(size):
            done = work[first - 1] if first else 0
            last = max(first + 1, int(np.searchsorted(work, done + EXPAND, "right")))
            rows = f.row[f.row_at[first] : f.row_at[last]]
            cell = np.repeat(np.arange(first, last), size[first:last])
            lead = f.lead[cell]
            parts = []
            for p in self.positions:
                here = lead > p
                if not here.any():
                    continue
                r, c = (rows, cell) if here.all() else (rows[here], cell[here])
                code = self.codes[p][r]
                span = int(self.task.cards[p]) + 1
                label = c * span + code
                order = np.argsort(label, kind="stable")
                label, r = label[order], r[order]
                start = np.flatnonzero(np.concatenate([[True], label[1:] != label[:-1]]))
                units = np.add.reduceat(self.sums[r, 0], start)
                self.stats[f.depth + 1, 0] += len(start)
                keep = units >= self.least
                if not keep.any():
                    continue
                length = np.diff(np.append(start, len(r)))
                if not keep.all():
                    r = r[np.repeat(keep, length)]
                    start, length = start[keep], length[keep]
                    label = label[start] if len(start) else label[:0]
                else:
                    label = label[start]
                parts.append((label // span, np.full(len(label), p), label % span, length, r))
            if parts:
                parent, pos, code, length, r = (np.concatenate(x) for x in zip(*parts))
                yield parent, pos, code, _offsets(length), r
            first = last

    def _process(self, f: Frontier, parent, pos, code, row_at, row, depth: int) -> Frontier | None:
        t = self.task
        starts = row_at[:-1]
        n = np.add.reduceat(self.sums[row], starts, axis=0)
        hi = np.maximum.reduceat(self.highs[row], starts, axis=0)
        lo = np.minimum.reduceat(self.lows[row], starts, axis=0)
        g_m = self._measure(n, hi, lo)
        ub, lb = self._bounds(n, hi, lo, row_at, row)
        top = ub
        if any(x.kind == "avg" for x in t.sig.tests) and t.spec.agg != "avg":
            top = np.where(n[:, 0] >= t.sig.k, self._topk(n, hi, lo, True), hi[:, 0]) if t.sig.k > 1 and t.spec.bins else hi[:, 0]
        sig, grow = self._tests(n, hi, lo, g_m, top)
        st = self.stats[depth]
        st[1] += int(sig.sum())
        many = np.diff(f.live_at)[parent]
        hopeful = grow & (many > 0)
        st[2] += int(many[hopeful].sum())
        if t.gradient and t.threshold and self.one_way and len(f.live):
            # live sets are sorted by measure: their ends are their extremes
            end = len(f.live) - 1
            p_min, p_max = self.p_m[f.live[np.minimum(f.live_at[:-1], end)]][parent], self.p_m[f.live[f.live_at[1:] - 1]][parent]
            some = np.zeros(len(g_m), bool)
            for g in t.gradients:
                some |= reachable(g, ub, lb, p_min, p_max)
            st[3] += int(many[hopeful & ~some].sum())
            hopeful &= some
        at = np.flatnonzero(hopeful)
        if not len(at):
            return None
        words = [f.key[parent[at], w].copy() for w in range(t.words)]
        for p in np.unique(pos[at]):
            if p < t.dims:
                w, shift, _ = t.places[p]
                here = pos[at] == p
                words[w][here] |= code[at][here].astype(np.int64) << shift
        ends = [self._cuts(e, g, ub, lb) for e, g in zip(self.sorted_ends, t.gradients)]
        kept = []
        size = many[at]
        total = np.cumsum(size)
        first = 0
        while first < len(at):
            done = total[first - 1] if first else 0
            last = max(first + 1, int(np.searchsorted(total, done + PAIRS, "right")))
            cells, n_live = np.arange(first, last), size[first:last]
            c = np.repeat(cells, n_live)
            from_ = _ranges(f.live_at[parent[at[first:last]]], n_live)
            kept.append(self._pairs(f, c, from_, at, parent, pos, code, n, g_m, ub, lb, sig, ends, words, st))
            first = last
        c, j, s, a, b = (np.concatenate(x) for x in zip(*kept))
        if not len(c):
            return None
        has = np.bincount(c, minlength=len(at))
        grown = np.flatnonzero((has > 0) & (self.n_free[pos[at]] > 0))
        if not len(grown):
            return None
        rank = np.full(len(at), -1)
        rank[grown] = np.arange(len(grown))
        stay = rank[c] >= 0
        length = np.diff(row_at)[at[grown]]
        key = np.stack([w[grown] for w in words], axis=1)
        return Frontier(key, pos[at[grown]], depth, _offsets(has[grown]), j[stay], s[stay], a[stay], b[stay], _offsets(length), row[_ranges(row_at[at[grown]], length)])

    def _cuts(self, ends, g: Gradient, ub, lb):
        """For each cell the range of the sorted probes that its bounds leave, None where they don't ascend."""
        if ends is None:
            return None
        low, high = ends
        last = np.full(len(ub), len(self.p_m))
        first = np.zeros(len(ub), np.int64)
        if low is not None and g.prune in ("both", "lower"):
            last = np.searchsorted(low, ub, "left" if g.low_strict else "right")
        if high is not None and g.prune in ("both", "upper"):
            first = np.searchsorted(high, lb, "right" if g.high_strict else "left")
        return first, last

    def _pairs(self, f, c, from_, at, parent, pos, code, n, g_m, ub, lb, sig, ends, words, st):
        """Live pairs of a block: matched, emitted and cut; those that stay."""
        t = self.task
        j = f.live[from_]
        child = at[c]
        p = pos[child]
        s, a, b = f.s[from_], f.a[from_], f.b[from_]
        if len(p) and p[0] < t.dims:  # the root of the lattice fixes nothing
            theirs = self.probes[j, p]
            s, a = s + ((theirs != 0) & (theirs != code[child])), a + (theirs == 0)
            b = b + (self.nonstar[j, f.lead[parent[child]]] - self.nonstar[j, p + 1])
        ahead = self.nonstar[j, p]
        match = self._matches(j, p, s, a, b, ahead)
        st[4] += int(len(c) - match.sum())
        st[5] += int(match.sum())
        if not match.all():
            c, j, s, a, b, child, ahead = c[match], j[match], s[match], a[match], b[match], child[match], ahead[match]
        cnt, p_m = n[child, 0], self.p_m[j]
        # emission
        ok = np.zeros(len(c), bool)
        for g in t.gradients:
            good = passes(g, g_m[child], p_m)
            if g.size_band is not None:
                good &= (cnt >= (1 - g.size_band) * self.p_cnt[j]) & (cnt <= (1 + g.size_band) * self.p_cnt[j])
            ok |= good
        ok &= sig[child]
        relation = self._relation(s, a, b + ahead)
        ok &= relation >= 0
        if ok.any():
            e = np.flatnonzero(ok)
            self.found.append((np.stack([w[c[e]] for w in words], axis=1), j[e], n[child[e], 0], g_m[child[e]], relation[e]))
            st[7] += len(e)
        alive = np.full(len(c), not t.gradient)
        if t.gradient:
            for g, end in zip(t.gradients, ends):
                near = possible(g, ub[child], lb[child], p_m) if end is None else (j >= end[0][child]) & (j < end[1][child])
                if g.size_band is not None:
                    near &= cnt >= (1 - g.size_band) * self.p_cnt[j]
                alive |= near
        st[6] += int(len(c) - alive.sum())
        if t.setwide and t.gradient:
            some = np.zeros(len(at), bool)
            some[c[alive]] = True
            alive = some[c]
        return c[alive], j[alive], s[alive], a[alive], b[alive]

    def _matches(self, j, p, s, a, b, ahead) -> np.ndarray:
        """Dimension test of live pairs, as ``lattice.tree_live`` and ``lattice.lattice_live``."""
        t = self.task
        if t.custom or not t.dimension:
            return np.ones(len(j), bool)
        every = set(t.relations) == set(L.RELATIONS)
        if t.tree:
            if t.arity is not None:
                return (a == 0) & (b == 0) & (s <= t.arity) & (s + ahead >= t.arity)
            if every:
                return ((s == 0) & ((a == 0) | (b == 0))) | ((s == 1) & (a == 0) & (b == 0))
            stars = self.n_free[p] - ahead
            forms = {"ancestor": (s == 0) & (a == 0) & ((b >= 1) | (ahead >= 1)), "descendant": (s == 0) & (b == 0) & ((a >= 1) | (stars >= 1)), "sibling": (a == 0) & (b == 0) & ((s == 1) | ((s == 0) & (ahead >= 1)))}
        else:
            b = b + ahead
            if t.arity is not None:
                return (a == 0) & (s <= t.arity) & (s + b >= t.arity)
            if every:
                return (s == 0) | ((s == 1) & (a == 0))
            stars = t.dims - self.filled[j] - a
            forms = {"ancestor": (s == 0) & (a == 0) & (b >= 1), "descendant": (s == 0) & ((a >= 1) | (stars >= 1)), "sibling": (a == 0) & ((s == 1) | ((s == 0) & (b >= 1)))}
        return np.logical_or.reduce([forms[r] for r in t.relations])

    def _relation(self, s, a, b) -> np.ndarray:
        """Index into RELATIONS (or beyond: mutation, custom) of pairs, -1 if not comparable."""
        t = self.task
        out = np.full(len(s), -1)
        if t.custom:
            out[:] = 4
        elif t.arity is not None:
            out[(a == 0) & (b == 0) & (s == t.arity)] = 3
        else:
            for r in t.relations:
                out[{"ancestor": (s == 0) & (a == 0) & (b >= 1), "descendant": (s == 0) & (b == 0) & (a >= 1), "sibling": (s == 1) & (a == 0) & (b == 0)}[r]] = L.RELATIONS.index(r)
        return out

    # --- search

    def walk(self, f: Frontier) -> None:
        for block in self._blocks(f):
            grown = self._process(f, *block, f.depth + 1)
            if grown is not None:
                self.walk(grown)

    def start(self, key: np.ndarray, lead: np.ndarray, live_at: np.ndarray, live: np.ndarray, depth: int) -> Frontier:
        """Frontier of given cells without rows; counters over the positions that are fixed."""
        t = self.task
        cell = np.repeat(np.arange(len(key)), np.diff(live_at))
        s, a, b = (np.zeros(len(live), np.int16) for _ in range(3))
        for i, (w, shift, bits) in enumerate(t.places):
            fixed = (lead[cell] <= i) | (not t.is_allowed(i))
            x, y = (key[cell, w] >> shift) & ((1 << bits) - 1), self.probes[live, i]
            s += fixed & (x != 0) & (y != 0) & (x != y)
            a += fixed & (x != 0) & (y == 0)
            b += fixed & (x == 0) & (y != 0)
        return Frontier(key, lead, depth, live_at, live, s, a, b, np.zeros(len(key) + 1, np.int64), np.zeros(0, np.int64))

    def settle(self, f: Frontier, row: np.ndarray, report: bool) -> Frontier | None:
        """The cells of ``f`` (the root, or its copies) with what is left of their live sets, reported by one task alone."""
        n = len(f.key)
        grown = self._process(f, np.arange(n), np.full(n, self.task.dims), np.zeros(n, np.int64), np.arange(n + 1), np.repeat(row[:1], n), 0)
        self.stats[0, 0] += n
        if not report:
            self.stats[:] = 0
            self.found.clear()
        return grown

    def descend(self, f: Frontier, parent, pos, code, row_at, row) -> None:
        """Search given children (with their rows) of the cells of ``f`` and all that lies below them."""
        depth = f.depth + int(pos[0] < self.task.dims)
        some = np.diff(f.live_at)[parent] > 0
        if not some.any():
            return
        size = np.diff(row_at)
        if not some.all():
            row = row[np.repeat(some, size)]
            parent, pos, code, size = parent[some], pos[some], code[some], size[some]
        self.stats[depth, 0] += len(parent)
        work = np.cumsum(size)
        first = 0
        at = _offsets(size)
        while first < len(size):
            done = work[first - 1] if first else 0
            last = max(first + 1, int(np.searchsorted(work, done + EXPAND, "right")))
            part = at[first : last + 1] - at[first]
            grown = self._process(f, parent[first:last], pos[first:last], code[first:last], part, row[at[first] : at[last]], depth)
            if grown is not None:
                self.walk(grown)
            first = last


def _words(table: pa.Table, prefix: str, words: int) -> np.ndarray:
    return np.stack([table.column(f"{prefix}{w}").to_numpy() for w in range(words)], axis=1) if table.num_rows else np.zeros((0, words), np.int64)


def _codes(task: Task, key: np.ndarray) -> np.ndarray:
    return np.stack([(key[:, w] >> shift) & ((1 << bits) - 1) for w, shift, bits in task.places], axis=0)


def _numbers(table: pa.Table, names: list[str], missing: float | None = None) -> np.ndarray:
    cols = []
    for n in names:
        col = table.column(n)
        if pa.types.is_decimal(col.type):
            col = col.cast(pa.float64())
        if missing is None:
            cols.append((col.fill_null(0) if col.null_count else col).to_numpy())
        else:
            x = col.cast(pa.float64(), safe=False).to_numpy(zero_copy_only=False).copy()
            x[np.isnan(x)] = missing
            cols.append(x)
    whole = missing is None and all(np.issubdtype(c.dtype, np.integer) for c in cols)
    return np.stack([c.astype(np.int64 if whole else np.float64) for c in cols], axis=1)


def _unique_rows(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct rows, and the number of each row's distinct one."""
    order = np.lexsort(key.T[::-1])
    sorted_ = key[order]
    new = np.concatenate([[True], (sorted_[1:] != sorted_[:-1]).any(axis=1)]) if len(key) else np.zeros(0, bool)
    number = np.empty(len(key), np.int64)
    number[order] = np.cumsum(new) - 1
    return sorted_[new], number


def search_bucket(task: Task, rows: pa.Table, live: pa.Table) -> pa.Table:
    """Pairs and counts of all branches of one bucket; ``rows`` are the branches' rows, ``live`` the live probes of the cells they hang from."""
    if not rows.num_rows or not live.num_rows:
        return _output(task, [], None)
    spec, w = task.spec, task.words
    bins = range(spec.bins)
    codes = _codes(task, _words(rows, "k", w))
    sums = _numbers(rows, ["cnt", "sum", "pos", "neg", *[f"{n}{j}" for j in bins for n in ("bc", "bs")]])
    highs = _numbers(rows, ["mx", *[f"bh{j}" for j in bins], *(["topk_ok"] if task.flagged else [])], -np.inf)
    lows = _numbers(rows, ["mn", *[f"bl{j}" for j in bins]], np.inf)
    # probes once, by measure
    pid = live.column("pid").to_numpy()
    p_m = live.column("p_m").to_numpy()
    _, first, which = np.unique(pid, return_index=True, return_inverse=True)
    order = np.lexsort((pid[first], p_m[first]))
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    chosen = first[order]
    p_key = _words(live, "p_k", w)[chosen]
    probes, probe_of = _codes(task, p_key).T, rank[which]
    p_cnt, p_m, pid = live.column("p_cnt").to_numpy()[chosen], p_m[chosen], pid[chosen]
    # parents and their live sets, in the order of the measure
    own_key, own_live = _words(rows, "q_k", w), _words(live, "q_k", w)
    parents, number = _unique_rows(np.concatenate([own_key, own_live]))
    of_row, of_live = number[: len(own_key)], number[len(own_key) :]
    by = np.lexsort((probe_of, of_live))
    counts = np.bincount(of_live, minlength=len(parents))
    # branch roots and their rows
    pos = rows.column("start").to_numpy().astype(np.int64)
    root_key = _words(rows, "r_k", w)
    roots, of_root = _unique_rows(np.concatenate([root_key, pos[:, None]], axis=1))
    row = np.argsort(of_root, kind="stable")
    size = np.bincount(of_root, minlength=len(roots))
    root_pos = roots[:, -1]
    root_parent = np.empty(len(roots), np.int64)
    root_parent[of_root] = of_row
    root_codes = _codes(task, roots[:, :w])
    root_code = np.array([root_codes[p, i] if p < task.dims else 0 for i, p in enumerate(root_pos)], np.int64)
    fixed = _codes(task, parents) != 0
    lead = np.where(fixed.any(axis=0), fixed.argmax(axis=0), task.dims)
    depth = fixed.sum(axis=0)
    out, total = [], np.zeros((task.dims + 1, len(STATS)), np.int64)
    every = [np.arange(len(chosen))] if not task.each else [np.array([i]) for i in range(len(chosen))]
    flat, at = probe_of[by], _offsets(counts)
    for only in every:
        sub = Branches(task, codes, sums, highs, lows, probes[only], p_cnt[only], p_m[only])
        new = np.full(len(chosen), -1)
        new[only] = np.arange(len(only))
        for d in np.unique(depth):
            here = np.flatnonzero(depth == d)
            mine = new[flat[_ranges(at[here], counts[here])]]
            cell = np.repeat(np.arange(len(here)), counts[here])
            cell, mine = cell[mine >= 0], mine[mine >= 0]
            local = np.full(len(parents), -1)
            local[here] = np.arange(len(here))
            if task.owned:  # a cell of its own for every probe
                f = sub.start(parents[here][cell], lead[here][cell], np.arange(len(mine) + 1), mine, int(d))
                cells_of = cell
            else:
                f = sub.start(parents[here], lead[here], _offsets(np.bincount(cell, minlength=len(here))), mine, int(d))
                cells_of = np.arange(len(here))
            chosen_roots = np.flatnonzero(local[root_parent] >= 0)
            at_root = root_pos[chosen_roots] == task.dims
            if task.apex:
                # the root's own row leads: its live sets are those that its children start from
                f = sub.settle(f, row[_offsets(size)[chosen_roots[at_root]]], report=rows.column("bucket")[0].as_py() < 0)
                cells_of = np.zeros(len(f.key) if f else 0, np.int64)
                chosen_roots = chosen_roots[~at_root]
            for as_pos in (True, False):
                r = chosen_roots[(root_pos[chosen_roots] == task.dims) == as_pos]
                if f is None or not len(r):
                    continue
                # the roots of every cell: their rows once for each
                order = np.argsort(cells_of, kind="stable")
                begin = _offsets(np.bincount(cells_of, minlength=len(here)))
                many = np.diff(begin)[local[root_parent[r]]]
                owner = order[_ranges(begin[local[root_parent[r]]], many)]
                r = np.repeat(r, many)
                if len(r):
                    root_rows = row[_ranges(_offsets(size)[r], size[r])]
                    sub.descend(f, owner, root_pos[r], root_code[r], _offsets(size[r]), root_rows)
        total += sub.stats
        out += [(k, only[j], n, m, rel) for k, j, n, m, rel in sub.found]
    return _output(task, [(k, p_key[j], pid[j], n, p_cnt[j], m, p_m[j], rel) for k, j, n, m, rel in out], total)


_NAMES = np.array([*L.RELATIONS, "mutation", "custom"], object)


def output_schema(words: int) -> str:
    keys = [f"{s}_k{w} long" for s in "gp" for w in range(words)]
    return ", ".join([*keys, "pid long", "g_cnt long", "p_cnt long", "g_m double", "p_m double", "relation string", "level int", "counts array<long>"])


def _output(task: Task, found: list, stats: np.ndarray | None) -> pa.Table:
    """Pairs, then one row of counts a level (``level`` is null for pairs)."""
    w = task.words
    cat = lambda i, t: np.concatenate([x[i] for x in found]).astype(t) if found else np.zeros(0, t)
    keys = [np.concatenate([x[side][:, i] for x in found]) if found else np.zeros(0, np.int64) for side in (0, 1) for i in range(w)]
    pairs = [*keys, cat(2, np.int64), cat(3, np.int64), cat(4, np.int64), cat(5, np.float64), cat(6, np.float64)]
    n = len(pairs[0])
    levels = [] if stats is None else [i for i in range(len(stats)) if stats[i].any()]
    kinds = [pa.int64()] * (2 * w + 3) + [pa.float64()] * 2
    cols = [pa.concat_arrays([pa.array(x, k), pa.nulls(len(levels), k)]) for x, k in zip(pairs, kinds)]
    relation = pa.array([*_NAMES[cat(7, np.int64)], *[None] * len(levels)], pa.string())
    level = pa.array([*[None] * n, *levels], pa.int32())
    counts = pa.array([*[None] * n, *[stats[i].tolist() for i in levels]], pa.list_(pa.int64()))
    return pa.table([*cols, relation, level, counts], [x.split()[0] for x in output_schema(w).split(", ")])


# --- shipping -------------------------------------------------------------------------------------------------------------------------


def left_of(enc: L.Encoding, pos: int, allowed: int) -> int:
    """Mask of the dimensions at or left of a position that may vary, and the position itself."""
    return sum(enc.bit(i) for i in range(pos) if allowed & enc.bit(i)) | enc.bit(pos)


def root_rows(base: BaseCells, copies: int = 1) -> DataFrame:
    """Rows of the whole lattice as one branch (``copies`` of them, one a bucket); the base cells as they are."""
    enc = base.enc
    zero = F.lit(0).cast("long")
    bucket = F.explode(F.sequence(F.lit(0), F.lit(copies - 1))) if copies > 1 else F.lit(0)
    return base.cells.select("*", *[zero.alias(f"{s}_{k}") for s in "qr" for k in enc.keys], F.lit(enc.m).alias("start"), bucket.alias("bucket"))


def apex_row(base: BaseCells, flagged: bool = False) -> DataFrame:
    """The root as a row of a branch's shape, without a bucket."""
    enc = base.enc
    zero = F.lit(0).cast("long")
    one = base.cells.agg(*Q.merge(base.spec)).filter(F.col("cnt") > 0)
    flag = [F.lit(0).alias("topk_ok")] if flagged else []
    return one.select(*[zero.alias(f"{s}_{k}") for s in "qr" for k in enc.keys], F.lit(enc.m).alias("start"), *[zero.alias(k) for k in enc.keys], *Q.columns(base.spec), *flag)


def child_rows(base: BaseCells, parents: list[int], cells: DataFrame | None, n_cells: int, allowed: int, buckets: int, merge: bool = True) -> DataFrame:
    """Rows of the branches that start at the children of the given cells (None: of the root): rolled up to the prefix that can vary there."""
    enc, spec = base.enc, base.spec
    values, keys = Q.columns(spec), enc.keys
    wide = base.cells.select(*keys, *values, F.explode(mask_table(enc, parents)).alias("_m")) if cells is not None else base.cells
    if cells is not None:
        wide = wide.select(*keys, *values, F.col("_m.mask").alias("_mask"), *[F.col(k).bitwiseAND(F.col(f"_m.v{w}")).alias(f"q_{k}") for w, k in enumerate(keys)])
        wide = wide.join(L.small(cells.select(*[F.col(k).alias(f"q_{k}") for k in keys]), n_cells), [f"q_{k}" for k in keys], "left_semi")
    else:
        wide = wide.select(*keys, *values, F.lit(0).alias("_mask"), *[F.lit(0).cast("long").alias(f"q_{k}") for k in keys])
    words = lambda mask, n: [F.lit(v).cast("long").alias(f"{n}{w}") for w, v in enumerate(enc.word_masks(mask))]
    steps = F.array(*[F.struct(F.lit(enc.bit(p)).alias("bit"), F.lit(p).alias("pos"), *words(enc.bit(p), "v"), *words(left_of(enc, p, allowed), "l")) for p in range(enc.m) if allowed & enc.bit(p)])
    grown = wide.withColumn("_new", F.explode(F.filter(steps, lambda x: x["bit"] > F.col("_mask"))))
    root = [F.col(f"q_{k}").bitwiseOR(F.col(k).bitwiseAND(F.col(f"_new.v{w}"))).alias(f"r_{k}") for w, k in enumerate(keys)]
    prefix = [F.col(k).bitwiseAND(F.col(f"_new.l{w}")).alias(k) for w, k in enumerate(keys)]
    out = grown.select(*[f"q_{k}" for k in keys], *root, F.col("_new.pos").alias("start"), *(prefix if merge else keys), *values)
    if merge:
        out = out.groupBy(*[f"{s}_{k}" for s in "qr" for k in keys], "start", *keys).agg(*Q.merge(spec))
    return with_bucket(out, enc, buckets)


def with_bucket(rows: DataFrame, enc: L.Encoding, buckets: int) -> DataFrame:
    return rows.withColumn("bucket", F.pmod(F.xxhash64(*[f"r_{k}" for k in enc.keys]), F.lit(buckets)).cast("int"))


def run(task: Task, rows: DataFrame, live: DataFrame) -> DataFrame:
    """Search all buckets: ``rows`` with q, r, k words, start, summary and bucket; ``live`` with q words, pid, p words, p_cnt, p_m and bucket."""
    # both sides may come from one table: give the columns of one of them names of their own
    live = live.select(*[F.col(c).alias(c) for c in live.columns])
    return rows.groupBy("bucket").cogroup(live.groupBy("bucket")).applyInArrow(lambda a, b: search_bucket(task, a, b), output_schema(task.words))


def task_of(base: BaseCells, sig: Significance, gradients: list[Gradient], how, flags, allowed: int, **options) -> Task:
    enc = base.enc
    return Task(
        enc.m, tuple(enc.places), enc.words, tuple(enc.cards), allowed, base.spec, sig, tuple(gradients), tuple(how.relations), how.arity, bool(how.custom),
        flags.gradient, flags.dimension, flags.tree, flags.setwide, flags.threshold, flags.exact_bound, **options,
    )


def total_of(stats: Column) -> list[Column]:
    return [F.sum(stats[i]).alias(n) for i, n in enumerate(STATS)]
