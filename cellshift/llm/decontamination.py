"""Benchmark decontamination by greedy string tiling.

Tokens are lower-cased words without ASCII punctuation. Windows of SEED tokens of the test items are hashed; a document joins the items with
which it shares a seed. For each such pair the longest matches that do not overlap, in the item nor in the document, are marked one after
another, down to MIN_TILE tokens: bisection finds the longest length at which some free window of the item occurs free in the document (Karp-Rabin
hashes of all windows by prefix sums propose, token comparison decides), and all tiles of that length are marked before the next is sought. Work and
memory follow the lengths of item and document, also where tokens repeat. An item whose marked share reaches COVERAGE
contaminates the document; as tiles may stand in any order, reordered passages are caught.

The test items are a query set: they are read in blocks of at most BLOCK_CHARS characters, each block is broadcast and meets every
document; documents are never shuffled.

Defined cases: null and empty texts share no seed; items without a token match nothing; an item shorter than a seed must occur whole; repeated
rows are each reported; without items or documents the result is empty.
"""

from __future__ import annotations

import math
import string
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import short_batches

SEED = 5
MIN_TILE = 4
COVERAGE = 0.5
BLOCK_CHARS = 8 << 20

_CLEAN = bytes.maketrans(string.punctuation.encode(), b" " * len(string.punctuation))
_BASE = np.uint64(0x9E3779B97F4A7C15)


def tokens(text: str | None) -> list[bytes]:
    return (text or "").lower().encode().translate(_CLEAN).split()


def window_hashes(ids: np.ndarray, size: int) -> np.ndarray:
    """Polynomial (Karp-Rabin) hashes of all windows of ``size`` ids."""
    n = len(ids) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    ids = ids.astype(np.uint64)
    roll = np.zeros(n, np.uint64)
    with np.errstate(over="ignore"):
        for j in range(size):
            roll = roll * _BASE + ids[j : j + n] + np.uint64(1)
    return roll


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse (modulo 2^64)."""
    out = []
    for x in (int(_BASE), pow(int(_BASE), -1, 1 << 64)):
        p = np.full(n + 1, x, np.uint64)
        p[0] = 1
        out.append(np.multiply.accumulate(p))
    return out[0], out[1]


class _Side:
    """Ids of an item or a document with hashes of all windows of any size in constant time each; marked ids belong to no window."""

    def __init__(self, ids: np.ndarray):
        self.ids = ids
        self.power, self.back = _powers(len(ids))
        with np.errstate(over="ignore"):
            self.sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((ids + 2).astype(np.uint64) * self.back[: len(ids)], dtype=np.uint64)])
        self.used = ids < 0  # ids below 0 match nothing
        self._count()

    def _count(self) -> None:
        self.taken = np.concatenate([[0], np.cumsum(self.used)])

    def windows(self, size: int) -> tuple[np.ndarray, np.ndarray]:
        """Starts and hashes of the free windows of ``size`` ids."""
        at = np.flatnonzero(self.taken[size:] == self.taken[: len(self.taken) - size]) if size <= len(self.ids) else np.zeros(0, np.int64)
        with np.errstate(over="ignore"):
            return at, (self.sums[at + size] - self.sums[at]) * self.power[at]

    def mark(self, tiles: list[tuple[int, int]]) -> None:
        for start, size in tiles:
            self.used[start : start + size] = True
        self._count()


def _tiles_of(p: _Side, t: _Side, size: int) -> list[tuple[int, int, int]]:
    """Tiles of exactly ``size`` ids, by their place in the item, each with the first free equal window of the document."""
    i, hp = p.windows(size)
    j, ht = t.windows(size)
    hold = np.isin(hp, ht)
    i, hp = i[hold], hp[hold]
    if not len(i):
        return []
    hold = np.isin(ht, hp)
    j, ht = j[hold], ht[hold]
    order = np.argsort(ht, kind="stable")
    j, ht = j[order], ht[order]
    first = np.searchsorted(ht, hp, "left")
    last = np.searchsorted(ht, hp, "right")
    following = {int(k): int(k) for k in np.unique(first)}  # next window of the document to try, for each hash
    free_p, free_t = 0, np.zeros(len(t.ids) + 1, bool)
    out = []
    for a, lo, hi in zip(i.tolist(), first.tolist(), last.tolist()):
        if a < free_p:
            continue
        at = following[lo]
        while at < hi:
            b = int(j[at])
            if free_t[b] or free_t[b + size - 1]:  # tiles of one length overlap only where an end is taken
                at += 1
            elif (p.ids[a : a + size] == t.ids[b : b + size]).all():
                out.append((size, a, b))
                free_p = a + size
                free_t[b : b + size] = True
                at += 1
                break
            else:
                break  # windows of one hash that differ: the pair is left to a shorter length
        following[lo] = at
    return out


def greedy_tiles(p: np.ndarray, t: np.ndarray, size: int) -> list[tuple[int, int, int]]:
    """Tiles (length, start in p, start in t) of at least ``size`` ids: always the longest match free on both sides, ties by position."""
    left, right = _Side(p), _Side(t)

    def common(n: int) -> bool:
        return bool(np.isin(left.windows(n)[1], right.windows(n)[1]).any())

    tiles = []
    longest = min(len(p), len(t))
    while longest >= size and common(size):
        low, high = size, longest
        while low < high:
            mid = (low + high + 1) // 2
            low, high = (mid, high) if common(mid) else (low, mid - 1)
        found = _tiles_of(left, right, low)
        tiles += found
        left.mark([(i, n) for n, i, _ in found])
        right.mark([(j, n) for n, _, j in found])
        longest = low if found else low - 1
        if not found and low == size:
            break
    return tiles


class TestItems:
    """Items of a block with their seeds."""

    __test__ = False

    def __init__(self, items: list[tuple[int, str | None]], seed: int = SEED):
        self.vocabulary: dict[bytes, int] = {}
        self.items: list[tuple[int, np.ndarray]] = []
        self.sizes: dict[int, dict[int, list[int]]] = {}
        for item_id, text in items:
            words = tokens(text)
            if not words:
                continue
            ids = np.array([self.vocabulary.setdefault(w, len(self.vocabulary)) for w in words], np.int64)
            size = min(seed, len(ids))
            for h in set(window_hashes(ids, size).tolist()):
                self.sizes.setdefault(size, {}).setdefault(h, []).append(len(self.items))
            self.items.append((item_id, ids))
        self.sorted = {s: np.sort(np.fromiter(d, np.uint64, len(d))) for s, d in self.sizes.items()}

    def candidates(self, ids: np.ndarray) -> list[int]:
        found: set[int] = set()
        for size, seeds in self.sorted.items():
            h = window_hashes(ids, size)
            if len(h):
                at = np.minimum(np.searchsorted(seeds, h), len(seeds) - 1)
                for x in np.unique(h[seeds[at] == h]).tolist():
                    found.update(self.sizes[size][x])
        return sorted(found)

    def compare(self, text: str | None, min_tile: int = MIN_TILE) -> list[tuple[int, int, int, int]]:
        """(item_id, tokens of the item, covered tokens, tiles) of every item that shares a seed with the text."""
        words = tokens(text)
        if not words or not self.items:
            return []
        ids = np.fromiter(map(self.vocabulary.get, words, (-1,) * len(words)), np.int64, len(words))
        out = []
        for k in self.candidates(ids):
            item_id, p = self.items[k]
            tiles = greedy_tiles(p, ids, min(min_tile, len(p)))
            out.append((item_id, len(p), sum(n for n, _, _ in tiles), len(tiles)))
        return out


def item_blocks(items: DataFrame, block_chars: int = BLOCK_CHARS) -> Iterator[TestItems]:
    """The test items in hash blocks of about ``block_chars`` characters."""
    total = items.agg(F.sum(F.length("text")).alias("n")).first()["n"] or 0
    blocks = max(1, math.ceil(total / block_chars))
    for k in range(blocks):
        part = items.filter(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k).select("item_id", "text").orderBy("item_id", "text")
        yield TestItems([(r["item_id"], r["text"]) for r in part.collect()])


PAIRS = "doc_id long, item_id long, n_tokens int, covered int, n_tiles int, coverage double"


def tile(docs: DataFrame, items: DataFrame, coverage: float = COVERAGE, min_tile: int = MIN_TILE) -> DataFrame:
    """One row per (document, item) that shares a seed and reaches ``coverage`` (0: every pair that shares a seed)."""
    spark = docs.sparkSession
    short_batches(spark)
    source = docs.select(F.col("doc_id").cast("long"), "text")
    out = None
    for block in item_blocks(items):
        shared = spark.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            tests = shared.value
            for b in batches:
                rows = [(d, i, n, c, k, c / n) for d, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist()) for i, n, c, k in tests.compare(t, min_tile) if c >= coverage * n]
                cols = list(zip(*rows)) or [[]] * 6
                kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(cols, kinds)], [x.split()[0] for x in PAIRS.split(", ")])

        part = source.mapInArrow(run, PAIRS)
        out = part if out is None else out.unionByName(part)
    return out


def keep_clean(docs: DataFrame, items: DataFrame, coverage: float = COVERAGE, min_tile: int = MIN_TILE) -> DataFrame:
    """The documents no item contaminates, with all their columns; a filter inside each task, block by block."""
    spark = docs.sparkSession
    short_batches(spark)
    text_at, schema = docs.columns.index("text"), docs.schema
    for block in item_blocks(items):
        shared = spark.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for b in batches:
                yield b.filter(pa.array([not any(c >= coverage * n for _, n, c, _ in shared.value.compare(t, min_tile)) for t in b.column(text_at).to_pylist()], pa.bool_()))

        docs = docs.mapInArrow(run, schema)
    return docs
