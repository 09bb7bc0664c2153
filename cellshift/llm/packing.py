"""Packing by optimal length buckets.

The global histogram of lengths (words of a text) is aggregated into at most GRID cells: exact up to 1024 and in steps of 1/256 beyond, each
with its count, sum and largest length. Dynamic programming over the cells chooses BUCKETS boundaries with the least total padding when every
text is padded to its bucket's boundary. Inside a bucket, texts in hash order fill batches of a token budget: ``budget // boundary`` rows each,
one at least.

A hot bucket is numbered in hash chunks, so no bucket meets in one task; rows of one id and length are told apart by their number first, so an id
that repeats (or is null) a thousand million times spreads as well.

Defined cases: null, empty and wordless texts have length 0 and are packed like others; texts longer than the budget get a batch of their own;
null and repeated ids are numbered like others; an empty table gives no rows.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, copies, cut, ranked

BUCKETS = 12
TOKEN_BUDGET = 16_384
EXACT_LENGTHS = 1024
STEP = 256  #: cells per doubling beyond EXACT_LENGTHS
CHUNK_ROWS = 20_000


def text_length(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def cell_of(length: Column) -> Column:
    """Histogram cell: the length itself, then equal ratios; at most EXACT_LENGTHS + 63 * STEP cells exist for any 64-bit length."""
    wide = F.lit(EXACT_LENGTHS) + F.floor(F.log2(length / EXACT_LENGTHS) * STEP) + 1
    return F.when(length <= EXACT_LENGTHS, length).otherwise(wide).cast("int")


def histogram(lengths: DataFrame) -> list[tuple[int, int, int]]:
    """(largest length, rows, sum of lengths) of the cells in ascending order."""
    cells = lengths.groupBy(cell_of(F.col("n_tokens")).alias("cell")).agg(F.max("n_tokens").alias("top"), F.count("*").alias("n"), F.sum("n_tokens").alias("s"))
    return [(r["top"], r["n"], int(r["s"])) for r in cells.orderBy("cell").collect()]


def optimal_boundaries(cells: list[tuple[int, int, int]], buckets: int = BUCKETS) -> list[int]:
    """Boundaries (ascending) of at most ``buckets`` buckets with the least padding; fewer where more bring nothing."""
    if not cells:
        return []
    top = np.array([c[0] for c in cells], float)
    n = np.concatenate([[0], np.cumsum([c[1] for c in cells])]).astype(float)
    s = np.concatenate([[0], np.cumsum([c[2] for c in cells])]).astype(float)
    size = len(cells)
    best = np.concatenate([[0], top * n[1:] - s[1:]])  # one bucket over the first i cells
    choice = [np.zeros(size + 1, int)]
    costs = [best[size]]
    for _ in range(1, min(buckets, size)):
        nxt, cut_at = best.copy(), np.zeros(size + 1, int)
        for i in range(1, size + 1):
            total = best[:i] + top[i - 1] * (n[i] - n[:i]) - (s[i] - s[:i])
            cut_at[i] = int(np.argmin(total))
            nxt[i] = total[cut_at[i]]
        best = nxt
        choice.append(cut_at)
        costs.append(best[size])
        if best[size] == 0:
            break
    used = int(np.argmin(costs))
    edges, i = [], size
    for level in range(used, -1, -1):
        if i == 0:
            break
        edges.append(int(top[i - 1]))
        i = choice[level][i]
    return edges[::-1]


def padding_of(cells: list[tuple[int, int, int]], edges: list[int]) -> int:
    """Total padding of the histogram under the boundaries."""
    return sum(n * next(e for e in edges if e >= top) - s for top, n, s in cells)


def pack(docs: DataFrame, buckets: int = BUCKETS, budget: int = TOKEN_BUDGET, length: Column | None = None) -> DataFrame:
    """``doc_id, n_tokens, bucket, pad_to, batch, slot, padding``: where each text goes and what it wastes there."""
    narrow = docs.select(F.col("doc_id").cast("long"), (text_length(F.col("text")) if length is None else length).alias("n_tokens"))
    lengths = cut(copies(narrow))
    cells = histogram(lengths)
    edges = optimal_boundaries(cells, buckets) or [0]
    chunks = max(64, math.ceil(sum(c[1] for c in cells) / CHUNK_ROWS))
    place = F.lit(len(edges) - 1)
    pad = F.lit(edges[-1])
    for k in range(len(edges) - 2, -1, -1):
        place = F.when(F.col("n_tokens") <= edges[k], k).otherwise(place)
        pad = F.when(F.col("n_tokens") <= edges[k], edges[k]).otherwise(pad)
    placed = lengths.withColumn("bucket", place.cast("int")).withColumn("pad_to", pad.cast("long"))
    numbered = ranked(placed, ["bucket"], F.xxhash64("doc_id", "n_tokens", "_copy"), [F.col("doc_id"), F.col("n_tokens"), F.col("_copy")], chunks, "_at")
    rows = F.greatest(F.lit(1), F.floor(F.lit(budget) / F.greatest(F.col("pad_to"), F.lit(1)))).cast("long")
    return numbered.select("doc_id", "n_tokens", "bucket", "pad_to", F.floor(F.col("_at") / rows).cast("long").alias("batch"), F.pmod(F.col("_at"), rows).cast("int").alias("slot"), (F.col("pad_to") - F.col("n_tokens")).alias("padding"))
