"""SimHash near-duplicates by pigeonhole blocks.

Fingerprint: XXH64 (seed 42) of every 4-word shingle, a bit is set if it is set in over half the hashes. Fingerprints link at 4 or fewer
differing bits. Only *distinct* fingerprints are compared, so exact copies never meet in pairs.

A 64-bit fingerprint is split into ``m`` blocks; two within 4 bits agree on at least ``m - 4`` blocks, so each choice of ``m - 4`` blocks is a
join key (15 keys of 21 bits for m = 6, 35 of 27 for m = 7, 70 of 32 for m = 8; m follows the number of fingerprints, the answer does not).
Rows of one key meet in one task, which verifies Hamming distances and keeps a spanning forest of the links instead of all pairs. A key with
more than ``HOT`` fingerprints never meets in a task: there every fingerprint emits its neighbours within 2 bits (outside the agreed blocks),
and two fingerprints are within 4 bits exactly if they share such a midpoint; rows of a midpoint are linked in a star by an aggregate.

Components come from alternating large-star and small-star rounds, each written to the checkpoint folder.

Defined cases: null text is empty; a text with no word has fingerprint zero and links like any other; fewer than 4 words make one shingle;
a null id keeps its row, and a component's id is its smallest non-null id (null if there is none); an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, short_batches

SHINGLE = 4
SEED = 42
MAX_BITS = 4
HOT = 50_000  #: fingerprints of one block key that a task compares directly; larger keys take the midpoint way

_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))


def fingerprint(raw: bytes | None, shingle: int = SHINGLE) -> int:
    """Unsigned 64-bit SimHash of a text's UTF-8 bytes."""
    words = (raw or b"").translate(_LOWER).split()
    if not words:
        return 0
    text = b" ".join(words)
    n = len(words)
    if n <= shingle:
        hashes = np.array([xxhash.xxh64_intdigest(text, SEED)], np.uint64)
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, n)) + np.arange(n)
        starts = np.concatenate([[0], ends[:-1] + 1])
        digest = xxhash.xxh64_intdigest
        hashes = np.fromiter((digest(text[a:b], SEED) for a, b in zip(starts[: n - shingle + 1].tolist(), ends[shingle - 1 :].tolist())), np.uint64, n - shingle + 1)
    return majority(hashes)


def majority(hashes: np.ndarray) -> int:
    """Bits that are set in over half the hashes."""
    set_bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(set_bits * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame) -> DataFrame:
    """``doc_id`` and the fingerprint as a signed long."""
    short_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fp = np.array([fingerprint(x) for x in b.column(1).cast(pa.large_binary()).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp, pa.int64())], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, fp long")


def block_masks(m: int) -> list[int]:
    """Bit masks of all choices of m - 4 of m nearly equal blocks, as signed 64-bit numbers."""
    edges = [round(i * 64 / m) for i in range(m + 1)]
    blocks = [((1 << (b - a)) - 1) << a for a, b in zip(edges, edges[1:])]
    masks = [sum(blocks[i] for i in chosen) for chosen in combinations(range(m), m - MAX_BITS)]
    return [x - (1 << 64) if x >= 1 << 63 else x for x in masks]


def blocks_for(distinct: int) -> int:
    return 6 if distinct < 1 << 26 else 7 if distinct < 1 << 32 else 8


def _forest(fp: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Spanning forest of the links among the fingerprints of one key: grow from a seed over those not reached yet."""
    left, right = [], []
    rest = np.sort(fp)
    while len(rest) > 1:
        queue, rest = [rest[0]], rest[1:]
        while queue and len(rest):
            x = queue.pop()
            near = np.bitwise_count((rest ^ x).view(np.uint64)) <= MAX_BITS
            if near.any():
                got = rest[near]
                left.append(np.full(len(got), x))
                right.append(got)
                rest = rest[~near]
                queue.extend(got)
    return left, right


def _links_of_partition(table: np.ndarray, key: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links among rows with equal (table, key): short runs by shifted comparison of all runs at once, long runs one by one."""
    order = np.lexsort((fp, key, table))
    table, key, fp = table[order], key[order], fp[order]
    if not len(fp):
        return fp, fp
    new = np.concatenate([[True], (table[1:] != table[:-1]) | (key[1:] != key[:-1])])
    start = np.flatnonzero(new)
    length = np.diff(np.append(start, len(fp)))
    run, size = np.cumsum(new) - 1, length[np.cumsum(new) - 1]
    left, right = [], []
    at = np.flatnonzero(size <= 64)
    for d in range(1, 64):
        at = at[at + d < len(fp)]
        at = at[run[at + d] == run[at]]
        if not len(at):
            break
        near = np.bitwise_count((fp[at] ^ fp[at + d]).view(np.uint64)) <= MAX_BITS
        left.append(fp[at[near]])
        right.append(fp[at[near] + d])
    for s, n in zip(start[length > 64], length[length > 64]):
        a, b = _forest(fp[s : s + n])
        left += a
        right += b
    if not left:
        return fp[:0], fp[:0]
    pairs = np.unique(np.stack([np.concatenate(left), np.concatenate(right)]), axis=1)
    return pairs[0], pairs[1]


def block_links(distinct: DataFrame, m: int | None = None, hot: int = HOT) -> DataFrame:
    """Links (a, b) whose connected components are those of all fingerprints (column ``fp``) within 4 bits."""
    spark = distinct.sparkSession
    m = m or blocks_for(distinct.count())
    masks = block_masks(m)
    keyed = distinct.select("fp", F.posexplode(F.array(*[F.lit(x).cast("long") for x in masks])).alias("t", "mask")).select("fp", "t", F.col("fp").bitwiseAND(F.col("mask")).alias("key"))
    crowded = keyed.groupBy("t", "key").agg(F.count("*").alias("n")).filter(F.col("n") > hot).select("t", "key")
    crowded = cut(crowded)

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [[c.to_numpy(zero_copy_only=False) for c in b.columns] for b in batches]
        if got:
            a, b = _links_of_partition(*[np.concatenate([x[i] for x in got]) for i in range(3)])
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    is_hot = crowded.limit(1).count() > 0
    plain = keyed.join(crowded, ["t", "key"], "left_anti") if is_hot else keyed
    # enough partitions that one task holds a bounded number of rows; a key holds at most ``hot`` of them
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), distinct.count() * len(masks) // 500_000 + 1)
    links = plain.select("t", "key", "fp").repartition(parts, "t", "key").mapInArrow(verify, "a long, b long")
    if is_hot:
        links = links.unionByName(midpoint_links(keyed.join(crowded, ["t", "key"], "left_semi"), masks))
    return links.distinct()


def midpoint_links(rows: DataFrame, masks: list[int]) -> DataFrame:
    """Links inside crowded keys without pairs: rows (fp, t, key) that share a point within 2 bits outside the mask are linked to its least one.

    Each row emits at most 1 + 43 + 43 * 42 / 2 points, so the work is linear in the rows of the key.
    """
    free = F.array(*[F.array(*[F.lit(i) for i in range(64) if not (x >> i) & 1]) for x in masks])
    bits = rows.withColumn("free", F.element_at(free, F.col("t") + 1))
    # shiftleft takes a column count only through SQL
    points = bits.withColumn("ones", F.expr("transform(free, i -> shiftleft(1L, i))")).withColumn("flip", F.explode(F.array_distinct(F.concat(F.array(F.lit(0).cast("long")), F.flatten(F.transform("ones", lambda x: F.transform("ones", lambda y: x.bitwiseOR(y))))))))
    points = points.select("t", "fp", F.col("fp").bitwiseXOR(F.col("flip")).alias("point"))
    least = points.groupBy("t", "point").agg(F.min("fp").alias("a"), F.count("*").alias("n")).filter("n > 1").drop("n")
    return points.join(least, ["t", "point"]).filter("fp <> a").select("a", F.col("fp").alias("b"))


def components(links: DataFrame) -> DataFrame:
    """(node, root) of every node that has a link, roots left out; root is the least node of its component (signed order).

    Large-star then small-star until nothing changes, however many rounds that takes: every edge ends as (root, node).
    """
    edges = cut(links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter("a <> b").distinct())

    def state(e: DataFrame) -> tuple:
        r = e.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        return r["n"], r["h"]

    last = state(edges)
    if not last[0]:
        return edges.select(F.col("b").alias("node"), F.col("a").alias("root"))
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(low, "a").filter("b > a").select(F.col("m").alias("a"), "b").filter("a <> b").distinct()
        # small star: node b with its smaller neighbours a; all of them and b go to the least
        low = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(low, "b").select("m", "a", "b")
        star = small.select(F.col("m").alias("a"), "b").unionByName(small.select(F.col("m").alias("a"), F.col("a").alias("b"))).filter("a <> b").distinct()
        edges = cut(star)
        now = state(edges)
        if now == last:
            break
        last = now
    return edges.select(F.col("b").alias("node"), F.col("a").alias("root"))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """``doc_id``, ``fingerprint`` (16 hex digits), ``component_id`` and the signed ``fp``, one row per document."""
    fps = cut(fingerprints(docs))
    return label(fps)


def label(fps: DataFrame) -> DataFrame:
    """Component of every row of (doc_id, fp)."""
    least = cut(fps.groupBy("fp").agg(F.min("doc_id").alias("least")))
    comp = components(block_links(least.select("fp")))
    rooted = least.join(comp.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    ids = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    named = rooted.join(ids, "root").select("fp", "component_id")
    hexed = F.lower(F.lpad(F.hex("fp"), 16, "0"))
    return fps.join(named, "fp").select("doc_id", hexed.alias("fingerprint"), "component_id", "fp")


def keep_first(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` left when each component keeps its smallest id (null ids last). Rows that repeat an id and text all
    stay; the pipeline's ``near_copies.keep_one`` leaves one.

    A row is known by (id, hash of the text); a component's row is an aggregate, so a large group never meets in a task. The texts are
    filtered by a semi-join with the kept rows.
    """
    marked = docs.withColumn("_h", F.xxhash64(F.coalesce("text", F.lit(""))))
    short_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fp = np.array([fingerprint(x) for x in b.column(2).cast(pa.large_binary()).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(fp, pa.int64())], ["doc_id", "_h", "fp"])

    fps = cut(marked.select(F.col("doc_id").cast("long"), "_h", "text").mapInArrow(run, "doc_id long, _h long, fp long"))
    least = cut(fps.groupBy("fp").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "_h")).alias("first")))
    comp = components(block_links(least.select("fp")))
    rooted = least.join(comp.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    first = rooted.groupBy("root").agg(F.min("first").alias("first")).select(F.col("first.doc_id").alias("_id"), F.col("first._h").alias("_fh")).distinct()
    kept = marked.join(first, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_h") == F.col("_fh")), "left_semi")
    return kept.drop("_h")
