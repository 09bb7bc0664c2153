"""Sharding by a two-pass external shuffle (native: DataFrame functions only).

Pass 1 scatters records with a seeded hash: a shard by rendezvous hashing of the id (law ``key``: the id and the number of shards decide,
and one more shard takes rows only into itself), and inside the shard one of ``m`` buckets small enough for a task's memory. Pass 2 gathers
each bucket, puts it into a canonical order and applies Spark's ``shuffle`` (an in-memory Fisher-Yates with a fixed seed). Slots run
gapless through the buckets of a shard.

Defined cases: null text counts as empty; a null id hashes as a constant, so such rows share one shard; repeated ids share a shard, are spread
over its buckets and get different slots; an empty table gives no rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import copies

OVERHEAD = 16  #: bytes counted for a record besides its text
SHARDS = 40
BUCKET_BYTES = 32 << 20  #: target size of a bucket that one task holds in memory
SEED = 20260


def highest(key: Column, shards: int, seed: int = SEED) -> Column:
    """(h, i): the highest seeded hash of (key, shard) and its shard; a loop in the row, as forty hashes side by side make code that takes the
    compiler more memory than the data takes."""
    return F.array_max(F.transform(F.sequence(F.lit(0), F.lit(shards - 1)), lambda i: F.struct(F.xxhash64(key, i, F.lit(seed)).alias("h"), i.alias("i"))))


def rendezvous(key: Column, shards: int, seed: int = SEED) -> Column:
    """Shard with the highest seeded hash of (key, shard): adding a shard moves rows only into the new one."""
    return highest(key, shards, seed)["i"]


def record_size(text: Column) -> Column:
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + OVERHEAD


def buckets_per_shard(docs: DataFrame, shards: int, bucket_bytes: int = BUCKET_BYTES, seed: int = SEED) -> list[int]:
    """From one aggregate over the corpus: for each shard enough buckets that an average one stays under ``bucket_bytes``, in a hot shard too."""
    found = docs.groupBy(rendezvous(F.col("doc_id"), shards, seed).alias("shard")).agg(F.sum(record_size(F.col("text"))).alias("b")).collect()
    size = {r["shard"]: r["b"] for r in found}
    return [max(1, math.ceil(size.get(i, 0) / bucket_bytes)) for i in range(shards)]


def external_shuffle(docs: DataFrame, shards: int = SHARDS, bucket_bytes: int = BUCKET_BYTES, seed: int = SEED, buckets: int | None = None, more: bool = True) -> DataFrame:
    """``doc_id``, ``size`` and ``text_crc32`` of every record with ``shard``, ``bucket``, ``slot`` (gapless per shard) and ``grown_shard``.

    Records that repeat an id share its shard but not its bucket: equal ones are numbered, and the number is part of the bucket's hash.
    """
    m = [buckets] * shards if buckets else buckets_per_shard(docs, shards, bucket_bytes, seed)
    narrow = docs.select("doc_id", record_size(F.col("text")).alias("size"), F.crc32(F.coalesce("text", F.lit(""))).alias("text_crc32"))
    return shuffled(copies(narrow), ["doc_id", "size", "text_crc32"], m, shards, seed, more)


def shuffled(records: DataFrame, payload: list[str], m: list[int], shards: int, seed: int, more: bool) -> DataFrame:
    """Both passes over records that are told apart by their ``payload`` (which starts with the id) and ``_copy``."""
    key = F.col("doc_id")
    own = F.xxhash64(*[c for c in payload if c != "text"], "_copy", F.lit(seed + 1))
    many = F.element_at(F.array(*[F.lit(x) for x in m]), F.col("_shard") + 1)
    place = records.withColumn("_won", highest(key, shards, seed)).withColumn("_shard", F.col("_won.i")).withColumn("_bucket", F.pmod(own, many).cast("int"))
    grown = F.xxhash64(key, F.lit(shards), F.lit(seed))
    # grown: only the new shard's hash can beat the winner among the old ones
    grown_shard = F.when(grown > F.col("_won.h"), F.lit(shards)).otherwise(F.col("_shard")) if more else F.lit(None).cast("int")
    record = F.struct(*payload, grown_shard.cast("int").alias("grown_shard"))
    # a fixed number of partitions and a fixed order of buckets in each make the draws of the shuffle repeatable, on a retry as well
    dealt = place.select("_shard", "_bucket", record.alias("_rec")).repartition(sum(m), "_shard", "_bucket")
    gathered = dealt.groupBy("_shard", "_bucket").agg(F.sort_array(F.collect_list("_rec")).alias("_recs")).sortWithinPartitions("_shard", "_bucket")
    drawn = gathered.select("_shard", "_bucket", F.shuffle("_recs", F.lit(seed)).alias("_recs"))
    counts = place.groupBy("_shard", "_bucket").agg(F.count("*").alias("_n"))
    before = Window.partitionBy("_shard").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.withColumn("_offset", F.coalesce(F.sum("_n").over(before), F.lit(0))).drop("_n")
    out = drawn.join(offsets, ["_shard", "_bucket"]).select("_shard", "_bucket", "_offset", F.posexplode("_recs").alias("_pos", "_rec"))
    return out.select("_rec.*", F.col("_shard").cast("int").alias("shard"), F.col("_bucket").alias("bucket"), (F.col("_offset") + F.col("_pos")).cast("long").alias("slot"))


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, bucket_bytes: int = BUCKET_BYTES, seed: int = SEED) -> None:
    """Write whole records: one folder per shard, a task per bucket, rows of a file in slot order."""
    m = buckets_per_shard(docs, shards, bucket_bytes, seed)
    whole = docs.select("doc_id", "text", F.crc32(F.coalesce("text", F.lit(""))).alias("text_crc32"))
    rows = shuffled(copies(whole), ["doc_id", "text", "text_crc32"], m, shards, seed, more=False).drop("grown_shard")
    rows.write.mode("overwrite").partitionBy("shard").parquet(path)
