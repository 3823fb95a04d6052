"""Shards of near equal bytes by sampled splitters, in DataFrame operations only.

A sample of keys is drawn in which a row's chance is in proportion to its size; the weighted quantiles of the sample
are the boundaries of many small key ranges. The exact bytes and rows of every range are then counted, an overfull
range (one hot key, say) is subdivided by a second key, and consecutive ranges fill the shards up to equal bytes.
The key is a hash of the text, so equal texts lie side by side, in one shard unless their range is overfull; rows of a
range that was subdivided are marked (split). The second key holds the row's place, so that equal rows can be parted too.

Nulls: a null text has one byte and the checksum of an empty text; a null doc_id is an id like any other. Repeated rows
are rows of their own and may lie in different shards. Empty table: empty result. Other columns are ignored.
"""

from __future__ import annotations

import bisect

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .scratch import durable

#: Key ranges for each shard: a shard's bytes are off by about one in so many.
RANGES = 256
#: Sampled keys for each range. Shards * RANGES * SAMPLES bounds what the driver receives.
SAMPLES = 16
#: Bits of a key by which the ranges near it are looked up.
LOOKUP_BITS = 12


def sized(docs: DataFrame) -> DataFrame:
    text, place = F.coalesce(F.col("text"), F.lit("")), F.monotonically_increasing_id()
    return docs.select(
        "doc_id",
        (F.octet_length(text) + F.lit(1)).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.xxhash64(text).alias("key"),
        F.xxhash64(F.lit(1), "doc_id", text, place).alias("second"),
        place.alias("place"),
    )


def boundaries(rows: DataFrame, total: int, ranges: int, samples: int) -> list[int]:
    """Sorted keys at which a range begins; a key that takes a whole range or more has one to itself."""
    step = max(1, total // (ranges * samples))
    chance = F.pmod(F.xxhash64(F.lit(7), "second", "key"), F.lit(step)) < F.col("size")
    drawn = sorted((k, max(s, step)) for k, s in rows.filter(chance).select("key", "size").toLocalIterator())
    found, done, share = set(), 0, sum(w for _, w in drawn) / ranges
    last = None
    for k, w in drawn:
        if int((done + w) / share) > int(done / share):
            if k == last:
                found |= {k, k + 1}
            last = k
            found.add(k)
        done += w
    return sorted(k for k in found if -(2**63) < k < 2**63)


def with_range(rows: DataFrame, starts: list[int]) -> DataFrame:
    """Adds range: the number of boundaries at or below the key."""
    spark, shift = rows.sparkSession, 64 - LOOKUP_BITS
    half = 1 << (LOOKUP_BITS - 1)
    near = [[] for _ in range(2 * half)]
    for k in starts:
        near[(k >> shift) + half].append(k)
    before = [bisect.bisect_left(starts, (b - half) << shift) for b in range(2 * half)]
    table = spark.createDataFrame([(b - half, before[b], near[b]) for b in range(2 * half)], "cell long, before int, near array<long>")
    rows = rows.withColumn("cell", F.shiftright("key", shift)).join(F.broadcast(table), "cell")
    return rows.withColumn("range", F.col("before") + F.size(F.filter("near", lambda b: b <= F.col("key")))).drop("cell", "before", "near")


def shard_by_bytes(docs: DataFrame, shards: int, ranges: int = RANGES, samples: int = SAMPLES) -> DataFrame:
    """doc_id, size, text_crc32, place, shard, slot, split for each row of docs."""
    spark = docs.sparkSession
    rows = durable(sized(docs))
    total = rows.agg(F.sum("size")).first()[0] or 0
    ranged = with_range(rows, boundaries(rows, total, shards * ranges, samples) if total else [])
    target = max(1, total // (shards * ranges))
    counted = {r["range"]: r["bytes"] for r in ranged.groupBy("range").agg(F.sum("size").alias("bytes")).collect()}
    parts = [(r, -(-b // target)) for r, b in counted.items() if b > 2 * target]
    parts = spark.createDataFrame(parts, "range int, parts long")
    part = F.coalesce(F.pmod("second", "parts"), F.lit(0)).cast("int")
    ranged = ranged.join(F.broadcast(parts), "range", "left").withColumn("part", part)
    cells = sorted(ranged.groupBy("range", "part").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n")).collect())
    placed, done, filled = [], 0, [0] * shards
    for r, p, size, n in cells:
        s = min(shards - 1, int((done + size / 2) * shards / total))
        placed.append((r, p, s, filled[s]))
        filled[s] += n
        done += size
    placed = spark.createDataFrame(placed, "range int, part int, shard int, base long")
    order = Window.partitionBy("range", "part").orderBy("key", "doc_id", "place")
    rows = ranged.withColumn("nth", F.row_number().over(order)).join(F.broadcast(placed), ["range", "part"])
    return rows.select("doc_id", "size", "text_crc32", "place", "shard", (F.col("base") + F.col("nth") - 1).alias("slot"), F.col("parts").isNotNull().alias("split"))


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = shard_by_bytes(docs, 8)
    return rows.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "split")
