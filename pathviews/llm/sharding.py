"""Operator 5: shards by jump consistent hashing, in column expressions only.

A row's shard follows from its key and the number of shards alone; with one
more shard, rows move only into the new one.  The pseudo-random numbers of a
key are MD5 hashes of (key, step), which any engine has, so no ring or table is kept.  Slots follow the
hashes of the keys.  A null key is a key like any other; repeated rows stay together; null texts have no bytes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import documents, settle

SHARDS = 40
OVERHEAD = 16
STEPS = 64


def jump_shard(key: Column, shards: int) -> Column:
    """Shard 0 to shards-1 of a key."""

    def step(s: Column, _: Column) -> Column:
        at = s["next"]
        bits = F.conv(F.substring(F.md5(F.concat_ws(":", key.cast("string"), at.cast("string"))), 1, 8), 16, 10).cast("long")
        draw = (F.shiftrightunsigned(bits, 1) + F.lit(1)).cast("double") / F.lit(2.0**31)
        target = F.least(F.floor((at + F.lit(1)).cast("double") / draw), F.lit(shards)).cast("long")
        return F.when(at < shards, F.struct(at.alias("shard"), target.alias("next"))).otherwise(s)

    start = F.struct(F.lit(-1).cast("long").alias("shard"), F.lit(0).cast("long").alias("next"))
    most = min(STEPS, shards)
    some = F.aggregate(F.sequence(F.lit(1), F.lit(most)), start, step)
    if most < shards:  # a key jumps about ln(shards) times; one that jumps more is followed to its end
        some = F.when(some["next"] >= shards, some).otherwise(F.aggregate(F.sequence(F.lit(1), F.lit(shards)), start, step))
    return some["shard"].cast("int")


def shard_rows(docs: DataFrame, shards: int = SHARDS, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, size, text_crc32, law, shard, slot, grown_shard) of every row.

    Slots number the rows of a shard without gaps, by the hash of the key: all rows are sorted over ranges that may cut a shard or
    a key anywhere, and a row's slot is its place in its range plus the shard's rows in the ranges before.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    rows = docs.select(F.col(key), (F.octet_length(body) + OVERHEAD).cast("long").alias("size"), F.crc32(body).alias("text_crc32"), jump_shard(F.col(key), shards).alias("shard"), jump_shard(F.col(key), shards + 1).alias("grown_shard"))
    rows = settle(rows.select("*", F.md5(F.coalesce(F.col(key).cast("string"), F.lit(""))).alias("hash"), F.monotonically_increasing_id().alias("row")), "sharded")
    order = ["shard", "hash", key, "text_crc32", "size", "row"]
    ranges = rows.repartitionByRange(*order).sortWithinPartitions(*order)
    ranges = settle(ranges.select("*", F.spark_partition_id().alias("range"), F.monotonically_increasing_id().alias("place")), "ranges")
    counts = ranges.groupBy("shard", "range").agg(F.min("place").alias("first"), F.count("*").alias("rows"))  # a row for each shard and each range, at most
    before = F.sum("rows").over(Window.partitionBy("shard").orderBy("range")) - F.col("rows")
    out = ranges.join(counts.select("shard", "range", "first", before.alias("start")), ["shard", "range"])
    return out.select(key, "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("start") + F.col("place") - F.col("first")).cast("long").alias("slot"), "grown_shard")


def op5_jump_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_rows(documents(spark, sf_dir))
