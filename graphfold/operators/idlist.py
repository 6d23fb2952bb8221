"""Id-lists: the graphs that hold a pattern, as rows (pid, gid) or as bitmaps of fixed-size buckets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pack(ids: DataFrame) -> DataFrame:
    """pid, bucket, bits: one bitmap for each pattern and range of graph ids (ids from 1 share Spark's buckets)."""
    b = ids.select("pid", F.bitmap_bucket_number("gid").alias("bucket"), F.bitmap_bit_position("gid").alias("pos"))
    return b.groupBy("pid", "bucket").agg(F.bitmap_construct_agg("pos").alias("bits"))


def intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    """Bitmaps of graphs in both, by pattern."""
    both = a.select("pid", "bucket", "bits").unionByName(b.select("pid", "bucket", "bits")).groupBy("pid", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("n"))
    return both.where("n = 2").drop("n")


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("pid", "bucket", "bits").unionByName(b.select("pid", "bucket", "bits")).groupBy("pid", "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


def cardinality(packed: DataFrame) -> DataFrame:
    return packed.groupBy("pid").agg(F.sum(F.bitmap_count("bits")).cast("long").alias("sup"))


def unpack(packed: DataFrame) -> DataFrame:
    """pid, gid of every set bit."""
    byte = packed.select("pid", "bucket", F.posexplode(F.regexp_extract_all(F.hex("bits"), F.lit("(..)"), 1)).alias("at", "h")).where("h <> '00'")
    bit = byte.select("pid", "bucket", "at", F.conv("h", 16, 10).cast("int").alias("v"), F.explode(F.sequence(F.lit(0), F.lit(7))).alias("k"))
    on = bit.where(F.expr("shiftright(v, k) & 1") == 1)
    # bucket b >= 1 holds ids (b - 1) * 32768 + 1 + position
    return on.select("pid", ((F.col("bucket") - 1) * 32768 + 1 + F.col("at") * 8 + F.col("k")).cast("long").alias("gid"))
