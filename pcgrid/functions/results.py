"""Selection results: lists of oids and bit vectors over them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bits of a bucket.
BUCKET = 32_768


def to_bitmap(oids: DataFrame) -> DataFrame:
    """(bucket, bits): a bit vector of 4 KiB for every 32,768 oids that has a set bit. Bits are joined before the shuffle."""
    n = F.col("oid") + 1
    return oids.groupBy(F.bitmap_bucket_number(n).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(n)).alias("bits"))


def from_bitmap(bitmap: DataFrame) -> DataFrame:
    """The oids whose bits are set."""
    octet = F.explode(F.sequence(F.lit(0), F.lit(BUCKET // 8 - 1))).alias("octet")
    octets = bitmap.select("bucket", "bits", octet)
    value = F.conv(F.hex(F.substring("bits", F.col("octet") + 1, F.lit(1))), 16, 10).cast("int")
    bits = octets.select("bucket", "octet", value.alias("value")).where("value > 0").withColumn("bit", F.explode(F.sequence(F.lit(0), F.lit(7))))
    return bits.where(F.expr("(value >> bit) & 1 = 1")).select(
        ((F.col("bucket") - 1) * BUCKET + F.col("octet") * 8 + F.col("bit")).cast("long").alias("oid"))


def bitmap_count(bitmap: DataFrame) -> DataFrame:
    return bitmap.agg(F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0)).alias("n"))


def bitmap_and(*bitmaps: DataFrame) -> DataFrame:
    """Bits set in all of them."""
    both = bitmaps[0].withColumn("_k", F.lit(1))
    for b in bitmaps[1:]:
        both = both.unionByName(b.withColumn("_k", F.lit(1)))
    return both.groupBy("bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("_k").alias("_n")).where(F.col("_n") == len(bitmaps)).drop("_n")


def bitmap_or(*bitmaps: DataFrame) -> DataFrame:
    every = bitmaps[0]
    for b in bitmaps[1:]:
        every = every.unionByName(b)
    return every.groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


def bitmap_minus(a: DataFrame, b: DataFrame) -> DataFrame:
    """Oids of a that are not in b."""
    return to_bitmap(from_bitmap(a).join(from_bitmap(b), "oid", "left_anti"))


def intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersect(b)


def minus(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b)


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.union(b).distinct()


def page(oids: DataFrame, n: int, off: int = 0) -> DataFrame:
    """Rows off..off+n-1 in oid order."""
    return oids.orderBy("oid").offset(off).limit(n)
