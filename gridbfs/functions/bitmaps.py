"""Frontiers as bitmaps: one bit a vertex in words of 32,768 ids, built by Spark's bitmap aggregates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridbfs.grid import whole_div

WORD_BITS = 32768


def frontier_bitmap(frontier: DataFrame) -> DataFrame:
    """(bucket, bits) from (v): ids bucket * 32768 + bit position."""
    return frontier.groupBy(whole_div(F.col("v"), WORD_BITS).alias("bucket")).agg(
        F.bitmap_construct_agg(F.bitmap_bit_position(F.col("v") + 1)).alias("bits")
    )


def frontier_members(bitmap: DataFrame) -> DataFrame:
    """(v) of the set bits: non-zero bytes are listed first, then their bits."""
    byte_at = F.posexplode(F.split(F.regexp_replace(F.hex("bits"), "(..)", "$1 "), " "))
    some = bitmap.select("bucket", byte_at.alias("at", "h")).filter("h <> '00' and h <> ''")
    value = F.conv("h", 16, 10).cast("int")
    bits = some.select("bucket", "at", value.alias("b"), F.explode(F.sequence(F.lit(0), F.lit(7))).alias("k"))
    return bits.filter(F.expr("(shiftright(b, k) & 1) = 1")).select((F.col("bucket") * WORD_BITS + F.col("at") * 8 + F.col("k")).cast("long").alias("v"))


def bitmap_count(bitmap: DataFrame) -> Column:
    return F.sum(F.bitmap_count("bits"))
