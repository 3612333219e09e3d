"""Bitmap pre-screen: anchors as bits, one bitmap a slot and type; two types that share too few anchors cannot be frequent together."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def slot_bitmaps(matches: DataFrame, slot: str) -> DataFrame:
    """(type, part, bits) over (anchor, type) rows: the anchors of each type, in parts of 32,768 bits.  Ids are made positive by their place."""
    place = F.col("place")
    return matches.select(F.col(slot).alias("etype"), "place").distinct().groupBy("etype", F.bitmap_bucket_number(place).alias("part")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(place)).alias("bits"))


def shared_anchors(a: DataFrame, b: DataFrame) -> DataFrame:
    """(left, right, n_shared): anchors that both types of two slots have, an upper bound of the pair's support."""
    left = a.select(F.col("etype").alias("left"), "part", F.col("bits").alias("l_bits"))
    right = b.select(F.col("etype").alias("right"), "part", F.col("bits").alias("r_bits"))
    both = left.join(right, "part")
    return both.groupBy("left", "right").agg(F.sum(F.bitmap_count(_and("l_bits", "r_bits"))).cast("bigint").alias("n_shared")).where("n_shared > 0")


def _and(a: str, b: str):
    """Bitwise AND of two binaries of equal length, eight bytes a step."""
    word = lambda c, i: F.conv(F.hex(F.substring(F.col(c), i, 8)), 16, -10).cast("bigint")
    steps = F.sequence(F.lit(0), F.lit(511))
    return F.unhex(F.array_join(F.transform(steps, lambda i: F.lpad(F.hex(word(a, i * 8 + 1).bitwiseAND(word(b, i * 8 + 1))), 16, "0")), ""))
