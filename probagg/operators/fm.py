"""Bitmaps for the distinct count of deterministic streams: the classic baseline and its variants."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.functions import hashing as H
from probagg.operators.worlds import FM_FACTOR


def fm_build(df: DataFrame, copies: int = 32, levels: int = 31, seed: int = 1, item: str = "item") -> DataFrame:
    """copy, bits: one bitmap a copy; bit i - 1 stands for level i."""
    items = df.select(F.col(item).alias("item")).filter("item IS NOT NULL").distinct()
    rows = items.crossJoin(F.broadcast(H.params(df.sparkSession, seed, copies, "level")))
    level = H.level(H.hash_col(F.col("item"), [F.col(x) for x in "abcd"]), levels)
    return rows.select("copy", level.alias("level")).groupBy("copy").agg(F.bit_or(F.expr("shiftleft(1L, level - 1)")).alias("bits"))


def fm_merge(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b).groupBy("copy").agg(F.bit_or("bits").alias("bits"))


def fm_estimate(maps: DataFrame, rule: str = "lowest_zero", copies: int = 32, levels: int = 31) -> DataFrame:
    """estimate: by the highest set bit (heavy-tailed), the lowest zero bit, or two stages as the occurrence sketch does."""
    if rule == "highest":
        top = F.floor(F.log2(F.col("bits").cast("double"))) + 1
        return maps.agg((F.sum(F.pow(F.lit(2.0), top)) / copies).alias("estimate"))
    if rule == "lowest_zero":
        ones = F.expr("bit_count((~bits & (bits + 1)) - 1)")
        return maps.agg((F.pow(F.lit(2.0), F.sum(ones) / copies) / FM_FACTOR).alias("estimate"))
    if rule == "two_stage":
        from probagg.operators.occ_sketch import OccurrenceSketch

        cells = maps.select("copy", F.explode(F.sequence(F.lit(1), F.lit(levels))).alias("level"), "bits").filter(F.expr("shiftright(bits, level - 1) & 1") == 1)
        cells = cells.select("copy", F.col("level").cast("int").alias("level"), F.lit(0.0).alias("ls"), F.lit(True).alias("sure"))
        return OccurrenceSketch(cells, copies, levels, 0).estimate(combine="median")
    raise ValueError(rule)
