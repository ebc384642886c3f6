"""A store of sketches as Parquet, by stream, seed and day: ranges of days merge by a filter and a groupBy, without the rows.

Occurrence cells are added by (copy, level). Sketches of other parameters than asked for are refused.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from probagg.operators.occ_sketch import OccurrenceSketch, merge_cells

KEYS = ["stream", "seed", "day"]


def save(sketch: OccurrenceSketch, path: str, stream: str, day: str) -> None:
    """Writes one day's cells; writing a day again replaces it."""
    cells = sketch.cells.withColumn("copies", F.lit(sketch.copies)).withColumn("levels", F.lit(sketch.levels)).withColumn("family", F.lit(sketch.family))
    keyed = cells.withColumn("stream", F.lit(stream)).withColumn("seed", F.lit(sketch.seed)).withColumn("day", F.lit(day))
    keyed.repartition(1).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*KEYS).parquet(path)  # copies x levels rows


def load(spark: SparkSession, path: str, stream: str, first: str, last: str, copies: int, levels: int, seed: int, family: str = "portable") -> OccurrenceSketch:
    """The sketch of all days from first to last; only their files are read."""
    rows = spark.read.option("inferSchema", "false").parquet(path).filter((F.col("stream") == stream) & (F.col("day").cast("string") >= first) & (F.col("day").cast("string") <= last))
    kinds = [tuple(r) for r in rows.select("copies", "levels", "seed", "family").distinct().collect()]
    if any(k != (copies, levels, seed, family) for k in kinds):
        raise ValueError(f"stored sketches have parameters {sorted(set(kinds))}")
    return OccurrenceSketch(merge_cells(rows, ["copy", "level"]), copies, levels, seed, family)


def export(df: DataFrame, path: str, kind: str = "csv") -> None:
    """A small result as CSV with a header, or JSON."""
    writer = df.coalesce(1).write.mode("overwrite")
    (writer.option("header", True).csv if kind == "csv" else writer.json)(path)
