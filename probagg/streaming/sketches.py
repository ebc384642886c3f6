"""Sketches over streams: state is the sketch (times open windows), never the rows.

Partial cells are made by a stateless mapInPandas in each micro-batch; Spark's streaming aggregation adds them up. In
append mode the window start leaves mapInPandas as a column and gets its watermark after it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from probagg.model import UncertainStream
from probagg.operators import relational
from probagg.operators.occ_sketch import LEVELS, OccurrenceSketch, merge_cells, partial_cells
from probagg.sources import workloads as W

EVENTS = "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"


def read_events(spark: SparkSession, path: str, glob: str | None = None, files: int = 1) -> UncertainStream:
    """W4 as a file stream with an explicit schema; ts is cast, since watermarks need TIMESTAMP."""
    reader = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files)
    if glob:
        reader = reader.option("pathGlobFilter", glob)
    return W.events(reader.parquet(path), row_id=True, ts=True)


def unique_rows(us: UncertainStream, delay: str = "1 hour") -> UncertainStream:
    """A row delivered again within the delay is dropped by its row_id."""
    return UncertainStream(us.df.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["row_id"]), us.independent, us.semantics)


def occ_cells(us: UncertainStream, copies: int = 64, seed: int = 1) -> DataFrame:
    """Cells of the whole stream so far: for complete or update mode."""
    part = us.df.select("item", "p").mapInPandas(partial_cells(copies, LEVELS["portable"], seed, "portable"), "copy int, level int, ls double, sure boolean")
    return merge_cells(part, ["copy", "level"])


def occ_windows(us: UncertainStream, size: str, copies: int = 64, seed: int = 1, delay: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """window_start, copy, level, ls, sure: a sketch for each window, emitted once the watermark has passed it."""
    keyed = us.df.select(F.explode(F.array(F.window("ts", size, slide or size))).alias("w"), "item", "p").select(F.col("w.start").alias("start"), "item", "p")
    part = keyed.mapInPandas(partial_cells(copies, LEVELS["portable"], seed, "portable", ("start",)), "start timestamp, copy int, level int, ls double, sure boolean")
    grouped = part.withWatermark("start", delay).groupBy(F.window("start", size).alias("w") if not slide else F.col("start"), "copy", "level")
    out = grouped.agg(F.sum("ls").alias("ls"), F.max("sure").alias("sure"))
    start = F.col("w.start") if not slide else F.col("start")
    return out.select(start.alias("window_start"), "copy", "level", "ls", "sure")


def tumbling(us: UncertainStream, size: str, delay: str = "10 minutes", *keys: str) -> DataFrame:
    return relational.tumbling(us.df.withWatermark("ts", delay), size, *keys)


def sessions(us: UncertainStream, gap: str, delay: str = "10 minutes") -> DataFrame:
    """Sessions of each item; a stream needs a key beside the session."""
    return relational.sessions(us.df.withWatermark("ts", delay), "item", gap)


def interval_join(a: UncertainStream, b: UncertainStream, within: str, delay: str = "1 hour") -> DataFrame:
    """item, a_ts, b_ts, p: rows of two streams with b within the interval after a; both sides' state is bounded by the watermarks."""
    x = a.df.select(F.col("item").alias("item_a"), F.col("ts").alias("a_ts"), F.col("p").alias("pa")).withWatermark("a_ts", delay)
    y = b.df.select(F.col("item").alias("item_b"), F.col("ts").alias("b_ts"), F.col("p").alias("pb")).withWatermark("b_ts", delay)
    on = (F.col("item_a") == F.col("item_b")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"INTERVAL {within}"))
    return x.join(y, on).select(F.col("item_a").alias("item"), "a_ts", "b_ts", (F.col("pa") * F.col("pb")).alias("p"))


def drain(df: DataFrame, name: str, mode: str, checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is there now into a memory table (for tests and the batch comparison)."""
    writer = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    writer = writer.option("checkpointLocation", checkpoint) if checkpoint else writer
    query = writer.start()
    query.awaitTermination()
    return df.sparkSession.table(name)


def write_batches(df: DataFrame, path: str, checkpoint: str, mode: str = "append"):
    """A sink that may be told the same batch twice: a batch's folder is replaced, not added to."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(put).start()


def as_sketch(cells: DataFrame, copies: int = 64, seed: int = 1) -> OccurrenceSketch:
    return OccurrenceSketch(cells, copies, LEVELS["portable"], seed)
