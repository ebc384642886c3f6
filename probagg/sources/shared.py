"""Tables written to the folder that all executors share, to cut lineage and outlive them."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Folders that this driver has handed out.
_MADE: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """A new folder's URI below the one that spark.checkpoint.dir names; only on a local master may that be unset."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = f"file://{tempfile.gettempdir()}/probagg-checkpoints"
    if "://" not in base and not base.startswith("file:"):
        base = f"file://{os.path.abspath(base)}"
    _MADE.append(f"{base.rstrip('/')}/{uuid.uuid4().hex}")
    return _MADE[-1]


def clear(spark: SparkSession) -> int:
    """Deletes all that was written to the shared folder so far, and says how many folders. Results that are not yet
    computed or written may still read them, so this is the caller's to time."""
    n = 0
    while _MADE:
        path = spark._jvm.org.apache.hadoop.fs.Path(_MADE.pop())
        n += bool(path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True))
    return n


def materialise(df: DataFrame, uri: str | None = None) -> DataFrame:
    """df written as Parquet in the shared folder and read back."""
    spark = df.sparkSession
    uri = uri or shared_dir(spark)
    df.write.mode("overwrite").parquet(uri)
    return spark.read.schema(df.schema).parquet(uri)
