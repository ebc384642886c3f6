"""The suffix sampler on a stream, with a copy's sample as state.

State of each copy: the least key so far with its row (item, p, row_id), its item's weight in later rows, and the
stream's weight. A copy's sample is the row with the least exponential key, as in batch, so it does not depend on how
rows are dealt out or ordered within a micro-batch; later weight follows row_id.

`SuffixReservoir` is for streams of any rate: a micro-batch is reduced to one row a copy in each task, then the items of
the few rows that matter are added up in a second pass. What is kept between micro-batches is a table of `copies` rows
in the shared folder, one version a batch, so a replayed batch starts from the version before it.
`suffix_stream` keeps the state in the query itself, with one task a copy that sees every row: for streams of modest rate.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from probagg.functions import hashing as H
from probagg.model import UncertainStream
from probagg.operators.suffix_sampler import partial_samples
from probagg.sources.shared import materialise, shared_dir

STATE = "total double, item long, p double, row_id long, later double"
OUT = "copy int, x double, total double, item long, row_id long"
KEPT = "copy int, key double, item long, p double, row_id long, total double, later double"


class SuffixReservoir:
    """Use: us.df.writeStream.foreachBatch(reservoir.update).start(); then reservoir.estimates(k)."""

    def __init__(self, spark: SparkSession, copies: int = 500, seed: int = 1, family: str = "xx64", folder: str | None = None):
        self.spark, self.copies, self.seed, self.family = spark, copies, seed, family
        self.folder, self.last = folder or shared_dir(spark), -1
        spark.createDataFrame([], KEPT).write.mode("overwrite").parquet(self._version(-1))

    def _version(self, batch: int) -> str:
        return f"{self.folder}/batch={batch}"

    def state(self) -> DataFrame:
        return self.spark.read.schema(KEPT).parquet(self._version(self.last))

    def update(self, rows: DataFrame, batch: int) -> None:
        """rows: item, p, row_id; all row_ids larger than those of the batches before."""
        before = self.spark.read.schema(KEPT).parquet(self._version(batch - 1 if batch else -1))
        new = materialise(partial_samples(rows, self.copies, self.seed, self.family))
        if new.isEmpty():
            before.write.mode("overwrite").parquet(self._version(batch))
        else:
            both = new.select("*", F.lit(0.0).alias("later"), F.lit(True).alias("fresh")).unionByName(before.withColumn("fresh", F.lit(False)))
            best = both.groupBy("copy").agg(F.min_by(F.struct("key", "item", "p", "row_id", "later"), F.struct("key", "row_id")).alias("x"), F.sum("total").alias("total"))
            best = materialise(best.select("copy", "x.*", "total"))  # one row a copy
            mine = F.broadcast(best.select("copy", "item", F.col("row_id").alias("at")))
            later = rows.join(mine, "item").filter(F.col("row_id") > F.col("at")).groupBy("copy").agg(F.sum("p").alias("more"))
            out = best.join(later, "copy", "left").withColumn("later", F.col("later") + F.coalesce("more", F.lit(0.0)))
            out.select("copy", "key", "item", "p", "row_id", "total", "later").write.mode("overwrite").parquet(self._version(batch))
        self.last = batch

    def estimates(self, k: int) -> DataFrame:
        """copy, x: one estimate of the sum over items of (total weight)^k a copy."""
        x = (F.pow(F.col("p") + F.col("later"), F.lit(k)) - F.pow("later", F.lit(k))) * F.col("total") / F.col("p")
        return self.state().select("copy", x.alias("x"))


def step(state: tuple, items: np.ndarray, p: np.ndarray, row_id: np.ndarray, copy: int, seed: int) -> tuple:
    """The state after a batch of rows in order, vectorised: which replacement is the last, then one masked sum."""
    total, item, own, at, later = state
    run = total + np.cumsum(p)
    u = (H.hash_np(row_id, H.coefficients(seed, copy, "key")) + 1) / float(H.P)
    taken = np.flatnonzero(u * run <= p)
    first = 0
    if len(taken):
        j = int(taken[-1])
        item, own, at, later, first = int(items[j]), float(p[j]), int(row_id[j]), 0.0, j + 1
    later += float(p[first:][items[first:] == item].sum()) if item is not None else 0.0
    return float(run[-1]), item, own, at, later


def suffix_stream(us: UncertainStream, k: int, copies: int = 32, seed: int = 1) -> DataFrame:
    """copy, x, total, item, row_id after each micro-batch (update mode). A new row replaces the sample with probability p / total."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        now = tuple(state.get) if state.exists else (0.0, None, 0.0, None, 0.0)
        rows = pd.concat(list(batches)).sort_values("row_id")
        if len(rows):
            now = step(now, rows["item"].to_numpy(), rows["p"].to_numpy(), rows["row_id"].to_numpy(), int(key[0]), seed)
            state.update(now)
        total, item, p, at, r = now
        x = ((p + r) ** k - r**k) * total / p if p else 0.0
        yield pd.DataFrame({"copy": [int(key[0])], "x": [x], "total": [total], "item": [item], "row_id": [at]})

    spread = us.df.select("item", "p", "row_id").withColumn("copy", F.explode(F.lit(list(range(copies)))))
    return spread.groupBy("copy").applyInPandasWithState(update, OUT, STATE, "update", "NoTimeout")
