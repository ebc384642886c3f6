"""Suffix sampler: an unbiased estimate of the sum over items of (total weight)^k.

A sample row j is drawn with probability p_j / P; with r the weight of its item in later rows, ((p_j + r)^k - r^k) P / p_j
has the right mean. Batch: the least exponential key -ln(u)/p draws the row, whatever the rows' order. A task keeps one
row a copy, so what is shuffled is tasks x copies rows; a second pass adds up later weights of the sampled items.

With 64-bit hashes a row is looked at once, not once a copy: the least of its keys over all copies is one exponential
variable of rate copies * p, and only if that is below the largest key still held are the next larger ones drawn, each
for a copy that the row has not met. That happens some copies * log(rows) times. All draws are hashes of (row_id, draw),
so a retried task draws the same. Streaming: streaming/reservoir.py keeps the sample as state.
"""

from __future__ import annotations

import math
import warnings
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.functions import hashing as H
from probagg.model import UncertainStream
from probagg.sources.shared import materialise


def plan_copies(k: int, items: int, eps: float, delta: float, most: int | None = None) -> tuple[int, int]:
    """(copies, groups). With `most`, no more copies than that; a warning says which error they still allow."""
    groups = math.ceil(math.log2(1 / delta)) | 1
    need = k * items ** (1 - 1 / k) / eps**2
    copies = math.ceil(need) * groups
    if most is not None and copies > most:
        warnings.warn(f"{copies} copies are needed for a relative error of {eps:g}; {most} allow {eps * math.sqrt(copies / most):.3g}", stacklevel=2)
        copies = most
    return copies, groups


class _Held:
    """A task's least key for each copy, with its row."""

    def __init__(self, copies: int, seed: int, family: str):
        self.copies, self.seed, self.family = copies, seed, family
        self.key, self.row = np.full(copies, np.inf), np.zeros(copies, np.int64)
        self.item, self.p, self.total = np.zeros(copies, np.int64), np.zeros(copies), 0.0

    def _take(self, copy, key, item, p, row) -> None:
        self.key[copy], self.item[copy], self.p[copy], self.row[copy] = key, item, p, row

    def add(self, item: np.ndarray, p: np.ndarray, row: np.ndarray) -> None:
        self.total += float(p.sum())
        if self.family == "portable":
            self._all(item, p, row)
        else:
            self._few(item, p, row)

    def _all(self, item, p, row) -> None:
        """Every key of every copy: what the oracles repeat."""
        hashed = H.Hasher(row, self.seed)
        for c in range(self.copies):
            key = -np.log((hashed(c, "key") + 1) / float(H.P)) / p
            j = int(key.argmin())
            tied = np.flatnonzero(key == key[j])
            if len(tied) > 1:
                j = int(tied[row[tied].argmin()])
            if (key[j], row[j]) < (self.key[c], self.row[c]):
                self._take(c, key[j], item[j], p[j], row[j])

    def _few(self, item, p, row) -> None:
        first = self._gap(row, 0) / (self.copies * p)
        edge = float(self.key.max())
        for j in np.flatnonzero(first < edge).tolist():
            key = float(first[j])
            if key >= edge:
                continue
            one = row[j : j + 1]
            free = list(range(self.copies))  # copies that this row has not met, dealt out in a hashed order
            for draw in range(self.copies):
                place = int(H.Hasher(one, self.seed, "xx64")(2 * draw + 1, "key")[0] % len(free))
                free[place], free[-1] = free[-1], free[place]
                c = free.pop()
                if (key, row[j]) < (self.key[c], self.row[c]):
                    self._take(c, key, item[j], p[j], row[j])
                if not free:
                    break
                key += float(self._gap(one, draw + 1)[0]) / (len(free) * float(p[j]))
                if key >= edge:
                    break
            edge = float(self.key.max())

    def _gap(self, row: np.ndarray, draw: int) -> np.ndarray:
        """Exponential variables of rate one."""
        return -np.log1p(-(H.Hasher(row, self.seed, "xx64")(2 * draw, "key") + 0.5) / float(1 << 62))

    def frame(self) -> pd.DataFrame:
        c = np.flatnonzero(self.key < np.inf)
        return pd.DataFrame({"copy": c.astype(np.int32), "key": self.key[c], "item": self.item[c], "p": self.p[c], "row_id": self.row[c], "total": self.total})


def partial_samples(rows: DataFrame, copies: int, seed: int = 1, family: str = "xx64") -> DataFrame:
    """copy, key, item, p, row_id, total: each task's row with the least key, for each copy, and the task's weight."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = _Held(copies, seed, family)
        for b in batches:
            if len(b):
                held.add(b["item"].to_numpy(), b["p"].to_numpy(), b["row_id"].to_numpy())
        yield held.frame()

    return rows.select("item", "p", "row_id").mapInPandas(run, "copy int, key double, item long, p double, row_id long, total double")


def samples(us: UncertainStream, copies: int, seed: int = 1, family: str = "xx64") -> DataFrame:
    """copy, item, p, row_id of each copy's sampled row, and total (the stream's weight)."""
    partial = partial_samples(us.df, copies, seed, family)
    best = partial.groupBy("copy").agg(F.min_by(F.struct("item", "p", "row_id"), F.struct("key", "row_id")).alias("x"), F.sum("total").alias("total"))
    return best.select("copy", "x.*", "total")


def copy_estimates(us: UncertainStream, k: int, copies: int, seed: int = 1, family: str = "xx64") -> DataFrame:
    """copy, x: one estimate a copy."""
    drawn = materialise(samples(us, copies, seed, family))  # one row a copy, used twice
    mine = F.broadcast(drawn.select("copy", "item", F.col("row_id").alias("at")))
    later = us.df.join(mine, "item").filter(F.col("row_id") > F.col("at")).groupBy("copy").agg(F.sum("p").alias("r"))
    r = F.coalesce("r", F.lit(0.0))
    return drawn.join(later, "copy", "left").select("copy", ((F.pow(F.col("p") + r, F.lit(k)) - F.pow(r, F.lit(k))) * F.col("total") / F.col("p")).alias("x"))


def suffix_sampler(us: UncertainStream, k: int, copies: int = 500, groups: int = 5, seed: int = 1, family: str = "xx64") -> DataFrame:
    """value: means of groups of copies, then their median."""
    each = copy_estimates(us, k, copies, seed, family)
    return each.groupBy((F.col("copy") % groups).alias("g")).agg(F.avg("x").alias("m")).agg(F.coalesce(F.median("m"), F.lit(0.0)).alias("value"))


def suffix_mass(us: UncertainStream) -> DataFrame:
    """item, row_id, later: the exact weight of each row's item in later rows."""
    from pyspark.sql.window import Window

    w = Window.partitionBy("item").orderBy("row_id").rowsBetween(1, Window.unboundedFollowing)
    return us.df.select("item", "row_id", F.coalesce(F.sum("p").over(w), F.lit(0.0)).alias("later"))


def f3_mean(us: UncertainStream, rows: int = 5, buckets: int = 1024, copies: int = 500, groups: int = 5, seed: int = 1, family: str = "xx64") -> DataFrame:
    """mean: the third frequency moment, of the cumulant sketch and the suffix sampler."""
    from probagg.operators.cum_sketch import cum_build

    return cum_build(us, rows, buckets, seed, kinds="AE", family=family).f3_mean(suffix_sampler(us, 3, copies, groups, seed, family))


def f4_mean(us: UncertainStream, rows: int = 5, buckets: int = 1024, copies: int = 500, groups: int = 5, seed: int = 1, family: str = "xx64") -> DataFrame:
    """mean: the fourth frequency moment, in the same way."""
    from probagg.operators.cum_sketch import cum_build

    return cum_build(us, rows, buckets, seed, kinds="ABCD", family=family).f4_mean(suffix_sampler(us, 4, copies, groups, seed, family))


def f3_precondition(us: UncertainStream) -> DataFrame:
    """weight, items, holds: the error bound needs a weight of at least the number of items."""
    return us.df.agg(F.sum("p").alias("weight"), F.countDistinct("item").alias("items")).withColumn("holds", F.col("weight") >= F.col("items"))


def fk_level_sampling(us: UncertainStream, k: int, levels: int = 16, keep: int = 256, seed: int = 1) -> DataFrame:
    """value: the other method for the fractional moment. Items are sampled at rates 2^-l; at each level the `keep` heaviest are kept.

    The keep-th weight of a level is its edge. Items between the edges of two levels are taken from the finer sample
    that still holds all of them, each standing for 2^l items.
    """
    from pyspark.sql.window import Window

    per = us.df.groupBy("item").agg(F.sum("p").alias("v"))
    top = H.level(H.hash_col(F.col("item"), H.coefficients(seed, 0, "level")), levels) - 1
    spread = per.select("item", "v", F.explode(F.sequence(F.lit(0), top)).alias("level"))
    ranked = spread.withColumn("n", F.row_number().over(Window.partitionBy("level").orderBy(F.col("v").desc(), "item"))).filter(F.col("n") <= keep)
    edges = ranked.groupBy("level").agg(F.min(F.when(F.col("n") == keep, F.col("v"))).alias("edge"))
    upper = edges.select((F.col("level") + 1).alias("level"), F.col("edge").alias("over"))
    # level l answers for weights below the edge of level l - 1 and not below its own
    own = ranked.join(F.broadcast(edges), "level").join(F.broadcast(upper), "level", "left")
    own = own.filter((F.col("level") == 0) | (F.col("over").isNotNull() & (F.col("v") < F.col("over"))))
    own = own.filter(F.col("edge").isNull() | (F.col("v") >= F.col("edge")))
    return own.agg(F.coalesce(F.sum(F.pow("v", F.lit(k)) * F.pow(F.lit(2.0), F.col("level"))), F.lit(0.0)).alias("value"))
