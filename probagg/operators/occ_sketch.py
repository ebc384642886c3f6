"""Occurrence sketch: mean, variance and higher moments of the distinct count of an uncertain stream, in one pass.

A copy hashes each item to a level (level i with probability 2^-i); a cell holds the chance that any row of its level
exists. Kept as a sum of log(1 - p) and a flag for sure rows, a cell merges by addition and its value on the m-th
derived stream is m times the sum, so variance and higher moments need no second sketch.

path="vector" makes partial cells inside the tasks (the shuffle is partitions x copies x levels rows whatever the data);
path="relational" is the same in DataFrame functions, over items added up first. family="xx64" hashes in 64 bits.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from probagg.functions import cumulants as C
from probagg.functions import hashing as H
from probagg.model import UncertainStream, occurrence, survival
from probagg.operators.exact import _central
from probagg.operators.worlds import levels_of

LEVELS = {"portable": 31, "xx64": 48}


def plan_copies(eps: float, delta: float) -> tuple[int, int]:
    """(copies, groups) for a relative error eps with probability 1 - delta."""
    groups = math.ceil(math.log2(1 / delta)) | 1
    return math.ceil(16 / eps**2) * groups, groups


@dataclass(frozen=True)
class OccurrenceSketch:
    """cells: copy, level, ls, sure; a missing cell is empty."""

    cells: DataFrame
    copies: int
    levels: int
    seed: int
    family: str = "portable"

    def like(self, other: OccurrenceSketch) -> bool:
        return (self.copies, self.levels, self.seed, self.family) == (other.copies, other.levels, other.seed, other.family)

    def merge(self, other: OccurrenceSketch) -> OccurrenceSketch:
        """The sketch of both streams' rows together."""
        if not self.like(other):
            raise ValueError("sketches of different parameters don't merge")
        both = self.cells.unionByName(other.cells)
        return OccurrenceSketch(merge_cells(both, ["copy", "level"]), self.copies, self.levels, self.seed, self.family)

    def _cell(self, m) -> F.Column:
        return F.when(F.col("sure"), F.lit(1.0)).otherwise(-F.expm1(F.col("ls") * m))

    def basic(self, m: int = 1) -> DataFrame:
        """copy, d_hat: each copy's coarse estimate, the expected power of two of its highest occupied level."""
        above = Window.partitionBy("copy").orderBy(F.col("level").desc()).rowsBetween(Window.unboundedPreceding, -1)
        free = F.when(F.max("sure").over(above), F.lit(0.0)).otherwise(F.exp(m * F.coalesce(F.sum(F.when(~F.col("sure"), F.col("ls"))).over(above), F.lit(0.0))))
        each = self.cells.select("copy", (F.pow(F.lit(2.0), F.col("level")) * self._cell(m) * free).alias("x"))
        return each.groupBy("copy").agg(F.sum("x").alias("d_hat"))

    def _level(self, m: int, combine: str, level_factor: float) -> DataFrame:
        """One row: k_star."""
        how = F.sum("d_hat") / self.copies if combine == "mean" else F.median("d_hat")
        raw = F.ceil(F.log2(F.greatest(level_factor * F.coalesce(how, F.lit(0.0)), F.lit(1.0))))
        return self.basic(m).agg(F.least(F.lit(self.levels - 1), F.greatest(F.lit(1), raw)).cast("int").alias("k_star"))

    def estimates(self, orders: list[int], groups: int = 5, combine: str = "mean", level_factor: float = 8, shared_level: bool = False) -> DataFrame:
        """m, k_star, estimate: the expected distinct count on the derived streams of the given orders.

        Two stages: the coarse estimates choose a level a few steps above log2 of the answer, where items rarely
        collide; the cells of that level are averaged in groups of copies, and the groups' median is scaled up.
        """
        spark = self.cells.sparkSession
        sizes = spark.createDataFrame([(g, len(range(g, self.copies, groups))) for g in range(groups)], "g int, size int")
        out = None
        for m in orders:
            level = self._level(orders[0] if shared_level else m, combine, level_factor)
            at = self.cells.crossJoin(F.broadcast(level)).filter("level = k_star")  # one row
            sums = at.groupBy((F.col("copy") % groups).alias("g")).agg(F.sum(self._cell(m)).alias("x"))
            means = F.broadcast(sizes).join(sums, "g", "left").select((F.coalesce("x", F.lit(0.0)) / F.col("size")).alias("mean"))
            one = means.agg(F.median("mean").alias("mean")).crossJoin(level)
            one = one.select(F.lit(m).alias("m"), "k_star", (F.col("mean") * F.pow(F.lit(2.0), F.col("k_star"))).alias("estimate"))
            out = one if out is None else out.unionByName(one)
        return out

    def log_estimates(self, orders: list[int], target: float = 0.6) -> DataFrame:
        """m, k_star, estimate: one level as well, but a full one, corrected for the items that share a cell.

        A level's mean cell is 1 - exp(-mean 2^-level) nearly, whatever the items' chances, so the logarithm undoes the
        collisions; the level whose mean cell is nearest to `target` has the least relative noise.
        """
        out = None
        for m in orders:
            means = self.cells.groupBy("level").agg((F.sum(self._cell(m)) / self.copies).alias("c")).filter("c < 1")
            best = means.agg(F.min_by(F.struct("level", "c"), F.struct(F.round(F.abs(F.col("c") - target), 9), "level")).alias("x"))
            one = best.select(
                F.lit(m).alias("m"), F.col("x.level").alias("k_star"), F.coalesce(-F.log1p(-F.col("x.c")) * F.pow(F.lit(2.0), F.col("x.level")), F.lit(0.0)).alias("estimate")
            )
            out = one if out is None else out.unionByName(one)
        return out

    def log_variance(self) -> DataFrame:
        """mean, variance by log_estimates."""
        wide = self.log_estimates([1, 2]).agg(*[F.max(F.when(F.col("m") == m, F.col("estimate"))).alias(f"e{m}") for m in (1, 2)])
        return wide.select(F.col("e1").alias("mean"), (F.col("e2") - F.col("e1")).alias("variance"))

    def estimate(self, **how) -> DataFrame:
        """estimate of the mean."""
        return self.estimates([1], **how).select("estimate")

    def central_moment(self, k: int, **how) -> DataFrame:
        """mean, c2..c_k: cumulants as sums of means on derived streams, all from this one sketch."""
        wide = self.estimates(list(range(1, k + 1)), **how).agg(*[F.max(F.when(F.col("m") == m, F.col("estimate"))).alias(f"e{m}") for m in range(1, k + 1)])
        for j in range(1, k + 1):
            total = F.lit(0.0)
            for m, c in C.distinct_cumulant(j).items():
                total = total + c * F.col(f"e{m}")
            wide = wide.withColumn(f"k{j}", total)
        out = _central(wide, [f"k{j}" for j in range(1, k + 1)], [f"c{j}" for j in range(2, k + 1)])
        return out.select(F.col("k1").alias("mean"), *[f"c{j}" for j in range(2, k + 1)])

    def variance(self, second: OccurrenceSketch | None = None, **how) -> DataFrame:
        """mean, variance, clamped: the mean on the second derived stream less the mean. `second`: a sketch of that stream, in place of this one's cells."""
        if second is None:
            pair = self.estimates([1, 2], **how)
        else:
            pair = self.estimates([1], **how).unionByName(second.estimates([1], **how).withColumn("m", F.lit(2)))
        wide = pair.agg(*[F.max(F.when(F.col("m") == m, F.col("estimate"))).alias(f"e{m}") for m in (1, 2)])
        v = F.col("e2") - F.col("e1")
        return wide.select(F.col("e1").alias("mean"), v.alias("variance"), F.greatest(v, F.lit(0.0)).alias("clamped"))


class LocalOccurrence:
    """A finished sketch on the driver: copies x levels numbers, whatever the data. The same estimates in numpy, for the first `copies` copies."""

    def __init__(self, sketch: OccurrenceSketch, cells: list | None = None):
        """cells: the sketch's, where they have been collected."""
        self.levels = sketch.levels
        self.ls, self.sure = np.zeros((sketch.copies, sketch.levels + 1)), np.zeros((sketch.copies, sketch.levels + 1), bool)
        for r in sketch.cells.collect() if cells is None else cells:
            self.ls[r.copy, r.level], self.sure[r.copy, r.level] = r.ls, r.sure

    def _cells(self, copies: int, m: int) -> np.ndarray:
        return np.where(self.sure[:copies], 1.0, -np.expm1(self.ls[:copies] * m))

    def estimate(self, copies: int, m: int = 1, groups: int = 5, combine: str = "mean", level_factor: float = 8) -> float:
        cell = self._cells(copies, m)
        free = np.ones_like(cell)
        free[:, :-1] = np.cumprod((1 - cell)[:, :0:-1], axis=1)[:, ::-1]
        d_hat = (cell * free) @ (2.0 ** np.arange(self.levels + 1))
        coarse = d_hat.sum() / copies if combine == "mean" else float(np.median(d_hat))
        k = min(self.levels - 1, max(1, math.ceil(math.log2(max(level_factor * coarse, 1.0)))))
        return float(np.median([cell[g::groups, k].mean() for g in range(groups)])) * 2.0**k

    def log_estimate(self, copies: int, m: int = 1, target: float = 0.6) -> float:
        c = self._cells(copies, m).sum(axis=0) / copies
        open_ = [(round(abs(x - target), 9), k) for k, x in enumerate(c) if 0 < x < 1]
        if not open_:
            return 0.0
        k = min(open_)[1]
        return -math.log1p(-c[k]) * 2.0**k

    def moments(self, copies: int, how: str) -> tuple[float, float]:
        """(mean, variance); how: mean, median or log."""
        one = (lambda m: self.log_estimate(copies, m)) if how == "log" else (lambda m: self.estimate(copies, m, combine=how))
        return one(1), one(2) - one(1)


def merge_cells(cells: DataFrame, keys: list[str]) -> DataFrame:
    return cells.groupBy(*keys).agg(F.sum("ls").alias("ls"), F.max("sure").alias("sure"))


#: Rows that a task gathers, and items that it works on at once.
GATHER, AT_ONCE = 1 << 17, 1 << 14


class _Cells:
    """A task's cells of one key: log-survivals and flags by copy and level."""

    def __init__(self, copies: int, levels: int, seed: int, family: str):
        self.levels, self.seed, self.family = levels, seed, family
        self.total, self.flags = np.zeros((copies, levels + 1)), np.zeros((copies, levels + 1), bool)

    def add(self, item: np.ndarray, p: np.ndarray) -> None:
        """Rows of an item are added up, then each distinct item is hashed once a copy."""
        items, at = np.unique(item, return_inverse=True)
        certain = p >= 1
        ls = np.bincount(at, np.where(certain, 0.0, np.log1p(-np.where(certain, 0.0, p))), len(items))
        sure = np.bincount(at, certain, len(items)) > 0
        some = sure.any()
        for k in range(0, len(items), AT_ONCE):
            here, part, mine = items[k : k + AT_ONCE], ls[k : k + AT_ONCE], sure[k : k + AT_ONCE]
            hashed = H.Hasher(here, self.seed, self.family)
            for c in range(len(self.total)):
                level = levels_of(hashed(c, "level"), self.levels)
                self.total[c] += np.bincount(level, part, self.levels + 1)
                if some:
                    self.flags[c][level[mine]] = True


def partial_cells(copies: int, levels: int, seed: int, family: str, keys: tuple[str, ...] = ()):
    """For mapInPandas over (keys.., item, p): a task's cells. Batches are gathered before their items are hashed."""

    def run(batches):
        held: dict[tuple, _Cells] = {}

        def take(b: pd.DataFrame) -> None:
            for key, part in b.groupby(list(keys), sort=False) if keys else [((), b)]:
                key = key if isinstance(key, tuple) else (key,)
                held.setdefault(key, _Cells(copies, levels, seed, family)).add(part["item"].to_numpy(), part["p"].to_numpy())

        waiting, n = [], 0
        for b in batches:
            waiting.append(b)
            n += len(b)
            if n >= GATHER:
                take(pd.concat(waiting))
                waiting, n = [], 0
        if waiting:
            take(pd.concat(waiting))
        for key, cells in held.items():
            total, flags = cells.total, cells.flags
            c, level = np.nonzero((total != 0) | flags)
            out = pd.DataFrame({"copy": c.astype(np.int32), "level": level.astype(np.int32), "ls": total[c, level], "sure": flags[c, level]})
            for name, value in zip(reversed(keys), reversed(key), strict=True):
                out.insert(0, name, value)
            yield out

    return run


def occ_build(us: UncertainStream, copies: int = 256, levels: int | None = None, seed: int = 1, family: str = "portable", path: str = "vector") -> OccurrenceSketch:
    us.need_independent("an occurrence sketch")
    levels = levels or LEVELS[family]
    if path == "vector":
        cells = us.df.select("item", "p").mapInPandas(partial_cells(copies, levels, seed, family), "copy int, level int, ls double, sure boolean")
        return OccurrenceSketch(merge_cells(cells, ["copy", "level"]), copies, levels, seed, family)
    if family != "portable":
        raise ValueError("the relational path has the portable hashes only")
    ls, sure = survival(F.col("p"))
    items = us.df.groupBy("item").agg(ls.alias("ls"), sure.alias("sure"))
    rows = items.crossJoin(F.broadcast(H.params(us.df.sparkSession, seed, copies, "level")))  # `copies` rows
    level = H.level(H.hash_col(F.col("item"), [F.col(x) for x in "abcd"]), levels)
    return OccurrenceSketch(merge_cells(rows.select("copy", level.alias("level"), "ls", "sure"), ["copy", "level"]), copies, levels, seed, family)


def stochastic_average(us: UncertainStream, copies: int = 256, seed: int = 1, family: str = "portable") -> DataFrame:
    """estimate, by one hash for the copy and one for the level: a row touches one cell, whatever `copies` is.

    Each copy sees a share of the items, so the cells read are as many as with `copies` copies that see all items, at one
    hash instead of `copies`; items fall unevenly to copies, which adds a relative error of 1 / sqrt(items) at most.
    """
    levels = LEVELS[family]
    ls, sure = survival(F.col("p"))
    level = H.level(H.family_col(F.col("item"), seed, 0, "level", family), levels)
    copy = (F.floor(H.family_col(F.col("item"), seed, 0, "bucket", family) / 2) % copies).cast("int")
    cells = us.df.groupBy(copy.alias("copy"), level.alias("level")).agg(ls.alias("ls"), sure.alias("sure"))
    sketch = OccurrenceSketch(cells, copies, levels, seed, family)
    return sketch.estimate(groups=1, combine="median").select((F.col("estimate") * copies).alias("estimate"))


def occurrence_of_sketches(a: OccurrenceSketch, b: OccurrenceSketch, **how) -> DataFrame:
    """a_, b_, union_, intersection: expected distinct counts of two independent streams, by inclusion and exclusion."""
    parts = [x.estimate(**how).withColumnRenamed("estimate", n) for x, n in ((a, "a_"), (b, "b_"), (a.merge(b), "union_"))]
    return parts[0].crossJoin(parts[1]).crossJoin(parts[2]).withColumn("intersection", F.expr("a_ + b_ - union_"))  # one row each
