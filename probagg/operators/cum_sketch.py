"""Cumulant sketch: mean and variance of the self-join size, join sizes and the third moment, from linear sketches.

For items' cumulants K1, K2, K3 (sums over rows) the cells of a sketch row r and a bucket hold
 A = sum K1 xi, B = sum K1 xi psi, C = sum K2 psi, D = sum K3 xi, E = sum K2 xi
with four-wise independent signs xi, psi and one bucket hash, so that |K1|^2 ~ AA, |K2|^2 ~ CC, <K3,K1> ~ DA,
<K1,K1,K2> ~ ABC, <K1,K2> ~ AE, each summed over buckets; the scalars k1..k4 are exact. Everything is a sum of rows, so
tasks make partial cells and merging is a groupBy. variant="classic": one bucket, many rows, means then medians.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.functions import cumulants as K
from probagg.functions import hashing as H
from probagg.model import UncertainStream
from probagg.operators.exact import item_stats

NAMES = "ABCDE"
SCALARS = ("k1", "k2", "k3", "k4")


def plan_size(eps: float, delta: float) -> tuple[int, int]:
    """(rows, buckets)."""
    return math.ceil(4 * math.log(1 / delta)) | 1, math.ceil(8 / eps**2)


@dataclass(frozen=True)
class CumulantSketch:
    """cells: row, bucket, and the arrays of `kinds`; scalars: one row k1..k4. groups: rows are averaged in so many groups, then the median taken."""

    cells: DataFrame
    scalars: DataFrame
    rows: int
    buckets: int
    seed: int
    groups: int | None = None
    kinds: str = NAMES
    family: str = "portable"

    def like(self, other: CumulantSketch) -> bool:
        return (self.rows, self.buckets, self.seed, self.family) == (other.rows, other.buckets, other.seed, other.family)

    def need(self, kinds: str) -> None:
        if missing := set(kinds) - set(self.kinds):
            raise ValueError(f"this needs the arrays {kinds}; the sketch was built without {''.join(sorted(missing))}")

    def bytes(self) -> int:
        """What its cells hold: 8 bytes a cell of each array."""
        return 8 * self.rows * self.buckets * len(self.kinds)

    def merge(self, other: CumulantSketch) -> CumulantSketch:
        if not self.like(other) or self.kinds != other.kinds:
            raise ValueError("sketches of different parameters don't merge")
        cells = self.cells.unionByName(other.cells).groupBy("row", "bucket").agg(*[F.sum(n).alias(n) for n in self.kinds])
        scalars = self.scalars.unionByName(other.scalars).agg(*[F.sum(n).alias(n) for n in SCALARS])
        return replace(self, cells=cells, scalars=scalars)

    def _middle(self, products: DataFrame, *names: str) -> DataFrame:
        """One row: per sketch row the sum over buckets, averaged within groups of rows, then the median."""
        each = products.groupBy("row").agg(*[F.sum(n).alias(n) for n in names])
        grouped = each.groupBy((F.col("row") % (self.groups or self.rows)).alias("g")).agg(*[F.avg(n).alias(n) for n in names])
        return grouped.agg(*[F.coalesce(F.median(n), F.lit(0.0)).alias(n) for n in names])

    def norm(self) -> DataFrame:
        """value: the sum of squares of K1."""
        self.need("A")
        return self._middle(self.cells.select("row", (F.col("A") * F.col("A")).alias("value")), "value")

    def f2_mean(self) -> DataFrame:
        """mean: the exact variance of the count, and the norm."""
        return self.norm().crossJoin(self.scalars).select((F.col("value") + F.col("k2")).alias("mean"))  # one row each

    def f2_variance(self, formula: str = "corrected") -> DataFrame:
        """mean, variance, clamped. formula="as_printed" has the second term once, as the source prints it; it should be twice."""
        self.need("ABCD")
        twice = 1 if formula == "as_printed" else 2
        a, b, c, d = (F.col(x) for x in "ABCD")
        parts = self.cells.select("row", (a * a).alias("norm"), (4 * d * a + twice * c * c + 4 * a * b * c).alias("rest"))
        v = F.col("rest") + F.col("k4")
        return self._middle(parts, "norm", "rest").crossJoin(self.scalars).select((F.col("norm") + F.col("k2")).alias("mean"), v.alias("variance"), F.greatest(v, F.lit(0.0)).alias("clamped"))

    def join_size(self, other: CumulantSketch) -> DataFrame:
        """value: the expected join size; sketches share their hashes. scale: the product of the norms."""
        self.need("A")
        other.need("A")
        if not self.like(other):
            raise ValueError("a join size needs sketches of equal parameters")
        pair = self.cells.select("row", "bucket", "A").join(other.cells.select("row", "bucket", F.col("A").alias("A2")), ["row", "bucket"])
        value = self._middle(pair.select("row", (F.col("A") * F.col("A2")).alias("value")), "value")
        return value.crossJoin(self.norm().select(F.sqrt("value").alias("a"))).crossJoin(other.norm().select(F.sqrt("value").alias("b"))).select("value", F.expr("a * b").alias("scale"))

    def triple_product(self) -> DataFrame:
        """value: the sum over items of K1^2 K2."""
        self.need("ABC")
        return self._middle(self.cells.select("row", F.expr("A * B * C").alias("value")), "value")

    def f3_mean(self, cubes: DataFrame) -> DataFrame:
        """mean of the third frequency moment; cubes: one row `value`, the sum of K1^3 (the suffix sampler's estimate)."""
        self.need("AE")
        cross = self._middle(self.cells.select("row", F.expr("A * E").alias("cross")), "cross")
        return cross.crossJoin(self.scalars).crossJoin(cubes).select(F.expr("k3 + 3 * cross + value").alias("mean"))  # one row each

    def f4_mean(self, fourths: DataFrame) -> DataFrame:
        """mean of the fourth frequency moment; fourths: one row `value`, the sum of K1^4 (the suffix sampler's estimate)."""
        self.need("ABCD")
        cross = self._middle(self.cells.select("row", F.expr("4 * D * A + 3 * C * C + 6 * A * B * C").alias("cross")), "cross")
        return cross.crossJoin(self.scalars).crossJoin(fourths).select(F.expr("k4 + cross + value").alias("mean"))  # one row each


class LocalCumulants:
    """A finished sketch on the driver: rows x buckets numbers an array, whatever the data. The same estimates in numpy."""

    def __init__(self, sketch: CumulantSketch):
        self.kinds = sketch.kinds
        self.cells = {n: np.zeros((sketch.rows, sketch.buckets)) for n in sketch.kinds}
        for r in sketch.cells.collect():
            for n in sketch.kinds:
                self.cells[n][r["row"], r["bucket"]] = r[n]
        self.scalars = sketch.scalars.first()

    @classmethod
    def of(cls, cells: dict[str, np.ndarray], scalars) -> LocalCumulants:
        """Of arrays that are at hand, rows x buckets each."""
        out = cls.__new__(cls)
        out.kinds, out.cells, out.scalars = "".join(cells), cells, scalars
        return out

    def f2_mean(self) -> float:
        return float(np.median((self.cells["A"] ** 2).sum(axis=1))) + self.scalars["k2"]

    def f2_variance(self, formula: str = "corrected") -> float:
        a, b, c, d = (self.cells[n] for n in "ABCD")
        twice = 1 if formula == "as_printed" else 2
        return float(np.median((4 * d * a + twice * c * c + 4 * a * b * c).sum(axis=1))) + self.scalars["k4"]


#: What each array adds up: the order of the cumulant, and which signs it takes.
SUMS = {"A": (1, "x"), "B": (1, "xy"), "C": (2, "y"), "D": (3, "x"), "E": (2, "x")}


def partial_cells(rows: int, buckets: int, seed: int, kinds: str = NAMES, family: str = "portable"):
    """For mapInPandas over (item, p): a task's cells, and in a row of number -1 its scalars."""
    second = any("y" in SUMS[n][1] for n in kinds)

    def run(batches):
        cells, scalars = np.zeros((len(kinds), rows, buckets)), np.zeros(4)
        for b in batches:
            items, at = np.unique(b["item"].to_numpy(), return_inverse=True)
            p = b["p"].to_numpy()
            k = [np.bincount(at, K.poly(K.bernoulli(i), p), len(items)) for i in range(1, 5)]
            scalars += [x.sum() for x in k]
            hashed = H.Hasher(items, seed, family)
            for r in range(rows):
                signs = {"x": 1.0 - 2 * (hashed(r, "sign") & 1)}
                if second:
                    signs["y"] = 1.0 - 2 * (hashed(r, "sign2") & 1)
                    signs["xy"] = signs["x"] * signs["y"]
                place = (hashed(r, "bucket") >> 1) % buckets
                for i, n in enumerate(kinds):
                    order, which = SUMS[n]
                    cells[i, r] += np.bincount(place, k[order - 1] * signs[which], buckets)
        r, j = np.nonzero(np.any(cells != 0, axis=0))
        out = {"row": np.append(r, -1).astype(np.int32), "bucket": np.append(j, 0).astype(np.int32)}
        out |= {n: np.append(cells[i, r, j], 0.0) for i, n in enumerate(kinds)}
        yield pd.DataFrame(out | {n: np.append(np.zeros(len(r)), x) for n, x in zip(SCALARS, scalars, strict=True)})

    return run


def cum_build(us: UncertainStream, rows: int = 5, buckets: int = 1024, seed: int = 1, path: str = "vector", variant: str = "bucketed", groups: int | None = None, kinds: str = NAMES, family: str = "portable") -> CumulantSketch:
    """kinds: the arrays to build; "A" answers means and join sizes, "ABCD" variances, "AE" third moments, "ABC" triple products."""
    us.need_independent("a cumulant sketch")
    kinds = "".join(n for n in NAMES if n in kinds)
    if variant == "classic":  # every counter takes every row
        buckets, groups = 1, groups or 5
    if path == "vector":
        made = us.df.select("item", "p").mapInPandas(partial_cells(rows, buckets, seed, kinds, family), "row int, bucket int, " + ", ".join(f"{n} double" for n in (*kinds, *SCALARS)))
        merged = made.groupBy("row", "bucket").agg(*[F.sum(n).alias(n) for n in (*kinds, *SCALARS)])
        scalars = merged.filter("row = -1").agg(*[F.coalesce(F.sum(n), F.lit(0.0)).alias(n) for n in SCALARS])
        return CumulantSketch(merged.filter("row >= 0").select("row", "bucket", *kinds), scalars, rows, buckets, seed, groups, kinds, family)
    if family != "portable":
        raise ValueError("the relational path has the portable hashes only")
    stats = item_stats(us, 4)
    table = None
    for role, names in (("sign", "abcd"), ("sign2", "efgh"), ("bucket", "ijkl")):
        part = H.params(us.df.sparkSession, seed, rows, role).toDF("row", *(f"c_{n}" for n in names))
        table = part if table is None else table.join(part, "row")
    h = lambda names: H.hash_col(F.col("item"), [F.col(f"c_{n}") for n in names])
    wide = stats.crossJoin(F.broadcast(table)).select(  # `rows` rows
        "row", (F.floor(h("ijkl") / 2) % buckets).cast("int").alias("bucket"), H.sign(h("abcd")).alias("x"), H.sign(h("efgh")).alias("y"), "k1", "k2", "k3"
    )
    sums = {n: F.expr(f"k{order} * {' * '.join(which)}") for n, (order, which) in SUMS.items() if n in kinds}
    cells = wide.groupBy("row", "bucket").agg(*[F.sum(e).alias(n) for n, e in sums.items()])
    scalars = stats.agg(*[F.coalesce(F.sum(k), F.lit(0.0)).alias(k) for k in SCALARS])
    return CumulantSketch(cells, scalars, rows, buckets, seed, groups, kinds)
