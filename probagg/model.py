"""The uncertain stream: rows (item, p) that exist independently with probability p."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class NotIndependent(ValueError):
    """Raised where a result needs independent rows, and these are not."""


@dataclass(frozen=True)
class UncertainStream:
    """df has item BIGINT >= 0, p DOUBLE in (0, 1], and if given row_id BIGINT and ts TIMESTAMP.

    independent=False marks rows that share chance (results of joins, alternatives of one row): then only means are
    offered. semantics: "existence", or "weight" for a deterministic stream of fractional weights.
    """

    df: DataFrame
    independent: bool = True
    semantics: str = "existence"

    @classmethod
    def of(cls, df: DataFrame, item, p, row_id=None, ts=None, **more) -> UncertainStream:
        col = lambda c: c if isinstance(c, Column) else F.col(c)
        named = [col(item).cast("long").alias("item"), col(p).cast("double").alias("p")]
        named += [col(row_id).cast("long").alias("row_id")] if row_id is not None else []
        named += [col(ts).cast("timestamp").alias("ts")] if ts is not None else []
        return cls(df.select(*named).filter(valid()), **more)

    @classmethod
    def of_alternatives(cls, df: DataFrame, alternatives: str, row_id: str | None = None) -> UncertainStream:
        """Rows that hold a distribution over items, array<struct<item, p>>: their alternatives exclude each other."""
        keep = [row_id] if row_id else []
        flat = df.select(*keep, F.explode(alternatives).alias("x")).select(*keep, "x.item", "x.p")
        return cls.of(flat, "item", "p", row_id, independent=False)

    def need_independent(self, what: str) -> None:
        if not self.independent:
            raise NotIndependent(f"{what} needs independent rows; joins and alternatives allow means only")

    def power(self, m: int) -> UncertainStream:
        """The derived stream: each row exists if any of m independent trials does."""
        return replace(self, df=self.df.withColumn("p", 1 - F.pow(1 - F.col("p"), F.lit(m))))

    def union(self, other: UncertainStream) -> UncertainStream:
        return replace(self, df=self.df.unionByName(other.df, allowMissingColumns=True), independent=self.independent and other.independent)

    def filter(self, condition) -> UncertainStream:
        """A selection keeps p."""
        return replace(self, df=self.df.filter(condition))

    def with_window(self, size: str, slide: str | None = None) -> DataFrame:
        w = F.window("ts", size, slide) if slide else F.window("ts", size)
        return self.df.withColumn("window", w)

    def join_rows(self, other: UncertainStream) -> UncertainStream:
        """Row-level join on the item: probabilities multiply, but results share rows."""
        a, b = self.df.select("item", F.col("p").alias("pa")), other.df.select("item", F.col("p").alias("pb"))
        return UncertainStream(a.join(b, "item").select("item", (F.col("pa") * F.col("pb")).alias("p")), independent=False)


def valid() -> Column:
    """Rows that can exist: item and p given, p in (0, 1]."""
    return F.col("item").isNotNull() & (F.col("item") >= 0) & F.col("p").isNotNull() & ~F.isnan("p") & (F.col("p") > 0) & (F.col("p") <= 1)


def quality(df: DataFrame, item: str = "item", p: str = "p") -> DataFrame:
    """One row: rows, null_item, negative_item, null_p, nan_p, zero_p, out_of_range_p."""
    x = F.col(p).cast("double")
    count = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    return df.agg(
        F.count(F.lit(1)).alias("rows"), count(F.col(item).isNull()).alias("null_item"), count(F.col(item) < 0).alias("negative_item"), count(x.isNull()).alias("null_p"),
        count(F.isnan(x)).alias("nan_p"), count(x == 0).alias("zero_p"), count(~F.isnan(x) & ((x < 0) | (x > 1))).alias("out_of_range_p"),
    )


def observed(df: DataFrame, observation, item: str = "item", p: str = "p") -> DataFrame:
    """df, with the counts of rows, null p and p out of range in a pyspark Observation once an action has run: no extra pass."""
    x = F.col(p).cast("double")
    bad = F.isnan(x) | (x <= 0) | (x > 1)
    return df.observe(observation, F.count(F.lit(1)).alias("rows"), F.sum(F.when(x.isNull() | F.col(item).isNull(), 1).otherwise(0)).alias("nulls"), F.sum(F.when(bad, 1).otherwise(0)).alias("out_of_range"))


def clip(p: Column) -> Column:
    """The other policy for p out of range."""
    return F.when(p.isNull() | F.isnan(p), None).otherwise(F.least(F.lit(1.0), F.greatest(F.lit(0.0), p)))


def survival(p: Column) -> tuple[Column, Column]:
    """Aggregates (ls, sure): the sum of log(1 - p) over unsure rows, and whether a sure one is there. Spark's log1p(-1) is null."""
    return F.coalesce(F.sum(F.when(p < 1, F.log1p(-p))), F.lit(0.0)), F.max(p >= 1)


def occurrence(ls: Column, sure: Column, m: int = 1) -> Column:
    """The probability that any of the rows exists, on the m-th derived stream."""
    return F.when(sure, F.lit(1.0)).otherwise(-F.expm1(ls * m))
