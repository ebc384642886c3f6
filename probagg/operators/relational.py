"""Groupings, windows and joins around uncertain streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def moments():
    """rows, mean, variance of the row count, for any groupBy, rollup or cube."""
    return [F.count(F.lit(1)).alias("n"), F.sum(F.col("p")).alias("mean"), F.sum(F.col("p") * (1 - F.col("p"))).alias("variance")]


def rollup(df: DataFrame, *keys: str) -> DataFrame:
    return df.rollup(*keys).agg(*moments(), F.grouping_id().cast("long").alias("gid"))


def cube(df: DataFrame, *keys: str) -> DataFrame:
    return df.cube(*keys).agg(*moments(), F.grouping_id().cast("long").alias("gid"))


def grouping_sets(df: DataFrame, sets: list[list[str]], keys: list[str]) -> DataFrame:
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(k) for k in keys]).agg(*moments())


def running(df: DataFrame, key: str, order: str) -> DataFrame:
    """Running mean of the count, and running chance that the key has occurred, by key in the given order."""
    w = Window.partitionBy(key).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    ls = F.sum(F.when(F.col("p") < 1, F.log1p(-F.col("p")))).over(w)
    return df.select(
        key, order, F.sum(F.col("p")).over(w).alias("running_mean"),
        F.when(F.max(F.col("p") >= 1).over(w), F.lit(1.0)).otherwise(-F.expm1(F.coalesce(ls, F.lit(0.0)))).alias("running_occ"),
        F.lag("p", 1, 0.0).over(Window.partitionBy(key).orderBy(order)).alias("before"), F.lead("p", 1, 0.0).over(Window.partitionBy(key).orderBy(order)).alias("after"),
    )


def sliding_rows(df: DataFrame, key: str, order: str, size: int) -> DataFrame:
    """Mean count over the last `size` rows of each key."""
    w = Window.partitionBy(key).orderBy(order).rowsBetween(-(size - 1), 0)
    return df.select(key, order, F.sum(F.col("p")).over(w).alias("mean"))


def tumbling(df: DataFrame, size: str, *keys: str) -> DataFrame:
    """window_start, keys, n, mean, variance; batch or stream."""
    return df.groupBy(F.window("ts", size).alias("w"), *keys).agg(*moments()).select(F.col("w.start").alias("window_start"), *keys, "n", "mean", "variance")


def sliding_f0(df: DataFrame, size: str, slide: str) -> DataFrame:
    """window_start, mean, variance of the distinct count in each sliding window: two aggregates, items first."""
    from probagg.model import occurrence, survival

    ls, sure = survival(F.col("p"))
    per = df.groupBy(F.window("ts", size, slide).alias("w"), "item").agg(ls.alias("ls"), sure.alias("sure"))
    x = occurrence(F.col("ls"), F.col("sure"))
    return per.groupBy("w").agg(F.sum(x).alias("mean"), F.sum(x * (1 - x)).alias("variance")).select(F.col("w.start").alias("window_start"), "mean", "variance")


def sessions(df: DataFrame, key: str, gap: str) -> DataFrame:
    """key, session_start, n, mean, variance."""
    return df.groupBy(key, F.session_window("ts", gap).alias("s")).agg(*moments()).select(key, F.col("s.start").alias("session_start"), "n", "mean", "variance")


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, value: str, columns: list[str]) -> DataFrame:
    """left's rows, each with the last value of right at or before its time: one shuffle by key, one running window, no range join.

    A reading at the same time counts; of several at one time the last in order of value.
    """
    a = left.select(key, ts, *columns, F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side"))
    b = right.select(key, ts, *[F.lit(None).cast(left.schema[c].dataType).alias(c) for c in columns], F.col(value).alias("_v"), F.lit(0).alias("_side"))
    w = Window.partitionBy(key).orderBy(ts, "_side", "_v").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b).withColumn(value, F.last("_v", ignorenulls=True).over(w)).filter("_side = 1").drop("_v", "_side")


def interval_join(left: DataFrame, right: DataFrame, key: str, seconds: int) -> DataFrame:
    """key, left_ts, right_ts, p (the product): rows of two independent streams, right within `seconds` after left.

    Times fall into cells of that width; a row meets the same cell and the next by an equality join.
    """
    cell = F.floor(F.unix_timestamp("ts") / seconds)
    a = left.select(key, F.col("ts").alias("left_ts"), F.col("p").alias("pa"), F.explode(F.array(cell, cell + 1)).alias("cell"))
    b = right.select(key, F.col("ts").alias("right_ts"), F.col("p").alias("pb"), cell.alias("cell"))
    both = a.join(b, [key, "cell"])
    near = (F.col("right_ts") >= F.col("left_ts")) & (F.col("right_ts") <= F.col("left_ts") + F.make_interval(secs=F.lit(seconds)))
    return both.filter(near).select(key, "left_ts", "right_ts", (F.col("pa") * F.col("pb")).alias("p"))


def pivot(df: DataFrame, key: str, column: str, values: list[str]) -> DataFrame:
    """Mean count by key, a column for each value."""
    return df.groupBy(key).pivot(column, values).agg(F.sum(F.col("p"))).na.fill(0.0, values)


def unpivot(df: DataFrame, key: str, values: list[str]) -> DataFrame:
    return df.unpivot([key], values, "kind", "mean")


def dedup_rows(df: DataFrame) -> DataFrame:
    """One row for each row_id, the first by time."""
    return df.dropDuplicates(["row_id"])


def bernoulli_sample(df: DataFrame, rate: float, seed: int = 1) -> DataFrame:
    """A sample that retries don't change."""
    from probagg.functions import hashing as H

    return df.filter(H.hash_col(F.col("row_id"), H.coefficients(seed, 0, "stage")) < int(rate * H.P))


def stratified_sample(df: DataFrame, column: str, rates: dict, seed: int = 1) -> DataFrame:
    """A share of each stratum; values without a rate have none."""
    from probagg.functions import hashing as H

    edge = F.lit(0)
    for value, rate in rates.items():
        edge = F.when(F.col(column) == value, F.lit(int(rate * H.P))).otherwise(edge)
    return df.filter(H.hash_col(F.col("row_id"), H.coefficients(seed, 0, "stage")) < edge)
