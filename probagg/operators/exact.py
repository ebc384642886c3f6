"""Exact moments. Worlds are never made: by independence everything is a sum over items of polynomials of sums of p.

Each function returns a lazy one-row DataFrame (or one row a group, where `by` names columns) and costs one shuffle of
at most items x partitions partial rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.functions import cumulants as C
from probagg.model import UncertainStream, occurrence, survival


def item_stats(us: UncertainStream, order: int = 4, by: tuple[str, ...] = ()) -> DataFrame:
    """by, item, n, k1..k_order (cumulants of the item's frequency), ls, sure."""
    p = F.col("p")
    ls, sure = survival(p)
    return us.df.groupBy(*by, "item").agg(
        F.count(F.lit(1)).alias("n"), *[F.sum(C.bernoulli_col(k, p)).alias(f"k{k}") for k in range(1, order + 1)], ls.alias("ls"), sure.alias("sure")
    )


def _group(df: DataFrame, by):
    return df.groupBy(*by) if by else df.groupBy()


def _stepwise(df: DataFrame, kappa: list[str], into: str, form) -> DataFrame:
    """Adds into1.. of cumulant columns one at a time, so that no expression is written out twice."""
    names: list = []
    for m in range(1, len(kappa) + 1):
        made = form([F.col(k) for k in kappa[:m]], names, m)
        df = df.withColumn(f"{into}{m}", made)
        names.append(F.col(f"{into}{m}"))
    return df


def _raw(kappa, before, m):
    from math import comb

    total = kappa[m - 1]
    for i in range(1, m):
        total = total + comb(m - 1, i - 1) * kappa[i - 1] * before[m - i - 1]
    return total


def _cumulant(raw, before, m):
    from math import comb

    total = raw[m - 1]
    for i in range(1, m):
        total = total - comb(m - 1, i - 1) * before[i - 1] * raw[m - i - 1]
    return total


def _central(df: DataFrame, kappa: list[str], names: list[str]) -> DataFrame:
    """Adds central moments 2..n of the cumulant columns under the given names."""
    from math import comb

    done = {0: F.lit(1.0), 1: F.lit(0.0)}
    for m in range(2, len(kappa) + 1):
        total = F.col(kappa[m - 1])
        for i in range(2, m - 1):
            total = total + comb(m - 1, i - 1) * F.col(kappa[i - 1]) * done[m - i]
        df = df.withColumn(names[m - 2], total)
        done[m] = F.col(names[m - 2])
    return df


# ---------------------------------------------------------------- row count


def f1_moments(us: UncertainStream, by: tuple[str, ...] = ()) -> DataFrame:
    """mean, variance of the number of rows: two counters."""
    p = F.col("p")
    zero = F.lit(0.0)
    cols = [F.coalesce(F.sum(p), zero).alias("mean")]
    if us.independent:
        cols.append(F.coalesce(F.sum(p * (1 - p)), zero).alias("variance"))
    return _group(us.df, by).agg(*cols)


def f1_central_moments(us: UncertainStream, order: int = 6, by: tuple[str, ...] = ()) -> DataFrame:
    """mean, c2..c_order (central moments) and k2..k_order (cumulants): k sums in one pass."""
    us.need_independent("a central moment")
    p = F.col("p")
    sums = _group(us.df, by).agg(*[F.coalesce(F.sum(C.bernoulli_col(k, p)), F.lit(0.0)).alias(f"k{k}") for k in range(1, order + 1)])
    return _central(sums, [f"k{k}" for k in range(1, order + 1)], [f"c{k}" for k in range(2, order + 1)]).withColumnRenamed("k1", "mean")


def point_frequency(us: UncertainStream, item: int) -> DataFrame:
    """mean, variance of one item's frequency; the filter reaches the scan."""
    return f1_moments(us.filter(F.col("item") == item))


# ---------------------------------------------------------------- distinct count


def occurrence_probability(us: UncertainStream, m: int = 1, by: tuple[str, ...] = ()) -> DataFrame:
    """by, item, occ: the chance that the item is there at all; also the duplicate-eliminating projection."""
    ls, sure = survival(F.col("p"))
    return us.df.groupBy(*by, "item").agg(ls.alias("ls"), sure.alias("sure")).select(*by, "item", occurrence(F.col("ls"), F.col("sure"), m).alias("occ"))


def f0_exact(us: UncertainStream, by: tuple[str, ...] = ()) -> DataFrame:
    """mean, variance of the number of distinct items."""
    us.need_independent("the distinct count")
    zero, x = F.lit(0.0), F.col("occ")
    return _group(occurrence_probability(us, by=by), by).agg(F.coalesce(F.sum(x), zero).alias("mean"), F.coalesce(F.sum(x * (1 - x)), zero).alias("variance"))


def f0_central_moments(us: UncertainStream, order: int = 4) -> DataFrame:
    """mean, c2..c_order of the number of distinct items."""
    us.need_independent("a central moment")
    x = F.col("occ")
    sums = occurrence_probability(us).agg(*[F.coalesce(F.sum(C.bernoulli_col(k, x)), F.lit(0.0)).alias(f"k{k}") for k in range(1, order + 1)])
    out = _central(sums, [f"k{k}" for k in range(1, order + 1)], [f"c{k}" for k in range(2, order + 1)])
    return out.select(F.col("k1").alias("mean"), *[f"c{k}" for k in range(2, order + 1)])


def f0_derived_means(us: UncertainStream, orders: list[int]) -> DataFrame:
    """m, mean: the expected distinct count on the derived streams."""
    ls, sure = survival(F.col("p"))
    per = us.df.groupBy("item").agg(ls.alias("ls"), sure.alias("sure"))
    sums = per.agg(*[F.sum(occurrence(F.col("ls"), F.col("sure"), m)).alias(f"e{m}") for m in orders])
    return sums.select(F.explode(F.array(*[F.struct(F.lit(m).alias("m"), F.col(f"e{m}").alias("mean")) for m in orders])).alias("x")).select("x.*")


def f0_ignore_p(us: UncertainStream) -> DataFrame:
    """The count of all items that are listed, however unlikely; and Spark's approximate one."""
    return us.df.agg(F.countDistinct("item").alias("listed"), F.approx_count_distinct("item").alias("listed_approx"))


# ---------------------------------------------------------------- self-join size and higher moments


def f2_exact(us: UncertainStream, by: tuple[str, ...] = ()) -> DataFrame:
    """mean, variance of the self-join size, from four sums an item."""
    us.need_independent("the self-join size")
    k1, k2, k3, k4 = (F.col(f"k{i}") for i in range(1, 5))
    zero = F.lit(0.0)
    return _group(item_stats(us, 4, by), by).agg(
        F.coalesce(F.sum(k2 + k1 * k1), zero).alias("mean"),
        F.coalesce(F.sum(k4 + 4 * k3 * k1 + 2 * k2 * k2 + 4 * k1 * k1 * k2), zero).alias("variance"),
    )


def fk_moments(us: UncertainStream, k: int, order: int = 2) -> DataFrame:
    """mean, c2..c_order of the k-th frequency moment, any k >= 1: an item's moments from its cumulants."""
    us.need_independent("a frequency moment")
    n = k * order
    per = _stepwise(item_stats(us, n), [f"k{i}" for i in range(1, n + 1)], "m", _raw)
    per = per.select(*[F.col(f"m{k * j}").alias(f"r{j}") for j in range(1, order + 1)])
    per = _stepwise(per, [f"r{j}" for j in range(1, order + 1)], "q", _cumulant)
    sums = per.agg(*[F.coalesce(F.sum(f"q{j}"), F.lit(0.0)).alias(f"q{j}") for j in range(1, order + 1)])
    out = _central(sums, [f"q{j}" for j in range(1, order + 1)], [f"c{j}" for j in range(2, order + 1)])
    return out.select(F.col("q1").alias("mean"), *[f"c{j}" for j in range(2, order + 1)])


def fractional_moment(us: UncertainStream, k: int) -> DataFrame:
    """value: the sum of k-th powers of the items' total weights (p as a weight)."""
    return us.df.groupBy("item").agg(F.sum("p").alias("v")).agg(F.coalesce(F.sum(F.pow("v", F.lit(k))), F.lit(0.0)).alias("value"))


def f2_ratio(us: UncertainStream) -> DataFrame:
    """mean, variance, ratio of the variance to mean^1.5 (bounded by a constant)."""
    return f2_exact(us).withColumn("ratio", F.col("variance") / F.pow("mean", F.lit(1.5)))


def frequency_moment(df: DataFrame, k: int, item: str = "item") -> DataFrame:
    """value: the k-th frequency moment of a deterministic stream; an absent item has no row, so 0^0 never arises."""
    if k == 0:
        return df.agg(F.countDistinct(item).cast("double").alias("value"))
    if k == 1:
        return df.agg(F.count(item).cast("double").alias("value"))
    return df.filter(F.col(item).isNotNull()).groupBy(item).count().agg(F.coalesce(F.sum(F.pow("count", F.lit(k))), F.lit(0.0)).alias("value"))


# ---------------------------------------------------------------- joins


def join_size_exact(a: UncertainStream, b: UncertainStream) -> DataFrame:
    """mean, variance of the join size of two independent streams: both sides are added up by item first, never joined raw."""
    side = lambda us, x: us.df.groupBy("item").agg(F.sum("p").alias(f"{x}1"), F.sum(F.col("p") * (1 - F.col("p"))).alias(f"{x}2"))
    both = side(a, "a").join(side(b, "b"), "item")
    a1, a2, b1, b2 = (F.col(c) for c in ("a1", "a2", "b1", "b2"))
    zero = F.lit(0.0)
    return both.agg(
        F.coalesce(F.sum(a1 * b1), zero).alias("mean"),
        F.coalesce(F.sum((a2 + a1 * a1) * (b2 + b1 * b1) - a1 * a1 * b1 * b1), zero).alias("variance"),
    )


def self_join_gap(us: UncertainStream) -> DataFrame:
    """self_join, independent_join, gap: a stream with itself against two independent copies; the gap is the variance of the count."""
    per = us.df.groupBy("item").agg(F.sum("p").alias("v"), F.sum(F.col("p") * (1 - F.col("p"))).alias("w"))
    v, w = F.col("v"), F.col("w")
    return per.agg(F.sum(v * v + w).alias("self_join"), F.sum(v * v).alias("independent_join"), F.sum(w).alias("gap"))
