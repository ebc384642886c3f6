"""Set operations on the items of independent uncertain streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.model import UncertainStream
from probagg.operators.exact import occurrence_probability


def pair(a: UncertainStream, b: UncertainStream) -> DataFrame:
    """item, pa, pb: the items' occurrence probabilities, zero where absent."""
    x = occurrence_probability(a).withColumnRenamed("occ", "pa")
    y = occurrence_probability(b).withColumnRenamed("occ", "pb")
    zero = F.lit(0.0)
    return x.join(y, "item", "full_outer").select("item", F.coalesce("pa", zero).alias("pa"), F.coalesce("pb", zero).alias("pb"))


def union(a, b) -> DataFrame:
    return pair(a, b).select("item", F.expr("1 - (1 - pa) * (1 - pb)").alias("occ"))


def intersection(a, b) -> DataFrame:
    return pair(a, b).filter("pa > 0 AND pb > 0").select("item", F.expr("pa * pb").alias("occ"))


def difference(a, b) -> DataFrame:
    return pair(a, b).filter("pa > 0").select("item", F.expr("pa * (1 - pb)").alias("occ"))


def expected_sizes(a, b) -> DataFrame:
    """union_size, intersection_size, difference_size, jaccard (the ratio of expectations)."""
    sums = pair(a, b).agg(
        F.sum(F.expr("1 - (1 - pa) * (1 - pb)")).alias("union_size"), F.sum(F.expr("pa * pb")).alias("intersection_size"), F.sum(F.expr("pa * (1 - pb)")).alias("difference_size")
    )
    return sums.withColumn("jaccard", F.col("intersection_size") / F.col("union_size"))


def semi(a: UncertainStream, b: UncertainStream) -> UncertainStream:
    """Rows of a whose item is listed in b at all."""
    return UncertainStream(a.df.join(b.df.select("item"), "item", "left_semi"), a.independent, a.semantics)


def anti(a: UncertainStream, b: UncertainStream) -> UncertainStream:
    return UncertainStream(a.df.join(b.df.select("item"), "item", "left_anti"), a.independent, a.semantics)
