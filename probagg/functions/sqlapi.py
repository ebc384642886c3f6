"""SQL functions: temporary functions whose bodies Catalyst inlines, table functions, and a grouped sketch aggregate."""


from collections.abc import Iterator
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from probagg.functions import cumulants as C
from probagg.functions import hashing as H
from probagg.model import UncertainStream


def register(spark: SparkSession, orders: int = 6) -> None:
    """occurrence_prob(ls, sure, m), log_survival(p), bernoulli_cumulant_k(p) for k up to `orders`, and the table function worlds(item, p, row_id, s)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION log_survival(p DOUBLE) RETURNS DOUBLE RETURN CASE WHEN p < 1 THEN ln(1 - p) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION occurrence_prob(ls DOUBLE, sure BOOLEAN, m INT) RETURNS DOUBLE RETURN CASE WHEN sure THEN 1D ELSE -expm1(coalesce(ls, 0D) * m) END")
    for k in range(1, orders + 1):
        body = " + ".join(f"({c}) * power(p, {i})" for i, c in enumerate(C.bernoulli(k)) if c)
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION bernoulli_cumulant_{k}(p DOUBLE) RETURNS DOUBLE RETURN {body}")
    spark.udtf.register("worlds", worlds_udtf())


def worlds_udtf(seed: int = 1):
    """worlds(item, p, row_id, s): the worlds, of s, in which a row exists; the sampler's coins."""

    @F.udtf(returnType="world int, item long")
    class Worlds:
        def eval(self, item: int, p: float, row_id: int, s: int) -> Iterator[tuple[int, int]]:
            for j in range(s):
                if H.alive_int(row_id, p, j, seed):
                    yield j, item

    return Worlds


def sketch_cells_udtf():
    """sketch_cells(packed, levels): (copy, level, ls) of a sketch kept as one array."""

    @F.udtf(returnType="copy int, level int, ls double")
    class Cells:
        def eval(self, packed: list, levels: int) -> Iterator[tuple[int, int, float]]:
            for i, v in enumerate(packed):
                if v:
                    yield i // (levels + 1), i % (levels + 1), v

    return Cells


def occ_sketch_agg(copies: int, levels: int = 31, seed: int = 1):
    """A grouped aggregate (item, p) -> packed array of log-survivals by copy and level; -inf stands for a sure row."""
    import numpy as np
    import pandas as pd

    from probagg.operators.worlds import levels_of

    @F.pandas_udf("array<double>")
    def agg(item: pd.Series, p: pd.Series) -> Any:
        out = np.zeros((copies, levels + 1))
        with np.errstate(divide="ignore"):
            ls = np.log1p(-p.to_numpy())
        for c in range(copies):
            np.add.at(out[c], levels_of(H.hash_np(item.to_numpy(), H.coefficients(seed, c, "level")), levels), ls)
        return out.ravel().tolist()

    return agg


def occurrence_and_third_cumulant(us: UncertainStream) -> DataFrame:
    """item, occ, k3, written in SQL."""
    spark = us.df.sparkSession
    register(spark)
    us.df.createOrReplaceTempView("uncertain")
    return spark.sql(
        "SELECT item, occurrence_prob(sum(log_survival(p)), max(p >= 1), 1) AS occ, sum(bernoulli_cumulant_3(p)) AS k3 FROM uncertain GROUP BY item"
    )
