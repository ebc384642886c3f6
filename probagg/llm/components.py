"""Connected components of a graph of links, by alternating star contractions on DataFrames.

Each round points every node's larger neighbours at its least one, then its smaller ones; after O(log n) rounds the
graph is a set of stars. Rounds are written to the shared folder, so nothing is collected but a count and a checksum.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.llm.common import materialise


#: Far above the some 2 log2(nodes) rounds that are needed.
ROUNDS = 200


def components(links: DataFrame) -> DataFrame:
    """links (a, b) long -> (node, root): root is the least node of the component; nodes without links are absent."""
    stars = materialise(links.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    state = None
    for _ in range(ROUNDS):
        both = stars.unionByName(stars.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.explode(F.array(F.struct(F.col("a"), F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("x")).select("x.a", "x.b")
        stars = materialise(small.filter("a <> b").distinct())
        now = stars.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    else:
        raise RuntimeError(f"the components of the links were not found in {ROUNDS} rounds")
    return stars.select(F.col("a").alias("node"), F.col("b").alias("root"))
