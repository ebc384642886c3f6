"""Uncertain streams made of the given tables. Each p is an exact rational of a column, so that DuckDB repeats it."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from probagg.functions import hashing as H
from probagg.model import UncertainStream

LINE_KEY = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity"]
EVENT_TYPES = ["view", "click", "purchase", "signup", "error"]
ZIPF_ITEMS, ZIPF_SEED = 1000, 21

#: name -> SQL of item, p, row_id; the oracles' text and the definition in one place. {ts} rows carry ts too.
SQL = {
    "W1": f"SELECT l_partkey AS item, l_quantity / 50 AS p, {H.chain_sql(LINE_KEY)} AS row_id FROM lineitem",
    "W2": f"SELECT l_orderkey AS item, l_discount AS p, {H.chain_sql(LINE_KEY)} AS row_id FROM lineitem WHERE l_discount > 0",
    "W3": "SELECT o_custkey AS item, CASE o_orderstatus WHEN 'F' THEN 1.0 WHEN 'P' THEN 0.5 ELSE 0.25 END::DOUBLE AS p, o_orderkey AS row_id FROM orders",
    "W4": "SELECT user_id * 5 + CASE event_type WHEN 'view' THEN 0 WHEN 'click' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 ELSE 4 END AS item, "
    "least(value, 500) / 500 AS p, event_id AS row_id FROM events WHERE value > 0",
    "W8": "SELECT p_partkey AS item, p_size / 50.0::DOUBLE AS p, p_partkey AS row_id FROM part",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load(spark: SparkSession, sf_dir: str, name: str, row_id: bool = False) -> UncertainStream:
    """A workload by its name; without row_id its columns are not read."""
    key = lambda *c: H.chain([F.col(x) for x in c]) if row_id else None
    if name in ("W1", "W2", "W11", "W12"):
        rows = table(spark, sf_dir, "lineitem")
        if name in ("W2", "W11"):
            p = F.col("l_discount") * (1e-6 if name == "W11" else 1)
            return UncertainStream.of(rows.filter("l_discount > 0"), "l_orderkey", p, key(*LINE_KEY))
        return UncertainStream.of(rows, "l_partkey", F.col("l_quantity") / 50 if name == "W1" else F.lit(1.0), key(*LINE_KEY))
    if name == "W3":
        p = F.when(F.col("o_orderstatus") == "F", 1.0).when(F.col("o_orderstatus") == "P", 0.5).otherwise(0.25)
        return UncertainStream.of(table(spark, sf_dir, "orders"), "o_custkey", p, "o_orderkey" if row_id else None)
    if name == "W4":
        return events(table(spark, sf_dir, "events"), row_id)
    if name == "W8":
        return UncertainStream.of(table(spark, sf_dir, "part"), "p_partkey", F.col("p_size") / 50.0, "p_partkey" if row_id else None)
    if name == "W10":
        return toy(spark)
    raise KeyError(name)


def events(rows: DataFrame, row_id: bool = True, ts: bool = False) -> UncertainStream:
    """W4, of a batch or a streaming table of events."""
    code = F.lit(4)
    for i, kind in enumerate(EVENT_TYPES[:4]):
        code = F.when(F.col("event_type") == kind, i).otherwise(code)
    return UncertainStream.of(rows, F.col("user_id") * 5 + code, F.least("value", F.lit(500.0)) / 500, "event_id" if row_id else None, "ts" if ts else None)


#: code, event type and item of the rows of `outcomes`; items are met by two rows, as in the running example.
OUTCOMES = ((0, "view", 1), (1, "click", 1), (2, "purchase", 2), (3, "signup", 2), (4, "error", 3))
OUTCOMES_SQL = (
    "SELECT t.code, t.item, e.p FROM (SELECT event_type, avg(CASE WHEN value >= 50 THEN 1.0 ELSE 0.0 END::DOUBLE) AS p FROM events WHERE value IS NOT NULL GROUP BY event_type) e "
    f"JOIN (VALUES {', '.join(map(str, OUTCOMES))}) AS t(code, kind, item) ON e.event_type = t.kind"
)


def outcomes(spark: SparkSession, sf_dir: str) -> UncertainStream:
    """A row for each type of events, few enough to enumerate: p is the share of its events with a value of 50 or more."""
    share = table(spark, sf_dir, "events").filter("value IS NOT NULL").groupBy("event_type").agg(F.avg((F.col("value") >= 50).cast("double")).alias("p"))
    kinds = spark.createDataFrame(list(OUTCOMES), "code long, event_type string, item long")
    return UncertainStream.of(share.join(F.broadcast(kinds), "event_type"), "item", "p", "code")


def toy(spark: SparkSession) -> UncertainStream:
    """W10, the running example: x with 1/2, y with 1/4 and 1/3."""
    return UncertainStream.of(spark.createDataFrame([(1, 0.5, 1), (2, 0.25, 2), (2, 1 / 3, 3)], "item long, p double, row_id long"), "item", "p", "row_id")


@functools.lru_cache(maxsize=32)
def zipf_cuts(z: float, items: int = ZIPF_ITEMS) -> list[int]:
    """Upper ends of the items' shares of [0, P): integers, so that engines agree."""
    weights = [i**-z for i in range(1, items + 1)]
    total, out, run = sum(weights), [], 0.0
    for w in weights:
        run += w
        out.append(int(H.P * (run / total)))
    out[-1] = H.P
    return out


def zipf_of(ids: DataFrame, z: float, items: int = ZIPF_ITEMS, seed: int = ZIPF_SEED) -> UncertainStream:
    """W5: an item by Zipf's law and a uniform p in (0, 1] for each row_id; a range lookup in a table of `items` rows."""
    spark = ids.sparkSession
    cuts = zipf_cuts(z, items)
    ranks = spark.createDataFrame([(r, lo, hi) for r, (lo, hi) in enumerate(zip([0, *cuts], cuts), 1) if lo < hi], "rank long, lo long, hi long")
    drawn = ids.select("row_id", H.hash_col(F.col("row_id"), H.coefficients(seed, 0, "zipf")).alias("u"), H.unit(H.hash_col(F.col("row_id"), H.coefficients(seed, 0, "prob"))).alias("p"))
    # a hash join on the coarse part of the range keeps the lookup from testing every rank
    coarse = 1 << 22
    wide = ranks.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / coarse), F.floor((F.col("hi") - 1) / coarse))))
    hit = drawn.withColumn("cell", F.floor(F.col("u") / coarse)).join(F.broadcast(wide), "cell").filter("lo <= u AND u < hi")
    return UncertainStream.of(hit, "rank", "p", "row_id")


def zipf_large(ids: DataFrame, z: float, items: int, seed: int = ZIPF_SEED) -> UncertainStream:
    """The same draws as zipf_of for a large number of items: a binary search in their ends by vectors. Chances are those of ids, if it has p."""
    given = "p" in ids.columns

    def run(batches):
        import numpy as np
        import pandas as pd

        ends = np.array(zipf_cuts(z, items))
        for b in batches:
            x = b["row_id"].to_numpy()
            item = np.searchsorted(ends, H.hash_np(x, H.coefficients(seed, 0, "zipf")), side="right") + 1
            p = b["p"].to_numpy() if given else (H.hash_np(x, H.coefficients(seed, 0, "prob")) + 1) / float(H.P)
            yield pd.DataFrame({"item": item, "p": p, "row_id": x})

    return UncertainStream.of(ids.select("row_id", *["p"] * given).mapInPandas(run, "item long, p double, row_id long"), "item", "p", "row_id")


def zipf(spark: SparkSession, sf_dir: str, z: float, source: str = "orders", items: int = ZIPF_ITEMS) -> UncertainStream:
    key = {"orders": "o_orderkey", "events": "event_id"}[source]
    return zipf_of(table(spark, sf_dir, source).select(F.col(key).alias("row_id")), z, items)


def zipf_sql(z: float, source: str = "orders", items: int = ZIPF_ITEMS, seed: int = ZIPF_SEED) -> str:
    key = {"orders": "o_orderkey", "events": "event_id"}[source]
    cuts = zipf_cuts(z, items)
    ranks = ", ".join(str((r, lo, hi)) for r, (lo, hi) in enumerate(zip([0, *cuts], cuts), 1) if lo < hi)
    u, v = (H.hash_sql(key, H.coefficients(seed, 0, role)) for role in ("zipf", "prob"))
    return (
        f"SELECT rank::BIGINT AS item, p, row_id FROM (SELECT {key} AS row_id, {u} AS u, (({v}) + 1) / {H.P}.0::DOUBLE AS p FROM {source}) d "
        f"JOIN (VALUES {ranks}) AS t(rank, lo, hi) ON lo <= u AND u < hi"
    )


def words_linkage(spark: SparkSession, sf_dir: str, words: int = 4) -> UncertainStream:
    """W6: documents against benchmark items; p is the share of the item's word shingles that the document has.

    The items are a query set, small beside the documents; the join is on shingles, with the pair's count as the match.
    """
    def shingles(df: DataFrame, key: str) -> DataFrame:
        w = F.split(F.trim(F.lower("text")), r"\s+")
        step = df.select(key, w.alias("w")).filter(F.size("w") >= words)
        grams = F.transform(F.sequence(F.lit(0), F.size("w") - words), lambda i: F.xxhash64(*[F.get("w", i + j) for j in range(words)]))
        return step.select(key, F.explode(F.array_distinct(grams)).alias("g"))

    # texts are dealt out by key first: a file of one row group is one task's work otherwise
    spread = max(8, spark.sparkContext.defaultParallelism)
    items = shingles(table(spark, sf_dir, "benchmark"), "item_id")
    sizes = items.groupBy("item_id").agg(F.count(F.lit(1)).alias("n"))
    docs = shingles(table(spark, sf_dir, "documents").select("doc_id", "text").repartition(spread, "doc_id"), "doc_id")
    pairs = docs.join(items, "g").groupBy("doc_id", "item_id").agg(F.count(F.lit(1)).alias("c")).join(sizes, "item_id")
    return UncertainStream.of(pairs, "doc_id", F.col("c") / F.col("n"), H.chain([F.col("doc_id"), F.col("item_id")]))


def cosine_linkage(spark: SparkSession, sf_dir: str, least: float = 0.2, block: int = 500) -> UncertainStream:
    """W7: pairs of embeddings with cosine > least; item is the lower id. All rows against all.

    Rows are dealt into blocks of about `block`; each two blocks are one group, compared by one matrix product.
    """
    import numpy as np
    import pandas as pd

    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    blocks = max(1, -(-rows.count() // block))
    own = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")
    dealt = rows.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    dealt = dealt.withColumn("i", F.least("own", "other")).withColumn("j", F.greatest("own", "other"))

    def near(g: pd.DataFrame) -> pd.DataFrame:
        x, y = g[g["own"] == g["i"].iloc[0]], g[g["own"] == g["j"].iloc[0]]
        if not len(x) or not len(y):
            return pd.DataFrame({"a": [], "b": [], "p": []}).astype({"a": "int64", "b": "int64", "p": "float64"})
        c = np.stack(x["embedding"].to_numpy()).astype(np.float64) @ np.stack(y["embedding"].to_numpy()).astype(np.float64).T
        a, b = x["vec_id"].to_numpy()[:, None], y["vec_id"].to_numpy()[None, :]
        hit = (c > least) & ((a < b) if g["i"].iloc[0] == g["j"].iloc[0] else (a != b))
        return pd.DataFrame({"a": np.minimum(a, b)[hit], "b": np.maximum(a, b)[hit], "p": np.minimum(1.0, c[hit])})

    pairs = dealt.groupBy("i", "j").applyInPandas(near, "a long, b long, p double")
    return UncertainStream.of(pairs, "a", "p", H.chain([F.col("a"), F.col("b")]))
