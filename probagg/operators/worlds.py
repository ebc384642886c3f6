"""Possible worlds: enumeration for a few rows, and the world sampler, the general estimator by sampled worlds.

Coins are hashes of (row_id, world), so a retried task draws the same worlds. The sampler's row work is vectorised: a
batch becomes a matrix of coins, and leaves the task as partial sums of the inner estimator's size. Merging is a
groupBy on built-in aggregates, with bit_or for bitmaps of 62 worlds a word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.functions import hashing as H
from probagg.model import UncertainStream

WORD = 62
ROWS = 1 << 14
FM_FACTOR = 0.77351


# ---------------------------------------------------------------- enumeration


def enumerate_worlds(us: UncertainStream, max_rows: int = 20) -> DataFrame:
    """items (sorted array), pr: all worlds, equal bags merged. 2^rows worlds, so at most max_rows rows."""
    us.need_independent("enumeration")
    n = us.df.count()
    if n > max_rows:
        raise ValueError(f"{n} rows make 2^{n} worlds; at most {max_rows} rows are enumerated")
    spark = us.df.sparkSession
    rows = [(i, r.item, r.p) for i, r in enumerate(us.df.collect())]
    worlds = spark.range(1 << n).withColumnRenamed("id", "mask")
    if not rows:
        return worlds.select(F.array().cast("array<long>").alias("items"), F.lit(1.0).alias("pr"))
    in_ = lambda i: F.shiftright("mask", i).bitwiseAND(1) == 1
    pr = F.lit(1.0)
    items = []
    for i, item, p in rows:
        pr = pr * F.when(in_(i), F.lit(p)).otherwise(F.lit(1 - p))
        items.append(F.when(in_(i), F.lit(item).cast("long")))
    bag = F.array_sort(F.array_compact(F.array(*items)))
    return worlds.select(bag.alias("items"), pr.alias("pr")).groupBy("items").agg(F.sum("pr").alias("pr"))


def aggregate_of(name: str):
    """A deterministic aggregate of an array of items, as a Column function: f0, f1, f2, f3 ..."""
    k = int(name[1:])
    if k == 0:
        return lambda items: F.size(F.array_distinct(items)).cast("double")
    if k == 1:
        return lambda items: F.size(items).cast("double")
    return lambda items: F.aggregate(
        F.transform(F.array_distinct(items), lambda x: F.pow(F.size(F.filter(items, lambda y: y == x)).cast("double"), F.lit(k))), F.lit(0.0), lambda a, b: a + b
    )


def naive_moments(us: UncertainStream, aggregate: str, order: int = 4, max_rows: int = 20) -> DataFrame:
    """mean, c2..c_order of any aggregate, by all worlds: the baseline of baselines."""
    worlds = enumerate_worlds(us, max_rows).select("pr", aggregate_of(aggregate)(F.col("items")).alias("f"))
    mean = worlds.agg(F.sum(F.col("pr") * F.col("f")).alias("mean"))
    apart = worlds.crossJoin(F.broadcast(mean)).withColumn("d", F.col("f") - F.col("mean"))  # one row beside 2^rows
    return apart.agg(F.first("mean").alias("mean"), *[F.sum(F.col("pr") * F.pow("d", F.lit(i))).alias(f"c{i}") for i in range(2, order + 1)])


# ---------------------------------------------------------------- coins


def coin(row_id, p, world: int, seed: int, family: str = "portable"):
    """Whether a row exists in a world; a sure one always does."""
    if family != "portable":
        return H.family_col(row_id, seed, world, "coin", family) < p * float(H.SIZES[family])
    return H.alive(*(H.hash_col(row_id, H.coefficients(seed, world, r)) for r in ("coin", "coin2")), p)


def ground(us: UncertainStream, s: int = 1, seed: int = 1) -> DataFrame:
    """world, item, row_id of the rows that exist in each of s worlds."""
    us.need_independent("grounding")
    rows = us.df.crossJoin(F.broadcast(H.coins(us.df.sparkSession, seed, s)))  # s rows of coefficients
    digits = [H.hash_col(F.col("row_id"), [F.col(x) for x in names]) for names in ("abcd", "efgh")]
    return rows.filter(H.alive(*digits, F.col("p"))).select("world", "item", "row_id")


def levels_of(h: np.ndarray, levels: int) -> np.ndarray:
    return np.minimum(levels, np.where(h == 0, levels, np.bitwise_count((h & -h) - 1) + 1)).astype(np.int64)


def _words(alive: np.ndarray) -> np.ndarray:
    """Rows x words of 62 worlds each."""
    n = -(-alive.shape[1] // WORD)
    out = np.zeros((len(alive), n), np.int64)
    for j in range(alive.shape[1]):
        out[:, j // WORD] |= alive[:, j].astype(np.int64) << (j % WORD)
    return out


def _sum_by(place: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places, ascending; the sum of the rows at each, as 64-bit integers)."""
    order = np.argsort(place, kind="stable")
    place = place[order]
    first = np.flatnonzero(np.concatenate([[True], place[1:] != place[:-1]])) if len(place) else np.empty(0, np.int64)
    return place[first], np.add.reduceat(rows[order], first, axis=0, dtype=np.int64) if len(first) else np.empty((0, rows.shape[1]), np.int64)


def _batches(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for b in batches:
        for at in range(0, len(b), ROWS):
            yield b.iloc[at : at + ROWS]


# ---------------------------------------------------------------- inner estimators


def _spread(df: DataFrame, s: int) -> DataFrame:
    """(..., word, mask) -> (..., world) with the bit as `bit`."""
    j = F.explode(F.sequence(F.lit(0), F.lit(WORD - 1)))
    keep = [c for c in df.columns if c not in ("word", "mask")]
    wide = df.select(*keep, "word", "mask", j.alias("j"))
    return wide.select(*keep, (F.col("word") * WORD + F.col("j")).cast("int").alias("world"), F.expr("shiftright(mask, j) & 1").cast("int").alias("bit")).filter(F.col("world") < s)


def _all_worlds(df: DataFrame, s: int, value: str) -> DataFrame:
    """Worlds that left no trace count as zero."""
    worlds = df.sparkSession.range(s).select(F.col("id").cast("int").alias("world"))
    return worlds.join(df, "world", "left").select("world", F.coalesce(value, F.lit(0.0)).cast("double").alias("f"))


def per_world(us: UncertainStream, aggregate: str = "f1", s: int = 62, inner: str = "exact", seed: int = 1, copies: int = 32, levels: int = 31, rows: int = 5, buckets: int = 64, family: str = "portable") -> DataFrame:
    """world, f: the aggregate's deterministic estimate on each of s worlds.

    f1: exact. f0: exact, fm (bitmaps, lowest-zero rule over `copies`), fm_highest, hll. f2: exact, tow (rows x buckets).
    family="xx64" takes 64-bit hashes for coins and inner estimators.
    """
    us.need_independent("the world sampler")
    df = us.df.select("item", "p", "row_id")
    if aggregate == "f1":

        def count(batches):
            total = np.zeros(s, np.int64)
            for b in _batches(batches):
                total += H.coin_matrix(b["row_id"].to_numpy(), b["p"].to_numpy(), s, seed, family).sum(axis=0)
            yield pd.DataFrame({"world": np.arange(s, dtype=np.int32), "n": total})

        sums = df.mapInPandas(count, "world int, n long").groupBy("world").agg(F.sum("n").cast("double").alias("v"))
        return _all_worlds(sums, s, "v")
    if aggregate == "f0" and inner == "hll":
        one = df.agg(*[F.approx_count_distinct(F.when(coin(F.col("row_id"), F.col("p"), j, seed, family), F.col("item"))).cast("double").alias(f"w{j}") for j in range(s)])
        return one.select(F.posexplode(F.array(*[F.col(f"w{j}") for j in range(s)])).alias("world", "f"))
    if aggregate == "f0" and inner == "exact":

        def seen(batches):
            for b in _batches(batches):
                w = _words(H.coin_matrix(b["row_id"].to_numpy(), b["p"].to_numpy(), s, seed, family))
                items, at = np.unique(b["item"].to_numpy(), return_inverse=True)
                out = np.zeros((len(items), w.shape[1]), np.int64)
                np.bitwise_or.at(out, at, w)
                i, k = np.nonzero(out)
                yield pd.DataFrame({"item": items[i], "word": k.astype(np.int32), "mask": out[i, k]})

        merged = df.mapInPandas(seen, "item long, word int, mask long").groupBy("item", "word").agg(F.bit_or("mask").alias("mask"))
        # 62 sums a word in one aggregate, rather than a row for each item and world
        sums = merged.groupBy("word").agg(*[F.sum(F.expr(f"shiftright(mask, {j}) & 1")).alias(f"b{j}") for j in range(WORD)])
        flat = sums.select("word", F.posexplode(F.array(*[F.col(f"b{j}") for j in range(WORD)])).alias("j", "v"))
        return _all_worlds(flat.select((F.col("word") * WORD + F.col("j")).cast("int").alias("world"), F.col("v").cast("double").alias("v")), s, "v")
    if aggregate == "f0" and inner in ("fm", "fm_highest"):
        def bitmaps(batches):
            n_words = -(-s // WORD)
            out = np.zeros((copies, levels + 1, n_words), np.int64)
            for b in _batches(batches):
                w = _words(H.coin_matrix(b["row_id"].to_numpy(), b["p"].to_numpy(), s, seed, family))
                items, at = np.unique(b["item"].to_numpy(), return_inverse=True)
                own = np.zeros((len(items), n_words), np.int64)
                np.bitwise_or.at(own, at, w)
                hashed = H.Hasher(items, seed, family)
                for c in range(copies):
                    np.bitwise_or.at(out[c], levels_of(hashed(c, "level"), levels), own)
            c, level, k = np.nonzero(out)
            yield pd.DataFrame({"copy": c.astype(np.int32), "level": level.astype(np.int32), "word": k.astype(np.int32), "mask": out[c, level, k]})

        cells = df.mapInPandas(bitmaps, "copy int, level int, word int, mask long").groupBy("copy", "level", "word").agg(F.bit_or("mask").alias("mask"))
        bits = _spread(cells, s).filter("bit = 1")
        if inner == "fm_highest":
            top = bits.groupBy("copy", "world").agg(F.max("level").alias("top"))
            return _all_worlds(top.groupBy("world").agg((F.sum(F.pow(F.lit(2.0), F.col("top"))) / copies).alias("v")), s, "v")
        maps = bits.groupBy("copy", "world").agg(F.bit_or(F.expr("shiftleft(1L, level - 1)")).alias("m"))
        zero = F.expr("bit_count((~m & (m + 1)) - 1)")  # trailing ones
        return _all_worlds(maps.groupBy("world").agg((F.pow(F.lit(2.0), F.sum(zero) / copies) / FM_FACTOR).alias("v")), s, "v")
    if aggregate == "f2" and inner == "exact":

        def counts(batches):
            for b in _batches(batches):
                items, at = np.unique(b["item"].to_numpy(), return_inverse=True)
                own = np.zeros((len(items), s), np.int64)
                np.add.at(own, at, H.coin_matrix(b["row_id"].to_numpy(), b["p"].to_numpy(), s, seed, family))
                seen = own.any(axis=1)
                yield pd.DataFrame({"item": items[seen], "n": list(own[seen])})

        # one row an item with its counts in all worlds, rather than a row for each row and world
        sums = df.mapInPandas(counts, "item long, n array<long>").groupBy("item").agg(*[F.sum(F.get("n", F.lit(j))).alias(f"n{j}") for j in range(s)])
        flat = sums.agg(*[F.sum(F.col(f"n{j}") * F.col(f"n{j}")).cast("double").alias(f"n{j}") for j in range(s)])
        return _all_worlds(flat.select(F.posexplode(F.array(*[F.col(f"n{j}") for j in range(s)])).alias("world", "v")), s, "v")
    if aggregate == "f2" and inner == "tow":
        def counters(batches):
            out = np.zeros((rows, buckets, s))
            for b in _batches(batches):
                alive = H.coin_matrix(b["row_id"].to_numpy(), b["p"].to_numpy(), s, seed, family)
                x = b["item"].to_numpy()
                items, at = np.unique(x, return_inverse=True)
                own = _sum_by(at, alive)[1]
                hashed = H.Hasher(items, seed, family)
                for r in range(rows):
                    sign = 1 - 2 * (hashed(r, "sign") & 1)
                    place, sums = _sum_by((hashed(r, "bucket") >> 1) % buckets, own * sign[:, None])
                    out[r, place] += sums
            r, k, w = np.nonzero(out)
            yield pd.DataFrame({"row": r.astype(np.int32), "bucket": k.astype(np.int32), "world": w.astype(np.int32), "v": out[r, k, w]})

        cells = df.mapInPandas(counters, "row int, bucket int, world int, v double").groupBy("row", "bucket", "world").agg(F.sum("v").alias("v"))
        each = cells.groupBy("world", "row").agg(F.sum(F.col("v") * F.col("v")).alias("x"))
        return _all_worlds(each.groupBy("world").agg(F.median("x").alias("v")), s, "v")
    raise ValueError(f"no inner estimator {inner} for {aggregate}")


def summarise(worlds: DataFrame, repeats: int = 1) -> DataFrame:
    """mean, var_printed, var_bessel over the worlds; medians over `repeats` interleaved sets of worlds.

    var_printed is the sum of squares over s - 1 less the squared mean, which overstates by E^2 / (s - 1).
    """
    f = F.col("f")
    n = F.count(F.lit(1))
    each = worlds.groupBy((F.col("world") % repeats).alias("set")).agg(F.avg(f).alias("mean"), (F.sum(f * f) / (n - 1) - F.avg(f) * F.avg(f)).alias("var_printed"), F.var_samp(f).alias("var_bessel"))
    return each.agg(*[F.median(c).alias(c) for c in ("mean", "var_printed", "var_bessel")])


def world_sampler(us: UncertainStream, aggregate: str = "f1", s: int = 62, inner: str = "exact", repeats: int = 1, seed: int = 1, **sizes) -> DataFrame:
    """mean, var_printed, var_bessel of an aggregate by s sampled worlds."""
    return summarise(per_world(us, aggregate, s, inner, seed, **sizes), repeats)
