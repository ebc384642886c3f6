"""Point frequencies, heavy hitters and quantiles of the expected (or variance) mass.

The mass of a row is p (moment="mean") or p (1 - p) (moment="var"). Exact forms add up by item; summaries are a
Count-Min table, a weighted Space-Saving summary (deterministic, one-sided) and a tree digest over dyadic ranges.
"""

from __future__ import annotations

import heapq
import math

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from probagg.functions import hashing as H
from probagg.model import UncertainStream
from probagg.sources.shared import materialise


def mass(moment: str):
    p = F.col("p")
    return {"mean": p, "var": p * (1 - p), "unit": F.lit(1.0)}[moment]


def item_mass(us: UncertainStream, moment: str = "mean") -> DataFrame:
    if moment == "var":
        us.need_independent("a variance")
    return us.df.groupBy("item").agg(F.sum(mass(moment)).alias("mass"))


# ---------------------------------------------------------------- exact forms


def heavy_hitters_exact(us: UncertainStream, phi: float, moment: str = "mean") -> DataFrame:
    """item, mass of the items with at least phi of all mass."""
    per = item_mass(us, moment)
    total = us.df.agg((phi * F.sum(mass(moment))).alias("edge"))
    return per.crossJoin(F.broadcast(total)).filter("mass >= edge").select("item", "mass")  # one row


def top_items(us: UncertainStream, k: int = 10, by: str = "mean") -> DataFrame:
    """item, mass, rank: the k largest by mean, var or occurrence; ties by item."""
    from probagg.operators.exact import occurrence_probability

    per = occurrence_probability(us).withColumnRenamed("occ", "mass") if by == "occurrence" else item_mass(us, by)
    top = per.orderBy(F.round("mass", 9).desc(), "item").limit(k)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.round("mass", 9).desc(), "item")))  # k rows


def running_mass(us: UncertainStream, moment: str = "mean", parts: int | None = None) -> DataFrame:
    """item, mass, before (mass of all smaller items). Ranges of items are added up apart, then offset: no task sees all items.

    Spark deals the items out by range; the ranges are written once, so that both uses see the same.
    """
    parts = parts or int(us.df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = materialise(item_mass(us, moment).repartitionByRange(parts, "item").withColumn("part", F.spark_partition_id()))
    inside = Window.partitionBy("part").orderBy("item").rowsBetween(Window.unboundedPreceding, -1)
    sums = ranged.groupBy("part").agg(F.sum("mass").alias("all"))
    offset = sums.select("part", F.coalesce(F.sum("all").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)).alias("offset"))  # one row a part
    return ranged.join(F.broadcast(offset), "part").select("item", "mass", (F.col("offset") + F.coalesce(F.sum("mass").over(inside), F.lit(0.0))).alias("before"))


def quantiles_exact(us: UncertainStream, phis: list[float], moment: str = "mean") -> DataFrame:
    """phi, item: the least item up to which at least phi of the mass lies; null on an empty stream."""
    run = running_mass(us, moment)
    total = us.df.agg(F.sum(mass(moment)).alias("total"))
    wanted = us.df.sparkSession.createDataFrame([(p,) for p in phis], "phi double")
    asked = F.broadcast(wanted.crossJoin(total))  # a row for each phi
    hit = run.join(asked, F.col("before") + F.col("mass") >= F.col("phi") * F.col("total") - 1e-9)
    found = hit.groupBy("phi").agg(F.min("item").alias("item"))
    return wanted.join(found, "phi", "left")


# ---------------------------------------------------------------- Count-Min


def _cm_places(items: DataFrame, rows: int, buckets: int, seed: int, family: str) -> DataFrame:
    """items, with a row for each row of the table, and its bucket."""
    table = F.broadcast(H.params(items.sparkSession, seed, rows, "bucket").withColumnRenamed("copy", "row"))  # `rows` rows
    spread = items.crossJoin(table)
    h = H.hash_col(F.col("item"), [F.col(x) for x in "abcd"]) if family == "portable" else H.family_col(F.col("item"), seed, F.col("row"), "bucket", family)
    return spread.withColumn("bucket", (h % buckets).cast("int")).drop(*"abcd")


def cm_build(us: UncertainStream, rows: int = 4, buckets: int = 256, seed: int = 1, moment: str = "mean", family: str = "portable") -> DataFrame:
    """row, bucket, w. Items are added up before they are spread over the rows."""
    return _cm_places(item_mass(us, moment), rows, buckets, seed, family).groupBy("row", "bucket").agg(F.sum("mass").alias("w"))


def cm_merge(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b).groupBy("row", "bucket").agg(F.sum("w").alias("w"))


def cm_query(table: DataFrame, items: DataFrame, rows: int = 4, buckets: int = 256, seed: int = 1, family: str = "portable") -> DataFrame:
    """item, estimate: never below the truth."""
    found = _cm_places(items.select("item"), rows, buckets, seed, family).join(table, ["row", "bucket"], "left")  # the table has rows x buckets entries
    return found.groupBy("item").agg(F.min(F.coalesce("w", F.lit(0.0))).alias("estimate"))


# ---------------------------------------------------------------- Space-Saving


def _summary(weights: dict[int, float], k: int, start=None) -> dict[int, tuple[float, float]]:
    """Adds weights to a summary {item: (est, over)} of at most k entries."""
    held = dict(start or {})
    heap = [(e, i) for i, (e, _) in held.items()]
    heapq.heapify(heap)
    for item, w in weights.items():
        if item in held:
            est, over = held[item]
            held[item] = (est + w, over)
            heapq.heappush(heap, (est + w, item))
        elif len(held) < k:
            held[item] = (w, 0.0)
            heapq.heappush(heap, (w, item))
        else:
            while True:  # entries of the heap may be out of date
                least, old = heapq.heappop(heap)
                if old in held and held[old][0] == least:
                    break
            del held[old]
            held[item] = (least + w, least)
            heapq.heappush(heap, (least + w, item))
    return held


def _merge(parts: list[dict], k: int) -> dict[int, tuple[float, float]]:
    """A side that doesn't hold an item adds its least estimate, if it is full."""
    out: dict[int, tuple[float, float]] = {}
    floors = [min((e for e, _ in p.values()), default=0.0) if len(p) >= k else 0.0 for p in parts]
    for item in {i for p in parts for i in p}:
        est = over = 0.0
        for p, f in zip(parts, floors, strict=True):
            e, o = p.get(item, (f, f))
            est, over = est + e, over + o
        out[item] = (est, over)
    kept = heapq.nlargest(k, out.items(), key=lambda x: (x[1][0], -x[0]))
    # what is dropped stays below the least kept estimate, so that remains the bound for unseen items
    return dict(kept)


#: Groups in the rounds of merging: a task's summary meets those of its number modulo these. Each round brings together
#: no more than 64 summaries of the round before; in the first, one of every 4096 tasks.
ROUNDS = (4096, 64, 1)


def _numbered(frame: pd.DataFrame) -> pd.DataFrame:
    from pyspark import TaskContext

    frame.insert(0, "part", TaskContext.get().partitionId())
    return frame


def _merged(partials: DataFrame, columns: str, combine) -> DataFrame:
    """A tree of merges with a bounded number of summaries in each group. combine: a frame with `part` to one without."""
    schema = f"part int, {columns}"
    for groups in ROUNDS:

        def together(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
            out = combine(g)
            out.insert(0, "part", key[0])
            return out

        partials = partials.groupBy((F.col("part") % groups).cast("int").alias("part_")).applyInPandas(together, schema)
    return partials.drop("part")


def space_saving(us: UncertainStream, k: int, moment: str = "mean") -> DataFrame:
    """item, est, over: est - over <= truth <= est, for the k largest; deterministic. Tasks summarise, then a tree of merges."""
    columns = "item long, est double, over double"

    def frame(s: dict) -> pd.DataFrame:
        return pd.DataFrame([(i, e, o) for i, (e, o) in s.items()], columns=["item", "est", "over"]).astype({"item": "int64", "est": "float64", "over": "float64"})

    def partial(batches):
        held: dict = {}
        for b in batches:
            held = _summary(b.groupby("item")["w"].sum().to_dict(), k, held)
        yield _numbered(frame(held))

    def combine(group: pd.DataFrame) -> pd.DataFrame:
        parts = [dict(zip(g["item"], zip(g["est"], g["over"], strict=True), strict=True)) for _, g in group.groupby("part")]
        return frame(_merge(parts, k))

    return _merged(us.df.select("item", mass(moment).alias("w")).mapInPandas(partial, f"part int, {columns}"), columns, combine)


def misra_gries(df: DataFrame, k: int, item: str = "item") -> DataFrame:
    """item, count (a lower bound) of a deterministic stream: unit updates only, so a baseline for grounded worlds."""

    def frame(held: dict[int, int]) -> pd.DataFrame:
        return pd.DataFrame({"item": list(held), "count": list(held.values())}).astype("int64")

    def cut(held: dict[int, int]) -> dict[int, int]:
        if len(held) <= k:
            return held
        edge = heapq.nlargest(k + 1, held.values())[-1]
        return {i: n - edge for i, n in held.items() if n > edge}

    def partial(batches):
        held: dict[int, int] = {}
        for b in batches:
            for i, n in b["item"].value_counts().items():
                held[i] = held.get(i, 0) + int(n)
            held = cut(held)
        yield _numbered(frame(held))

    one = df.select(F.col(item).alias("item")).mapInPandas(partial, "part int, item long, count long")
    return _merged(one, "item long, count long", lambda g: frame(cut(g.groupby("item")["count"].sum().to_dict())))


def heavy_hitters(us: UncertainStream, phi: float, eps: float, moment: str = "mean") -> DataFrame:
    """item, est: has all items with (phi + eps) of the mass, and none below phi - eps."""
    found = space_saving(us, math.ceil(1 / eps), moment)
    total = us.df.agg((phi * F.sum(mass(moment))).alias("edge"))
    return found.crossJoin(F.broadcast(total)).filter("est >= edge").select("item", "est")  # one row


# ---------------------------------------------------------------- tree digest


def tree_levels(us: UncertainStream, bits: int, moment: str = "mean") -> DataFrame:
    """level, node, mass of every dyadic range: the sums that a digest prunes."""
    per = item_mass(us, moment)
    levels = F.explode(F.sequence(F.lit(0), F.lit(bits))).alias("level")
    return per.select(levels, "item", "mass").groupBy("level", F.expr("shiftright(item, level)").alias("node")).agg(F.sum("mass").alias("mass"))


def tree_digest(us: UncertainStream, eps: float, bits: int, moment: str = "mean") -> DataFrame:
    """level, node, mass: O(bits / eps) nodes. Bottom up, a node lighter than eps of all mass / bits passes it to its parent.

    Each step is one groupBy over a shrinking table; every fourth is written to the shared folder, so that no step
    repeats the chain below it.
    """
    total = us.df.agg((F.sum(mass(moment)) * eps / bits).alias("edge"))
    here = item_mass(us, moment).select(F.col("item").alias("node"), "mass")
    out = None
    for level in range(bits + 1):
        if level % 4 == 0:
            here, total = materialise(here), materialise(total) if not level else total
        marked = here.crossJoin(F.broadcast(total))  # one row
        keep = marked if level == bits else marked.filter("mass >= edge")
        part = keep.select(F.lit(level).alias("level"), "node", "mass")
        out = part if out is None else out.unionByName(part)
        if level < bits:
            here = marked.filter("mass < edge").groupBy(F.shiftright("node", 1).alias("node")).agg(F.sum("mass").alias("mass"))
    return materialise(out)


def digest_merge(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b).groupBy("level", "node").agg(F.sum("mass").alias("mass"))


def digest_quantiles(digest: DataFrame, phis: list[float]) -> DataFrame:
    """phi, item: nodes in post-order of their upper ends; the error is eps of the mass. A digest has O(bits / eps) rows."""
    upper = F.expr("shiftleft(node + 1, level) - 1")
    run = digest.select(upper.alias("item"), "level", "mass").withColumn("up_to", F.sum("mass").over(Window.orderBy("item", "level")))
    total = digest.agg(F.sum("mass").alias("total"))
    wanted = digest.sparkSession.createDataFrame([(p,) for p in phis], "phi double")
    hit = run.join(F.broadcast(wanted.crossJoin(total)), F.col("up_to") >= F.col("phi") * F.col("total") - 1e-9)
    return wanted.join(hit.groupBy("phi").agg(F.min("item").alias("item")), "phi", "left")


def digest_point(digest: DataFrame, items: DataFrame) -> DataFrame:
    """item, estimate: the mass kept at the item's own leaf; what moved up is at most eps of all mass."""
    leaves = digest.filter("level = 0").select(F.col("node").alias("item"), "mass")
    return items.join(leaves, "item", "left").select("item", F.coalesce("mass", F.lit(0.0)).alias("estimate"))
