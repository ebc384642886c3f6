"""Registry of the queries on uncertain tables and their DuckDB oracles.

Exact queries have oracles in their own arithmetic (products of 1 - p, sums of polynomials). Sketches and samplers use
portable hashes, so DuckDB recomputes them value by value. Sums are rounded, since engines add in different orders.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from probagg.functions import cumulants as C
from probagg.functions import hashing as H
from probagg.functions import sqlapi
from probagg.model import UncertainStream, occurrence, quality, survival
from probagg.operators import cum_sketch, exact, fm, occ_sketch, point, relational, setops, suffix_sampler, worlds
from probagg.plans import experiments
from probagg.sources import workloads as W

_QUERIES: dict = {}
_ORACLES: dict = {}


def register(name: str, sql: str | None = None):
    def add(f):
        _QUERIES[name] = f
        if sql is not None:
            _ORACLES[name] = sql
        return f

    return add


#: Added before rounding where sums of short decimals end in an exact half; far above noise, far below a digit.
NUDGE = 1e-11


def rounded(df: DataFrame, digits: int = 6, nudge: float = 0.0, **special: int) -> DataFrame:
    """All doubles rounded: `digits` decimals, or what is given by name."""
    cols = []
    for f in df.schema:
        n = special.get(f.name, digits)
        cols.append(F.round(F.col(f.name) + nudge if nudge else F.col(f.name), n).alias(f.name) if f.dataType.typeName() == "double" else F.col(f.name))
    return df.select(*cols)


def each(spark, sf_dir, names: str, make, **load) -> DataFrame:
    """make(stream) for several workloads, in a column w."""
    return reduce(DataFrame.unionByName, [make(W.load(spark, sf_dir, n, **load)).withColumn("w", F.lit(n)) for n in names.split()])


def streams(names: str) -> str:
    """SQL of the workloads' rows: w, item, p, row_id."""
    return " UNION ALL ".join(f"SELECT '{n}' AS w, item::BIGINT AS item, p::DOUBLE AS p, row_id::BIGINT AS row_id FROM ({W.SQL[n]})" for n in names.split())


K = {k: C.bernoulli_sql(k, "p") for k in range(1, 9)}


# ---------------------------------------------------------------- exact moments

FLAGSHIP = f"""
WITH s AS ({streams('W1 W2')}),
t AS (SELECT w, item, count(*) AS n, product(1 - p) AS q, sum(p) AS v, sum(p * p) AS x, {', '.join(f'sum({K[k]}) AS k{k}' for k in range(1, 5))} FROM s GROUP BY w, item)
SELECT w, sum(n)::BIGINT AS n_rows, round(sum(v), 4) AS f1_mean, round(sum(v - x), 4) AS f1_variance, round(sum(1 - q), 6) AS f0_mean, round(sum(q * (1 - q)), 6) AS f0_variance,
       round(sum(v * v + v - x), 3) AS f2_mean, round(sum(k4 + 4 * k3 * k1 + 2 * k2 * k2 + 4 * k1 * k1 * k2), 2) AS f2_variance
FROM t GROUP BY w
"""


@register("flagship_moments", FLAGSHIP)
def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact means and variances of the count, the distinct count and the self-join size, in one pass for each stream."""

    def make(us: UncertainStream) -> DataFrame:
        k1, k2, k3, k4, x = *(F.col(f"k{i}") for i in range(1, 5)), occurrence(F.col("ls"), F.col("sure"))
        return exact.item_stats(us, 4).agg(
            F.sum("n").alias("n_rows"), F.round(F.sum(k1), 4).alias("f1_mean"), F.round(F.sum(k2), 4).alias("f1_variance"), F.round(F.sum(x), 6).alias("f0_mean"),
            F.round(F.sum(x * (1 - x)), 6).alias("f0_variance"), F.round(F.sum(k2 + k1 * k1), 3).alias("f2_mean"),
            F.round(F.sum(k4 + 4 * k3 * k1 + 2 * k2 * k2 + 4 * k1 * k1 * k2), 2).alias("f2_variance"),
        )

    return each(spark, sf_dir, "W1 W2", make)


@register("f1_moments", f"SELECT w, round(sum(p), 4) AS mean, round(sum(p * (1 - p)), 4) AS variance FROM ({streams('W1 W2 W3 W4')}) GROUP BY w")
def f1_moments(spark, d):
    return rounded(each(spark, d, "W1 W2 W3 W4", exact.f1_moments), 4)


@register(
    "f1_central_moments",
    f"WITH s AS ({streams('W2 W4')}), k AS (SELECT w, {', '.join(f'sum({K[k]}) AS k{k}' for k in range(1, 7))} FROM s GROUP BY w) "
    "SELECT w, round(k1, 4) AS mean, round(k2, 4) AS c2, round(k3, 4) AS c3, round((k4 + 3 * k2 * k2) / 1e4, 4) AS c4, round((k5 + 10 * k3 * k2) / 1e4, 4) AS c5, "
    "round((k6 + 15 * k4 * k2 + 10 * k3 * k3 + 15 * k2 ** 3) / 1e8, 4) AS c6 FROM k",
)
def f1_central_moments(spark, d):
    out = each(spark, d, "W2 W4", lambda us: exact.f1_central_moments(us, 6))
    return rounded(out.select("w", "mean", "c2", "c3", (F.col("c4") / 1e4).alias("c4"), (F.col("c5") / 1e4).alias("c5"), (F.col("c6") / 1e8).alias("c6")), 4)


@register(
    "f0_exact",
    f"WITH t AS (SELECT w, item, product(1 - p) AS q FROM ({streams('W1 W2 W3 W4')}) GROUP BY w, item) "
    "SELECT w, round(sum(1 - q), 6) AS mean, round(sum(q * (1 - q)), 6) AS variance FROM t GROUP BY w",
)
def f0_exact(spark, d):
    return rounded(each(spark, d, "W1 W2 W3 W4", exact.f0_exact), 6)


@register(
    "f0_central_moments",
    f"WITH t AS (SELECT w, item, 1 - product(1 - p) AS p FROM ({streams('W2 W3 W4')}) GROUP BY w, item), "
    f"k AS (SELECT w, {', '.join(f'sum({K[k]}) AS k{k}' for k in range(1, 5))} FROM t GROUP BY w) "
    "SELECT w, round(k1, 5) AS mean, round(k2, 5) AS c2, round(k3, 5) AS c3, round((k4 + 3 * k2 * k2) / 100, 3) AS c4 FROM k",
)
def f0_central_moments(spark, d):
    out = each(spark, d, "W2 W3 W4", lambda us: exact.f0_central_moments(us, 4))
    return rounded(out.withColumn("c4", F.col("c4") / 100), 5, c4=3)


@register(
    "f0_derived_means",
    "SELECT w, m::INT AS m, round(sum(1 - q ** m), 5) AS mean FROM (SELECT w, item, product(1 - p) AS q FROM (" + streams("W2 W4") + ") GROUP BY w, item), (VALUES (1), (2), (3)) AS t(m) GROUP BY w, m",
)
def f0_derived_means(spark, d):
    return rounded(each(spark, d, "W2 W4", lambda us: exact.f0_derived_means(us, [1, 2, 3])), 5)


@register("f0_ignoring_p", f"SELECT w, count(DISTINCT item) AS listed FROM ({streams('W2 W4')}) GROUP BY w")
def f0_ignoring_p(spark, d):
    return each(spark, d, "W2 W4", exact.f0_ignore_p).select("w", "listed")


_ITEM = lambda names, order: f"t AS (SELECT w, item, {', '.join(f'sum({K[k]}) AS k{k}' for k in range(1, order + 1))} FROM ({streams(names)}) GROUP BY w, item)"
_F2VAR = "k4 + 4 * k3 * k1 + 2 * k2 * k2 + 4 * k1 * k1 * k2"


@register("f2_exact", f"WITH {_ITEM('W1 W2 W3 W4', 4)} SELECT w, round(sum(k2 + k1 * k1), 3) AS mean, round(sum({_F2VAR}), 2) AS variance FROM t GROUP BY w")
def f2_exact(spark, d):
    return rounded(each(spark, d, "W1 W2 W3 W4", exact.f2_exact), 3, variance=2)


@register("f2_ratio", f"WITH {_ITEM('W2 W4', 4)} SELECT w, round(sum({_F2VAR}) / pow(sum(k2 + k1 * k1), 1.5), 8) AS ratio FROM t GROUP BY w")
def f2_ratio(spark, d):
    return rounded(each(spark, d, "W2 W4", exact.f2_ratio).select("w", "ratio"), 8)


@register("f3_exact", f"WITH {_ITEM('W1 W2 W4', 3)} SELECT w, round(sum(k3 + 3 * k1 * k2 + k1 ** 3), 2) AS mean FROM t GROUP BY w")
def f3_exact(spark, d):
    return rounded(each(spark, d, "W1 W2 W4", lambda us: exact.fk_moments(us, 3, 1)), 2)


@register("f4_exact", f"WITH {_ITEM('W2 W4', 4)} SELECT w, round(sum(k4 + 4 * k3 * k1 + 3 * k2 * k2 + 6 * k2 * k1 * k1 + k1 ** 4), 2) AS mean FROM t GROUP BY w")
def f4_exact(spark, d):
    return rounded(each(spark, d, "W2 W4", lambda us: exact.fk_moments(us, 4, 1)), 2)


@register("f2_by_raw_moments", f"WITH {_ITEM('W2 W4', 4)} SELECT w, round(sum(k2 + k1 * k1), 3) AS mean, round(sum({_F2VAR}), 3) AS c2 FROM t GROUP BY w")
def f2_by_raw_moments(spark, d):
    return rounded(each(spark, d, "W2 W4", lambda us: exact.fk_moments(us, 2, 2)), 3)


@register("fractional_moment_k3", f"SELECT w, round(sum(v ** 3), 2) AS value FROM (SELECT w, item, sum(p) AS v FROM ({streams('W2 W4')}) GROUP BY w, item) GROUP BY w")
def fractional_moment_k3(spark, d):
    return rounded(each(spark, d, "W2 W4", lambda us: exact.fractional_moment(us, 3)), 2)


_JOIN = (
    f"WITH x AS (SELECT item, sum(p) AS a1, sum(p * (1 - p)) AS a2 FROM ({W.SQL['W1']}) GROUP BY item), y AS (SELECT item, sum(p) AS b1, sum(p * (1 - p)) AS b2 FROM ({W.SQL['W8']}) GROUP BY item) "
    "SELECT round(sum(a1 * b1), 4) AS mean, round(sum((a2 + a1 * a1) * (b2 + b1 * b1) - a1 * a1 * b1 * b1), 2) AS variance FROM x JOIN y USING (item)"
)


@register("join_size_exact", _JOIN)
def join_size_exact(spark, d):
    return rounded(exact.join_size_exact(W.load(spark, d, "W1"), W.load(spark, d, "W8")), 4, variance=2)


@register(
    "self_join_gap",
    f"SELECT w, round(sum(v * v + x), 3) AS self_join, round(sum(v * v), 3) AS independent_join, round(sum(x), 4) AS gap FROM (SELECT w, item, sum(p) AS v, sum(p * (1 - p)) AS x FROM ({streams('W1 W4')}) GROUP BY w, item) GROUP BY w",
)
def self_join_gap(spark, d):
    return rounded(each(spark, d, "W1 W4", exact.self_join_gap), 3, gap=4)


@register("point_frequency", f"SELECT round(sum(p), 6) AS mean, round(sum(p * (1 - p)), 6) AS variance FROM ({W.SQL['W1']}) WHERE item = 17")
def point_frequency(spark, d):
    return rounded(exact.point_frequency(W.load(spark, d, "W1"), 17))


@register("occurrence_probability", f"SELECT item, round(1 - product(1 - p), 9) AS occ FROM ({W.SQL['W4']}) GROUP BY item")
def occurrence_probability(spark, d):
    return rounded(exact.occurrence_probability(W.load(spark, d, "W4")), 9)


@register("rare_items", f"SELECT round(sum(1 - q) * 1e3, 6) AS mean FROM (SELECT item, product(1 - p * 1e-6::DOUBLE) AS q FROM ({W.SQL['W2']}) GROUP BY item)")
def rare_items(spark, d):
    return rounded(exact.f0_exact(W.load(spark, d, "W11")).select((F.col("mean") * 1e3).alias("mean")))


@register("certain_rows", f"SELECT round(sum(n), 1) AS f1, round(sum(n * n), 1) AS f2, count(*)::DOUBLE AS f0 FROM (SELECT item, count(*)::DOUBLE AS n FROM ({W.SQL['W1']}) GROUP BY item)")
def certain_rows(spark, d):
    us = W.load(spark, d, "W12")
    one = lambda df, n: df.select(F.round("mean", 1).alias(n))
    return one(exact.f1_moments(us), "f1").crossJoin(one(exact.f2_exact(us), "f2")).crossJoin(one(exact.f0_exact(us), "f0"))  # one row each


_WORLDS = (
    f"WITH r AS ({W.OUTCOMES_SQL}), w AS (SELECT mask, product(CASE WHEN (mask >> code) & 1 = 1 THEN p ELSE 1 - p END) AS pr FROM range({1 << len(W.OUTCOMES)}) m(mask), r GROUP BY mask), "
    "n AS (SELECT mask, item, count(*) AS n FROM range(32) m(mask), r WHERE (mask >> code) & 1 = 1 GROUP BY mask, item)"
)


@register(
    "toy_worlds",
    f"{_WORLDS}, b AS (SELECT mask, string_agg(repeat(',' || item, n), '' ORDER BY item) AS items FROM n GROUP BY mask) "
    "SELECT coalesce(substr(items, 2), '') AS items, round(sum(pr), 9) AS pr FROM w LEFT JOIN b USING (mask) GROUP BY 1 HAVING sum(pr) > 0",
)
def toy_worlds(spark, d):
    made = worlds.enumerate_worlds(W.outcomes(spark, d)).filter("pr > 0")
    return rounded(made.select(F.concat_ws(",", F.transform("items", lambda x: x.cast("string"))).alias("items"), "pr"), 9)


_TOY = {"f0": "count(n)", "f1": "coalesce(sum(n), 0)", "f2": "coalesce(sum(n * n), 0)"}


@register(
    "toy_naive_moments",
    f"{_WORLDS}, f AS ("
    + " UNION ALL ".join(f"SELECT '{a}' AS aggregate, mask, any_value(pr) AS pr, ({x})::DOUBLE AS f FROM w LEFT JOIN n USING (mask) GROUP BY mask" for a, x in _TOY.items())
    + "), e AS (SELECT aggregate, sum(pr * f) AS mean FROM f GROUP BY aggregate) SELECT aggregate, round(any_value(mean), 6) AS mean, "
    + ", ".join(f"round(sum(pr * (f - mean) ** {i}), 6) AS c{i}" for i in (2, 3, 4))
    + " FROM f JOIN e USING (aggregate) GROUP BY aggregate",
)
def toy_naive_moments(spark, d):
    return rounded(reduce(DataFrame.unionByName, [worlds.naive_moments(W.outcomes(spark, d), a).withColumn("aggregate", F.lit(a)) for a in _TOY]), 6)


@register("p_quality", "SELECT count(*) AS rows, 0::BIGINT AS null_item, 0::BIGINT AS negative_item, 0::BIGINT AS null_p, 0::BIGINT AS nan_p, count(*) FILTER (l_discount = 0) AS zero_p, 0::BIGINT AS out_of_range_p FROM lineitem")
def p_quality(spark, d):
    return quality(W.table(spark, d, "lineitem"), "l_orderkey", "l_discount")


@register("p_rule_projection", f"SELECT item, round(p, 9) AS p, row_id FROM ({W.SQL['W2']})")
def p_rule_projection(spark, d):
    return rounded(W.load(spark, d, "W2", True).df, 9)


@register("derived_stream", f"SELECT row_id, round(2 * p - p * p, 9) AS p2, round(3 * p - 3 * p * p + p ** 3, 9) AS p3 FROM ({W.SQL['W4']})")
def derived_stream(spark, d):
    us = W.load(spark, d, "W4", True)
    two, three = us.power(2).df.select("row_id", F.col("p").alias("p2")), us.power(3).df.select("row_id", F.col("p").alias("p3"))
    return rounded(two.join(three, "row_id"), 9)


@register("bag_union", f"SELECT round(sum(v), 4) AS f1, round(sum(1 - q), 5) AS f0 FROM (SELECT item, sum(p) AS v, product(1 - p) AS q FROM (SELECT item, p FROM ({W.SQL['W1']}) UNION ALL SELECT item, p FROM ({W.SQL['W8']})) GROUP BY item)")
def bag_union(spark, d):
    us = W.load(spark, d, "W1").union(W.load(spark, d, "W8"))
    return exact.f1_moments(us).select(F.round("mean", 4).alias("f1")).crossJoin(exact.f0_exact(us).select(F.round("mean", 5).alias("f0")))  # one row each


@register("join_rows_mean", f"SELECT round(sum(a.p * b.p), 4) AS mean FROM ({W.SQL['W4']}) a JOIN ({W.SQL['W8']}) b USING (item)")
def join_rows_mean(spark, d):
    return rounded(exact.f1_moments(W.load(spark, d, "W4").join_rows(W.load(spark, d, "W8"))), 4)


@register("deterministic_moments", "SELECT k::INT AS k, CASE k WHEN 0 THEN count(*) WHEN 1 THEN sum(n) ELSE sum(n ** k) END::DOUBLE AS value FROM (SELECT user_id, count(*) AS n FROM events GROUP BY user_id), (VALUES (0), (1), (2), (3)) AS t(k) GROUP BY k")
def deterministic_moments(spark, d):
    rows = W.table(spark, d, "events")
    return reduce(DataFrame.unionByName, [exact.frequency_moment(rows, k, "user_id").select(F.lit(k).alias("k"), "value") for k in range(4)])


# ---------------------------------------------------------------- points, heavy hitters, quantiles

_MASS = {"mean": "p", "var": "p * (1 - p)"}
_HEAVY = " UNION ALL ".join(
    f"SELECT '{m}' AS moment, item, round(v, 6) AS mass FROM (SELECT item, sum({e}) AS v FROM ({W.SQL['W4']}) GROUP BY item) WHERE v >= 0.002 * (SELECT sum({e}) FROM ({W.SQL['W4']}))" for m, e in _MASS.items()
)


@register("heavy_hitters_exact", _HEAVY)
def heavy_hitters_exact(spark, d):
    us = W.load(spark, d, "W4")
    return rounded(reduce(DataFrame.unionByName, [point.heavy_hitters_exact(us, 0.002, m).withColumn("moment", F.lit(m)) for m in _MASS]))


@register("heavy_hitters_zipf", f"SELECT item, round(v, 6) AS mass FROM (SELECT item, sum(p) AS v FROM ({W.zipf_sql(1.0)}) GROUP BY item) WHERE v >= 0.01 * (SELECT sum(p) FROM ({W.zipf_sql(1.0)}))")
def heavy_hitters_zipf(spark, d):
    return rounded(point.heavy_hitters_exact(W.zipf(spark, d, 1.0), 0.01))


@register("top_items", f"SELECT item, round(v, 6) AS mass, row_number() OVER (ORDER BY round(v, 9) DESC, item)::INT AS rank FROM (SELECT item, sum(p) AS v FROM ({W.SQL['W3']}) GROUP BY item) ORDER BY rank LIMIT 10")
def top_items(spark, d):
    return rounded(point.top_items(W.load(spark, d, "W3"), 10))


_QUANT = (
    "WITH r AS (SELECT item, sum(v) OVER (ORDER BY item) AS up, sum(v) OVER () AS total FROM (SELECT item, sum({e}) AS v FROM ({s}) GROUP BY item)) "
    "SELECT phi::DOUBLE AS phi, min(item) AS item FROM r, (VALUES (0.1), (0.5), (0.9), (0.99)) AS t(phi) WHERE up >= phi * total - 1e-9 GROUP BY phi"
)


@register("quantiles_exact", _QUANT.format(e="p", s=W.SQL["W1"]))
def quantiles_exact(spark, d):
    return point.quantiles_exact(W.load(spark, d, "W1"), [0.1, 0.5, 0.9, 0.99])


@register("quantiles_variance", _QUANT.format(e="p * (1 - p)", s=W.SQL["W4"]))
def quantiles_variance(spark, d):
    return point.quantiles_exact(W.load(spark, d, "W4"), [0.1, 0.5, 0.9, 0.99], "var")


@register("tree_level_sums", f"SELECT level::INT AS level, item >> level AS node, round(sum(p), 6) AS mass FROM ({W.SQL['W4']}), (SELECT unnest(range(0, 11))::INT AS level) GROUP BY 1, 2")
def tree_level_sums(spark, d):
    return rounded(point.tree_levels(W.load(spark, d, "W4"), 10))


_CM = f"(SELECT copy AS row, ({H.hash_sql('item', 'abcd')}) % 128 AS bucket, item, p FROM ({W.SQL['W4']}), {H.params_sql(1, 4, 'bucket')})"


@register("countmin_cells", f"SELECT row, bucket::INT AS bucket, round(sum(p), 6) AS w FROM {_CM} GROUP BY 1, 2")
def countmin_cells(spark, d):
    return rounded(point.cm_build(W.load(spark, d, "W4"), 4, 128, 1))


@register("countmin_point", f"WITH c AS (SELECT row, bucket, sum(p) AS w FROM {_CM} GROUP BY 1, 2), i AS (SELECT DISTINCT item, row, bucket FROM {_CM}) SELECT item, round(min(w), 6) AS estimate FROM i JOIN c USING (row, bucket) GROUP BY item")
def countmin_point(spark, d):
    us = W.load(spark, d, "W4")
    return rounded(point.cm_query(point.cm_build(us, 4, 128, 1), us.df.select("item").distinct(), 4, 128, 1))


def digest_sql(stream: str, eps: float, bits: int, weight: str = "p") -> str:
    """CTE g: level, node, mass; one CTE a level, as the digest passes light nodes up."""
    parts = [f"t AS (SELECT sum({weight}) * {eps} / {bits} AS edge FROM ({stream})), h0 AS (SELECT item AS node, sum({weight}) AS mass FROM ({stream}) GROUP BY item)"]
    parts += [f"h{i + 1} AS (SELECT node >> 1 AS node, sum(mass) AS mass FROM h{i}, t WHERE mass < edge GROUP BY 1)" for i in range(bits)]
    kept = " UNION ALL ".join(f"SELECT {i} AS level, node, mass FROM h{i}, t WHERE mass >= edge OR {i} = {bits}" for i in range(bits + 1))
    return "WITH " + ", ".join(parts) + f", g AS ({kept})"


_DIGEST_QUANTILES = (
    ", r AS (SELECT ((node + 1) << level) - 1 AS item, sum(mass) OVER (ORDER BY ((node + 1) << level) - 1, level) AS up, sum(mass) OVER () AS total FROM g) "
    "SELECT phi::DOUBLE AS phi, min(item) AS item FROM r, (VALUES (0.1), (0.5), (0.9)) AS t(phi) WHERE up >= phi * total - 1e-9 GROUP BY phi"
)


@register("space_saving")
def space_saving(spark, d):
    return rounded(point.space_saving(W.zipf(spark, d, 1.0), 200))


@register("heavy_hitters_summary")
def heavy_hitters_summary(spark, d):
    return rounded(point.heavy_hitters(W.zipf(spark, d, 1.0), 0.01, 0.002))


@register("heavy_hitters_summary_variance")
def heavy_hitters_summary_variance(spark, d):
    return rounded(point.heavy_hitters(W.zipf(spark, d, 1.0), 0.01, 0.002, "var"))


@register("tree_digest_quantiles_variance", digest_sql(W.SQL["W4"], 0.02, 10, "p * (1 - p)") + _DIGEST_QUANTILES)
def tree_digest_quantiles_variance(spark, d):
    return point.digest_quantiles(point.tree_digest(W.load(spark, d, "W4"), 0.02, 10, "var"), [0.1, 0.5, 0.9])


@register("tree_digest_quantiles", digest_sql(W.SQL["W4"], 0.02, 10) + _DIGEST_QUANTILES)
def tree_digest_quantiles(spark, d):
    return point.digest_quantiles(point.tree_digest(W.load(spark, d, "W4"), 0.02, 10), [0.1, 0.5, 0.9])


@register("misra_gries_grounded")
def misra_gries_grounded(spark, d):
    return point.misra_gries(worlds.ground(W.zipf(spark, d, 1.0), 1), 100)


# ---------------------------------------------------------------- sketches

_ITEMS4 = f"it AS (SELECT item, sum(CASE WHEN p < 1 THEN ln(1 - p) ELSE 0 END) AS ls, bool_or(p >= 1) AS sure FROM ({{s}}) GROUP BY item)"


def occ_sql(stream: str, copies: int, orders: list[int], groups: int, combine: str, shared: bool = False, levels: int = 31, seed: int = 1) -> str:
    """CTEs c (cells), b (basic estimates), k (levels), e (estimates: m, k_star, estimate)."""
    cells = f"SELECT copy::INT AS copy, {H.level_sql(H.hash_sql('item', 'abcd'), levels)} AS level, sum(ls) AS ls, bool_or(sure) AS sure FROM it, {H.params_sql(seed, copies, 'level')} GROUP BY 1, 2"
    return f"WITH {_ITEMS4.format(s=stream)}, c AS ({cells}), {occ_estimates_sql(copies, orders, groups, combine, shared, levels)}"


def occ_estimates_sql(copies: int, orders: list[int], groups: int, combine: str, shared: bool = False, levels: int = 31) -> str:
    """CTEs x, b, k and e of the cells c."""
    ms = ", ".join(f"({m})" for m in orders)
    sizes = ", ".join(f"({g}, {len(range(g, copies, groups))})" for g in range(groups))
    how = f"sum(d_hat) / {copies}" if combine == "mean" else "median(d_hat)"
    return f"""
x AS (SELECT m, copy, level, CASE WHEN sure THEN 1 ELSE 1 - exp(ls * m) END AS cell,
             CASE WHEN coalesce(bool_or(sure) OVER w, false) THEN 0 ELSE exp(m * coalesce(sum(CASE WHEN NOT sure THEN ls END) OVER w, 0)) END AS free
      FROM c, (VALUES {ms}) AS t(m) WINDOW w AS (PARTITION BY m, copy ORDER BY level DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
b AS (SELECT m, copy, sum(pow(2, level) * cell * free) AS d_hat FROM x GROUP BY m, copy),
k AS (SELECT m, least({levels - 1}, greatest(1, ceil(log2(greatest(8 * {how}, 1)))))::INT AS k_star FROM b GROUP BY m),
e AS (SELECT v.m, k_star, median(coalesce(s.x, 0) / v.size) * pow(2, k_star) AS estimate
      FROM (SELECT m, g, size FROM (VALUES {ms}) AS t(m), (VALUES {sizes}) AS u(g, size)) v
      JOIN k ON k.m = {'v.m' if not shared else orders[0]}
      LEFT JOIN (SELECT x.m, x.copy % {groups} AS g, sum(cell) AS x FROM x JOIN k ON k.m = {'x.m' if not shared else orders[0]} AND x.level = k.k_star GROUP BY 1, 2) s ON s.m = v.m AND s.g = v.g
      GROUP BY v.m, k_star)
"""


@register("hash_levels", f"SELECT level, count(*) AS n FROM (SELECT DISTINCT item, {H.level_sql(H.hash_sql('item', H.coefficients(1, 0, 'level')), 31)} AS level FROM ({W.SQL['W2']})) GROUP BY level")
def hash_levels(spark, d):
    items = W.load(spark, d, "W2").df.select("item").distinct()
    return items.groupBy(H.level(H.hash_col(F.col("item"), H.coefficients(1, 0, "level")), 31).alias("level")).agg(F.count(F.lit(1)).alias("n"))


@register("occ_cells", occ_sql(W.SQL["W4"], 64, [1], 4, "mean") + "SELECT copy, level, round(ls, 8) AS ls, sure FROM c")
def occ_cells(spark, d):
    return rounded(occ_sketch.occ_build(W.load(spark, d, "W4"), 64, path="relational").cells, 8)


@register("occ_cells_vector", _ORACLES["occ_cells"])
def occ_cells_vector(spark, d):
    return rounded(occ_sketch.occ_build(W.load(spark, d, "W4"), 64).cells, 8)


@register("occ_basic", occ_sql(W.SQL["W4"], 64, [1], 4, "mean") + "SELECT copy, round(d_hat, 5) AS d_hat FROM b")
def occ_basic(spark, d):
    return rounded(occ_sketch.occ_build(W.load(spark, d, "W4"), 64).basic(), 5)


for _combine in ("mean", "median"):

    @register(f"occ_estimate_{_combine}", occ_sql(W.SQL["W4"], 512, [1], 5, _combine) + "SELECT m::INT AS m, k_star, round(estimate, 5) AS estimate FROM e")
    def occ_estimate(spark, d, combine=_combine):
        return rounded(occ_sketch.occ_build(W.load(spark, d, "W4"), 512).estimates([1], 5, combine), 5)


for _shared in (False, True):

    @register(
        "occ_variance" + "_shared" * _shared,
        occ_sql(W.SQL["W4"], 512, [1, 2], 5, "median", _shared) + "SELECT round(max(estimate) FILTER (m = 1), 5) AS mean, round(max(estimate) FILTER (m = 2) - max(estimate) FILTER (m = 1), 5) AS variance, "
        "round(greatest(0, max(estimate) FILTER (m = 2) - max(estimate) FILTER (m = 1)), 5) AS clamped FROM e",
    )
    def occ_variance(spark, d, shared=_shared):
        return rounded(occ_sketch.occ_build(W.load(spark, d, "W4"), 512).variance(groups=5, combine="median", shared_level=shared), 5)


@register("occ_variance_two_sketches", _ORACLES["occ_variance"])
def occ_variance_two_sketches(spark, d):
    us = W.load(spark, d, "W4")
    return rounded(occ_sketch.occ_build(us, 512).variance(occ_sketch.occ_build(us.power(2), 512), groups=5, combine="median"), 5)


_E = "max(estimate) FILTER (m = {})".format


@register("occ_c3", occ_sql(W.SQL["W4"], 512, [1, 2, 3], 5, "median", True) + f"SELECT round({_E(1)}, 5) AS mean, round({_E(2)} - {_E(1)}, 5) AS c2, round({_E(1)} - 3 * {_E(2)} + 2 * {_E(3)}, 5) AS c3 FROM e")
def occ_c3(spark, d):
    return rounded(occ_sketch.occ_build(W.load(spark, d, "W4"), 512).central_moment(3, groups=5, combine="median", shared_level=True), 5)


@register(
    "occ_c4",
    occ_sql(W.SQL["W4"], 512, [1, 2, 3, 4], 5, "median", True)
    + f", q AS (SELECT {_E(2)} - {_E(1)} AS k2, -({_E(1)} - 7 * {_E(2)} + 12 * {_E(3)} - 6 * {_E(4)}) AS k4 FROM e) SELECT round((k4 + 3 * k2 * k2) / 100, 3) AS c4 FROM q",
)
def occ_c4(spark, d):
    out = occ_sketch.occ_build(W.load(spark, d, "W4"), 512).central_moment(4, groups=5, combine="median", shared_level=True)
    return out.select(F.round(F.col("c4") / 100, 3).alias("c4"))


@register(
    "occ_log_corrected",
    occ_sql(W.SQL["W4"], 512, [1], 5, "mean") + ", a AS (SELECT m, level, sum(cell) / 512 AS c FROM x GROUP BY m, level) SELECT m::INT AS m, level AS k_star, round(-ln(1 - c) * pow(2, level), 5) AS estimate "
    "FROM (SELECT *, row_number() OVER (PARTITION BY m ORDER BY round(abs(c - 0.6), 9), level) AS n FROM a WHERE c < 1) WHERE n = 1",
)
def occ_log_corrected(spark, d):
    return rounded(occ_sketch.occ_build(W.load(spark, d, "W4"), 512).log_estimates([1]), 5)


@register("occ_merged", occ_sql(f"SELECT item, p FROM ({W.SQL['W4']}) UNION ALL SELECT item, p FROM ({W.SQL['W8']})", 64, [1], 4, "mean") + "SELECT copy, level, round(ls, 8) AS ls, sure FROM c")
def occ_merged(spark, d):
    a, b = (occ_sketch.occ_build(W.load(spark, d, n), 64) for n in ("W4", "W8"))
    return rounded(a.merge(b).cells, 8)


def _one_estimate(stream: str) -> str:
    return "(SELECT estimate FROM (" + occ_sql(stream, 256, [1], 5, "median") + "SELECT estimate FROM e))"


_BOTH = f"SELECT item, p FROM ({W.SQL['W4']}) UNION ALL SELECT item, p FROM ({W.SQL['W8']})"


@register(
    "occ_set_sizes",
    f"SELECT round(a, 6) AS a_, round(b, 6) AS b_, round(u, 6) AS union_, round(a + b - u, 6) AS intersection FROM (SELECT {_one_estimate(W.SQL['W4'])} AS a, {_one_estimate(W.SQL['W8'])} AS b, {_one_estimate(_BOTH)} AS u)",
)
def occ_set_sizes(spark, d):
    a, b = (occ_sketch.occ_build(W.load(spark, d, n), 256) for n in ("W4", "W8"))
    return rounded(occ_sketch.occurrence_of_sketches(a, b, combine="median"))


@register(
    "occ_stochastic_average",
    f"WITH c AS (SELECT (({H.hash_sql('item', H.coefficients(1, 0, 'bucket'))}) // 2 % 256)::INT AS copy, {H.level_sql(H.hash_sql('item', H.coefficients(1, 0, 'level')), 31)} AS level, "
    f"sum(CASE WHEN p < 1 THEN ln(1 - p) ELSE 0 END) AS ls, bool_or(p >= 1) AS sure FROM ({W.SQL['W2']}) GROUP BY 1, 2), {occ_estimates_sql(256, [1], 1, 'median')} SELECT round(estimate * 256, 6) AS estimate FROM e",
)
def occ_stochastic_average(spark, d):
    return rounded(occ_sketch.stochastic_average(W.load(spark, d, "W2")))


_FM = f"fm AS (SELECT copy::INT AS copy, bit_or(1::BIGINT << ({H.level_sql(H.hash_sql('item', 'abcd'), 31)} - 1)) AS bits FROM (SELECT DISTINCT item FROM ({W.SQL['W4']})), {H.params_sql(1, 32, 'level')} GROUP BY copy)"


@register("fm_bitmap", f"WITH {_FM} SELECT copy, bits FROM fm")
def fm_bitmap(spark, d):
    return fm.fm_build(W.load(spark, d, "W4").df)


@register(
    "fm_estimate",
    f"WITH {_FM} SELECT 'highest' AS rule, round(sum(pow(2, floor(log2(bits)) + 1)) / 32, 4) AS estimate FROM fm UNION ALL "
    "SELECT 'lowest_zero', round(pow(2, sum(bit_count((~bits & (bits + 1)) - 1)) / 32) / 0.77351, 4) FROM fm",
)
def fm_estimate(spark, d):
    maps = fm.fm_build(W.load(spark, d, "W4").df)
    return rounded(reduce(DataFrame.unionByName, [fm.fm_estimate(maps, r).withColumn("rule", F.lit(r)) for r in ("highest", "lowest_zero")]), 4)


@register("fm_two_stage", occ_sql(f"SELECT DISTINCT item, 1.0::DOUBLE AS p FROM ({W.SQL['W4']})", 256, [1], 5, "median") + "SELECT round(estimate, 6) AS estimate FROM e")
def fm_two_stage(spark, d):
    return rounded(fm.fm_estimate(fm.fm_build(W.load(spark, d, "W4").df, copies=256), "two_stage", 256))


def cum_sql(stream: str, rows: int, buckets: int, seed: int = 1, tag: str = "") -> str:
    """CTEs st (item stats) and z (cells), with a suffix."""
    tables = {role: H.params_sql(seed, rows, role) for role in ("sign", "sign2", "bucket")}
    cols = lambda t: tuple(f"{t}.{x}" for x in "abcd")
    return f"""
st{tag} AS (SELECT item, {', '.join(f'sum({K[k]}) AS k{k}' for k in range(1, 5))} FROM ({stream}) GROUP BY item),
z{tag} AS (SELECT row, bucket, sum(k1 * xi) AS A, sum(k1 * xi * psi) AS B, sum(k2 * psi) AS C, sum(k3 * xi) AS D, sum(k2 * xi) AS E
      FROM (SELECT s1.copy AS row, ((({H.hash_sql('item', cols('s3'))}) // 2) % {buckets})::INT AS bucket, {H.sign_sql(H.hash_sql('item', cols('s1')))} AS xi, {H.sign_sql(H.hash_sql('item', cols('s2')))} AS psi, k1, k2, k3
            FROM st{tag}, {tables['sign']} s1 JOIN {tables['sign2']} s2 ON s1.copy = s2.copy JOIN {tables['bucket']} s3 ON s1.copy = s3.copy) GROUP BY row, bucket)
"""


_CUM4 = "WITH " + cum_sql(W.SQL["W4"], 5, 256)


@register("tow_cells", _CUM4 + "SELECT row::INT AS row, bucket, round(A + 1e-11, 7) AS A, round(B + 1e-11, 7) AS B, round(C + 1e-11, 7) AS C, round(D + 1e-11, 7) AS D, round(E + 1e-11, 7) AS E FROM z")
def tow_cells(spark, d):
    return rounded(cum_sketch.cum_build(W.load(spark, d, "W4"), 5, 256, path="relational").cells, 7, NUDGE)


@register("tow_cells_vector", _ORACLES["tow_cells"])
def tow_cells_vector(spark, d):
    return rounded(cum_sketch.cum_build(W.load(spark, d, "W4"), 5, 256).cells, 7, NUDGE)


@register("f2_mean_sketch", _CUM4 + "SELECT round((SELECT median(n) FROM (SELECT row, sum(A * A) AS n FROM z GROUP BY row)) + (SELECT sum(k2) FROM st), 5) AS mean")
def f2_mean_sketch(spark, d):
    return rounded(cum_sketch.cum_build(W.load(spark, d, "W4"), 5, 256).f2_mean(), 5)


for _form, _twice in (("corrected", 2), ("as_printed", 1)):

    @register(
        "f2_var_sketch" + ("" if _twice == 2 else "_as_printed"),
        _CUM4 + f", r AS (SELECT row, sum(A * A) AS n, sum(4 * D * A + {_twice} * C * C + 4 * A * B * C) AS x FROM z GROUP BY row) "
        "SELECT round(median(n) + (SELECT sum(k2) FROM st), 5) AS mean, round(median(x) + (SELECT sum(k4) FROM st), 4) AS variance, round(greatest(0, median(x) + (SELECT sum(k4) FROM st)), 4) AS clamped FROM r",
    )
    def f2_var_sketch(spark, d, form=_form):
        return rounded(cum_sketch.cum_build(W.load(spark, d, "W4"), 5, 256).f2_variance(form), 5, variance=4, clamped=4)


@register(
    "join_size_sketch",
    "WITH " + cum_sql(W.SQL["W1"], 5, 256) + ", " + cum_sql(W.SQL["W8"], 5, 256, tag="2") + ", n AS (SELECT median(x) AS a FROM (SELECT sum(A * A) AS x FROM z GROUP BY row)), n2 AS (SELECT median(x) AS a FROM (SELECT sum(A * A) AS x FROM z2 GROUP BY row)) "
    "SELECT round(median(v), 3) AS value, round(sqrt((SELECT a FROM n)) * sqrt((SELECT a FROM n2)), 3) AS scale FROM (SELECT z.row, sum(z.A * z2.A) AS v FROM z JOIN z2 ON z.row = z2.row AND z.bucket = z2.bucket GROUP BY z.row)",
)
def join_size_sketch(spark, d):
    a, b = (cum_sketch.cum_build(W.load(spark, d, n), 5, 256) for n in ("W1", "W8"))
    return rounded(a.join_size(b), 3)


@register("triple_product", _CUM4 + "SELECT round(median(x), 4) AS value FROM (SELECT row, sum(A * B * C) AS x FROM z GROUP BY row)")
def triple_product(spark, d):
    return rounded(cum_sketch.cum_build(W.load(spark, d, "W4"), 5, 256).triple_product(), 4)


@register("f2_classic_sketch", "WITH " + cum_sql(W.SQL["W4"], 100, 1) + "SELECT round((SELECT median(m) FROM (SELECT row % 5 AS g, avg(n) AS m FROM (SELECT row, sum(A * A) AS n FROM z GROUP BY row) GROUP BY g)) + (SELECT sum(k2) FROM st), 4) AS mean")
def f2_classic_sketch(spark, d):
    return rounded(cum_sketch.cum_build(W.load(spark, d, "W4"), 100, variant="classic").f2_mean(), 4)


_U = f"((({H.hash_sql('row_id', 'abcd')}) + 1) / {H.P}.0::DOUBLE)"
_SUFFIX = f"""
WITH s AS ({W.SQL['W4']}),
k AS (SELECT copy, item, p, row_id, row_number() OVER (PARTITION BY copy ORDER BY -ln({_U}) / p, row_id) AS n, sum(p) OVER (PARTITION BY copy) AS total FROM s, {H.params_sql(1, 50, 'key')}),
d AS (SELECT * FROM k WHERE n = 1),
r AS (SELECT d.copy, sum(s.p) AS r FROM d JOIN s ON s.item = d.item AND s.row_id > d.row_id GROUP BY d.copy),
x AS (SELECT d.copy, (pow(p + coalesce(r, 0), 3) - pow(coalesce(r, 0), 3)) * total / p AS x FROM d LEFT JOIN r USING (copy))
"""


@register("suffix_copies_k3", _SUFFIX + "SELECT copy, round(x, 4) AS x FROM x")
def suffix_copies_k3(spark, d):
    return rounded(suffix_sampler.copy_estimates(W.load(spark, d, "W4", True), 3, 50, family="portable"), 4)


@register("suffix_sampler_k3", _SUFFIX + "SELECT round(median(m), 4) AS value FROM (SELECT copy % 5 AS g, avg(x) AS m FROM x GROUP BY g)")
def suffix_sampler_k3(spark, d):
    return rounded(suffix_sampler.suffix_sampler(W.load(spark, d, "W4", True), 3, 50, 5, family="portable"), 4)


@register("suffix_mass", f"SELECT item, row_id, round(coalesce(sum(p) OVER (PARTITION BY item ORDER BY row_id ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), 0), 7) AS later FROM ({W.SQL['W4']})")
def suffix_mass(spark, d):
    return rounded(suffix_sampler.suffix_mass(W.load(spark, d, "W4", True)), 7)


@register("f3_sketch", _SUFFIX + ", " + cum_sql(W.SQL["W4"], 5, 256) + "SELECT round((SELECT sum(k3) FROM st) + 3 * (SELECT median(v) FROM (SELECT row, sum(A * E) AS v FROM z GROUP BY row)) + (SELECT median(m) FROM (SELECT copy % 5 AS g, avg(x) AS m FROM x GROUP BY g)), 3) AS mean")
def f3_sketch(spark, d):
    return rounded(suffix_sampler.f3_mean(W.load(spark, d, "W4", True), 5, 256, 50, 5, family="portable"), 3)


@register("f3_precondition", f"SELECT w, round(sum(p), 4) AS weight, count(DISTINCT item) AS items, sum(p) >= count(DISTINCT item) AS holds FROM ({streams('W1 W2 W4')}) GROUP BY w")
def f3_precondition(spark, d):
    return rounded(each(spark, d, "W1 W2 W4", suffix_sampler.f3_precondition), 4)


@register("f4_sketch", _SUFFIX.replace(", 3)", ", 4)") + ", " + cum_sql(W.SQL["W4"], 5, 256) + "SELECT round((SELECT sum(k4) FROM st) + (SELECT median(v) FROM (SELECT row, sum(4 * D * A + 3 * C * C + 6 * A * B * C) AS v FROM z GROUP BY row)) + (SELECT median(m) FROM (SELECT copy % 5 AS g, avg(x) AS m FROM x GROUP BY g)), 2) AS mean")
def f4_sketch(spark, d):
    return rounded(suffix_sampler.f4_mean(W.load(spark, d, "W4", True), 5, 256, 50, 5, family="portable"), 2)


@register(
    "fk_level_sampling",
    f"WITH v AS (SELECT item, sum(p) AS v, {H.level_sql(H.hash_sql('item', H.coefficients(1, 0, 'level')), 16)} - 1 AS top FROM ({W.SQL['W4']}) GROUP BY item), "
    "r AS (SELECT item, v, level, row_number() OVER (PARTITION BY level ORDER BY v DESC, item) AS n FROM (SELECT item, v, unnest(range(0, top + 1)) AS level FROM v)), "
    "k AS (SELECT * FROM r WHERE n <= 256), e AS (SELECT level, min(v) FILTER (n = 256) AS edge FROM k GROUP BY level) "
    "SELECT round(coalesce(sum(v ** 3 * 2.0 ** k.level), 0), 6) AS value FROM k JOIN e ON k.level = e.level LEFT JOIN e o ON o.level + 1 = k.level "
    "WHERE (k.level = 0 OR (o.edge IS NOT NULL AND v < o.edge)) AND (e.edge IS NULL OR v >= e.edge)",
)
def fk_level_sampling(spark, d):
    return rounded(suffix_sampler.fk_level_sampling(W.load(spark, d, "W4"), 3))


# ---------------------------------------------------------------- world sampler

_HEADS = H.alive_sql(H.hash_sql("row_id", "abcd"), H.hash_sql("row_id", "efgh"))
_ALIVE = f"(SELECT copy AS world, item, row_id FROM ({{s}}), {H.coins_sql(1, 64)} WHERE {_HEADS})"
_SUMMARY = "round(avg(f), 5) AS mean, round(sum(f * f) / 63 - avg(f) * avg(f), 3) AS var_printed, round(var_samp(f), 4) AS var_bessel"


def _sampled(f: str, s: str = "W4") -> str:
    return f"WITH a AS {_ALIVE.format(s=W.SQL[s])}, f AS (SELECT w.world, coalesce(x.f, 0)::DOUBLE AS f FROM (SELECT unnest(range(64)) AS world) w LEFT JOIN ({f}) x USING (world)) SELECT {_SUMMARY} FROM f"


def _world_query(aggregate: str, inner: str, sql: str | None):
    @register(f"world_sampler_{aggregate}" + ("" if inner == "exact" else f"_{inner}"), sql)
    def run(spark, d):
        out = worlds.world_sampler(W.load(spark, d, "W4", True), aggregate, 64, inner, copies=16)
        return rounded(out, 5, var_printed=3, var_bessel=4)


_world_query("f1", "exact", _sampled("SELECT world, count(*) AS f FROM a GROUP BY world"))
_world_query("f0", "exact", _sampled("SELECT world, count(DISTINCT item) AS f FROM a GROUP BY world"))
_world_query("f2", "exact", _sampled("SELECT world, sum(n * n) AS f FROM (SELECT world, item, count(*) AS n FROM a GROUP BY world, item) GROUP BY world"))
_MAPS = f"SELECT world, copy, bit_or(1::BIGINT << ({H.level_sql(H.hash_sql('item', 'abcd'), 31)} - 1)) AS m FROM (SELECT DISTINCT world, item FROM a), {H.params_sql(1, 16, 'level')} GROUP BY world, copy"
_world_query("f0", "fm", _sampled(f"SELECT world, pow(2, sum(bit_count((~m & (m + 1)) - 1)) / 16) / 0.77351 AS f FROM ({_MAPS}) GROUP BY world"))
_world_query("f0", "fm_highest", _sampled(f"SELECT world, sum(pow(2, floor(log2(m)) + 1)) / 16 AS f FROM ({_MAPS}) GROUP BY world"))
_TOW = (
    f"SELECT world, median(x) AS f FROM (SELECT world, row, sum(v * v) AS x FROM (SELECT world, s1.copy AS row, (({H.hash_sql('item', tuple('s2.' + x for x in 'abcd'))}) // 2) % 64 AS bucket, sum({H.sign_sql(H.hash_sql('item', tuple('s1.' + x for x in 'abcd')))}) AS v "
    f"FROM a, {H.params_sql(1, 5, 'sign')} s1 JOIN {H.params_sql(1, 5, 'bucket')} s2 ON s1.copy = s2.copy GROUP BY 1, 2, 3) GROUP BY world, row) GROUP BY world"
)
_world_query("f2", "tow", _sampled(_TOW))


@register("builtin_sketches")
def builtin_sketches(spark, d):
    """Spark's own sketches on the listed items: HLL, approximate quantiles and frequent items, for comparison."""
    us = W.zipf(spark, d, 1.0)
    return us.df.agg(
        F.hll_sketch_estimate(F.hll_sketch_agg("item")).alias("distinct_hll"), F.approx_count_distinct("item").alias("distinct_hllpp"),
        F.percentile_approx("item", [0.5, 0.9], 1000).alias("quantiles"), F.count(F.lit(1)).alias("n"),
    )


@register("join_size_views_purchases", f"SELECT round(sum(a.v * b.v), 4) AS mean FROM (SELECT item // 5 AS u, sum(p) AS v FROM ({W.SQL['W4']}) WHERE item % 5 = 0 GROUP BY 1) a JOIN (SELECT item // 5 AS u, sum(p) AS v FROM ({W.SQL['W4']}) WHERE item % 5 = 2 GROUP BY 1) b USING (u)")
def join_size_views_purchases(spark, d):
    """Views against purchases of each user, added up by user first."""
    rows = W.load(spark, d, "W4").df
    side = lambda code: UncertainStream.of(rows.filter(F.col("item") % 5 == code), F.floor(F.col("item") / 5), "p")
    return rounded(exact.join_size_exact(side(0), side(2)).select("mean"), 4)


@register("world_sampler_f0_hll")
def world_sampler_f0_hll(spark, d):
    return rounded(worlds.world_sampler(W.load(spark, d, "W4", True), "f0", 16, "hll"))


@register("grounded_world", f"SELECT copy::INT AS world, item, row_id FROM ({W.SQL['W4']}), {H.coins_sql(1, 2)} WHERE {_HEADS}")
def grounded_world(spark, d):
    return worlds.ground(W.load(spark, d, "W4", True), 2)


@register(
    "world_sampler_medians",
    f"WITH a AS {_ALIVE.format(s=W.SQL['W2'])}, f AS (SELECT world, count(*)::DOUBLE AS f FROM a GROUP BY world) SELECT round(median(m), 5) AS mean, round(median(v), 3) AS var_printed, round(median(b), 4) AS var_bessel "
    "FROM (SELECT world % 4 AS g, avg(f) AS m, sum(f * f) / (count(*) - 1) - avg(f) * avg(f) AS v, var_samp(f) AS b FROM f GROUP BY g)",
)
def world_sampler_medians(spark, d):
    return rounded(worlds.world_sampler(W.load(spark, d, "W2", True), "f1", 64, repeats=4), 5, var_printed=3, var_bessel=4)


# ---------------------------------------------------------------- set operations, groupings, windows, joins

_PAIR = (
    f"WITH x AS (SELECT item, 1 - product(1 - p) AS pa FROM ({W.SQL['W4']}) GROUP BY item), y AS (SELECT item, 1 - product(1 - p) AS pb FROM ({W.SQL['W8']}) GROUP BY item), "
    "j AS (SELECT coalesce(x.item, y.item) AS item, coalesce(pa, 0) AS pa, coalesce(pb, 0) AS pb FROM x FULL JOIN y ON x.item = y.item) "
)


def _sides(spark, d):
    return W.load(spark, d, "W4"), W.load(spark, d, "W8")


for _name, _expr, _where in (("union", "1 - (1 - pa) * (1 - pb)", "true"), ("intersection", "pa * pb", "pa > 0 AND pb > 0"), ("difference", "pa * (1 - pb)", "pa > 0")):

    @register(f"set_{_name}", _PAIR + f"SELECT item, round({_expr}, 9) AS occ FROM j WHERE {_where}")
    def set_op(spark, d, name=_name):
        return rounded(getattr(setops, name)(*_sides(spark, d)), 9)


@register("set_expected_sizes", _PAIR + "SELECT round(sum(1 - (1 - pa) * (1 - pb)), 5) AS union_size, round(sum(pa * pb), 5) AS intersection_size, round(sum(pa * (1 - pb)), 5) AS difference_size, round(sum(pa * pb) / sum(1 - (1 - pa) * (1 - pb)), 8) AS jaccard FROM j")
def set_expected_sizes(spark, d):
    return rounded(setops.expected_sizes(*_sides(spark, d)), 5, jaccard=8)


_LABELS = "(SELECT doc_id AS item, CASE quality WHEN 1 THEN 0.9 ELSE 0.4 END::DOUBLE AS p FROM labels)"


@register(
    "semi_anti_items",
    f"SELECT 'semi' AS kind, round(sum(p), 6) AS mean, count(*) AS n FROM {_LABELS} WHERE item IN (SELECT doc_id FROM labels WHERE toxic = 1) UNION ALL SELECT 'anti', round(sum(p), 6), count(*) FROM {_LABELS} WHERE item NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)",
)
def semi_anti_items(spark, d):
    rows = W.table(spark, d, "labels")
    a = UncertainStream.of(rows, "doc_id", F.when(F.col("quality") == 1, 0.9).otherwise(0.4))
    b = UncertainStream.of(rows.filter("toxic = 1"), "doc_id", F.lit(1.0))
    out = [f(a, b).df.agg(F.sum("p").alias("mean"), F.count(F.lit(1)).alias("n")).withColumn("kind", F.lit(k)) for k, f in (("semi", setops.semi), ("anti", setops.anti))]
    return rounded(out[0].unionByName(out[1]))


_MOMENTS = "count(*) AS n, round(sum(p), 4) AS mean, round(sum(p * (1 - p)), 4) AS variance"
_LINES = "(SELECT l_returnflag, l_linestatus, l_quantity / 50 AS p FROM lineitem)"


def _lines(spark, d):
    return W.table(spark, d, "lineitem").select("l_returnflag", "l_linestatus", (F.col("l_quantity") / 50).alias("p"))


@register("f1_rollup", f"SELECT l_returnflag, l_linestatus, {_MOMENTS}, grouping(l_returnflag, l_linestatus)::BIGINT AS gid FROM {_LINES} GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def f1_rollup(spark, d):
    return rounded(relational.rollup(_lines(spark, d), "l_returnflag", "l_linestatus"), 4)


@register("f1_cube", f"SELECT l_returnflag, l_linestatus, {_MOMENTS}, grouping(l_returnflag, l_linestatus)::BIGINT AS gid FROM {_LINES} GROUP BY CUBE (l_returnflag, l_linestatus)")
def f1_cube(spark, d):
    return rounded(relational.cube(_lines(spark, d), "l_returnflag", "l_linestatus"), 4)


@register("grouping_sets", f"SELECT l_returnflag, l_linestatus, {_MOMENTS} FROM {_LINES} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def grouping_sets(spark, d):
    return rounded(relational.grouping_sets(_lines(spark, d), [["l_returnflag"], ["l_linestatus"]], ["l_returnflag", "l_linestatus"]), 4)


@register(
    "region_moments",
    f"SELECT r_name, n_name, {_MOMENTS} FROM ({W.SQL['W3']}) s JOIN customer ON item = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
)
def region_moments(spark, d):
    t = lambda n, *c: W.table(spark, d, n).select(*c)
    dims = t("nation", "n_nationkey", "n_name", "n_regionkey").join(F.broadcast(t("region", "r_regionkey", "r_name")), F.col("n_regionkey") == F.col("r_regionkey"))  # 25 and 5 rows
    rows = W.load(spark, d, "W3").df.join(t("customer", "c_custkey", "c_nationkey"), F.col("item") == F.col("c_custkey")).join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey"))
    return rounded(rows.rollup("r_name", "n_name").agg(*relational.moments()), 4)


@register("f0_by_group", f"SELECT event_type, round(sum(1 - q), 6) AS mean, round(sum(q * (1 - q)), 6) AS variance FROM (SELECT event_type, item, product(1 - p) AS q FROM (SELECT event_type, user_id AS item, least(value, 500) / 500 AS p FROM events WHERE value > 0) GROUP BY 1, 2) GROUP BY event_type")
def f0_by_group(spark, d):
    rows = W.table(spark, d, "events").select("event_type", F.col("user_id").alias("item"), (F.least("value", F.lit(500.0)) / 500).alias("p")).filter("p > 0")
    return rounded(exact.f0_exact(UncertainStream(rows), ("event_type",)))


@register(
    "running_moments",
    f"SELECT item, row_id, round(sum(p) OVER w + 1e-11, 7) AS running_mean, round(1 - exp(sum(CASE WHEN p < 1 THEN ln(1 - p) ELSE -1e9 END) OVER w) + 1e-11, 7) AS running_occ, round(lag(p, 1, 0) OVER (PARTITION BY item ORDER BY row_id) + 1e-11, 7) AS before, "
    f"round(lead(p, 1, 0) OVER (PARTITION BY item ORDER BY row_id) + 1e-11, 7) AS after FROM ({W.SQL['W4']}) WINDOW w AS (PARTITION BY item ORDER BY row_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)",
)
def running_moments(spark, d):
    return rounded(relational.running(W.load(spark, d, "W4", True).df, "item", "row_id"), 7, NUDGE)


@register("sliding_rows", f"SELECT item, row_id, round(sum(p) OVER (PARTITION BY item ORDER BY row_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 7) AS mean FROM ({W.SQL['W4']})")
def sliding_rows(spark, d):
    return rounded(relational.sliding_rows(W.load(spark, d, "W4", True).df, "item", "row_id", 5), 7)


_EVENTS = f"(SELECT e.ts, e.event_type, e.user_id, s.* FROM events e JOIN ({W.SQL['W4']}) s ON e.event_id = s.row_id)"


def _events(spark, d):
    return W.events(W.table(spark, d, "events"), True, True).df


@register("tumbling_moments", f"SELECT epoch(date_trunc('hour', ts))::BIGINT AS start, {_MOMENTS} FROM {_EVENTS} GROUP BY 1")
def tumbling_moments(spark, d):
    out = relational.tumbling(_events(spark, d), "1 hour").withColumn("start", F.unix_timestamp("window_start")).drop("window_start")
    return rounded(out, 4)


@register(
    "sliding_f0",
    f"WITH x AS (SELECT (epoch_us(ts) // 3600000000 - j) * 3600 AS start, item, product(1 - p) AS q FROM {_EVENTS}, (VALUES (0), (1)) AS t(j) GROUP BY 1, 2) SELECT start, round(sum(1 - q) + 1e-11, 6) AS mean, round(sum(q * (1 - q)) + 1e-11, 6) AS variance FROM x GROUP BY start",
)
def sliding_f0(spark, d):
    out = relational.sliding_f0(_events(spark, d), "2 hours", "1 hour").withColumn("start", F.unix_timestamp("window_start")).drop("window_start")
    return rounded(out, 6, NUDGE)


@register(
    "session_moments",
    f"WITH a AS (SELECT *, CASE WHEN ts > lag(ts) OVER (PARTITION BY item ORDER BY ts) + INTERVAL 1 DAY OR lag(ts) OVER (PARTITION BY item ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS new FROM {_EVENTS}), "
    f"b AS (SELECT *, sum(new) OVER (PARTITION BY item ORDER BY ts) AS s FROM a) SELECT item, (epoch_us(min(ts)))::BIGINT AS start, {_MOMENTS} FROM b GROUP BY item, s",
)
def session_moments(spark, d):
    out = relational.sessions(_events(spark, d), "item", "1 day").withColumn("start", F.unix_micros("session_start")).drop("session_start")
    return rounded(out, 4)


@register(
    "asof_reliability",
    "WITH r AS (SELECT user_id, ts, value FROM events WHERE event_type = 'view'), l AS (SELECT user_id, ts, event_id FROM events WHERE event_type = 'purchase') "
    "SELECT l.event_id, l.user_id, round((SELECT max_by(value, (epoch_us(r.ts), value)) FROM r WHERE r.user_id = l.user_id AND r.ts <= l.ts), 6) AS value FROM l",
)
def asof_reliability(spark, d):
    rows = W.table(spark, d, "events")
    left, right = rows.filter("event_type = 'purchase'"), rows.filter("event_type = 'view'").select("user_id", "ts", "value")
    return rounded(relational.as_of(left.select("user_id", "ts", "event_id"), right, "user_id", "ts", "value", ["event_id"]).select("event_id", "user_id", "value"))


@register(
    "interval_join_events",
    f"SELECT count(*) AS n, round(sum(a.p * b.p), 6) AS mean FROM (SELECT user_id, ts, p FROM {_EVENTS} WHERE event_type = 'view') a JOIN (SELECT user_id, ts, p FROM {_EVENTS} WHERE event_type = 'purchase') b "
    "ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR",
)
def interval_join_events(spark, d):
    rows = W.table(spark, d, "events").select("user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"), (F.least("value", F.lit(500.0)) / 500).alias("p")).filter("p > 0")
    both = relational.interval_join(rows.filter("event_type = 'view'"), rows.filter("event_type = 'purchase'"), "user_id", 6 * 3600)
    return rounded(both.agg(F.count(F.lit(1)).alias("n"), F.sum("p").alias("mean")))


@register("pivot_event_type", "SELECT user_id, " + ", ".join(f"round(coalesce(sum(p) FILTER (event_type = '{k}'), 0), 6) AS {k}" for k in W.EVENT_TYPES) + f" FROM {_EVENTS} GROUP BY user_id")
def pivot_event_type(spark, d):
    rows = W.table(spark, d, "events").select("user_id", "event_type", (F.least("value", F.lit(500.0)) / 500).alias("p")).filter("p > 0")
    return rounded(relational.pivot(rows, "user_id", "event_type", W.EVENT_TYPES))


@register("unpivot_event_type", f"SELECT event_type AS kind, round(sum(p), 5) AS mean FROM {_EVENTS} GROUP BY event_type")
def unpivot_event_type(spark, d):
    rows = W.table(spark, d, "events").select("user_id", "event_type", (F.least("value", F.lit(500.0)) / 500).alias("p")).filter("p > 0")
    long = relational.unpivot(relational.pivot(rows, "user_id", "event_type", W.EVENT_TYPES), "user_id", W.EVENT_TYPES)
    return rounded(long.groupBy("kind").agg(F.sum("mean").alias("mean")), 5)


@register("json_props_moments", f"SELECT json_extract_string(props, '$.k') AS k, {_MOMENTS} FROM (SELECT props, least(value, 500) / 500 AS p FROM events WHERE value > 0) GROUP BY 1")
def json_props_moments(spark, d):
    rows = W.table(spark, d, "events").select(F.get_json_object("props", "$.k").alias("k"), (F.least("value", F.lit(500.0)) / 500).alias("p")).filter("p > 0")
    return rounded(rows.groupBy("k").agg(*relational.moments()), 4)


@register("host_distinct", f"SELECT round(sum(1 - q), 6) AS mean FROM (SELECT {H.item_of_string_sql('host')} AS item, product(0.3::DOUBLE) AS q FROM (SELECT regexp_extract(url, '://([^/]*)', 1) AS host FROM pages) GROUP BY 1)")
def host_distinct(spark, d):
    rows = W.table(spark, d, "pages").select(H.item_of_string(F.regexp_extract("url", "://([^/]*)", 1)).alias("item"))
    return rounded(exact.f0_exact(UncertainStream.of(rows, "item", F.lit(0.7))).select("mean"))


@register("zipf_stream", f"SELECT item, count(*) AS n, round(sum(p), 5) AS mass FROM ({W.zipf_sql(1.0)}) GROUP BY item")
def zipf_stream(spark, d):
    return rounded(W.zipf(spark, d, 1.0).df.groupBy("item").agg(F.count(F.lit(1)).alias("n"), F.sum("p").alias("mass")), 5)


@register("hash_sample", f"SELECT row_id FROM ({W.SQL['W4']}) WHERE {H.hash_sql('row_id', H.coefficients(1, 0, 'stage'))} < {int(0.1 * H.P)}")
def hash_sample(spark, d):
    return relational.bernoulli_sample(W.load(spark, d, "W4", True).df, 0.1).select("row_id")


_RATES = {"view": 0.05, "purchase": 0.5}


@register("stratified_sample", "SELECT event_id, event_type FROM events WHERE " + " OR ".join(f"(event_type = '{k}' AND {H.hash_sql('event_id', H.coefficients(1, 0, 'stage'))} < {int(r * H.P)})" for k, r in _RATES.items()))
def stratified_sample(spark, d):
    rows = W.table(spark, d, "events").select("event_id", "event_type", F.col("event_id").alias("row_id"))
    return relational.stratified_sample(rows, "event_type", _RATES).drop("row_id")


_GRAMS = "SELECT DISTINCT {key}, list_aggregate(w[i + 1 : i + 4], 'string_agg', ' ') AS g FROM (SELECT {key}, w, unnest(range(0, len(w) - 3)) AS i FROM (SELECT {key}, regexp_split_to_array(trim(lower(text)), '\\s+') AS w FROM {table}) WHERE len(w) >= 4)"


@register(
    "linkage_matches",
    f"WITH b AS ({_GRAMS.format(key='item_id', table='benchmark')}), g AS ({_GRAMS.format(key='doc_id', table='documents')}), n AS (SELECT item_id, count(*) AS n FROM b GROUP BY 1), "
    "m AS (SELECT doc_id, item_id, count(*) AS c FROM g JOIN b USING (g) GROUP BY 1, 2) SELECT doc_id AS item, round(c / n, 9) AS p FROM m JOIN n USING (item_id)",
)
def linkage_matches(spark, d):
    return rounded(W.words_linkage(spark, d).df.select("item", "p"), 9)


_COS = "SELECT a.vec_id AS item, list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) AS p FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id"


@register("cosine_pairs", f"SELECT count(*) AS n, round(sum(p), 2) AS mean FROM ({_COS}) WHERE p > 0.2")
def cosine_pairs(spark, d):
    return W.cosine_linkage(spark, d).df.agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("p"), 2).alias("mean"))


@register("sql_functions", f"SELECT item, round(1 - product(1 - p), 8) AS occ, round(sum({K[3]}), 7) AS k3 FROM ({W.SQL['W4']}) GROUP BY item")
def sql_functions(spark, d):
    return rounded(sqlapi.occurrence_and_third_cumulant(W.load(spark, d, "W4")), 8, k3=7)


# ---------------------------------------------------------------- experiments (rows only: measures of estimates)

for _exp in experiments.ALL:

    @register(f"experiment_{_exp}")
    def experiment(spark, d, name=_exp):
        return experiments.run(spark, d, name)


def queries() -> dict:
    return dict(_QUERIES)


def oracle_sql() -> dict:
    return dict(_ORACLES)
