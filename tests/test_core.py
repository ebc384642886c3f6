"""Exact methods: polynomials, enumeration, goldens of the running example, invariants."""

import itertools
import random
from fractions import Fraction as Fr

import duckdb
import numpy as np
import pytest
from pyspark.sql import Observation
from pyspark.sql import functions as F

from probagg.functions import cumulants as C
from probagg.functions import hashing as H
from probagg.model import NotIndependent, UncertainStream, clip, observed, quality
from probagg.operators import exact, relational, setops, worlds
from probagg.plans import metrics, planner
from probagg.sources import workloads as W

SF = "/root/testdata/sf0.001"


def stream(spark, rows):
    return UncertainStream.of(spark.createDataFrame([(i, float(p), n) for n, (i, p) in enumerate(rows)], "item long, p double, row_id long"), "item", "p", "row_id")


def brute(rows, f, order=4):
    """Mean and central moments over all worlds, exactly."""
    dist = []
    for mask in itertools.product((0, 1), repeat=len(rows)):
        pr = Fr(1)
        items = []
        for on, (i, p) in zip(mask, rows):
            pr *= p if on else 1 - p
            items += [i] * on
        dist.append((pr, f(items)))
    mean = sum(p * x for p, x in dist)
    return [mean, *(sum(p * (x - mean) ** k for p, x in dist) for k in range(2, order + 1))]


def moment(k):
    return (lambda items: len(set(items))) if k == 0 else (lambda items: sum(items.count(i) ** k for i in set(items)))


def test_bernoulli_cumulants():
    assert C.bernoulli(2) == (0, 1, -1) and C.bernoulli(3) == (0, 1, -3, 2) and C.bernoulli(4) == (0, 1, -7, 12, -6)
    for k, p in itertools.product(range(1, 7), (Fr(1, 3), Fr(7, 8))):
        raw = [Fr(1)] + [p] * 6
        assert C.poly(C.bernoulli(k), p) == C.cumulants_of_raw(raw)[k - 1]
    kappa = [Fr(2), Fr(3), Fr(-1), Fr(5), Fr(1, 2), Fr(4)]
    c = C.central_moments(kappa)
    assert c[4] == kappa[3] + 3 * kappa[1] ** 2
    assert c[6] == kappa[5] + 15 * kappa[3] * kappa[1] + 10 * kappa[2] ** 2 + 15 * kappa[1] ** 3
    assert C.cumulants_of_raw(C.raw_moments(kappa)) == kappa


def test_running_example(spark):
    toy = W.toy(spark)
    assert exact.f1_moments(toy).first() == pytest.approx((13 / 12, 95 / 144))
    got = exact.f1_central_moments(toy, 6).first()
    assert [got[f"c{k}"] for k in range(3, 7)] == pytest.approx([145 / 864, 7487 / 6912, 53905 / 62208, 7817755 / 2985984])
    assert exact.f0_central_moments(toy).first() == pytest.approx((1, 0.5, 0, 0.5))
    assert exact.f2_exact(toy).first() == pytest.approx((1.25, 23 / 16))
    assert exact.fk_moments(toy, 2, 4).first() == pytest.approx((1.25, 23 / 16, 85 / 32, 2893 / 256))
    assert exact.fk_moments(toy, 3, 2).first() == pytest.approx((19 / 12, 695 / 144))
    assert exact.fk_moments(toy, 4, 2).first() == pytest.approx((9 / 4, 303 / 16))
    assert exact.join_size_exact(toy, toy).first() == pytest.approx((85 / 144, 13151 / 20736))
    assert [exact.fractional_moment(toy, k).first()[0] for k in (2, 3, 4)] == pytest.approx([85 / 144, 559 / 1728, 3697 / 20736])
    assert [r.mean for r in exact.f0_derived_means(toy, [1, 2, 3, 4]).orderBy("m").collect()] == pytest.approx([1, 1.5, 1.75, 1.875])
    gap = exact.self_join_gap(toy).first()
    assert gap.self_join - gap.independent_join == pytest.approx(gap.gap) == pytest.approx(95 / 144)


def test_random_streams_against_all_worlds(spark):
    pick = random.Random(14)
    for _ in range(4):
        rows = [(pick.randint(1, 4), Fr(pick.randint(1, 10), 10)) for _ in range(pick.randint(1, 8))]
        us = stream(spark, rows)
        assert exact.f0_central_moments(us).first() == pytest.approx([float(x) for x in brute(rows, moment(0))], abs=1e-9)
        assert exact.f2_exact(us).first() == pytest.approx([float(x) for x in brute(rows, moment(2), 2)], abs=1e-9)
        assert exact.fk_moments(us, 3, 2).first() == pytest.approx([float(x) for x in brute(rows, moment(3), 2)], abs=1e-7)
        for k in (0, 2):
            assert worlds.naive_moments(us, f"f{k}").first() == pytest.approx([float(x) for x in brute(rows, moment(k))], abs=1e-9)


def test_edges(spark):
    empty = stream(spark, [])
    assert exact.f0_exact(empty).first() == (0, 0) and exact.f2_exact(empty).first() == (0, 0) and exact.f1_moments(empty).first() == (0, 0)
    tiny = stream(spark, [(i, 1e-10) for i in range(1000)])
    assert exact.f0_exact(tiny).first()[0] == pytest.approx(1e-7, rel=1e-9)
    sure = stream(spark, [(1, 1), (1, 1), (2, 1)])
    assert exact.f0_exact(sure).first() == (2, 0) and exact.f2_exact(sure).first() == (5, 0)
    bad = spark.createDataFrame([(1, None), (1, float("nan")), (1, 0.0), (1, -0.1), (1, 1.2), (None, 0.5), (-1, 0.5), (3, 0.5)], "item long, p double")
    assert UncertainStream.of(bad, "item", "p").df.count() == 1
    q = quality(bad).first()
    assert (q.rows, q.null_item, q.negative_item, q.null_p, q.nan_p, q.zero_p, q.out_of_range_p) == (8, 1, 1, 1, 1, 1, 2)
    seen = Observation("rows")
    assert observed(bad, seen).count() == 8 and seen.get == {"rows": 8, "nulls": 2, "out_of_range": 4}
    assert [r[0] for r in bad.select(clip(F.col("p"))).collect()][2:5] == [0.0, 0.0, 1.0]
    with pytest.raises(ValueError):
        worlds.enumerate_worlds(stream(spark, [(1, 0.5)] * 21))


def test_dependent_rows_offer_means_only(spark):
    toy = W.toy(spark)
    both = toy.join_rows(toy)
    assert exact.f1_moments(both).columns == ["mean"]
    with pytest.raises(NotIndependent):
        exact.f2_exact(both)
    rows = spark.createDataFrame([([(1, 0.5), (2, 0.5)],)], "alt array<struct<item:long,p:double>>")
    with pytest.raises(NotIndependent):
        exact.f0_exact(UncertainStream.of_alternatives(rows, "alt"))


def test_hashes_agree_in_three_engines(spark):
    co = H.coefficients(3, 2, "level")
    xs = [0, 1, 7, 12345, H.P, H.P + 5, 2**61]
    want = [H.hash_int(x, co) for x in xs]
    df = spark.createDataFrame([(x,) for x in xs], "x long")
    assert [r[0] for r in df.select(H.hash_col(F.col("x"), co)).collect()] == want
    assert [duckdb.sql(f"SELECT {H.hash_sql(f'{x}::BIGINT', co)}").fetchall()[0][0] for x in xs] == want
    level = lambda h: min(31, (h & -h).bit_length() if h else 31)
    assert [r[0] for r in df.select(H.level(H.hash_col(F.col("x"), co), 31)).collect()] == [level(h) for h in want]
    n = [0] * 32
    for x in range(4000):
        n[level(H.hash_int(x, co))] += 1
    assert abs(n[1] - 2000) < 200 and abs(n[2] - 1000) < 150
    key = df.select(H.chain([F.col("x"), F.col("x")])).collect()
    assert [r[0] for r in key] == [duckdb.sql(f"SELECT {H.chain_sql([f'{x}::BIGINT'] * 2)}").fetchall()[0][0] for x in xs]


def test_invariants(spark):
    for name in ("W2", "W4"):
        us = W.load(spark, SF, name)
        f1, f0, f2 = exact.f1_moments(us).first(), exact.f0_exact(us).first(), exact.f2_exact(us).first()
        assert f1.variance <= f1["mean"] and f0.variance <= f0["mean"]
        e = [r["mean"] for r in exact.f0_derived_means(us, [1, 2, 3]).orderBy("m").collect()]
        assert e[1] <= 2 * e[0] and e[2] <= 3 * e[0] and e[1] - e[0] == pytest.approx(f0.variance)
        assert exact.join_size_exact(us, us).first()["mean"] <= f2["mean"]
        assert exact.fk_moments(us, 3, 1).first()["mean"] >= exact.fractional_moment(us, 3).first()["value"]
        ratio = exact.f2_ratio(us).first().ratio
        assert 0 < ratio < 10


def test_row_key_is_unique(spark):
    us = W.load(spark, "/root/testdata/sf0.01", "W1", True)
    assert us.df.select("row_id").distinct().count() == us.df.count()


def test_as_of_and_intervals(spark):
    left = spark.createDataFrame([(1, 10, "a"), (1, 20, "b"), (2, 5, "c")], "k int, t int, name string")
    right = spark.createDataFrame([(1, 10, 0.1), (1, 15, 0.2), (1, 21, 0.3), (2, 6, 0.9)], "k int, t int, v double")
    got = {r.name: r.v for r in relational.as_of(left, right, "k", "t", "v", ["name"]).collect()}
    assert got == {"a": 0.1, "b": 0.2, "c": None}
    at = lambda s: F.timestamp_seconds(F.lit(s))
    a = spark.range(1).select(F.lit(1).alias("item"), at(100).alias("ts"), F.lit(0.5).alias("p"))
    b = a.select("item", at(100).alias("ts"), "p").union(a.select("item", at(160).alias("ts"), "p")).union(a.select("item", at(161).alias("ts"), "p"))
    assert relational.interval_join(a, b, "item", 60).count() == 2


def test_set_sizes(spark):
    a, b = stream(spark, [(1, 0.5), (2, 0.25)]), stream(spark, [(2, 0.5), (3, 1.0)])
    got = setops.expected_sizes(a, b).first()
    assert (got.union_size, got.intersection_size, got.difference_size) == pytest.approx((0.5 + 0.625 + 1, 0.125, 0.5 + 0.125))
    assert setops.semi(a, b).df.count() == 1 and setops.anti(a, b).df.count() == 1


def test_planner_and_metrics():
    assert planner.plan_samples(100, 100, 0.1) == 1 or planner.plan_samples(100, 100, 0.1) == 2
    assert planner.worlds_until_nonempty(10_000, 1e-10) == pytest.approx(1e6, rel=1e-3)
    fit = planner.plan_equal_space(1 << 20)
    assert fit["fm_copies"] * 62 == pytest.approx(64 * fit["occurrence_copies"], rel=0.02)
    assert planner.space_bytes("occurrence", copies=fit["occurrence_copies"], levels=31) <= 1 << 20
    assert metrics.rel_error(9, 10) == pytest.approx(0.1) and metrics.coverage([9, 12], 10, 0.1) == 0.5
    assert metrics.one_sided_violations({1: 2.0, 2: 1.0}, {1: 1.0, 2: 1.0}) == 1


def test_all_embeddings_are_queries(spark, tmp_path):
    from probagg.sources import workloads

    rng = np.random.default_rng(3)
    v = rng.normal(size=(1100, 8))
    v = (v / np.linalg.norm(v, axis=1)[:, None]).astype(np.float32)
    spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    c = v.astype(np.float64) @ v.astype(np.float64).T
    i, j = np.nonzero(np.triu(c > 0.2, 1))
    for block in (500, 5000):
        got = workloads.cosine_linkage(spark, str(tmp_path), block=block).df.toPandas()
        assert sorted(got["item"]) == sorted(i) and abs(got["p"].sum() - np.minimum(1, c[i, j]).sum()) < 1e-6


def test_written_tables_are_cleared(spark, monkeypatch):
    import os

    from probagg.sources import shared

    monkeypatch.setattr(shared, "_MADE", [])
    held = shared.materialise(spark.range(10))
    (path,) = (x.removeprefix("file://") for x in shared._MADE)
    assert held.count() == 10 and os.path.isdir(path)
    assert shared.clear(spark) == 1 and not os.path.exists(path) and shared.clear(spark) == 0


def test_enumeration_and_experiments_read_given_tables(spark, tmp_path):
    """Queries that made their rows up: other tables give other rows."""
    from probagg import catalogue
    from probagg.plans import experiments
    from probagg.sources import workloads

    rows = [(i, None, i, ["view", "click", "purchase", "signup", "error"][i % 5], 10.0 + 80 * (i < 20)) for i in range(40)]
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string, value double").write.parquet(f"{tmp_path}/events.parquet")
    spark.createDataFrame([(i, i % 50 + 1) for i in range(700)], "p_partkey long, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    got = {r.items: r.pr for r in catalogue.queries()["toy_worlds"](spark, str(tmp_path)).collect()}
    assert len(got) == 18 and got[""] == 0.03125 and got["1,2"] == 0.125  # five rows of one half each
    moments = {r.aggregate: r for r in catalogue.queries()["toy_naive_moments"](spark, str(tmp_path)).collect()}
    assert (moments["f1"].mean, moments["f1"].c2, moments["f0"].mean) == (2.5, 1.25, 2.0)
    updates = catalogue.queries()["experiment_updates_by_space"](spark, str(tmp_path)).collect()
    assert all(r.value == 40 * r.error for r in updates)
    us = experiments.zipf(spark, str(tmp_path), 1.0)
    assert {r.row_id: r.p for r in us.df.collect()} == {i: (i % 50 + 1) / 50 for i in range(700)}  # chances of the table
    same = workloads.zipf_of(us.df.select("row_id"), 1.0, 1000).df.collect()
    assert sorted(workloads.zipf_large(us.df.select("row_id"), 1.0, 1000).df.collect()) == sorted(same)
