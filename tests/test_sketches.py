"""Sketches and samplers: merging, both paths, error over seeds, one-sided bounds, contrasts."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from probagg.functions import hashing as H
from probagg.model import UncertainStream
from probagg.operators import cum_sketch, exact, fm, occ_sketch, point, suffix_sampler, worlds
from probagg.plans import metrics, planner
from probagg.sources import sketch_store, zipf_source
from probagg.sources import workloads as W

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def w2(spark):
    us = W.load(spark, SF, "W2", True)
    us.df.cache().count()
    return us


@pytest.fixture(scope="module")
def w4(spark):
    us = W.load(spark, SF, "W4", True)
    us.df.cache().count()
    return us


def cells(sketch):
    return {(r.copy, r.level): (round(r.ls, 9), r.sure) for r in sketch.cells.collect()}


def test_occurrence_paths_merge_and_partitions_agree(w2, spark):
    from dataclasses import replace

    whole = occ_sketch.occ_build(w2, 16)
    assert cells(whole) == cells(occ_sketch.occ_build(w2, 16, path="relational"))
    parts = [occ_sketch.occ_build(w2.filter(F.col("row_id") % 2 == i), 16) for i in (0, 1)]
    assert cells(parts[0].merge(parts[1])) == cells(whole)
    assert cells(occ_sketch.occ_build(replace(w2, df=w2.df.repartition(7)), 16)) == cells(whole)
    with pytest.raises(ValueError):
        whole.merge(occ_sketch.occ_build(w2, 8))
    one, two = whole.variance(combine="median").first(), whole.variance(occ_sketch.occ_build(w2.power(2), 16), combine="median").first()
    assert one == pytest.approx(two)
    assert occ_sketch.occ_build(w2.filter("item < 0"), 16).estimate().first()[0] == 0


def test_occurrence_errors(w2, w4):
    for us in (w2, w4):
        truth = exact.f0_exact(us).first()
        log = [occ_sketch.occ_build(us, 512, seed=s).log_variance().first() for s in (1, 2, 3)]
        assert np.mean([metrics.rel_error(x["mean"], truth["mean"]) for x in log]) < 0.12
        assert np.mean([metrics.scaled_error(x["variance"], truth["variance"], truth["mean"]) for x in log]) < 0.2
    two = [occ_sketch.occ_build(w4, 1024, seed=s).variance(combine="median").first() for s in (1, 2, 3)]
    truth = exact.f0_exact(w4).first()
    assert np.mean([metrics.rel_error(x["mean"], truth["mean"]) for x in two]) < 0.4
    c3 = occ_sketch.occ_build(w4, 512).central_moment(3, combine="median", shared_level=True).first()
    assert abs(c3.c3 - exact.f0_central_moments(w4, 3).first().c3) < 13 * truth["mean"]
    wide = occ_sketch.occ_build(w2, 512, family="xx64").log_variance().first()
    assert metrics.rel_error(wide["mean"], exact.f0_exact(w2).first()["mean"]) < 0.3


def test_basic_estimates_are_within_a_factor(w4):
    truth = exact.f0_exact(w4).first()["mean"]
    got = [r.d_hat for r in occ_sketch.occ_build(w4, 200).basic().collect()]
    for c in (4, 8):
        assert np.mean([truth / c <= x <= truth * c for x in got]) >= 1 - 2 / c


def test_cumulant_sketch(w2, w4, spark):
    truth = exact.f2_exact(w4).first()
    got = [cum_sketch.cum_build(w4, 5, 512, seed=s).f2_variance().first() for s in range(1, 5)]
    assert np.mean([metrics.rel_error(x["mean"], truth["mean"]) for x in got]) < 0.08
    assert np.mean([metrics.rel_error(x["variance"], truth["variance"]) for x in got]) < 0.25
    a = cum_sketch.cum_build(w4, 3, 64)
    halves = [cum_sketch.cum_build(w4.filter(F.col("row_id") % 2 == i), 3, 64) for i in (0, 1)]
    rows = lambda s: {(r.row, r.bucket): tuple(round(x, 8) + 0.0 for x in r[2:]) for r in s.cells.collect()}
    assert rows(halves[0].merge(halves[1])) == rows(a) == rows(cum_sketch.cum_build(w4, 3, 64, path="relational"))
    join = [cum_sketch.cum_build(w2, 5, 512, seed=s).join_size(cum_sketch.cum_build(w2, 5, 512, seed=s)).first() for s in (1, 2)]
    assert np.mean([j.value for j in join]) == pytest.approx(exact.join_size_exact(w2, w2).first()["mean"], rel=0.15)
    sure = W.load(spark, SF, "W12")
    n = cum_sketch.cum_build(sure, 5, 4096).f2_variance().first()
    assert n["variance"] == pytest.approx(0, abs=1e-6) and n["mean"] == pytest.approx(exact.f2_exact(sure).first()["mean"], rel=0.1)


def test_sampler_means_hold_and_variances_fail(w4):
    f0, f2 = exact.f0_exact(w4).first(), exact.f2_exact(w4).first()
    fm_ = worlds.world_sampler(w4, "f0", 62, "fm", copies=64).first()
    assert metrics.rel_error(fm_["mean"], f0["mean"]) < 0.25
    sketch = occ_sketch.occ_build(w4, 512).log_variance().first()
    assert metrics.rel_error(fm_["var_printed"], f0["variance"]) > 10 * metrics.rel_error(sketch["variance"], f0["variance"])
    tow = worlds.world_sampler(w4, "f2", 62, "tow", buckets=128).first()
    assert metrics.rel_error(tow["mean"], f2["mean"]) < 0.15
    cum = cum_sketch.cum_build(w4, 5, 512).f2_variance().first()
    assert metrics.rel_error(tow["var_printed"], f2["variance"]) > metrics.rel_error(cum["variance"], f2["variance"])
    one = worlds.world_sampler(w4, "f1", 400).first()
    truth = exact.f1_moments(w4).first()
    assert metrics.rel_error(one["mean"], truth["mean"]) < 0.02 and metrics.rel_error(one["var_bessel"], truth["variance"]) < 0.4


def test_grounded_worlds_agree_with_the_vectorised_coins(w4):
    counted = {r.world: r["count"] for r in worlds.ground(w4, 5).groupBy("world").count().collect()}
    assert {r.world: r.f for r in worlds.per_world(w4, "f1", 5).collect()} == counted


def test_suffix_sampler_is_unbiased(spark, w4):
    toy = W.toy(spark)
    for k, want in ((2, 85 / 144), (3, 559 / 1728)):
        x = [r.x for r in suffix_sampler.copy_estimates(toy, k, 3000).collect()]
        assert abs(np.mean(x) - want) < 4 * np.std(x) / len(x) ** 0.5
    f3 = suffix_sampler.f3_mean(w4, 5, 512, 200).first()["mean"]
    assert metrics.rel_error(f3, exact.fk_moments(w4, 3, 1).first()["mean"]) < 0.3
    level = suffix_sampler.fk_level_sampling(w4, 3).first()["value"]
    assert metrics.rel_error(level, exact.fractional_moment(w4, 3).first()["value"]) < 0.25


def test_point_summaries_are_one_sided(spark):
    us = W.zipf(spark, SF, 1.0)
    truth = {r.item: r.mass for r in point.item_mass(us).collect()}
    total = sum(truth.values())
    k = 50
    ss = {r.item: (r.est, r.over) for r in point.space_saving(us, k).collect()}
    assert len(ss) == k and metrics.one_sided_violations({i: truth.get(i, 0) for i in ss}, {i: e for i, (e, _) in ss.items()}) == 0
    assert all(e - o <= truth.get(i, 0) + 1e-9 for i, (e, o) in ss.items())
    cm = {r.item: r.estimate for r in point.cm_query(point.cm_build(us, 4, 64), us.df.select("item").distinct(), 4, 64).collect()}
    assert metrics.one_sided_violations(truth, cm) == 0
    found = {r.item for r in point.heavy_hitters(us, 0.05, 0.02).collect()}
    assert {i for i, t in truth.items() if t >= 0.07 * total} <= found <= {i for i, t in truth.items() if t >= 0.03 * total}
    exact_q = {r.phi: r.item for r in point.quantiles_exact(us, [0.25, 0.5, 0.9]).collect()}
    run = {i: sum(t for j, t in truth.items() if j <= i) for i in truth}
    digest = point.tree_digest(us, 0.05, 10)
    for r in point.digest_quantiles(digest, [0.25, 0.5, 0.9]).collect():
        mass = sum(t for j, t in truth.items() if j <= r.item)
        assert abs(mass - r.phi * total) <= 0.06 * total + max(truth.values())
        assert run[exact_q[r.phi]] >= r.phi * total - 1e-6
    assert sum(r.mass for r in digest.collect()) == pytest.approx(total)
    mg = {r.item: r["count"] for r in point.misra_gries(us.df, 40).collect()}
    real = {r.item: r["count"] for r in us.df.groupBy("item").count().collect()}
    assert all(n <= real[i] for i, n in mg.items()) and 1 in mg


def test_bitmaps(w4):
    maps = fm.fm_build(w4.df, 128)
    n = w4.df.select("item").distinct().count()
    assert metrics.rel_error(fm.fm_estimate(maps, "lowest_zero", 128).first()[0], n) < 0.3
    assert fm.fm_estimate(fm.fm_merge(maps, maps), "highest", 128).first() == fm.fm_estimate(maps, "highest", 128).first()
    assert fm.fm_estimate(maps, "two_stage", 128).first()[0] > 0


def test_plans_stay_small(spark, w2):
    """One exchange of the sketch's size and no Python on the exact path."""
    raw = W.load(spark, SF, "W2")
    plan = exact.f0_exact(raw)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Pandas" not in plan and "PushedFilters: [IsNotNull(l_discount), GreaterThan(l_discount,0.0)" in plan
    cells_plan = occ_sketch.occ_build(raw, 16).cells._jdf.queryExecution().executedPlan().toString()
    assert cells_plan.count("Exchange hashpartitioning") == 1 and "Cartesian" not in cells_plan


def test_planner_choice(w4):
    assert planner.choose(w4) == "exact" and planner.choose(w4, 10) == "sketch"
    truth = exact.f2_exact(w4).first()["mean"]
    for method in ("exact", "sketch"):
        assert metrics.rel_error(planner.self_join_size(w4, method).first()["mean"], truth) < 0.1
    assert planner.distinct_count(w4, "sampler", s=62, copies=64).first()["mean"] > 0


def test_store_and_source(spark, w4, tmp_path):
    parts = [occ_sketch.occ_build(w4.filter(F.col("row_id") % 2 == i), 8) for i in (0, 1)]
    for i, s in enumerate(parts):
        sketch_store.save(s, f"{tmp_path}/store", "w4", f"2024-01-0{i + 1}")
    back = sketch_store.load(spark, f"{tmp_path}/store", "w4", "2024-01-01", "2024-01-02", 8, 31, 1)
    assert cells(back) == cells(occ_sketch.occ_build(w4, 8))
    with pytest.raises(ValueError):
        sketch_store.load(spark, f"{tmp_path}/store", "w4", "2024-01-01", "2024-01-02", 16, 31, 1)
    zipf_source.register(spark)
    made = spark.read.format("zipf_uncertain").option("rows", 3000).option("z", 1.0).load()
    ids = spark.range(3000).withColumnRenamed("id", "row_id")
    want = {(r.item, round(r.p, 9), r.row_id) for r in W.zipf_of(ids, 1.0).df.collect()}
    assert {(r.item, round(r.p, 9), r.row_id) for r in made.collect()} == want


def test_sql_surface(spark, w4):
    from probagg.functions import sqlapi

    got = {r.item: r.occ for r in sqlapi.occurrence_and_third_cumulant(w4).collect()}
    assert got == pytest.approx({r.item: r.occ for r in exact.occurrence_probability(w4).collect()})
    grounded = spark.sql("SELECT w.world, w.item FROM uncertain u, LATERAL worlds(u.item, u.p, u.row_id, 2) w").count()
    assert grounded == worlds.ground(w4, 2).count()
    packed = w4.df.groupBy().agg(sqlapi.occ_sketch_agg(4)("item", "p").alias("x")).first().x
    want = cells(occ_sketch.occ_build(w4, 4))
    assert {k: round(v[0], 6) for k, v in want.items() if not v[1]} == {(i // 32, i % 32): round(x, 6) for i, x in enumerate(packed) if x and x != float("-inf")}


def test_numpy_hashes_are_the_portable_ones():
    x = np.array([0, 1, 2, H.P - 1, H.P, H.P + 1, 2**40 + 12345, 2**62, 2**63 - 1], np.int64)
    for copy in range(50):
        co = H.coefficients(3, copy, "level")
        assert H.hash_np(x, co).tolist() == [H.hash_int(int(v), co) for v in x]
    wide = H.Hasher(np.arange(20000), 1, "xx64")(5, "level")
    assert len(np.unique(wide)) == 20000 and wide.min() >= 0 and wide.max() < 1 << 62
    share = np.bincount(worlds.levels_of(wide, 48), minlength=6)[1:6] / 20000
    assert np.allclose(share, [1 / 2, 1 / 4, 1 / 8, 1 / 16, 1 / 32], atol=0.02)


@pytest.mark.parametrize("family", ["portable", "xx64"])
def test_coins_of_small_chances(family):
    """Chances below the range of one hash: the first digit decides nearly always, the second one in the rest."""
    assert H.coin_matrix(np.arange(5), np.ones(5), 9, 1, family).all()
    rows = np.arange(200_000)
    for p in (0.3, 1e-3):
        assert abs(H.coin_matrix(rows, np.full(len(rows), p), 4, 1, family).mean() - p) < 5 * (p / 8e5) ** 0.5
    if family == "portable":  # chances whose first digit is that of the row's coin: the second one decides
        first, second = (H.hash_int(7, H.coefficients(1, 0, r)) for r in ("coin", "coin2"))
        for more, want in ((-(10**6), False), (10**6, True)):
            p = (first + (second + more) / H.P) / H.P
            assert int(p * H.P) == first and bool(H.coin_matrix(np.array([7]), np.array([p]), 1, 1)[0, 0]) == want == H.alive_int(7, p, 0, 1)


def test_finished_sketches_say_the_same_on_the_driver(w2, w4):
    sketch = occ_sketch.occ_build(w4, 200)
    local = occ_sketch.LocalOccurrence(sketch)
    for combine in ("mean", "median"):
        got = sketch.variance(combine=combine).first()
        assert local.moments(200, combine) == pytest.approx((got["mean"], got["variance"]))
    got = sketch.log_variance().first()
    assert local.moments(200, "log") == pytest.approx((got["mean"], got["variance"]))
    first = occ_sketch.occ_build(w4, 50)
    assert local.estimate(50) == pytest.approx(first.estimate().first()[0])  # the first copies are the smaller sketch
    cum = cum_sketch.cum_build(w2, 5, 128, kinds="ABCD")
    mine = cum_sketch.LocalCumulants(cum)
    got = cum.f2_variance().first()
    assert mine.f2_mean() == pytest.approx(got["mean"]) and mine.f2_variance() == pytest.approx(got["variance"])
    assert cum.bytes() == 5 * 128 * 8 * 4 == planner.space_bytes("cumulant", rows=5, buckets=128, cells=4)
    with pytest.raises(ValueError):
        cum_sketch.cum_build(w2, 5, 128, kinds="A").f2_variance()


@pytest.mark.parametrize("family", ["portable", "xx64"])
def test_families_estimate_the_same(w4, family):
    f0, f2 = exact.f0_exact(w4).first()["mean"], exact.f2_exact(w4).first()["mean"]
    assert metrics.rel_error(occ_sketch.occ_build(w4, 512, family=family).log_variance().first()["mean"], f0) < 0.15
    assert metrics.rel_error(cum_sketch.cum_build(w4, 5, 2048, family=family, kinds="A").f2_mean().first()["mean"], f2) < 0.1
    assert metrics.rel_error(worlds.world_sampler(w4, "f0", 62, "fm", copies=64, family=family).first()["mean"], f0) < 0.2
    cm = point.cm_query(point.cm_build(w4, 4, 256, family=family), w4.df.select("item").distinct(), 4, 256, family=family)
    truth = {r.item: r.mass for r in point.item_mass(w4).collect()}
    assert metrics.one_sided_violations(truth, {r.item: r.estimate for r in cm.collect()}) == 0


def test_row_samples_follow_the_weights(spark):
    """Both ways of drawing keys give row j with probability p_j / P; tasks and their order make no difference."""
    rows = [(i, p, i * 11) for i, p in enumerate((0.9, 0.1, 0.5, 1.0, 0.5))]
    for family in ("portable", "xx64"):
        many = suffix_sampler.samples(UncertainStream.of(spark.createDataFrame(rows, "item long, p double, row_id long").repartition(3), "item", "p", "row_id"), 4000, 5, family)
        share = {r.item: r["count"] / 4000 for r in many.groupBy("item").count().collect()}
        assert all(abs(share[i] - p / 3) < 0.03 for i, p, _ in rows)
        one = suffix_sampler.samples(UncertainStream.of(spark.createDataFrame(rows[::-1], "item long, p double, row_id long").coalesce(1), "item", "p", "row_id"), 4000, 5, family)
        pick = lambda df: {r.copy: r.row_id for r in df.collect()}
        assert pick(many) == pick(one)


def test_sampler_with_builtin_sketches(w4):
    """The HLL inner estimator on the same coins as the exact one."""
    for family in ("portable", "xx64"):
        inner = {how: worlds.world_sampler(w4, "f0", 16, how, family=family).first()["mean"] for how in ("exact", "hll")}
        assert metrics.rel_error(inner["hll"], inner["exact"]) < 0.06


def test_fourth_moment_and_copies(w4):
    truth = exact.fk_moments(w4, 4, 1).first()["mean"]
    assert metrics.rel_error(suffix_sampler.f4_mean(w4, 5, 2048, 2000).first()["mean"], truth) < 0.3
    assert suffix_sampler.plan_copies(3, 10**9, 0.1, 0.05)[0] > 10**8
    with pytest.warns(UserWarning):
        assert suffix_sampler.plan_copies(3, 10**9, 0.1, 0.05, most=1000)[0] == 1000


def test_variance_summaries(spark):
    us = W.zipf(spark, SF, 1.0)
    truth = {r.item: r.mass for r in point.item_mass(us, "var").collect()}
    total = sum(truth.values())
    found = {r.item for r in point.heavy_hitters(us, 0.05, 0.02, "var").collect()}
    assert {i for i, t in truth.items() if t >= 0.07 * total} <= found <= {i for i, t in truth.items() if t >= 0.03 * total}
    for r in point.digest_quantiles(point.tree_digest(us, 0.05, 10, "var"), [0.25, 0.5, 0.9]).collect():
        assert abs(sum(t for j, t in truth.items() if j <= r.item) - r.phi * total) <= 0.06 * total + max(truth.values())


def test_sums_of_rows_by_place():
    import numpy as np

    from probagg.operators.worlds import _sum_by

    pick = np.random.default_rng(3)
    for n in (0, 1, 500):
        place, rows = pick.integers(0, 40, n), pick.integers(0, 2, (n, 7)).astype(bool)
        want = np.zeros((40, 7), np.int64)
        np.add.at(want, place, rows)
        at, sums = _sum_by(place, rows)
        got = np.zeros((40, 7), np.int64)
        got[at] = sums
        assert (got == want).all() and sums.dtype == np.int64 and len(at) == len(np.unique(place))
