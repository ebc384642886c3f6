"""Sketches and samplers of many sizes and seeds from one pass: equal to those of separate passes."""

import math

import numpy as np
import pytest

from probagg import catalogue
from probagg.model import UncertainStream
from probagg.operators import cum_sketch, exact, joint, occ_sketch, worlds
from probagg.plans import experiments


@pytest.fixture(scope="module")
def us(spark):
    """A frequent item (runs longer than a byte and than a chunk), sure rows, tiny chances, and rare items."""
    pick = np.random.default_rng(5)
    n = 12_000
    item = np.where(np.arange(n) < 9000, 7, pick.integers(0, 900, n))
    p = np.where(item % 11 == 0, 1.0, np.where(item % 5 == 0, 1e-7, pick.uniform(0.01, 0.99, n)))
    rows = [(int(i), float(x), j * 977) for j, (i, x) in enumerate(zip(item, p, strict=True))]
    return UncertainStream(spark.createDataFrame(rows, "item long, p double, row_id long").repartition(4).persist())


def _close(a, b):
    return all(math.isclose(x, y, rel_tol=1e-9, abs_tol=1e-9) for x, y in zip(a, b, strict=True))


def test_one_pass_gives_the_distinct_counts_of_separate_passes(us):
    runs = joint.F0Runs(us, 40, 24, 62, (1, 2), 3)
    for seed in (1, 2):
        own = occ_sketch.LocalOccurrence(occ_sketch.occ_build(us, 40, seed=seed))
        for copies in (15, 40):
            for how in ("mean", "median", "log"):
                assert _close(runs.sketches[seed].moments(copies, how), own.moments(copies, how))
        for bitmaps in (1, 24):
            want = worlds.world_sampler(us, "f0", 62, "fm", copies=bitmaps, seed=seed).first()
            assert _close([runs.sampler(seed, bitmaps)[k] for k in ("mean", "var_printed", "var_bessel")], want)


def test_one_pass_gives_the_self_join_sizes_of_separate_passes(us):
    sizes = [{"f2_mean_buckets": 40, "cumulant_buckets": 10, "tow_buckets": 1}, {"f2_mean_buckets": 300, "cumulant_buckets": 75, "tow_buckets": 9}]
    runs = joint.F2Runs(us, sizes, 50, (1, 3), 3)
    for seed in (1, 3):
        for i, fit in enumerate(sizes):
            one = cum_sketch.LocalCumulants(cum_sketch.cum_build(us, 5, fit["f2_mean_buckets"], seed, kinds="A")).f2_mean()
            four = cum_sketch.LocalCumulants(cum_sketch.cum_build(us, 5, fit["cumulant_buckets"], seed, kinds="ABCD")).f2_variance()
            assert _close((runs.mean(seed, i), runs.variance(seed, i)), (one, four))
            want = worlds.world_sampler(us, "f2", 50, "tow", buckets=fit["tow_buckets"], seed=seed).first()
            assert _close([runs.sampler(seed, i)[k] for k in ("mean", "var_printed", "var_bessel")], want)


def test_one_pass_over_no_rows(spark):
    none = UncertainStream(spark.createDataFrame([], "item long, p double, row_id long"))
    runs = joint.F0Runs(none, 10, 4, 62, (1,), 2)
    assert runs.sampler(1, 4) == {"mean": 0.0, "var_printed": 0.0, "var_bessel": 0.0} and runs.sketches[1].moments(10, "log") == (0.0, 0.0)
    fit = {"f2_mean_buckets": 8, "cumulant_buckets": 4, "tow_buckets": 2}
    runs = joint.F2Runs(none, [fit], 62, (1,), 2)
    assert (runs.mean(1, 0), runs.variance(1, 0), runs.sampler(1, 0)["mean"]) == (0.0, 0.0, 0.0)


def _part(spark, path, n):
    spark.createDataFrame([(i, i % 50 + 1) for i in range(n)], "p_partkey long, p_size int").write.mode("overwrite").parquet(f"{path}/part.parquet")


@pytest.mark.parametrize("runs", ["_f0_runs", "_f2_runs"])
def test_a_sweep_is_a_few_jobs_and_reads_its_table_again(spark, tmp_path, monkeypatch, runs):
    """Passes don't multiply with seeds and sizes; a query doesn't answer from an earlier one's results."""
    _part(spark, tmp_path, 700)
    go = getattr(experiments, runs)
    for variance in (False, True):
        monkeypatch.setitem(experiments.ALL, f"test_{variance}", experiments._sweep(go, variance, ("zipf 1",), experiments.SPACES))
    spark.sparkContext.setJobGroup(runs, runs)
    first = {r.exact for r in experiments.run(spark, str(tmp_path), "test_False").collect()}
    spark.sparkContext.setJobGroup("", "")
    assert len(spark.sparkContext.statusTracker().getJobIdsForGroup(runs)) < 15
    _part(spark, tmp_path, 2000)
    spark.catalog.refreshByPath(f"{tmp_path}/part.parquet")
    us = experiments.zipf(spark, str(tmp_path), 1.0)
    want = (exact.f0_exact if runs == "_f0_runs" else exact.f2_exact)(us).first()
    got = experiments.run(spark, str(tmp_path), "test_True").collect()
    assert len(first) == 1 and want["mean"] > 1.5 * first.pop()
    assert all(math.isclose(r.exact, want["variance"], rel_tol=1e-9) for r in got)


def _rows_read(spark, group):
    """Rows of tables that Spark's tasks read in a group's jobs."""
    context, tracker = spark.sparkContext._jsc.sc(), spark.sparkContext.statusTracker()
    context.listenerBus().waitUntilEmpty()
    stages = {s for job in tracker.getJobIdsForGroup(group) for s in tracker.getJobInfo(job).stageIds}
    held = [s for s in stages if tracker.getStageInfo(s)]  # a long session forgets skipped stages
    return sum(context.statusStore().lastStageAttempt(s).inputRecords() for s in held)


@pytest.mark.parametrize("kind", ["f0", "f2"])
def test_variances_by_skew_read_part_after_the_means_did(spark, tmp_path, kind):
    """In tasks, and at each skew: a session's earlier queries leave no results to answer from."""
    _part(spark, tmp_path, 700)
    for moment in ("mean", "variance"):
        name = f"experiment_{kind}_{moment}_by_skew"
        spark.sparkContext.setJobGroup(name, name)
        catalogue.queries()[name](spark, str(tmp_path)).collect()
        spark.sparkContext.setJobGroup("", "")
        assert _rows_read(spark, name) >= 700 * len(experiments.SKEWS)


def test_texts_of_one_row_group_are_spread_over_tasks(spark, tmp_path):
    from probagg.sources import workloads

    words = "a b c d e f g h i j".split()
    spark.createDataFrame([(i, " ".join(words[i % 4 :])) for i in range(40)], "doc_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(0, " ".join(words)), (1, "a b c")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    us = workloads.words_linkage(spark, str(tmp_path))
    assert "REPARTITION_BY_NUM" in us.df._jdf.queryExecution().toString()
    assert {(r.item, round(r.p * 7)) for r in us.df.collect()} == {(i, 7 - i % 4) for i in range(40)}
