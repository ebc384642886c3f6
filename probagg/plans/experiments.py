"""The experiments: errors and times of every method against exact answers, at equal space, over skew, space and worlds.

Each returns a DataFrame: one row a method, workload and parameter, with the mean of the estimates over SEEDS, their mean
error, their spread (one standard deviation, relative to the exact value) and their coverage (the share within EPS).
What is compared on the driver are finished sketches, of the size that a parameter sets, and single numbers.

Skews are drawn for all rows of part, with its chances, some 10^6 (as published) in 1 GB of tables. Structures are as large as they are charged for.
"""

from __future__ import annotations

import functools
import math
from statistics import mean

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from probagg.model import UncertainStream
from probagg.operators import cum_sketch, exact, joint, occ_sketch, point, suffix_sampler, worlds
from probagg.plans import metrics, planner
from probagg.sources import workloads as W
from probagg.sources.shared import materialise

SCHEMA = "experiment string, workload string, method string, parameter double, value double, exact double, error double, spread double, coverage double"
SKEWS = (0.0, 0.5, 1.0, 1.5, 2.0)
SPACES = (16 << 10, 32 << 10, 64 << 10, 128 << 10)
SEEDS = (1, 2, 3)
WORLDS, EPS = 62, 0.1
ITEMS, PARTS = 100_000, 8
PAIRS = {"W6": W.words_linkage, "W7": W.cosine_linkage}


def _first(df: DataFrame, column: str) -> float:
    return float(df.first()[column] or 0.0)


class Runs:
    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.name, self.rows = spark, name, []

    def add(self, workload: str, method: str, parameter: float, values: float | list[float], truth: float, scale: float | None = None) -> None:
        """scale: what errors are relative to, where that is not the exact value."""
        values = values if isinstance(values, list) else [values]
        errors = [metrics.rel_error(v, truth) if scale is None else metrics.scaled_error(v, truth, scale) for v in values]
        own = abs(scale or truth) or 1.0
        near = mean(e <= EPS for e in errors)
        self.rows.append((self.name, workload, method, float(parameter), float(mean(values)), float(truth), float(mean(errors)), metrics.spread(values) / own, float(near)))

    def frame(self) -> DataFrame:
        return self.spark.createDataFrame(self.rows, SCHEMA)


def zipf(spark: SparkSession, d: str, z: float) -> UncertainStream:
    """The published kind of data: rows and chances of part (as W8, spread evenly over 1/50 to 1), and for each row an item by Zipf's law."""
    return W.zipf_large(W.load(spark, d, "W8", True).df.select("row_id", "p"), z, ITEMS)


def _parts(spark: SparkSession) -> int:
    return max(PARTS, spark.sparkContext.defaultParallelism)


@functools.lru_cache(maxsize=32)
def _held(app: str, d: str, name: str) -> UncertainStream:
    spark = SparkSession.active()
    us = PAIRS[name](spark, d) if name in PAIRS else W.load(spark, d, name, True)
    # an item's rows lie together, so that a batch has few items to hash
    return UncertainStream(materialise(us.df.repartition(_parts(spark), "item").sortWithinPartitions("item")))


def _stream(spark: SparkSession, d: str, name: str) -> UncertainStream:
    """A workload; a given one is made once and written, as several methods read it several times."""
    return zipf(spark, d, float(name[5:])) if name.startswith("zipf ") else _held(spark.sparkContext.applicationId, d, name)


def _given(spark: SparkSession, d: str, name: str) -> UncertainStream:
    """A workload from its tables, nothing kept of earlier queries; pairs are made once and written, as they are read twice."""
    if name.startswith("zipf "):
        return zipf(spark, d, float(name[5:]))
    if name in PAIRS:
        return UncertainStream(materialise(PAIRS[name](spark, d).df))
    return W.load(spark, d, name, True)


def _f0_runs(spark: SparkSession, d: str, name: str, sizes: tuple[int, ...]) -> tuple:
    """(exact mean and variance, {(method, size): [(mean, variance) by seed]}): one pass answers for all sizes and seeds."""
    us = _given(spark, d, name)
    truth = exact.f0_exact(us).first()
    out: dict[tuple[str, int], list] = {}
    fits = {size: planner.plan_equal_space(size, worlds=WORLDS) for size in sizes}
    most = fits[max(sizes)]
    runs = joint.F0Runs(us, most["occurrence_copies"], most["fm_copies"], WORLDS, SEEDS, _parts(spark))
    for seed in SEEDS:
        for size, fit in fits.items():
            for how, label in (("mean", "occurrence sketch"), ("median", "occurrence sketch, median"), ("log", "occurrence sketch, log-corrected")):
                out.setdefault((label, size), []).append(runs.sketches[seed].moments(fit["occurrence_copies"], how))
            got = runs.sampler(seed, fit["fm_copies"])
            out.setdefault(("world sampler, corrected", size), []).append((got["mean"], got["var_bessel"]))
            out.setdefault(("world sampler, printed", size), []).append((got["mean"], got["var_printed"]))
    return truth["mean"], truth["variance"], out


def _f2_runs(spark: SparkSession, d: str, name: str, sizes: tuple[int, ...]) -> tuple:
    us = _given(spark, d, name)
    truth = exact.f2_exact(us).first()
    out: dict[tuple[str, int], list] = {}
    runs = joint.F2Runs(us, [planner.plan_equal_space(size, worlds=WORLDS) for size in sizes], WORLDS, SEEDS, _parts(spark))
    for seed in SEEDS:
        for i, size in enumerate(sizes):
            out.setdefault(("cumulant sketch", size), []).append((runs.mean(seed, i), runs.variance(seed, i)))
            got = runs.sampler(seed, i)
            out.setdefault(("world sampler, corrected", size), []).append((got["mean"], got["var_bessel"]))
            out.setdefault(("world sampler, printed", size), []).append((got["mean"], got["var_printed"]))
    return truth["mean"], truth["variance"], out


def _sweep(runs, variance: bool, names: tuple[str, ...], sizes: tuple[int, ...]):
    """Errors of variances are relative to the scale of their guarantee: the mean for the distinct count, the mean to the power 1.5 for
    the self-join size; the latter's are given relative to the exact value as well."""

    def go(spark, d, r: Runs) -> None:
        for name in names:
            m, v, out = runs(spark, d, name, sizes)
            for (method, size), got in out.items():
                parameter = float(name[5:]) if len(sizes) == 1 and name.startswith("zipf") else size
                if not variance:
                    if method != "world sampler, printed":  # the means are the same
                        r.add(name, method, parameter, [x for x, _ in got], m)
                    continue
                values = [y for _, y in got]
                if runs is _f0_runs:
                    r.add(name, method, parameter, values, v, m)
                else:
                    r.add(name, method, parameter, values, v)
                    r.add(name, f"{method}, over mean^1.5", parameter, values, v, m**1.5)

    return go


_SKEWED = tuple(f"zipf {z:g}" for z in SKEWS)


def _f1_worlds(spark, d, r: Runs) -> None:
    us = _stream(spark, d, "W1")
    truth = exact.f1_moments(us).first()["variance"]
    for s in (10, 30, 100, 300, 1000):
        r.add("W1", "world sampler, corrected", s, _first(worlds.world_sampler(us, "f1", s), "var_bessel"), truth)
    r.add("W1", "two counters", 0, truth, truth)


def _times(spark, d, r: Runs) -> None:
    """value: seconds; exact: rows a second (in millions); error: seconds over those of the sketch of the same kind."""
    for name in ("W2", "zipf 1"):
        us = _stream(spark, d, name)
        n = us.df.count()
        for size in SPACES[::3]:
            fit = planner.plan_equal_space(size, worlds=WORLDS)
            base = 0.0
            for method, run in (
                ("occurrence sketch", lambda: occ_sketch.occ_build(us, fit["occurrence_copies"]).cells.collect()),
                ("world sampler, bitmaps", lambda: worlds.per_world(us, "f0", WORLDS, "fm", copies=fit["fm_copies"]).collect()),
                ("cumulant sketch, mean", lambda: cum_sketch.cum_build(us, 5, fit["f2_mean_buckets"], kinds="A").cells.collect()),
                ("cumulant sketch, variance", lambda: cum_sketch.cum_build(us, 5, fit["cumulant_buckets"], kinds="ABCD").cells.collect()),
                ("world sampler, counters", lambda: worlds.per_world(us, "f2", WORLDS, "tow", buckets=fit["tow_buckets"]).collect()),
            ):
                seconds, _ = metrics.timed(run)
                base = seconds if method in ("occurrence sketch", "cumulant sketch, mean") else base
                r.rows.append((r.name, name, method, float(size), seconds, n / seconds / 1e6, seconds / base, 0.0, 1.0))


def _updates(spark, d, r: Runs) -> None:
    """value: hash evaluations for all rows of W4, of what fits in each size; exact: bytes it holds; error: evaluations a row."""
    rows = W.load(spark, d, "W4").df.count()
    for size in SPACES:
        fit = planner.plan_equal_space(size, worlds=WORLDS)
        for kind, cells, n in (
            ("occurrence", {"copies": fit["occurrence_copies"], "levels": 31}, {"copies": fit["occurrence_copies"]}),
            ("sampler_fm", {"worlds": WORLDS, "copies": fit["fm_copies"], "levels": 31}, {"worlds": WORLDS, "copies": fit["fm_copies"]}),
            ("cumulant", {"rows": 5, "buckets": fit["cumulant_buckets"], "cells": 4}, {"rows": 5}),
            ("sampler_tow", {"worlds": WORLDS, "rows": 5, "buckets": fit["tow_buckets"]}, {"worlds": WORLDS, "rows": 5}),
        ):
            each = float(metrics.updates_per_row(kind, **n))
            r.rows.append((r.name, "W4", kind, float(size), rows * each, float(planner.space_bytes(kind, **cells)), each, 0.0, 1.0))


def _more_worlds(spark, d, r: Runs) -> None:
    us = zipf(spark, d, 1.0)
    truth = exact.f2_exact(us).first()
    for s in (31, 62, 124):
        buckets = max(1, SPACES[-1] // (5 * planner.COUNTER * s))
        got = [_first(worlds.world_sampler(us, "f2", s, "tow", buckets=buckets, seed=seed), "var_bessel") for seed in SEEDS]
        r.add("zipf 1", "world sampler, corrected", s, got, truth["variance"])


def _joins(spark, d, r: Runs) -> None:
    a, b = W.load(spark, d, "W1"), W.load(spark, d, "W8")
    truth = exact.join_size_exact(a, b).first()["mean"]
    for buckets in (256, 1024, 4096):
        got = [cum_sketch.cum_build(a, 5, buckets, seed, kinds="A").join_size(cum_sketch.cum_build(b, 5, buckets, seed, kinds="A")).first() for seed in SEEDS]
        r.add("W1 x W8", "cumulant sketch", buckets, [g["value"] for g in got], truth, got[0]["scale"])


def _third(spark, d, r: Runs) -> None:
    """W1 and W4 keep the precondition (a weight of the number of items at least), W2 does not."""
    for name in ("W1", "W4", "W2"):
        us = _stream(spark, d, name)
        holds = suffix_sampler.f3_precondition(us).first()["holds"]
        truth = exact.fk_moments(us, 3, 1).first()["mean"]
        for copies in (125, 1000):
            got = [_first(suffix_sampler.f3_mean(us, 5, 1024, copies, seed=seed), "mean") for seed in SEEDS]
            r.add(name, f"cumulant sketch and suffix sampler, precondition {'holds' if holds else 'fails'}", copies, got, truth)
    us = _stream(spark, d, "W4")
    cubes = exact.fractional_moment(us, 3).first()["value"]
    r.add("W4", "level sampling, cubes", 0, _first(suffix_sampler.fk_level_sampling(us, 3), "value"), cubes)


def _points(spark, d, r: Runs) -> None:
    """Excess over the truth, estimates below it, and the mass by which quantiles are off, all over the whole mass."""
    us = zipf(spark, d, 1.0)
    for moment in ("mean", "var"):
        per = point.item_mass(us, moment)
        total = _first(per.agg(F.sum("mass").alias("m")), "m")
        counts = point.cm_query(point.cm_build(us, 4, 200, moment=moment), per.select("item"), 4, 200).withColumnRenamed("estimate", "est")
        for name, got in (("space saving", point.space_saving(us, 200, moment).select("item", "est")), ("count-min", counts)):
            both = got.join(per, "item", "left").select((F.col("est") - F.coalesce("mass", F.lit(0.0))).alias("over"))
            found = both.agg(F.max("over").alias("worst"), F.sum((F.col("over") < -1e-6).cast("int")).alias("below")).first()
            r.add("zipf 1", f"{name}, {moment}, largest excess", 200, found["worst"], 0.0, total)
            r.add("zipf 1", f"{name}, {moment}, below the truth", 200, float(found["below"]), 0.0)
        run = point.running_mass(us, moment)
        for eps in (0.05, 0.01):
            cut = point.digest_quantiles(point.tree_digest(us, eps, 17, moment), [0.1, 0.5, 0.9])
            at = cut.join(run, "item").select("phi", ((F.col("before") + F.col("mass")) / total).alias("up"), (F.col("before") / total).alias("low"))
            off = at.select(F.greatest(F.col("low") - F.col("phi"), F.col("phi") - F.col("up"), F.lit(0.0)).alias("off"))
            r.add("zipf 1", f"tree digest, {moment}, quantile off by", eps, _first(off.agg(F.max("off").alias("off")), "off"), 0.0, 1.0)


def _rare(spark, d, r: Runs) -> None:
    us = _stream(spark, d, "W11")
    truth = exact.f0_exact(us).first()["mean"]
    sketches = [occ_sketch.LocalOccurrence(occ_sketch.occ_build(us, 1024, seed=seed)) for seed in SEEDS]
    r.add("W11", "occurrence sketch, median", 1024, [s.moments(1024, "median")[0] for s in sketches], truth)
    r.add("W11", "occurrence sketch, log-corrected", 1024, [s.moments(1024, "log")[0] for s in sketches], truth)
    r.add("W11", "world sampler", 62, _first(worlds.world_sampler(us, "f0", 62), "mean"), truth)
    r.add("10^4 items at 10^-10", "worlds until one holds a row", 0, planner.worlds_until_nonempty(10_000, 1e-10), 1e6)


def _formulas(spark, d, r: Runs) -> None:
    """Ablations: formulas as printed and corrected, coarse estimates by mean and median, shared and own levels."""
    us = _stream(spark, d, "W4")
    truth = exact.f0_exact(us).first()
    sketch = occ_sketch.occ_build(us, 512)
    for combine in ("mean", "median"):
        for shared in (False, True):
            got = sketch.variance(combine=combine, shared_level=shared).first()
            r.add("W4", f"mean, {combine}, {'shared' if shared else 'own'} level", 512, got["mean"], truth["mean"])
            r.add("W4", f"variance, {combine}, {'shared' if shared else 'own'} level", 512, got["variance"], truth["variance"], truth["mean"])
    f2 = exact.f2_exact(us).first()
    cells = cum_sketch.cum_build(us, 5, 1024)
    for form in ("corrected", "as_printed"):
        r.add("W4", f"self-join variance, {form}", 1024, _first(cells.f2_variance(form), "variance"), f2["variance"])
    r.add("W4", "self-join mean, classic", 100, _first(cum_sketch.cum_build(us, 100, variant="classic").f2_mean(), "mean"), f2["mean"])
    r.add("W4", "stochastic averaging", 256, _first(occ_sketch.stochastic_average(us), "estimate"), truth["mean"])


ALL = {
    "f0_mean_by_skew": _sweep(_f0_runs, False, _SKEWED, SPACES[-1:]),
    "f0_mean_by_space": _sweep(_f0_runs, False, ("W2", "zipf 1"), SPACES),
    "f0_mean_real": _sweep(_f0_runs, False, ("W4", "W6", "W7"), SPACES[::3]),
    "f0_variance_by_skew": _sweep(_f0_runs, True, _SKEWED, SPACES[-1:]),
    "f0_variance_by_space": _sweep(_f0_runs, True, ("W2", "zipf 1"), SPACES),
    "f0_variance_real": _sweep(_f0_runs, True, ("W4", "W6", "W7"), SPACES[::3]),
    "times_by_space": _times,
    "updates_by_space": _updates,
    "f2_mean_by_skew": _sweep(_f2_runs, False, _SKEWED, SPACES[-1:]),
    "f2_mean_by_space": _sweep(_f2_runs, False, ("W1", "zipf 1"), SPACES),
    "f2_mean_real": _sweep(_f2_runs, False, ("W4", "W6", "W7"), SPACES[::3]),
    "f2_variance_by_skew": _sweep(_f2_runs, True, _SKEWED, SPACES[-1:]),
    "f2_variance_by_space": _sweep(_f2_runs, True, ("W1", "zipf 1"), SPACES),
    "f2_variance_real": _sweep(_f2_runs, True, ("W4", "W6", "W7"), SPACES[::3]),
    "f1_variance_by_worlds": _f1_worlds,
    "more_worlds_at_equal_space": _more_worlds,
    "join_size": _joins,
    "third_moment": _third,
    "points_and_heavy_hitters": _points,
    "rare_items": _rare,
    "formulas": _formulas,
}


def run(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    r = Runs(spark, name)
    ALL[name](spark, sf_dir, r)
    return r.frame()
