"""Sizes for given errors, equal space, and the choice between exact, sketch and sampler."""

from __future__ import annotations

import math

from pyspark.sql import functions as F

from probagg.model import UncertainStream

#: Bytes of a number in a sketch and of a counter of the sampler; an occurrence cell is a number and a bit for sure rows.
CELL, COUNTER, OCCURRENCE = 8, 4, 8.125


def plan_samples(mean: float, variance: float, eps: float) -> int:
    """Worlds for a relative error eps of the mean with constant confidence."""
    return max(2, math.ceil(variance / (mean * mean * eps * eps))) if mean else 2


def plan_samples_from_mean(mean: float, eps: float, aggregate: str = "f0") -> int:
    """The same from the mean alone: the variance is at most the mean for f0 and f1, and of order mean^1.5 for f2."""
    bound = mean if aggregate in ("f0", "f1") else mean**1.5
    return plan_samples(mean, bound, eps)


def samples_for_variance(mean: float, aggregate: str = "f0") -> int:
    """The order of worlds that a useful variance needs: impractical on large streams."""
    return math.ceil(mean if aggregate in ("f0", "f1") else mean**0.5)


def worlds_until_nonempty(items: int, p: float) -> int:
    """Worlds until one is likely to hold any row at all."""
    return math.ceil(1 / -math.expm1(items * math.log1p(-p)))


def space_bytes(kind: str, **n: int) -> int:
    if kind == "occurrence":
        return math.ceil(n["copies"] * n["levels"] * OCCURRENCE)
    if kind == "cumulant":
        return n["rows"] * n["buckets"] * CELL * n.get("cells", 1)
    if kind == "sampler_fm":
        return math.ceil(n["worlds"] * n["copies"] * n["levels"] / 8)
    if kind == "sampler_tow":
        return n["worlds"] * n["rows"] * n["buckets"] * COUNTER
    raise ValueError(kind)


def plan_equal_space(size: int, levels: int = 31, rows: int = 5, worlds: int = 62) -> dict[str, int]:
    """What fits in `size` bytes: copies of the occurrence sketch, bitmaps a world, buckets of the cumulant sketch for the
    variance (arrays A to D) and for the mean (array A alone), buckets a world. What is built has just these cells."""
    return {
        "occurrence_copies": max(5, int(size // (levels * OCCURRENCE))),
        "fm_copies": max(1, size * 8 // (levels * worlds)),
        "cumulant_buckets": max(4, size // (rows * CELL * 4)),
        "f2_mean_buckets": max(4, size // (rows * CELL)),
        "tow_buckets": max(1, size // (rows * COUNTER * worlds)),
    }


def choose(us: UncertainStream, shuffle_budget: int = 64 << 30) -> str:
    """"exact" if the items' partial sums (40 bytes each) fit the budget, by an approximate count; else "sketch"."""
    items = us.df.agg(F.approx_count_distinct("item")).first()[0]
    return "exact" if items * 40 <= shuffle_budget else "sketch"


def distinct_count(us: UncertainStream, method: str = "auto", **how):
    """mean, variance by the chosen method."""
    from probagg.operators import exact, occ_sketch, worlds

    method = choose(us) if method == "auto" else method
    if method == "exact":
        return exact.f0_exact(us)
    if method == "sketch":
        return occ_sketch.occ_build(us, **how).variance(combine="median").select("mean", "variance")
    return worlds.world_sampler(us, "f0", inner="fm", **how).select("mean", F.col("var_bessel").alias("variance"))


def self_join_size(us: UncertainStream, method: str = "auto", **how):
    from probagg.operators import cum_sketch, exact, worlds

    method = choose(us) if method == "auto" else method
    if method == "exact":
        return exact.f2_exact(us)
    if method == "sketch":
        return cum_sketch.cum_build(us, **how).f2_variance().select("mean", "variance")
    return worlds.world_sampler(us, "f2", inner="tow", **how).select("mean", F.col("var_bessel").alias("variance"))
