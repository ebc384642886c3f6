"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import mean, pstdev


def rel_error(estimate: float, exact: float) -> float:
    return abs(estimate - exact) / abs(exact) if exact else abs(estimate)


def scaled_error(estimate: float, exact: float, scale: float) -> float:
    """Error against the scale of the guarantee: the mean for the distinct count's variance, mean^1.5 for the self-join's, the product of norms for joins."""
    return abs(estimate - exact) / scale if scale else abs(estimate - exact)


def coverage(estimates: list[float], exact: float, eps: float) -> float:
    """Share of trials within a relative error eps."""
    return mean(rel_error(e, exact) <= eps for e in estimates)


def spread(estimates: list[float]) -> float:
    return pstdev(estimates)


def one_sided_violations(truth: dict, estimates: dict, slack: float = 1e-9) -> int:
    """How many estimates are below the truth."""
    return sum(estimates.get(i, float("inf")) < t - slack for i, t in truth.items())


def timed(action: Callable) -> tuple[float, object]:
    began = time.perf_counter()
    out = action()
    return time.perf_counter() - began, out


def updates_per_row(kind: str, **n: int) -> int:
    """Hash evaluations a row."""
    return {"occurrence": n.get("copies", 0), "cumulant": 3 * n.get("rows", 0), "sampler_fm": n.get("worlds", 0) + n.get("copies", 0), "sampler_tow": n.get("worlds", 0) + 2 * n.get("rows", 0)}[kind]
