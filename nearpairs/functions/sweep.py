"""How a pair of nodes is swept: axis and direction, as Column expressions.

The index of an axis is the expected number of entries met while a window of the cutoff
runs over both nodes, entries being spread evenly. With G(u) = max(u, 0)^2 / 2 and
Q(t) = G(t - s.lo) - G(t - s.hi), the part of s covered up to t, summed over t, the
window from each point of r meets Q(r.hi + q) - Q(r.lo + q) - Q(r.hi) + Q(r.lo) over the
length of s. The other part exchanges r and s. This one form holds for separated,
intersected and nested nodes and needs no order of the two.

Mode ``table`` adds both parts as lengths; mode ``probability`` divides each by the side
over which its window runs, which makes indices of different axes comparable.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from typing import Any

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from nearpairs.functions.geometry import c


@dataclass(frozen=True)
class Arithmetic:
    """The few operations the formulas need, for Columns, for NumPy arrays or for plain numbers."""

    at_least: Callable[[Any, float], Any]
    lesser: Callable[[Any, Any], Any]
    choose: Callable[[Any, Any, Any], Any]


ON_COLUMNS = Arithmetic(lambda x, low: F.greatest(x, F.lit(low)), F.least, lambda test, yes, no: F.when(test, yes).otherwise(no))
ON_ARRAYS = Arithmetic(np.maximum, np.minimum, lambda test, yes, no: np.where(test, yes, no))
ON_NUMBERS = Arithmetic(max, min, lambda test, yes, no: yes if test else no)


def met_length(rlo, rhi, slo, shi, q, ops: Arithmetic):
    """The first part of the index: what share of s a window of length q meets, summed over its left ends in r."""

    def g(u):
        u = ops.at_least(u, 0.0)
        return u * u / 2

    def covered(t):
        return g(t - slo) - g(t - shi)

    side = shi - slo
    spread = (covered(rhi + q) - covered(rlo + q) - covered(rhi) + covered(rlo)) / ops.choose(side > 0, side, side + 1)
    # Where s has no length, the window meets it from points of r in [s - q, s].
    point = ops.at_least(ops.lesser(rhi, slo) + 0.0 - ops.choose(rlo > slo - q, rlo, slo - q), 0.0)
    return ops.choose(side > 0, spread, point)


def index_value(rlo, rhi, slo, shi, q, mode: str = "probability", ops: Arithmetic = ON_ARRAYS):
    """The sweeping index of one axis."""
    first, second = met_length(rlo, rhi, slo, shi, q, ops), met_length(slo, shi, rlo, rhi, q, ops)
    if mode == "table":
        return first + second
    if mode != "probability":
        raise ValueError(f"no such mode: {mode}")
    r, s = rhi - rlo, shi - slo
    within = lambda x, lo, hi: ops.choose((x >= lo) & (x <= hi), 1.0, 0.0)
    share_r = ops.choose(r > 0, first / ops.choose(r > 0, r, r + 1), ops.choose(s > 0, ops.at_least(ops.lesser(rlo + q, shi) - ops.choose(rlo > slo, rlo, slo), 0.0) / ops.choose(s > 0, s, s + 1), within(slo - rlo, 0, q)))
    share_s = ops.choose(s > 0, second / ops.choose(s > 0, s, s + 1), ops.choose(r > 0, ops.at_least(ops.lesser(slo + q, rhi) - ops.choose(slo > rlo, slo, rlo), 0.0) / ops.choose(r > 0, r, r + 1), within(rlo - slo, 0, q)))
    return share_r + share_s


def _covered(t: float, lo: float, hi: float) -> float:
    u, v = t - lo, t - hi
    return (u * u / 2 if u > 0 else 0.0) - (v * v / 2 if v > 0 else 0.0)


def _met_number(rlo: float, rhi: float, slo: float, shi: float, q: float) -> float:
    return (_covered(rhi + q, slo, shi) - _covered(rlo + q, slo, shi) - _covered(rhi, slo, shi) + _covered(rlo, slo, shi)) / (shi - slo)


def index_number(rlo: float, rhi: float, slo: float, shi: float, q: float, mode: str = "probability") -> float:
    """``index_value`` of plain numbers, looking only at the branches that hold."""
    r, s = rhi - rlo, shi - slo
    if mode != "probability" or not (r > 0 and s > 0):
        return index_value(rlo, rhi, slo, shi, q, mode, ON_NUMBERS)
    return _met_number(rlo, rhi, slo, shi, q) / r + _met_number(slo, shi, rlo, rhi, q) / s


def sweep_index(axis: str, q: Column | float, mode: str = "probability", r: str = "r", s: str = "s") -> Column:
    d = lambda side, end: c(side, axis + end).cast("double")
    return index_value(d(r, "lo"), d(r, "hi"), d(s, "lo"), d(s, "hi"), F.lit(q) if not isinstance(q, Column) else q, mode, ON_COLUMNS)


def index_exact(r: np.ndarray, s: np.ndarray, q: float) -> float:
    """Entries (lo, hi) counted: pairs within q of each other on the axis, from both sides, halved."""
    gap = np.maximum(0, np.maximum(r[:, None, 0] - s[None, :, 1], s[None, :, 0] - r[:, None, 1]))
    return float((gap <= q).sum())


def choose_axis(q: Column | float, mode: str = "probability", axis: str | None = None) -> Column:
    """'x' or 'y', whichever has the smaller index; x where they tie or where axis fixes it."""
    if axis:
        return F.lit(axis)
    return F.when(sweep_index("x", q, mode) <= sweep_index("y", q, mode), "x").otherwise("y")


def forward(rlo, rhi, slo, shi):
    """Whether the left end interval of the two projections is shorter than the right one."""
    return abs(rlo - slo) < abs(rhi - shi)


def choose_direction(axis: str, r: str = "r", s: str = "s", direction: str | None = None) -> Column:
    """'fwd' or 'bwd' for a sweep along an axis."""
    if direction:
        return F.lit(direction)
    left, right = F.abs(c(r, axis + "lo") - c(s, axis + "lo")), F.abs(c(r, axis + "hi") - c(s, axis + "hi"))
    return F.when(left < right, "fwd").otherwise("bwd")
