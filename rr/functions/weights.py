"""Weight policies: what a created edge weighs, given the two edges it stands for.

A policy has three parts: ``relay(w1, w2)`` for a bypassed vertex, ``moved(w1, w2)`` for an edge redirected into
an absorbing hub, ``fresh(w)`` for an edge out of a hub that need not follow a path of the original graph.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

Two = Callable[[Column, Column], Column]


@dataclass(frozen=True)
class WeightPolicy:
    name: str
    relay: Two
    moved: Two
    fresh: Callable[[Column], Column]
    fold: str = "min"  # parallel edges


def _sum(a: Column, b: Column) -> Column:
    return a + b


_same: Two = lambda a, b: a
_keep = lambda w: w
_inf = lambda w: F.lit(float("inf"))
_zero = lambda w: F.lit(0.0)
_one = lambda *w: F.lit(1.0)


def func(f: Two, name: str = "func", fold: str = "min") -> WeightPolicy:
    """Any function of the two weights; edges out of a hub keep theirs."""
    return WeightPolicy(name, f, f, _keep, fold)


equal = WeightPolicy("equal", _sum, _same, _keep)  # a bypass always combines both weights
add = func(_sum, "sum")
least = func(F.least, "min", "max")
greatest = func(F.greatest, "max", "max")
blocked = WeightPolicy("blocked", _sum, _same, _inf)
path_safe = WeightPolicy("path_safe", _sum, _sum, _inf)
width_safe = WeightPolicy("width_safe", F.least, F.least, _zero, "max")
unit = WeightPolicy("unit", _one, _one, _one)
POLICIES = {p.name: p for p in (equal, add, least, greatest, blocked, path_safe, width_safe, unit)}

#: The three parts of each of these policies on arrays.
_A_SAME, _A_ONE = (lambda a, b: a), (lambda *w: np.ones_like(w[0]))
_a_func = lambda f: (f, f, lambda w: w)
_A_INF, _A_ZERO = (lambda w: np.full_like(w, np.inf)), (lambda w: np.zeros_like(w))
ARRAYS = {
    "equal": (np.add, _A_SAME, lambda w: w), "sum": _a_func(np.add), "min": _a_func(np.fmin), "max": _a_func(np.maximum), "blocked": (np.add, _A_SAME, _A_INF),
    "path_safe": (np.add, np.add, _A_INF), "width_safe": (np.fmin, np.fmin, _A_ZERO), "unit": (_A_ONE, _A_ONE, _A_ONE),
}
