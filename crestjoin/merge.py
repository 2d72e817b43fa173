"""Merge functions: how the scores of the parts make the score of a combination.

A merge has a Column form for Spark plans and a scalar form for the search kernel; both must be monotone in every
argument.  With whole-number scores and weights ``weighted_sum`` is exact in both.
"""

from __future__ import annotations

import math
import random
from collections.abc import Callable, Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Merge:
    name: str
    column: Callable[[Sequence[Column]], Column]
    scalar: Callable[[Sequence[float]], float]
    weights: tuple = ()

    def least_part(self, tops: Sequence[float], i: int, floor: float, wanted: float) -> float:
        """The least score of input i with which the tops of the others still reach ``wanted``."""
        rest = [*tops]

        def at(x: float) -> float:
            rest[i] = x
            return self.scalar(rest)

        if at(floor) >= wanted:
            return floor
        if at(tops[i]) < wanted:
            return math.inf
        if self.name == "weighted_sum" and self.weights[i] and all(isinstance(x, int) for x in (*tops, wanted, *self.weights)):
            others = sum(w * t for j, (w, t) in enumerate(zip(self.weights, tops)) if j != i)
            return -(-(wanted - others) // self.weights[i])
        low, high = floor, tops[i]
        for _ in range(200):
            middle = (low + high) / 2
            if middle in (low, high):
                break
            low, high = (low, middle) if at(middle) >= wanted else (middle, high)
        return low


def _checked(weights: Sequence[float]) -> tuple:
    if not weights or any(w < 0 for w in weights) or not any(weights):
        raise ValueError("weights must be nonnegative and not all zero")
    return tuple(weights)


def weighted_sum(weights: Sequence[float]) -> Merge:
    w = _checked(weights)
    return Merge("weighted_sum", lambda c: reduce(lambda a, b: a + b, [x * F.lit(y) for x, y in zip(c, w)]), lambda v: sum(x * y for x, y in zip(v, w)), w)


def weighted_mean(weights: Sequence[float]) -> Merge:
    w = _checked(weights)
    total = sum(w)
    return Merge("weighted_mean", lambda c: reduce(lambda a, b: a + b, [x * F.lit(y / total) for x, y in zip(c, w)]), lambda v: sum(x * (y / total) for x, y in zip(v, w)), w)


def total(m: int) -> Merge:
    return weighted_sum([1] * m)


def minimum() -> Merge:
    return Merge("minimum", lambda c: F.least(*c) if len(c) > 1 else c[0], min)


def maximum() -> Merge:
    return Merge("maximum", lambda c: F.greatest(*c) if len(c) > 1 else c[0], max)


def product() -> Merge:
    """For scores of 0 or more."""
    return Merge("product", lambda c: reduce(lambda a, b: a * b, c), math.prod)


def geometric_mean(weights: Sequence[float]) -> Merge:
    w = _checked(weights)
    total = sum(w)
    return Merge(
        "geometric_mean",
        lambda c: reduce(lambda a, b: a * b, [F.pow(x, F.lit(y / total)) for x, y in zip(c, w)]),
        lambda v: math.prod(x ** (y / total) for x, y in zip(v, w)),
        w,
    )


def power_mean(p: float, weights: Sequence[float]) -> Merge:
    w = _checked(weights)
    if p <= 0:
        raise ValueError("the power must be positive")
    total = sum(w)
    return Merge(
        "power_mean",
        lambda c: F.pow(reduce(lambda a, b: a + b, [F.pow(x, F.lit(p)) * F.lit(y / total) for x, y in zip(c, w)]), F.lit(1 / p)),
        lambda v: sum(x**p * (y / total) for x, y in zip(v, w)) ** (1 / p),
        w,
    )


def custom(m: int, column: Callable[[Sequence[Column]], Column], scalar: Callable[[Sequence[float]], float], probes: int = 400, seed: int = 0) -> Merge:
    """A merge of the caller's own; random probes refuse one that isn't monotone."""
    rnd = random.Random(seed)
    for _ in range(probes):
        low = [rnd.random() for _ in range(m)]
        high = [x + (1 - x) * rnd.random() * rnd.randint(0, 1) for x in low]
        if scalar(high) < scalar(low):
            raise ValueError("the merge function is not monotone")
    return Merge("custom", column, scalar)
