"""Distances between array columns, as built-in expressions."""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

# axes spelled out: beyond that the generated method grows past what the JVM compiles, and is interpreted
UNROLLED = 8
HEAD = 4


def every_axis(dim: int, test: Callable[[int | Column], Column]) -> Column:
    """``test`` on all axes. Of many axes the first ones, which nearly all pairs fail, are spelled out, the others are a loop."""
    spelled = range(dim if dim <= UNROLLED else HEAD)
    out = reduce(lambda a, b: a & b, [test(i) for i in spelled])
    if dim <= UNROLLED:
        return out
    return out & F.forall(F.array(*[F.lit(i) for i in range(HEAD, dim)]), test)


def differences(x: Column, y: Column, dim: int) -> list[Column]:
    return [F.abs(x[i] - y[i]) for i in range(dim)]


def linf_distance(x: Column, y: Column, dim: int | None = None) -> Column:
    """Largest difference. With a known small dimension the expression stays in generated code."""
    if dim is not None and dim <= UNROLLED:
        parts = differences(x, y, dim)
        return parts[0] if dim == 1 else F.greatest(*parts)
    return F.array_max(F.zip_with(x, y, lambda a, b: F.abs(a - b)))


def lp_distance(x: Column, y: Column, p: float, dim: int | None = None) -> Column:
    """(sum of |x_i - y_i|^p)^(1/p), p = inf included; terms are summed in axis order."""
    if math.isinf(p):
        return linf_distance(x, y, dim)
    term = (lambda d: d) if p == 1 else (lambda d: d * d) if p == 2 else (lambda d: F.pow(d, F.lit(float(p))))
    if dim is not None and dim <= UNROLLED:
        total = None
        for d in differences(x, y, dim):
            total = term(d) if total is None else total + term(d)
    else:
        total = F.aggregate(F.zip_with(x, y, lambda a, b: term(F.abs(a - b))), F.lit(0.0), lambda acc, v: acc + v)
    return total if p == 1 else F.sqrt(total) if p == 2 else F.pow(total, F.lit(1.0 / p))


def within(x: Column, y: Column, eps: tuple[float, ...], dim: int) -> Column:
    """Per-axis filter |x_i - y_i| <= eps_i, which no L_p answer can fail."""
    limits = F.array(*[F.lit(float(e)) for e in eps])
    bound = lambda i: F.lit(float(eps[i])) if isinstance(i, int) else limits[i]
    return every_axis(dim, lambda i: F.abs(x[i] - y[i]) <= bound(i))


def boxes_overlap(lo1: Column, hi1: Column, lo2: Column, hi2: Column, dim: int) -> Column:
    """Closed boxes share a point."""
    return every_axis(dim, lambda i: (lo1[i] <= hi2[i]) & (lo2[i] <= hi1[i]))


def round_6(x: Column) -> Column:
    """``F.round(x, 6)``, without its decimal numbers wherever ``x`` is far from a tie."""
    scaled = x * F.lit(1e6)
    part = scaled - F.floor(scaled)
    plain = (F.abs(x) < F.lit(1e6)) & (F.abs(part - F.lit(0.5)) > F.lit(1e-3))
    return F.when(plain, F.floor(scaled + F.lit(0.5)) / F.lit(1e6)).otherwise(F.round(x, 6))
