"""Vectors, boxes, and their place on the integer grid."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.spec import JoinSpec, level_cap

INFLATION = 1e-9  # relative, so rounding can only add candidates


def valid_vector(vec: Column, dim: int) -> Column:
    bad = F.exists(vec, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == math.inf))
    return F.coalesce(vec.isNotNull() & (F.size(vec) == dim) & ~bad, F.lit(False))


def clean(df: DataFrame, dim: int) -> DataFrame:
    """id long, vec array<double>: the rows with an id and a finite vector of ``dim`` numbers."""
    typed = df.select(F.col("id").cast("long").alias("id"), F.col("vec").cast("array<double>").alias("vec"))
    return typed.filter(F.col("id").isNotNull() & valid_vector(F.col("vec"), dim))


def rejects(df: DataFrame, dim: int) -> DataFrame:
    """id, reason for every row that ``clean`` leaves out."""
    vec = F.col("vec").cast("array<double>")
    reason = (
        F.when(F.col("id").isNull(), "no id")
        .when(vec.isNull(), "no vector")
        .when(F.size(vec) != dim, "wrong dimension")
        .when(F.exists(vec, lambda v: v.isNull() | F.isnan(v)), "not a number")
        .when(F.exists(vec, lambda v: F.abs(v) == math.inf), "infinite")
    )
    return df.select(F.col("id").cast("long").alias("id"), reason.alias("reason")).filter("reason IS NOT NULL")


def to_boxes(df: DataFrame, spec: JoinSpec) -> DataFrame:
    """id, lo, hi: the cube of edge eps around each vector."""
    half = F.array(*[F.lit(e / 2) for e in spec.eps_axes])
    return df.select(
        "id",
        F.zip_with("vec", half, lambda v, h: v - h).alias("lo"),
        F.zip_with("vec", half, lambda v, h: v + h).alias("hi"),
    )


def map_to_unit(df: DataFrame, eps: float) -> DataFrame:
    """Shrinks the unit cube so that cubes around its points stay inside; pairs are then (1 - eps) * eps apart at most."""
    return df.withColumn("vec", F.transform("vec", lambda v: F.lit(eps / 2) + v * F.lit(1 - eps)))


def mapped_threshold(eps: float) -> float:
    return (1 - eps) * eps


def data_bounds(df: DataFrame, dim: int, lo: str = "vec", hi: str = "vec") -> tuple[tuple[float, ...], tuple[float, ...]]:
    """(lowest, highest) per axis: one aggregation of 2 * dim numbers."""
    row = df.agg(
        *[F.min(F.col(lo)[i]).alias(f"l{i}") for i in range(dim)], *[F.max(F.col(hi)[i]).alias(f"h{i}") for i in range(dim)]
    ).first()
    low = tuple(0.0 if row[f"l{i}"] is None else float(row[f"l{i}"]) for i in range(dim))
    high = tuple(0.0 if row[f"h{i}"] is None else float(row[f"h{i}"]) for i in range(dim))
    return low, high


def union_bounds(x: tuple, y: tuple) -> tuple[tuple[float, ...], tuple[float, ...]]:
    return tuple(map(min, x[0], y[0])), tuple(map(max, x[1], y[1]))


@dataclass(frozen=True)
class Grid:
    """x -> floor((offset + x * scale -/+ half) * 2**bits), cut to the grid."""

    offset: tuple[float, ...]
    scale: tuple[float, ...]
    half: tuple[float, ...]
    bits: int

    @property
    def dim(self) -> int:
        return len(self.scale)

    def corner(self, value: Column, axis: int, sign: int) -> Column:
        top = (1 << self.bits) - 1
        moved = (F.lit(self.offset[axis]) + value * F.lit(self.scale[axis])) + F.lit(sign * self.half[axis])
        step = F.floor(moved * F.lit(float(1 << self.bits)))
        return F.greatest(F.lit(0), F.least(F.lit(top), step)).cast("int")

    def corners(self, lo: Column, hi: Column) -> tuple[Column, Column]:
        a = F.array(*[self.corner(lo[i], i, -1) for i in range(self.dim)])
        b = F.array(*[self.corner(hi[i], i, 1) for i in range(self.dim)])
        return a, b


def make_grid(spec: JoinSpec, bounds: tuple[tuple[float, ...], tuple[float, ...]] | None) -> Grid:
    """Grid of a join over vectors (cubes of edge eps)."""
    eps = spec.eps_axes
    half = [e / 2 * (1 + INFLATION) + 1e-15 for e in eps]
    if spec.mode == "unit":
        scale = [1 - e if e < 1 else 1.0 for e in eps]
        offset = [e / 2 for e in eps]
    else:
        low, high = bounds
        spans = [h - lo + 2 * s for lo, h, s in zip(low, high, half, strict=True)]
        if spec.mode == "uniform":
            spans = [max(spans)] * len(spans)
        scale = [1 / s if s > 0 else 1.0 for s in spans]
        offset = [-(lo - s) * c for lo, s, c in zip(low, half, scale, strict=True)]
    edges = [e * c for e, c in zip(eps, scale, strict=True)]
    bits = spec.max_level or level_cap(max(edges))
    return Grid(tuple(offset), tuple(scale), tuple(h * c for h, c in zip(half, scale, strict=True)), bits)


def box_grid(spec: JoinSpec, bounds: tuple[tuple[float, ...], tuple[float, ...]]) -> Grid:
    """Grid of a join over given boxes."""
    low, high = bounds
    spans = [(h - lo) * (1 + INFLATION) + 1e-12 for lo, h in zip(low, high, strict=True)]
    scale = [1 / s for s in spans]
    offset = [-lo * c for lo, c in zip(low, scale, strict=True)]
    return Grid(tuple(offset), tuple(scale), (1e-12,) * len(scale), spec.max_level or 10)


def grid_vectors(df: DataFrame, grid: Grid) -> DataFrame:
    """id, vec, a, b."""
    a, b = grid.corners(F.col("vec"), F.col("vec"))
    return df.select("id", "vec", a.alias("a"), b.alias("b"))


def grid_boxes(df: DataFrame, grid: Grid) -> DataFrame:
    """id, lo, hi, a, b."""
    a, b = grid.corners(F.col("lo"), F.col("hi"))
    return df.select("id", "lo", "hi", a.alias("a"), b.alias("b"))
