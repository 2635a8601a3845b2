"""Each pair once, without state: the reference-cell test.

A pair of replicated boxes can meet in several pairs of fragments. One point of
the boxes' overlap is the pair's reference; only the pair of fragments whose
deeper cell holds that point reports it. The test looks at the two rows alone,
so it is a filter: no shuffle, no memory, and it works on streams.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..functions import codes, metrics


def reference_point(axis: int | Column, reference: str = "lower") -> Column:
    """Grid coordinate of the reference on one axis."""
    low = F.greatest(F.col("r_a")[axis], F.col("s_a")[axis])
    if reference == "lower":
        return low
    high = F.least(F.col("r_b")[axis], F.col("s_b")[axis])
    if reference == "upper":
        return high
    return F.shiftright(low + high, 1)


def grids_overlap(dim: int) -> Column:
    """Integer boxes share a grid point: the cheapest filter, exact for what follows."""
    return metrics.boxes_overlap(F.col("r_a"), F.col("r_b"), F.col("s_a"), F.col("s_b"), dim)


def reference_cell(dim: int, bits: int, deeper: str, reference: str = "lower", partitioning: str = "quad") -> Column:
    """The reference lies in the deeper fragment's cell: one shift and comparison an axis."""
    level, cell = F.col(f"{deeper}_level"), F.col(f"{deeper}_cell")

    def held(i: int | Column) -> Column:
        depth = level if partitioning == "quad" else F.floor((level + F.lit(dim - 1) - i) / F.lit(dim)).cast("int")
        # shifts by a column need SQL; the shift is at most the number of grid bits
        return F.call_function("shiftright", reference_point(i, reference), F.lit(bits) - depth) == cell[i]

    return metrics.every_axis(dim, held)


def reference_code(dim: int, bits: int, width: int, deeper: str, reference: str = "lower") -> Column:
    """The same by codes: the deeper fragment's code is a prefix of the reference point's (quadtree)."""
    point = F.array(*[reference_point(i, reference) for i in range(dim)])
    return codes.point_code(point, bits, bits, width).startswith(F.col(f"{deeper}_code"))
