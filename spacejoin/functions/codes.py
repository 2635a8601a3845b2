"""Codes of cells of a recursive partitioning, as built-in expressions.

Boxes live on an integer grid of 2**bits steps an axis, as arrays ``a`` (lower
corner) and ``b`` (upper corner, inclusive). A quadtree digit holds one bit of
every axis (axis 0 the highest) and is written as fixed-width hexadecimal, so the
prefix of a level is a substring and string order is code order, prefixes first.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def quad_digit(a: Column, level: int, bits: int, width: int) -> Column:
    """Digit ``level`` of the cells that hold grid point ``a``."""
    shift = bits - level - 1
    value = F.aggregate(a, F.lit(0).cast("long"), lambda acc, x: acc * 2 + F.shiftright(x, shift).bitwiseAND(F.lit(1)).cast("long"))
    return F.lpad(F.hex(value), width, "0")


def binary_digit(a: Column, step: int, bits: int, dim: int) -> Column:
    """Digit ``step`` of the binary partitioning that cycles through the axes."""
    return F.shiftright(a[step % dim], bits - 1 - step // dim).bitwiseAND(F.lit(1)).cast("string")


def point_code(a: Column, levels: int, bits: int, width: int) -> Column:
    """Code of a grid point, ``levels`` digits."""
    return F.concat(*[quad_digit(a, i, bits, width) for i in range(levels)]) if levels else F.lit("")


def min_cover_level(a: Column, b: Column, bits: int) -> Column:
    """Level of the smallest cell around a box: the number of leading bits all axes agree on."""
    differ = F.aggregate(F.zip_with(a, b, lambda x, y: x.bitwiseXOR(y)), F.lit(0), lambda acc, v: acc.bitwiseOR(v))
    length = F.when(differ == 0, 0).otherwise(F.length(F.bin(differ)))
    return (F.lit(bits) - length).cast("int")


def min_cover(a: Column, b: Column, bits: int, width: int) -> Column:
    """Code of the smallest cell around a box."""
    return F.substring(point_code(a, bits, bits, width), F.lit(1), min_cover_level(a, b, bits) * width)


def prefix(code: Column, level: Column | int, width: int) -> Column:
    size = (level if isinstance(level, Column) else F.lit(level)) * width
    return F.substring(code, F.lit(1), size)


def is_prefix(short: Column, long: Column) -> Column:
    """Only ever a residual condition: alone it would plan a product."""
    return long.startswith(short)
