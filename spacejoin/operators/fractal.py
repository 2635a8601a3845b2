"""Fractal dimension of a point set from box counts, the effective d of the cost model."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def box_counts(df: DataFrame, dim: int, levels: list[int], bounds: tuple[tuple[float, ...], tuple[float, ...]]) -> DataFrame:
    """level, cells, s2 (sum of squared occupation): one pass, grouped by (level, cell)."""
    low, high = bounds
    span = [max(h - lo, 1e-12) * (1 + 1e-9) for lo, h in zip(low, high, strict=True)]
    unit = F.array(*[(F.col("vec")[i] - F.lit(low[i])) / F.lit(span[i]) for i in range(dim)])
    rows = df.select(unit.alias("u")).withColumn("level", F.explode(F.array(*[F.lit(v) for v in levels])))
    cell = F.transform("u", lambda v: F.floor(v * F.pow(F.lit(2.0), F.col("level").cast("double"))).cast("int"))
    per = rows.groupBy("level", cell.alias("cell")).agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("level").agg(
        F.count(F.lit(1)).alias("cells"), F.sum(F.col("n") * F.col("n")).cast("long").alias("s2")
    ).select(F.col("level").cast("long"), "cells", "s2")


def dimension(counts: DataFrame, q: int = 2) -> DataFrame:
    """d0 or d2: the slope of the log counts over the levels."""
    y = F.log2(F.col("cells").cast("double")) if q == 0 else -F.log2(F.col("s2").cast("double"))
    return counts.agg(F.regr_slope(y, F.col("level").cast("double")).alias(f"d{q}"))
