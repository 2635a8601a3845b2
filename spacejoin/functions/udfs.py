"""The SQL surface: functions and table functions to register with a session."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.replicate import quad_codes, split_boxes
from ..plans.spec import SplitPolicy

LINF = "aggregate(zip_with(x, y, (p, q) -> abs(p - q)), 0D, (m, v) -> greatest(m, v))"
L2 = "sqrt(aggregate(zip_with(x, y, (p, q) -> (p - q) * (p - q)), 0D, (m, v) -> m + v))"


@F.udtf(returnType="code string, level int, fa array<int>, fb array<int>")
class ReplicateBox:
    """replicate_box(a, b, bits, k, msl): fragments of one grid box, for use in LATERAL."""

    def eval(self, a: list[int], b: list[int], bits: int, k: int, msl: int):
        lower, upper = np.array([a], np.int64), np.array([b], np.int64)
        _, level, fa, fb = split_boxes(lower, upper, bits, SplitPolicy.both(k, msl))
        for code, v, x, y in zip(quad_codes(fa, level, bits).to_pylist(), level.tolist(), fa.tolist(), fb.tolist(), strict=True):
            yield code, v, x, y


@F.pandas_udf(T.DoubleType())
def lp_general(x: pd.Series, y: pd.Series, p: pd.Series) -> pd.Series:
    """Any p >= 1 for wide vectors."""
    gaps = np.abs(np.stack(x.to_numpy()) - np.stack(y.to_numpy())) if len(x) else np.zeros((0, 1))
    power = p.to_numpy()[:, None]
    return pd.Series((gaps**power).sum(axis=1) ** (1 / power[:, 0]))


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def axis_low(vec: pd.Series) -> list[float]:
    """Aggregate: lowest value per axis."""
    return np.stack(vec.to_numpy()).min(axis=0).tolist()


def register(spark: SparkSession) -> None:
    """linf_distance, l2_distance (inlined SQL), replicate_box (table function), lp_distance."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION linf_distance(x ARRAY<DOUBLE>, y ARRAY<DOUBLE>) RETURNS DOUBLE RETURN {LINF}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION l2_distance(x ARRAY<DOUBLE>, y ARRAY<DOUBLE>) RETURNS DOUBLE RETURN {L2}")
    spark.udtf.register("replicate_box", ReplicateBox)
    spark.udf.register("lp_distance", lp_general)
