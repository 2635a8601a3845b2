"""The experiment tables: run times, distance computations, replication and memory by method, eps and policy.

Each function runs its workload and returns METRICS rows: run, metric, value, config.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import features as V
from . import api, costmodel, measures
from .spec import JoinSpec, SplitPolicy

METRICS = "run string, metric string, value double, config map<string,string>"


def _frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, METRICS)


def _config(**items) -> dict[str, str]:
    return {k: str(v) for k, v in items.items()}


def run_times(spark: SparkSession, sf_dir: str, eps=(1e-4, 1e-3), sample: bool = False) -> DataFrame:
    """Seconds and result size of the replicated and the level-file join on the letter vectors (all, or a tenth)."""
    view = V.DOC16_10 if sample else V.DOC16
    vectors = view.vectors(spark, sf_dir)
    rows = []
    for e in eps:
        spec = JoinSpec(eps=e, dim=16, policy=SplitPolicy.both(2, 2))
        for name, join in (("rqj", api.rqj), ("lfj", api.level_file_join)):
            pairs = join(vectors, None, spec)
            seconds = measures.timed(pairs)
            rows += [(name, "seconds", seconds, _config(eps=e, sample=sample)), (name, "pairs", float(pairs.count()), _config(eps=e))]
    return _frame(spark, rows)


def by_lines(spark: SparkSession, sf_dir: str, eps: float = 1e-3, msl: int = 2, ks=range(5)) -> DataFrame:
    """Seconds, distance computations and replication by the number of split lines (0: the level-file join)."""
    vectors = V.DOC16.vectors(spark, sf_dir)
    rows = []
    for k in ks:
        spec = JoinSpec(eps=eps, dim=16, policy=SplitPolicy.both(k, msl))
        p = api.prepare(vectors, None, spec)
        config = _config(k=k, msl=msl, eps=eps)
        rows.append(("rqj", "distance_computations", float(measures.observed_dc(p).first()["dc"]), config))
        rows.append(("rqj", "replication", float(measures.replication(p.r).first()["factor"]), config))
        rows.append(("rqj", "seconds", measures.timed(api.rqj(vectors, None, spec)), config))
    return _frame(spark, rows)


def dedup_costs(spark: SparkSession, sf_dir: str, eps: float = 5e-3) -> DataFrame:
    """Seconds of the join with each way to report a pair once."""
    vectors = V.DOC16.vectors(spark, sf_dir)
    rows = []
    for way in ("none", "refcell", "refcode", "hash", "sort"):
        spec = JoinSpec(eps=eps, dim=16, policy=SplitPolicy.both(3, 0), dedup=way)
        rows.append((way, "seconds", measures.timed(api.rqj(vectors, None, spec)), _config(eps=eps)))
    return _frame(spark, rows)


def simulation(spark: SparkSession, rows_n: int = 15_000, dim: int = 10, eps: float = 1e-3, policies=((0, 0), (1, 2), (3, 2), (3, 0))) -> DataFrame:
    """Uniform cubes: replication, distance computations by level counts, memory, and the model's figures beside them."""
    from ..sources.io import uniform_cubes

    out = []
    cubes = uniform_cubes(spark, rows_n, dim)
    for k, msl in policies:
        p = api.prepare(cubes, None, JoinSpec(eps=eps, dim=dim, mode="unit", policy=SplitPolicy.both(k, msl)))
        levels = measures.level_histogram(p.r)
        model = costmodel.model_point(eps, dim, k, msl)
        config = _config(k=k, msl=msl, eps=eps)
        dc = measures.dc_from_levels(levels, levels, 2.0**dim).first()["dc"] / rows_n**2
        out += [
            ("simulated", "replication", float(measures.replication(p.r).first()["factor"]), config),
            ("model", "replication", model.replication, config),
            ("simulated", "distance_computations", float(dc), config),
            ("model", "distance_computations", model.computations, config),
            ("simulated", "memory", float(measures.memory_from_levels(levels, 2.0**dim).first()["memory"]), config),
            ("model", "memory", model.memory, config),
        ]
    return _frame(spark, out)


def result_size(spark: SparkSession, sf_dir: str, eps: float = 1e-3) -> DataFrame:
    """Pairs found, and what uniform and independent axes would give."""
    vectors = V.DOC16.vectors(spark, sf_dir)
    n = vectors.count()
    pairs = api.rqj(vectors, None, JoinSpec(eps=eps, dim=16, policy=SplitPolicy.both(2, 2))).agg(F.count(F.lit(1))).first()[0]
    return _frame(
        spark,
        [
            ("rqj", "pairs", float(pairs), _config(eps=eps)),
            ("uniform", "ordered_pairs", costmodel.expected_pairs_uniform(n, n, eps, 16), _config(eps=eps)),
            ("uniform", "objects_per_cell", costmodel.expected_per_cell(n, eps, 16), _config(eps=eps)),
        ],
    )


ALL = {"run_times": run_times, "by_lines": by_lines, "dedup_costs": dedup_costs, "result_size": result_size}
