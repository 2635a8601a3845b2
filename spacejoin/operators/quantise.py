"""Compressed vectors: join on the small integer grid, fetch full vectors only for what survives."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import api
from ..plans.spec import JoinSpec
from . import geometry, prefix, refcell
from .replicate import replicate


def rqj_late(r: DataFrame, spec: JoinSpec) -> DataFrame:
    """Self-join whose fragments carry grid corners only (4 bytes an axis and corner); vectors join the surviving pairs.

    Pays where fragments outnumber candidates. The grid boxes are inflated, so no
    pair is lost by the coarse filter.
    """
    clean = geometry.clean(r, spec.dim)
    grid = geometry.make_grid(spec, spec.bounds or geometry.data_bounds(clean, spec.dim))
    f = replicate(geometry.grid_vectors(clean, grid).drop("vec"), spec.dim, grid.bits, spec.policy)
    met = prefix.prefix_self_join(f, spec, prefix.level_counts(f), refcell.grids_overlap(spec.dim))
    ids = met.filter(refcell.reference_cell(spec.dim, grid.bits, "r")).select(
        F.least("r_id", "s_id").alias("r_id"), F.greatest("r_id", "s_id").alias("s_id")
    )
    pairs = ids.join(clean.select(F.col("id").alias("r_id"), F.col("vec").alias("r_vec")), "r_id").join(
        clean.select(F.col("id").alias("s_id"), F.col("vec").alias("s_vec")), "s_id"
    )
    inside, dist = api._near(spec)
    return pairs.filter(inside).select("r_id", "s_id", dist.alias("dist"))
