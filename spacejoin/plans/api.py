"""Similarity and intersection joins by method name."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import metrics
from ..operators import geometry, prefix, refcell, sweep
from ..operators.blocks import Exact, Near, block_join, find_zones
from ..operators.geometry import Grid
from ..operators.replicate import replicate, replicate_sql
from ..operators.tiles import Cut, tile_join
from .spec import JoinSpec, SplitPolicy
from .store import store


@dataclass
class Prepared:
    """Fragments of one or two sets, the grid, and their level counts."""

    spec: JoinSpec
    grid: Grid
    r: DataFrame
    s: DataFrame | None
    counts_r: dict[int, int]
    counts_s: dict[int, int]


def _bounds(spec: JoinSpec, r: DataFrame, s: DataFrame | None, lo: str = "vec", hi: str = "vec"):
    if spec.bounds is not None or spec.mode == "unit":
        return spec.bounds
    found = geometry.data_bounds(r, spec.dim, lo, hi)
    return found if s is None else geometry.union_bounds(found, geometry.data_bounds(s, spec.dim, lo, hi))


def fragments(df: DataFrame, spec: JoinSpec, grid: Grid, path: str = "arrow", corners: bool = False) -> DataFrame:
    """id, vec, a, b, code, level, cell of a set of vectors."""
    gridded = geometry.grid_vectors(df, grid)
    if path == "sql":
        out = replicate_sql(gridded, spec.dim, grid.bits, spec.policy)
        return out if corners else out.drop("fa", "fb")
    steps = spec.dim * min(grid.bits, spec.cover_levels) if spec.policy.cover else None
    return replicate(gridded, spec.dim, grid.bits, spec.policy, spec.partitioning, steps, corners)


def vectors_once(df: DataFrame, spec: JoinSpec) -> DataFrame:
    """Clean vectors, written where more than one pass reads them: features may cost far more than their few bytes."""
    df = geometry.clean(df, spec.dim).select("id", "vec")
    return store(df, "vectors") if spec.keep_fragments else df


def prepare(r: DataFrame, s: DataFrame | None, spec: JoinSpec, path: str = "arrow", stored: bool = False) -> Prepared:
    if stored:
        pass
    elif spec.bounds is None and spec.mode != "unit":  # a pass for the bounds, one for the fragments
        r, s = vectors_once(r, spec), None if s is None else vectors_once(s, spec)
    else:
        r, s = geometry.clean(r, spec.dim), None if s is None else geometry.clean(s, spec.dim)
    grid = geometry.make_grid(spec, _bounds(spec, r, s))
    keep = (lambda f: store(f, "fragments")) if spec.keep_fragments else (lambda f: f)
    fr = keep(fragments(r, spec, grid, path))
    fs = None if s is None else keep(fragments(s, spec, grid, path))
    counts_r = prefix.level_counts(fr)
    return Prepared(spec, grid, fr, fs, counts_r, {} if fs is None else prefix.level_counts(fs))


def _near(spec: JoinSpec) -> tuple[Column, Column]:
    x, y = F.col("r_vec"), F.col("s_vec")
    inside = metrics.within(x, y, spec.eps_axes, spec.dim)
    dist = metrics.lp_distance(x, y, spec.p, spec.dim)
    if spec.p != float("inf"):
        inside = inside & (dist <= F.lit(float(max(spec.eps_axes))))
    return inside, dist


def _once(spec: JoinSpec, bits: int, deeper: str) -> Column:
    if spec.dedup == "refcell":
        return refcell.reference_cell(spec.dim, bits, deeper, spec.reference, spec.partitioning)
    if spec.dedup == "refcode":
        return refcell.reference_code(spec.dim, bits, spec.digit_width, deeper, spec.reference)
    return F.lit(True)


def candidates(p: Prepared, overlap: bool = True) -> DataFrame:
    """Nested fragment pairs (r_*, s_*, deeper); with ``overlap`` those that may be within eps, all of whose boxes share a grid point."""
    test = refcell.grids_overlap(p.spec.dim) if overlap else F.lit(True)
    close = near(p.spec, "lo" in p.r.columns) if overlap else None
    if p.s is None:
        return prefix.prefix_self_join(p.r, p.spec, p.counts_r, test, close)
    return prefix.prefix_join(p.r, p.s, p.spec, p.counts_r, p.counts_s, test, close)


def _in_kernel(spec: JoinSpec) -> bool:
    """The kernel of the blocks has the last test too: sums and roots that are the same in numpy, and the lower reference."""
    return spec.p in (1, 2, math.inf) and (spec.dedup == "none" or (spec.dedup, spec.reference) == ("refcell", "lower"))


def _exact(spec: JoinSpec, bits: int) -> Exact:
    return Exact(bits if spec.dedup == "refcell" else None, binary=spec.partitioning == "binary")


def near_pairs(p: Prepared) -> DataFrame:
    """r_id, s_id, dist of a self-join, where ``_in_kernel`` holds; the outer fragment of a level in ``counts_r``."""
    spec = p.spec
    inside, dist = _near(spec)
    once = _once(spec, p.grid.bits, "r") & F.col("s_level").isin(*p.counts_r)
    done = lambda df: df.filter(once & inside).select("r_id", "s_id", dist.alias("dist"))
    return prefix.prefix_self_join(p.r, spec, p.counts_r, refcell.grids_overlap(spec.dim), near(spec), _exact(spec, p.grid.bits), done)


def near(spec: JoinSpec, boxes: bool = False) -> Near:
    """What every pair of the result fulfils."""
    return Near(spec.dim, None) if boxes else Near(spec.dim, spec.eps_axes, spec.p)


def finish(pairs: DataFrame, spec: JoinSpec, self_join: bool) -> DataFrame:
    """Orders the ids of a self-join and applies the set-wise dedup variants."""
    if self_join:
        pairs = pairs.select(F.least("r_id", "s_id").alias("r_id"), F.greatest("r_id", "s_id").alias("s_id"), "dist")
    if spec.dedup == "hash":
        return pairs.dropDuplicates(["r_id", "s_id"])
    if spec.dedup == "sort":
        first = Window.partitionBy("r_id", "s_id").orderBy("dist")
        return pairs.withColumn("nth", F.row_number().over(first)).filter("nth = 1").drop("nth")
    return pairs


def rqj(r: DataFrame, s: DataFrame | None, spec: JoinSpec, path: str = "arrow") -> DataFrame:
    """Replicated quadtree join: r_id, s_id, dist, each pair once (``s`` None: self-join, r_id < s_id)."""
    stored = s is None and path == "arrow" and _in_kernel(spec) and spec.bounds is None and spec.mode != "unit" and spec.keep_fragments
    if stored:
        r = vectors_once(r, spec)
        if (spec.dedup, spec.partitioning) == ("refcell", "quad") and r.count() > spec.dealt_rows:
            cut = Cut(geometry.make_grid(spec, geometry.data_bounds(r, spec.dim)), spec.policy)
            if cut.fits:
                cell = lambda i: F.floor(F.col("vec")[i] / F.lit(spec.eps_axes[i] * (1 + 1e-9) or 1.0))
                return tile_join(r, [cell(i) for i in range(min(2, spec.dim))], near(spec), cut=cut)
    p = prepare(r, s, spec, path, stored)
    if s is None and _in_kernel(spec):
        return finish(near_pairs(p), spec, True)
    inside, dist = _near(spec)
    met = candidates(p)
    once = F.when(F.col("deeper") == "r", _once(spec, p.grid.bits, "r")).otherwise(_once(spec, p.grid.bits, "s"))
    if s is None:
        once = _once(spec, p.grid.bits, "r")
    return finish(met.filter(once & inside).select("r_id", "s_id", dist.alias("dist")), spec, s is None)


def sweep_join(r: DataFrame, s: DataFrame | None, spec: JoinSpec, counters: bool = False) -> DataFrame:
    """The same by the space sweep: shallow residents by equi-join, deep fragments by stacks per prefix.

    With ``counters`` one row: peak stack, tests in the sweep, pairs.
    """
    p = prepare(r, s, spec)
    bits = p.grid.bits
    counts = {k: p.counts_r.get(k, 0) + p.counts_s.get(k, 0) for k in p.counts_r.keys() | p.counts_s.keys()}
    cut = prefix.choose_cut(counts, spec, spec.dim).level
    swept = sweep.sweep_self(p.r, spec, bits, cut) if s is None else sweep.sweep_two(p.r, p.s, spec, bits, cut)
    if counters:
        return swept.agg(
            F.max("peak").alias("peak_stack"), F.sum("tested").alias("tests"), F.count("r_id").alias("pairs")
        )
    inside, dist = _near(spec)
    if s is None:
        shallow = {k: v for k, v in p.counts_r.items() if k < cut}
        if not shallow:
            return finish(swept.filter("r_id IS NOT NULL").select("r_id", "s_id", "dist"), spec, True)
        if _in_kernel(spec):
            flat = near_pairs(replace(p, counts_r=shallow))
            return finish(flat.unionByName(swept.filter("r_id IS NOT NULL").select("r_id", "s_id", "dist")), spec, True)
        met = prefix.prefix_self_join(p.r, spec, shallow, refcell.grids_overlap(spec.dim), near(spec)).filter(F.col("s_level") < cut)
        once = _once(spec, bits, "r")
    else:
        met = prefix.prefix_join(p.r, p.s, spec, p.counts_r, p.counts_s, refcell.grids_overlap(spec.dim), near(spec)).filter(
            F.least("r_level", "s_level") < cut
        )
        once = F.when(F.col("deeper") == "r", _once(spec, bits, "r")).otherwise(_once(spec, bits, "s"))
    flat = met.filter(once & inside).select("r_id", "s_id", dist.alias("dist"))
    return finish(flat.unionByName(swept.filter("r_id IS NOT NULL").select("r_id", "s_id", "dist")), spec, s is None)


def level_file_join(r: DataFrame, s: DataFrame | None, spec: JoinSpec, materialise: str | None = None) -> DataFrame:
    """Baseline without replication; with ``materialise`` through physical files, one folder a level, sorted by code."""
    plain = spec.with_(policy=SplitPolicy.none(), dedup="none", partitioning="quad")
    if materialise is None:
        return rqj(r, s, plain)
    p = prepare(r, s, plain)
    for side, f in (("r", p.r), ("s", p.s)):
        if f is not None:
            path = f"{materialise}/{side}"
            top = F.substring("code", 1, spec.digit_width)  # a level is dealt by its cells, so none fills a task
            f.repartition("level", top).sortWithinPartitions("level", "code").write.mode("overwrite").partitionBy("level").parquet(path)
            setattr(p, side, f.sparkSession.read.schema(f.schema).parquet(path).select(*f.columns))
    if s is None and _in_kernel(plain):
        return finish(near_pairs(p), plain, True)
    inside, dist = _near(plain)
    return finish(candidates(p).filter(inside).select("r_id", "s_id", dist.alias("dist")), plain, s is None)


def z_cover_join(r: DataFrame, s: DataFrame | None, spec: JoinSpec) -> DataFrame:
    """Baseline with binary cells that cover each box completely, ``spec.cover_levels`` halvings an axis deep.

    The original had no dedup (``dedup='none'``).
    """
    return rqj(r, s, spec.with_(policy=SplitPolicy(max_lines=None, cover=True), partitioning="binary"))


def nested_loop_join(r: DataFrame, s: DataFrame | None, spec: JoinSpec) -> DataFrame:
    """Every pair, tested: the definition itself, for small inputs and as the yardstick; of many rows, blocks of them."""
    r = vectors_once(r, spec)
    one_set = s is None
    s = r if s is None else vectors_once(s, spec)
    x = r.select(F.col("id").alias("r_id"), F.col("vec").alias("r_vec"))
    y = s.select(F.col("id").alias("s_id"), F.col("vec").alias("s_vec"))
    inside, dist = _near(spec)
    if one_set:
        inside = inside & (F.col("r_id") < F.col("s_id"))
    if r.count() * s.count() > spec.block_pairs:
        if one_set and spec.p in (1, 2, math.inf):  # one cell for all, so that the kernel has the last test and no vectors come back
            cell = F.array_repeat(F.lit(0), spec.dim)
            f = r.select("id", "vec", F.lit(0).alias("level"), cell.alias("cell"))
            zones = find_zones(f, f, near(spec), spec.zone_rows, spec.salts)
            return block_join(f, f, near(spec), zones, ("r", "s"), True, Exact(None, hot=(0,)))
        x, y = (df.select("id", "vec").withColumn("key", F.lit("")) for df in (r, s))
        met = block_join(x, y, near(spec), find_zones(y, x, near(spec), spec.zone_rows, spec.salts), ("r", "s"), one_set)
        return met.filter(inside).select("r_id", "s_id", dist.alias("dist"))
    return x.join(y, inside, "inner").select("r_id", "s_id", dist.alias("dist"))


def grid_hash_join(r: DataFrame, s: DataFrame | None, spec: JoinSpec, axes: int = 2) -> DataFrame:
    """Baseline: an eps-grid over the first ``axes`` axes; R in its own cell, S probes 3**axes cells. No duplicates arise.

    A set whose cells are full meets itself by tiles of cells (``operators/tiles.py``).
    """
    axes = min(axes, spec.dim)
    cell = lambda i: F.floor(F.col("vec")[i] / F.lit(spec.eps_axes[i] * (1 + 1e-9) or 1.0))
    one_set = s is None
    r = vectors_once(r, spec)
    s = r if one_set else vectors_once(s, spec)
    if one_set and spec.p in (1, 2, math.inf):
        cells = r.groupBy(*[cell(i).alias(f"c{i}") for i in range(axes)]).agg(F.count(F.lit(1)).cast("double").alias("n"))
        found = cells.agg(F.sum(F.col("n") * F.col("n")).alias("pairs"), F.sum("n").alias("rows")).first()
        if (found["pairs"] or 0) > max(spec.block_pairs, spec.block_mates * (found["rows"] or 0)):
            return tile_join(r.select("id", "vec"), [cell(i) for i in range(axes)], near(spec))
    x = r.select(F.col("id").alias("r_id"), F.col("vec").alias("r_vec"), *[cell(i).alias(f"c{i}") for i in range(axes)])
    y = s.select(F.col("id").alias("s_id"), F.col("vec").alias("s_vec"), *[cell(i).alias(f"c{i}") for i in range(axes)])
    for i in range(axes):
        y = y.withColumn(f"c{i}", F.explode(F.array(F.col(f"c{i}") - 1, F.col(f"c{i}"), F.col(f"c{i}") + 1)))
    inside, dist = _near(spec)
    if one_set:
        inside = inside & (F.col("r_id") < F.col("s_id"))
    return x.join(y, [f"c{i}" for i in range(axes)]).filter(inside).select("r_id", "s_id", dist.alias("dist"))


def band_join(r: DataFrame, s: DataFrame | None, spec: JoinSpec, axis: int = 0) -> DataFrame:
    """Bins of eps on one axis, the other axes as a residual."""
    order = [axis, *[i for i in range(spec.dim) if i != axis]]
    turn = lambda df: df.withColumn("vec", F.array(*[F.col("vec")[i] for i in order]))
    turned = spec.with_(eps=tuple(spec.eps_axes[i] for i in order))
    return grid_hash_join(turn(r), None if s is None else turn(s), turned, axes=1)


METHODS = {
    "rqj": rqj,
    "sweep": sweep_join,
    "lfj": level_file_join,
    "zcj": z_cover_join,
    "nlj": nested_loop_join,
    "ghj": grid_hash_join,
    "band": band_join,
}


def similarity_join(r: DataFrame, s: DataFrame, spec: JoinSpec, method: str = "rqj") -> DataFrame:
    """All (r_id, s_id, dist) with dist <= eps. r and s: id, vec."""
    return METHODS[method](r, s, spec)


def self_join(r: DataFrame, spec: JoinSpec, method: str = "rqj", ordered: bool = False) -> DataFrame:
    """All pairs of different ids within eps, each once (r_id < s_id), or both ways with ``ordered``."""
    pairs = METHODS[method](r, None, spec)
    if not ordered:
        return pairs
    return pairs.select("dist", F.explode(F.expr("array(named_struct('x', r_id, 'y', s_id), named_struct('x', s_id, 'y', r_id))")).alias("p")).select(
        F.col("p.x").alias("r_id"), F.col("p.y").alias("s_id"), "dist"
    )


def intersection_join(r: DataFrame, s: DataFrame | None, spec: JoinSpec) -> DataFrame:
    """All (r_id, s_id) of boxes (id, lo, hi) that share a point; ``s`` None: within one set, r_id < s_id."""
    bounds = spec.bounds or geometry.data_bounds(r, spec.dim, "lo", "hi")
    if s is not None and spec.bounds is None:
        bounds = geometry.union_bounds(bounds, geometry.data_bounds(s, spec.dim, "lo", "hi"))
    grid = geometry.box_grid(spec, bounds)
    keep = (lambda f: store(f, "fragments")) if spec.keep_fragments else (lambda f: f)
    cut = lambda df: keep(replicate(geometry.grid_boxes(df, grid), spec.dim, grid.bits, spec.policy))
    fr, fs = cut(r), None if s is None else cut(s)
    p = Prepared(spec, grid, fr, fs, prefix.level_counts(fr), {} if fs is None else prefix.level_counts(fs))
    touch = metrics.boxes_overlap(F.col("r_lo"), F.col("r_hi"), F.col("s_lo"), F.col("s_hi"), spec.dim)
    once = _once(spec, grid.bits, "r")
    if s is None and _in_kernel(spec):
        done = lambda df: df.filter(once & touch).select("r_id", "s_id")
        pairs = prefix.prefix_self_join(fr, spec, p.counts_r, refcell.grids_overlap(spec.dim), near(spec, boxes=True), _exact(spec, grid.bits), done)
        return finish(pairs.withColumn("dist", F.lit(None).cast("double")), spec, True).select("r_id", "s_id")
    if s is not None:
        once = F.when(F.col("deeper") == "r", once).otherwise(_once(spec, grid.bits, "s"))
    pairs = candidates(p).filter(once & touch).select("r_id", "s_id", F.lit(None).cast("double").alias("dist"))
    return finish(pairs, spec, s is None).select("r_id", "s_id")
