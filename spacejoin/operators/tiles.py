"""Grid hash join of one set by tiles: squares of cells, joined within in numpy.

A row that probes all cells around its own would be shuffled 3**axes times, and in a
full cell every pair be tested. Here a row asks in the tile of its own cell and is stored
in each tile that a cell around its own lies in, so each pair meets once. Tiles with more
than ``TILE_ROWS`` rows are dealt again, by parts of those that ask and parts of those that
are stored; the side of a tile is the one by which the fewest rows are dealt. Inside, the stored rows are sorted by cells of up to four axes and along
one of them, so a row finds a window in each cell that may hold mates.

With a ``Cut`` the rows of a tile are replicated there and their fragments meet by nested
cells and the reference cell: far fewer bytes are shuffled than there are fragments.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.spec import SplitPolicy
from .blocks import Near, _columns
from .geometry import Grid
from .replicate import _matrix, split_boxes

SIDES = (1, 2, 4, 8, 16)  # cells of a tile, along an axis
TILE_ROWS = 500_000
TASK_ROWS = 300_000
CHUNK = 500_000  # pairs tested at once
ASKS = 40_000  # rows whose fragments ask at once


@dataclass(frozen=True)
class Cut:
    """How rows are replicated: quadtree cells whose numbers fit into one, of up to six axes."""

    grid: Grid
    policy: SplitPolicy

    @property
    def fits(self) -> bool:
        return self.grid.dim <= 6 and self.grid.dim * self.grid.bits <= 40 and not self.policy.cover


def _ranges(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number of the range, place) of every place in the ranges."""
    n = ends - starts
    row = np.repeat(np.arange(len(n)), n)
    return row, np.arange(len(row)) + np.repeat(starts - np.concatenate([[0], np.cumsum(n)[:-1]]), n)


def mates(ids: np.ndarray, axes: list[np.ndarray], held: np.ndarray, asks: np.ndarray, near: Near) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(smaller id, larger id, distance) of the pairs within ``near`` of a row in ``asks`` and one of a larger id in ``held``."""
    if not len(held) or not len(asks):
        return
    # of the first four axes the one with most values has the windows, the others have cells, as far as one number holds them
    used = range(min(near.dim, 4))
    along = max(used, key=lambda k: len(np.unique(axes[k][held])))
    keys, steps, size, cell = [], [], 1, np.zeros(len(ids), np.int64)
    for k in used:
        low, width = axes[k].min(), (near.reach[k] or 1.0) * (1 + 1e-6)
        span = math.floor((axes[k].max() - low) / width) + 3
        if k != along and size * span < 1 << 62:
            cell += (np.floor((axes[k] - low) / width).astype(np.int64) + 1) * size
            keys.append(k)
            steps.append(size)
            size *= span
    held = held[np.lexsort((axes[along][held], cell[held]))]
    asks = asks[np.lexsort((axes[along][asks], cell[asks]))]
    (own, at), (others, to) = (np.unique(cell[x], return_index=True) for x in (asks, held))
    ends = lambda x, starts: np.append(starts[1:], len(x))
    lows = lambda x, starts: [np.minimum.reduceat(axes[k][x], starts) for k in keys]
    highs = lambda x, starts: [np.maximum.reduceat(axes[k][x], starts) for k in keys]
    limits = lows(asks, at), highs(asks, at), lows(held, to), highs(held, to)
    values, rank = np.unique(axes[along][held], return_inverse=True)
    wide = len(values) + 1
    sorted_by = np.repeat(np.arange(len(others)), ends(held, to) - to) * wide + rank
    reach = near.reach[along]
    least = np.searchsorted(values, axes[along][asks] - reach, "left")
    most = np.searchsorted(values, axes[along][asks] + reach, "right")
    for offset in itertools.product((-1, 0, 1), repeat=len(keys)):
        wanted = own + sum(o * s for o, s in zip(offset, steps, strict=True))
        there = np.minimum(np.searchsorted(others, wanted), len(others) - 1)
        fits = others[there] == wanted
        for k, low, high, other_low, other_high in zip(keys, *limits, strict=True):
            fits &= (low - near.reach[k] <= other_high[there]) & (other_low[there] <= high + near.reach[k])
        cells, rows = _ranges(at[fits], ends(asks, at)[fits])
        base = there[fits][cells] * wide
        start, stop = np.searchsorted(sorted_by, base + least[rows], "left"), np.searchsorted(sorted_by, base + most[rows], "left")
        total = np.cumsum(stop - start)
        first = 0
        while first < len(rows):
            last = max(first + 1, int(np.searchsorted(total, (total[first - 1] if first else 0) + CHUNK, "right")))
            i, j = _ranges(start[first:last], stop[first:last])
            i, j = asks[rows[first:last][i]], held[j]
            keep = ids[i] < ids[j]
            yield _tested(ids, axes, i[keep], j[keep], near)
            first = last


def nested_mates(
    ids: np.ndarray, axes: list[np.ndarray], held: np.ndarray, asks: np.ndarray, near: Near, a: np.ndarray, b: np.ndarray, cut: Cut
) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The same by fragments of the boxes ``a`` to ``b``: each pair in its reference cell, the deeper fragment asks."""
    if not len(held) or not len(asks):
        return
    first = max(range(near.dim), key=lambda k: np.std(axes[k]) / (near.reach[k] + 1e-300))
    asks, held = (x[np.argsort(axes[first][x], kind="stable")] for x in (asks, held))
    along = axes[first][held]
    for start in range(0, len(asks), ASKS):
        some = asks[start : start + ASKS]
        low = np.searchsorted(along, axes[first][some[0]] - near.reach[first], "left")
        high = np.searchsorted(along, axes[first][some[-1]] + near.reach[first], "right")
        yield from _fragments_meet(ids, axes, held[low:high], some, near, a, b, cut)


def _fragments_meet(
    ids: np.ndarray, axes: list[np.ndarray], held: np.ndarray, asks: np.ndarray, near: Near, a: np.ndarray, b: np.ndarray, cut: Cut
) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    if not len(held):
        return
    bits, rows = cut.grid.bits, np.union1d(held, asks)
    row, level, corner, _ = split_boxes(a[rows], b[rows], bits, cut.policy)
    row = rows[row]
    shift = (bits - level)[:, None]
    cell = corner >> shift
    # the axes on which a box begins in the fragment's cell: the reference of two is there if on every axis one of them does
    begins = ((a[row] >> shift) == cell) @ (1 << np.arange(near.dim))
    whole = (1 << near.dim) - 1
    is_held, is_asking = np.isin(row, held), np.isin(row, asks)
    along = max(range(near.dim), key=lambda k: len(np.unique(axes[k][held])))
    values = np.unique(axes[along][held])
    rank, wide = np.searchsorted(values, axes[along][row]), len(values) + 1
    least = np.searchsorted(values, axes[along][row] - near.reach[along], "left")
    most = np.searchsorted(values, axes[along][row] + near.reach[along], "right")
    for outer in np.unique(level[is_held]).tolist():
        number = lambda f: ((cell[f] >> (level[f] - outer)[:, None]) << (outer * np.arange(near.dim))).sum(axis=1)  # noqa: B023, E731
        stored = np.flatnonzero(is_held & (level == outer))
        cells, place = np.unique(number(stored), return_inverse=True)
        for inner in np.unique(level[is_asking & (level >= outer)]).tolist():
            same = inner == outer
            kind = begins[stored] if same else np.zeros(len(stored), np.int64)
            order = (place * (whole + 1) + kind) * wide + rank[stored]
            by = np.argsort(order, kind="stable")
            order, there = order[by], stored[by]
            asking = np.flatnonzero(is_asking & (level == inner))
            wanted = number(asking)
            home = np.minimum(np.searchsorted(cells, wanted), len(cells) - 1)
            asking, home = asking[cells[home] == wanted], home[cells[home] == wanted]
            for other in np.unique(kind).tolist():
                fits = (begins[asking] | other) == whole if same else np.ones(len(asking), bool)
                f, base = asking[fits], (home[fits] * (whole + 1) + other) * wide
                start, stop = np.searchsorted(order, base + least[f], "left"), np.searchsorted(order, base + most[f], "left")
                f, start, stop = (x[start < stop] for x in (f, start, stop))
                total, first = np.cumsum(stop - start), 0
                while first < len(f):
                    last = max(first + 1, int(np.searchsorted(total, (total[first - 1] if first else 0) + CHUNK, "right")))
                    i, j = _ranges(start[first:last], stop[first:last])
                    i, j = f[first:last][i], there[j]
                    if not same:
                        keep = ((np.maximum(a[row[i]], a[row[j]]) >> (bits - inner)) == cell[i]).all(axis=1) & (ids[row[i]] != ids[row[j]])
                        i, j = row[i[keep]], row[j[keep]]
                        i, j = np.where(ids[i] < ids[j], i, j), np.where(ids[i] < ids[j], j, i)
                    else:
                        i, j = row[i], row[j]
                        keep = ids[i] < ids[j]
                        i, j = i[keep], j[keep]
                    yield _tested(ids, axes, i, j, near)
                    first = last


def _tested(ids: np.ndarray, axes: list[np.ndarray], i: np.ndarray, j: np.ndarray, near: Near) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The last test; terms are summed in axis order, as in ``metrics``."""
    total = np.zeros(len(i))
    for x, eps in zip(axes, near.eps, strict=True):
        gap = np.abs(x[i] - x[j])
        keep = gap <= eps
        if not keep.all():
            i, j, gap, total = i[keep], j[keep], gap[keep], total[keep]
        total = np.maximum(total, gap) if math.isinf(near.p) else total + (gap if near.p == 1 else gap * gap)
    dist = np.sqrt(total) if near.p == 2 else total
    if not math.isinf(near.p):
        keep = dist <= max(near.eps)
        i, j, dist = i[keep], j[keep], dist[keep]
    return ids[i], ids[j], dist


def tile_join(rows: DataFrame, cells: list[Column], near: Near, tile_rows: int | None = None, cut: Cut | None = None) -> DataFrame:
    """r_id, s_id, dist of the pairs of one set (id, vec) within ``near``, r_id < s_id; ``cells``: the place on the grid, per axis."""
    tile_rows = tile_rows or TILE_ROWS
    tile = [f"t{i}" for i in range(len(cells))]
    own = rows.select("id", "vec", *[c.alias(f"c{i}") for i, c in enumerate(cells)])
    held = own.groupBy(*[f"c{i}" for i in range(len(cells))]).agg(F.count(F.lit(1)).alias("n"))
    held = held.withColumn("side", F.explode(F.array(*[F.lit(x) for x in SIDES])))
    held = held.groupBy("side", *[F.floor(F.col(f"c{i}") / F.col("side")).alias(t) for i, t in enumerate(tile)]).agg(F.sum("n").alias("n"))
    parts = F.ceil(F.col("n") / tile_rows)
    copies = F.col("n") * (F.pow(1 + 2 / F.col("side"), F.lit(len(cells))) * parts + parts - 1)
    found = {r["side"]: r["rows"] for r in held.groupBy("side").agg(F.sum(copies).alias("rows")).collect()}
    side = min(found, key=found.get, default=1)
    number = lambda c: F.floor(c / side)
    full = held.filter((F.col("side") == side) & (F.col("n") > tile_rows))
    # at most one tile for every ``tile_rows`` rows
    full = full.select(*tile, parts.alias("parts"))
    dealt = own
    for i, t in enumerate(tile):
        dealt = dealt.withColumn(t, F.explode(F.sequence(number(F.col(f"c{i}") - 1), number(F.col(f"c{i}") + 1))))
    here = [F.col(t) == number(F.col(f"c{i}")) for i, t in enumerate(tile)]
    asks = here[0]
    for h in here[1:]:
        asks = asks & h
    dealt = dealt.withColumn("asks", asks).drop(*[f"c{i}" for i in range(len(cells))])
    dealt = dealt.join(F.broadcast(full), tile, "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    part = F.pmod(F.xxhash64("id"), F.col("parts"))
    every = F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)
    # in the square of parts a stored row fills one line, one that asks one column: both flags where they cross
    stored = F.transform(every, lambda x: F.struct(part.alias("i"), x.alias("j"), F.lit(True).alias("held"), (F.col("asks") & (x == part)).alias("asks")))
    asking = F.transform(F.filter(every, lambda x: x != part), lambda x: F.struct(x.alias("i"), part.alias("j"), F.lit(False).alias("held"), F.lit(True).alias("asks")))
    dealt = dealt.withColumn("d", F.explode(F.when(F.col("asks"), F.concat(stored, asking)).otherwise(stored)))
    dealt = dealt.select(F.concat_ws(":", *tile, "d.i", "d.j").alias("zone"), "id", "vec", "d.held", "d.asks")
    # by number: few bytes here are many pairs
    tasks = max(8 * rows.sparkSession.sparkContext.defaultParallelism, int(found.get(side, 0) // TASK_ROWS))
    dealt = dealt.repartition(tasks, "zone").sortWithinPartitions("zone")
    if cut is not None:
        a, b = cut.grid.corners(F.col("vec"), F.col("vec"))
        dealt = dealt.select("*", a.alias("a"), b.alias("b"))

    def met(batches: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches).combine_chunks()
        flag = lambda c: np.flatnonzero(table.column(c).to_numpy())
        axes = _columns(table.column("vec").combine_chunks(), near.dim)
        held, asks, ids = flag("held"), flag("asks"), table.column("id").to_numpy()
        if cut is None:
            found = mates(ids, axes, held, asks, near)
        else:
            a, b = (_matrix(table.column(c).combine_chunks(), near.dim) for c in ("a", "b"))
            found = nested_mates(ids, axes, held, asks, near, a, b, cut)
        for i, j, dist in found:
            if len(i):
                yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(j), pa.array(dist)], names=["r_id", "s_id", "dist"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        zone, here = None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            marks = batch.column(0)
            cuts = [0, *(np.flatnonzero(pc.not_equal(marks[1:], marks[:-1]).to_numpy(zero_copy_only=False)) + 1).tolist(), len(marks)]
            for start, stop in zip(cuts[:-1], cuts[1:], strict=True):
                if here and marks[start].as_py() != zone:
                    yield from met(here)
                    here = []
                zone = marks[start].as_py()
                here.append(batch.slice(start, stop - start))
        if here:
            yield from met(here)

    return dealt.mapInArrow(run, "r_id long, s_id long, dist double")
