"""Hot cells: all that meet in one cell, joined by blocks along an axis.

A cell that holds a large share of the rows can't be spread by its code. Its rows are
dealt by zones of the axis that tells most of them apart: a probing row lies in one zone, a
stored one in every zone that its reach touches, so each pair meets once. Inside a zone the
stored rows are sorted along the axis, and blocks of probing rows are compared with the
window they can reach, axis by axis, in numpy. What comes out may hold a few pairs beyond
the bound (the reach is rounded up); the exact test runs on the rows that are left.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BLOCK = 64  # probing rows compared at once
OUT_ROWS = 20_000
RUN_COST = 25_000  # comparisons that take as long as going to one more cell
DENSE = 0.07  # share of a block from which on all of it is compared on the next axis


@dataclass(frozen=True)
class Near:
    """What pairs must fulfil at least: |x - y| <= eps on every axis and the L_p bound, or, without ``eps``, boxes that touch."""

    dim: int
    eps: tuple[float, ...] | None
    p: float = math.inf

    @property
    def ends(self) -> tuple[str, str]:
        return ("lo", "hi") if self.eps is None else ("vec", "vec")

    @property
    def reach(self) -> tuple[float, ...]:
        return (0.0,) * self.dim if self.eps is None else tuple(e * (1 + 1e-9) for e in self.eps)


@dataclass(frozen=True)
class Exact:
    """The exact test within one set, in the kernel: the metric or the boxes, and the deeper (probing) row's cell on grids of ``bits``, unless None.

    ``hot``: levels whose fragments are stored; all others that are as deep as one of them only ask.
    ``binary``: levels count single halvings, axes in turn.
    """

    bits: int | None
    hot: tuple[int, ...] = ()
    binary: bool = False

    def columns(self, near: Near) -> list[str]:
        return ["id", *dict.fromkeys(near.ends), "level", "cell"] + ([] if self.bits is None else ["a"])


@dataclass(frozen=True)
class Zones:
    """Axes, the most telling one first; limits of the zones on that one; the longest probing edge there."""

    order: tuple[int, ...]
    limits: tuple[float, ...]
    edge: float


def find_zones(build: DataFrame, probe: DataFrame, near: Near, zone_rows: int, least: int, most: int = 512) -> Zones:
    """2 * dim numbers, then the quantiles of one axis."""
    lo, hi = near.ends
    one = build.agg(
        F.count(F.lit(1)).alias("n"),
        *[F.stddev_pop(F.col(lo)[i]).alias(f"d{i}") for i in range(near.dim)],
        *[F.avg(F.col(hi)[i] - F.col(lo)[i]).alias(f"e{i}") for i in range(near.dim)],
    ).first()
    gain = [(one[f"d{i}"] or 0.0) / (2 * near.reach[i] + 2 * (one[f"e{i}"] or 0.0) + 1e-300) for i in range(near.dim)]
    order = tuple(sorted(range(near.dim), key=lambda i: -gain[i]))
    number = min(most, max(least, one["n"] // zone_rows))
    points = [i / number for i in range(1, number)]
    limits = build.agg(F.percentile_approx(F.col(lo)[order[0]], points, 10 * number).alias("q")).first()["q"] or []
    edge = 0.0
    if lo != hi:
        edge = probe.agg(F.max(F.col(hi)[order[0]] - F.col(lo)[order[0]])).first()[0] or 0.0
    return Zones(order, tuple(sorted(set(limits))), edge * (1 + 1e-9))


def _zone(value: Column, limits: tuple[float, ...]) -> Column:
    """Number of limits up to the value, by halving."""

    def among(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(value < F.lit(limits[mid]), among(low, mid)).otherwise(among(mid + 1, high))

    return among(0, len(limits))


def _columns(column: pa.Array, dim: int, kind: type = np.float64) -> list[np.ndarray]:
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(kind).reshape(-1, dim)
    return [np.ascontiguousarray(flat[:, i]) for i in range(dim)]


class _Stored:
    """The stored rows of a zone, by cell and along the first axis."""

    def __init__(self, rows: list[pa.RecordBatch], near: Near, order: tuple[int, ...], one_set: bool):
        table = pa.Table.from_batches(rows).combine_chunks()
        self.near, self.order, self.one_set = near, order, one_set
        self.keys = pc.unique(table.column("key").combine_chunks())
        cell = self._cells(table.column("key").combine_chunks())
        along = _columns(table.column(near.ends[0]).combine_chunks(), near.dim)[order[0]]
        at = np.lexsort((along, cell))
        self.rows = table.take(pa.array(at)).combine_chunks().to_batches()[0]
        self.starts = np.searchsorted(cell[at], np.arange(len(self.keys) + 1))
        lo, hi = (_columns(self.rows.column(self.rows.schema.get_field_index(x)), near.dim) for x in near.ends)
        self.lo = [x - e for x, e in zip(lo, near.reach, strict=True)]
        self.hi = [x + e for x, e in zip(hi, near.reach, strict=True)]
        self.mid = None if math.isinf(near.p) else lo
        self.id, self.level = _ids(self.rows)

    def _cells(self, keys: pa.Array) -> np.ndarray:
        return pc.fill_null(pc.index_in(keys, value_set=self.keys), -1).to_numpy(zero_copy_only=False)

    def meet(self, probe: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
        """(rows, places in them, places in the stored rows)."""
        dim, first = self.near.dim, self.order[0]
        name = probe.schema.get_field_index
        cell = self._cells(probe.column(name("key")))
        lo, hi = (_columns(probe.column(name(x)), dim) for x in self.near.ends)
        at = np.lexsort((lo[first], cell))
        at = at[np.searchsorted(cell[at], 0) :]
        cell, lo, hi = cell[at], [x[at] for x in lo], [x[at] for x in hi]
        ids, levels = _ids(probe)
        ids, levels = ids[at], levels[at]
        runs = np.concatenate([[0], np.flatnonzero(np.diff(cell)) + 1, [len(cell)]]) if len(cell) else np.zeros(1, int)
        for run_from, run_to in zip(runs[:-1].tolist(), runs[1:].tolist(), strict=True):
            s0, s1 = int(self.starts[cell[run_from]]), int(self.starts[cell[run_from] + 1])
            top = np.maximum.accumulate(self.hi[first][s0:s1])
            for start in range(run_from, run_to, BLOCK):
                block = slice(start, min(start + BLOCK, run_to))
                w0 = s0 + int(np.searchsorted(top, lo[first][block].min(), "left"))
                w1 = s0 + int(np.searchsorted(self.lo[first][s0:s1], hi[first][block].max(), "right"))
                if w0 < w1:
                    window = slice(w0, w1)
                    mid = None if self.mid is None else [x[window] for x in self.mid]
                    i, j = _within([x[block] for x in lo], [x[block] for x in hi], [x[window] for x in self.lo], [x[window] for x in self.hi], mid, self.near, self.order)
                    i, j = i + start, j + w0
                    if self.one_set:
                        same = levels[i] == self.level[j]
                        keep = np.where(same, ids[i] < self.id[j], ids[i] != self.id[j])
                        i, j = i[keep], j[keep]
                    if len(i):
                        yield probe, at[i], j


def _within(
    lo: list[np.ndarray], hi: list[np.ndarray], low: list[np.ndarray], high: list[np.ndarray], mid: list[np.ndarray] | None, near: Near, order: tuple[int, ...]
) -> tuple[np.ndarray, np.ndarray]:
    """Places of probing rows (lo, hi) and stored ones (low, high: with their reach; mid: without) that may be near."""
    axes = [*order[1:], order[0]]
    met, width = None, len(low[0])
    while axes:
        a = axes.pop(0)
        here = (lo[a][:, None] <= high[a][None]) & (low[a][None] <= hi[a][:, None])
        met = here if met is None else met & here
        if np.count_nonzero(met) < DENSE * met.size:
            break
    i, j = np.divmod(np.flatnonzero(met), width)
    for a in axes:
        keep = (lo[a][i] <= high[a][j]) & (low[a][j] <= hi[a][i])
        i, j = i[keep], j[keep]
    if mid is not None and len(i):
        total, most = np.zeros(len(i)), max(near.eps) ** near.p * (1 + 1e-6)
        for a in order:
            total += np.abs(lo[a][i] - mid[a][j]) ** near.p
            keep = total <= most
            i, j, total = i[keep], j[keep], total[keep]
    return i, j


def _ids(rows: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    name = rows.schema.get_field_index
    level = name("level")
    ids = rows.column(name("id")).to_numpy(zero_copy_only=False)
    return ids, np.zeros(len(ids), int) if level < 0 else rows.column(level).to_numpy(zero_copy_only=False)


def block_join(probe: DataFrame, build: DataFrame, near: Near, zones: Zones, names: tuple[str, str], one_set: bool, exact: Exact | None = None) -> DataFrame:
    """Pairs of a probing and a stored row with one ``key``; both have the same columns, which come out behind the names of their sides.

    With ``one_set`` rows of one level meet once, and no row meets its own id.
    With ``exact`` both are all fragments of one set, without keys: see ``nested_join``.
    """
    if exact is not None:
        return nested_join(build, near, zones, names, exact)
    columns = [c for c in build.columns if c != "key"]
    first, (lo, hi) = zones.order[0], near.ends
    low = F.col(lo)[first] - F.lit(near.reach[first] + zones.edge)
    high = F.col(hi)[first] + F.lit(near.reach[first])
    dealt = build.withColumn("zone", F.explode(F.sequence(_zone(low, zones.limits), _zone(high, zones.limits))))
    asked = probe.select(*build.columns).withColumn("zone", _zone(F.col(lo)[first], zones.limits))
    both = dealt.withColumn("asks", F.lit(0)).unionByName(asked.withColumn("asks", F.lit(1)))
    both = both.repartitionById(len(zones.limits) + 1, F.col("zone")).sortWithinPartitions("zone", "asks")
    both = both.select((F.col("zone") * 2 + F.col("asks")).alias("mark"), "key", *columns)
    order, out_names = zones.order, [f"{s}_{c}" for s in names for c in columns]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        zone, held, stored = None, [], None
        for batch in batches:
            marks = batch.column(0).to_numpy(zero_copy_only=False)
            cuts = [0, *(np.flatnonzero(np.diff(marks)) + 1).tolist(), len(marks)]
            for start, stop in zip(cuts[:-1], cuts[1:], strict=True):
                if start == stop:
                    continue
                piece, at = batch.slice(start, stop - start), int(marks[start])
                if at // 2 != zone:
                    zone, held, stored = at // 2, [], None
                if at % 2 == 0:
                    held.append(piece)
                elif held:
                    stored = stored or _Stored(held, near, order, one_set)
                    for rows, i, j in _gathered(stored.meet(piece)):
                        left, right = rows.take(pa.array(i)), stored.rows.take(pa.array(j))
                        yield pa.RecordBatch.from_arrays([*left.columns[2:], *right.columns[2:]], names=out_names)

    kind = {f.name: f.dataType.simpleString() for f in build.schema.fields}
    schema = ", ".join(f"`{s}_{c}` {kind[c]}" for s in names for c in columns)
    return both.mapInArrow(run, schema)


def _gathered(found: Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Small finds of a batch together, large ones in pieces."""
    rows, held_i, held_j, n = None, [], [], 0
    for rows, i, j in found:
        held_i.append(i)
        held_j.append(j)
        n += len(i)
        if n >= OUT_ROWS:
            i, j = np.concatenate(held_i), np.concatenate(held_j)
            for start in range(0, n, OUT_ROWS):
                yield rows, i[start : start + OUT_ROWS], j[start : start + OUT_ROWS]
            held_i, held_j, n = [], [], 0
    if n:
        yield rows, np.concatenate(held_i), np.concatenate(held_j)


class _Nest:
    """The fragments of a zone, which meet one another: each that asks, those that are stored in its own cell and the cells around it."""

    def __init__(self, rows: list[pa.RecordBatch], near: Near, order: tuple[int, ...], bits: int | None, binary: bool = False):
        table = pa.Table.from_batches(rows).combine_chunks()
        plain = lambda c: table.column(c).to_numpy()
        axes = lambda c, kind=np.float64: _columns(table.column(c).combine_chunks(), near.dim, kind)
        self.near, self.order, self.bits, self.binary = near, order, bits, binary
        self.ids, self.level = plain("id"), plain("level").astype(np.int64)
        self.lo = axes(near.ends[0])
        self.hi = self.lo if near.eps is not None else axes(near.ends[1])
        self.low = [x - e for x, e in zip(self.lo, near.reach, strict=True)]
        self.high = [x + e for x, e in zip(self.hi, near.reach, strict=True)]
        self.depth = [self._depth(self.level, axis) for axis in range(near.dim)]
        self.cell = axes("cell", np.int64)
        self.corner = None if bits is None else axes("a", np.int64)
        along = np.argsort(self.lo[order[0]], kind="stable")
        self.held, self.asks = along[plain("held")[along]], along[plain("asks")[along]]

    def _depth(self, level: np.ndarray | int, axis: int) -> np.ndarray | int:
        """Halvings of an axis."""
        return (level + self.near.dim - 1 - axis) // self.near.dim if self.binary else level

    def _keys(self, at: np.ndarray, level: int) -> np.ndarray:
        """Digests of the cells of that level; two cells with one digest only meet, and are told apart by ``_nested``."""
        key = np.zeros(len(at), np.uint64)
        for axis, c in enumerate(self.cell):
            shift = self.depth[axis][at] - self._depth(level, axis)
            key = (key + (c[at] >> shift).astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
            key ^= key >> np.uint64(29)
        return key

    def _windows(self, asks: np.ndarray, held: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of sorted rows: the starts of the blocks, and the window of stored rows that each can reach."""
        first, starts = self.order[0], np.arange(0, len(asks), BLOCK)
        top = np.maximum.accumulate(self.high[first][held])
        low = np.searchsorted(top, self.lo[first][asks[starts]], "left")
        high = np.searchsorted(self.low[first][held], np.maximum.reduceat(self.hi[first][asks], starts), "right")
        return starts, low, high

    def _runs(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Rows that ask and stored rows that they may be nested with, both sorted along the first axis.

        All at once where its windows cost less than going from cell to cell.
        """
        levels = np.unique(self.level[self.held])
        own = np.concatenate([self._keys(self.held[self.level[self.held] == v], v) for v in levels])
        _, low, high = self._windows(self.asks, self.held)
        if np.maximum(high - low, 0).sum() * BLOCK <= RUN_COST * len(np.unique(own)):
            yield self.asks, self.held
            return
        for level in levels:
            held, asks = self.held[self.level[self.held] == level], self.asks[self.level[self.asks] >= level]
            held_keys, asks_keys = self._keys(held, level), self._keys(asks, level)
            by_held, by_asks = np.argsort(held_keys, kind="stable"), np.argsort(asks_keys, kind="stable")
            held, held_keys, asks, asks_keys = held[by_held], held_keys[by_held], asks[by_asks], asks_keys[by_asks]
            keys, starts = np.unique(asks_keys, return_index=True)
            ends = [*starts.tolist(), len(asks)][1:]
            lows, highs = np.searchsorted(held_keys, keys, "left"), np.searchsorted(held_keys, keys, "right")
            for a0, a1, h0, h1 in zip(starts.tolist(), ends, lows.tolist(), highs.tolist(), strict=True):
                if h0 < h1:
                    yield asks[a0:a1], held[h0:h1]

    def pairs(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(deeper row, other row, distance) of each pair."""
        if not len(self.held) or not len(self.asks):
            return
        found, n = [], 0
        for asks, held in self._runs():
            for start, w0, w1 in zip(*(x.tolist() for x in self._windows(asks, held)), strict=True):
                if w0 >= w1:
                    continue
                block, window = asks[start : start + BLOCK], held[w0:w1]
                mid = None if math.isinf(self.near.p) else [x[window] for x in self.lo]
                i, j = _within(*([x[at] for x in ends] for ends, at in ((self.lo, block), (self.hi, block), (self.low, window), (self.high, window))), mid, self.near, self.order)
                if len(i):
                    found.append((block[i], window[j]))
                    n += len(i)
                if n >= OUT_ROWS:
                    yield self._exact(*(np.concatenate(x) for x in zip(*found, strict=True)))
                    found, n = [], 0
        if n:
            yield self._exact(*(np.concatenate(x) for x in zip(*found, strict=True)))

    def _nested(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Which pairs count: i deeper, or the smaller id of one level; its cell within that of j; their reference in it."""
        deeper = self.level[i] - self.level[j]
        keep = np.where(deeper == 0, self.ids[i] < self.ids[j], (deeper > 0) & (self.ids[i] != self.ids[j]))
        i, j, at = i[keep], j[keep], np.flatnonzero(keep)
        keep = np.ones(len(i), bool)
        for axis, cell in enumerate(self.cell):
            inner, depth = cell[i], self.depth[axis]
            keep &= (inner >> (depth[i] - depth[j])) == cell[j]
            if self.bits is not None:
                keep &= (np.maximum(self.corner[axis][i], self.corner[axis][j]) >> (self.bits - depth[i])) == inner
        return at[keep]

    def _exact(self, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The last test; terms are summed in axis order, as in ``metrics``. Boxes have had theirs, as their reach is 0."""
        at = self._nested(i, j)
        i, j = i[at], j[at]
        if self.near.eps is None:
            return self.ids[i], self.ids[j], np.zeros(0)
        total = np.zeros(len(i))
        for x, eps in zip(self.lo, self.near.eps, strict=True):
            gap = np.abs(x[i] - x[j])
            keep = gap <= eps
            i, j, gap, total = i[keep], j[keep], gap[keep], total[keep]
            total = np.maximum(total, gap) if math.isinf(self.near.p) else total + (gap if self.near.p == 1 else gap * gap)
        dist = np.sqrt(total) if self.near.p == 2 else total
        keep = dist <= (math.inf if math.isinf(self.near.p) else max(self.near.eps))
        return self.ids[i[keep]], self.ids[j[keep]], dist[keep]


def nested_join(fragments: DataFrame, near: Near, zones: Zones, names: tuple[str, str], exact: Exact) -> DataFrame:
    """Pairs of nested fragments of one set, the outer of a hot level: ids of the deeper and the other one and, of vectors, ``dist``.

    A fragment is dealt once for all levels that it asks: to its own zone and, if stored, to each zone its reach touches.
    """
    first, (lo, hi) = zones.order[0], near.ends
    low = F.col(lo)[first] - F.lit(near.reach[first] + zones.edge)
    high = F.col(hi)[first] + F.lit(near.reach[first])
    held, own = F.col("level").isin(*exact.hot), _zone(F.col(lo)[first], zones.limits)
    rows = fragments.filter(F.col("level") >= min(exact.hot)).select(*exact.columns(near), held.alias("held"), own.alias("own"))
    touched = F.when(F.col("held"), F.sequence(_zone(low, zones.limits), _zone(high, zones.limits))).otherwise(F.array("own"))
    rows = rows.withColumn("zone", F.explode(touched)).withColumn("asks", F.col("zone") == F.col("own")).drop("own")
    rows = rows.repartitionById(len(zones.limits) + 1, F.col("zone")).sortWithinPartitions("zone")
    order, vectors = zones.order, near.eps is not None
    out_names = [*[f"{s}_id" for s in names], *["dist"] * vectors]

    def met(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = held[0].schema.field("id").type
        for i, j, dist in _Nest(held, near, order, exact.bits, exact.binary).pairs():
            yield pa.RecordBatch.from_arrays([pa.array(i, kind), pa.array(j, kind), *[pa.array(dist)] * vectors], names=out_names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        zone, here = None, []
        for batch in batches:
            marks = batch.column(batch.schema.get_field_index("zone")).to_numpy(zero_copy_only=False)
            cuts = [0, *(np.flatnonzero(np.diff(marks)) + 1).tolist(), len(marks)]
            for start, stop in zip(cuts[:-1], cuts[1:], strict=True):
                if start == stop:
                    continue
                if here and marks[start] != zone:
                    yield from met(here)
                    here = []
                zone = marks[start]
                here.append(batch.slice(start, stop - start))
        if here:
            yield from met(here)

    kind = dict(fragments.dtypes)["id"]
    return rows.mapInArrow(run, ", ".join([*[f"`{s}_id` {kind}" for s in names], *["dist double"] * vectors]))
