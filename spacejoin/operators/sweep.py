"""The space sweep: sorted fragments merged with stacks of ancestors.

A group is all deep fragments below one prefix. In code order a cell comes before
the cells inside it, so the fragments that can meet the next one are exactly its
ancestors, and those form a stack. Each new fragment drops what isn't an ancestor,
is compared with the other side's stack, and goes on its own. Residents above
the prefix are few and join by broadcast (see ``prefix``).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import JoinSpec
from .replicate import _matrix

PAIRS = "r_id long, s_id long, dist double, peak int, tested long"


def _vectors(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


class _Stack:
    """Ancestors of the current cell, with their arrays for vectorised tests."""

    def __init__(self) -> None:
        self.codes: list[str] = []
        self.rows: list[int] = []

    def settle(self, code: str) -> None:
        while self.codes and not code.startswith(self.codes[-1]):
            self.codes.pop()
            self.rows.pop()

    def push(self, code: str, row: int) -> None:
        self.codes.append(code)
        self.rows.append(row)


class Fragments:
    def __init__(self, table: pa.Table, dim: int):
        get = lambda name: table.column(name).combine_chunks()
        self.id = get("id").to_numpy(zero_copy_only=False)
        self.code = get("code").to_pylist()
        self.level = get("level").to_numpy(zero_copy_only=False)
        self.vec = _vectors(get("vec"), dim)
        self.a, self.cell = _matrix(get("a"), dim), _matrix(get("cell"), dim)
        self.order = np.lexsort((self.id, np.array(self.code, dtype=object).astype(str))) if len(self.code) else np.zeros(0, int)


def _accept(
    x: Fragments, i: int, y: Fragments, rows: np.ndarray, spec: JoinSpec, bits: int
) -> tuple[np.ndarray, np.ndarray]:
    """(rows of y that pair with x[i], distances): metric filter, reference cell, metric. x[i] is the deeper one."""
    eps = np.array(spec.eps_axes)
    gap = np.abs(y.vec[rows] - x.vec[i])
    ok = (gap <= eps).all(axis=1)
    if spec.dedup == "refcell":
        low = np.maximum(y.a[rows], x.a[i])
        ok &= ((low >> (bits - int(x.level[i]))) == x.cell[i]).all(axis=1)
    rows, gap = rows[ok], gap[ok]
    if np.isinf(spec.p):
        return rows, gap.max(axis=1) if len(rows) else np.zeros(0)
    dist = (gap**spec.p).sum(axis=1) ** (1 / spec.p)
    near = dist <= max(spec.eps_axes)
    return rows[near], dist[near]


def merge_two(r: Fragments, s: Fragments, spec: JoinSpec, bits: int) -> tuple[list[tuple[int, int, float]], int, int]:
    """Pairs of two sorted sets, the peak number of stacked fragments, and the number of tests."""
    stack_r, stack_s, out = _Stack(), _Stack(), []
    peak = tested = 0
    i = j = 0
    while i < len(r.order) or j < len(s.order):
        from_r = j >= len(s.order) or (i < len(r.order) and r.code[r.order[i]] <= s.code[s.order[j]])
        mine, other, own, theirs = (r, s, stack_r, stack_s) if from_r else (s, r, stack_s, stack_r)
        row = int(mine.order[i] if from_r else mine.order[j])
        i, j = (i + 1, j) if from_r else (i, j + 1)
        code = mine.code[row]
        stack_r.settle(code)
        stack_s.settle(code)
        if theirs.rows:
            found, dist = _accept(mine, row, other, np.array(theirs.rows), spec, bits)
            tested += len(theirs.rows)
            for k, d in zip(found.tolist(), dist.tolist(), strict=True):
                pair = (mine.id[row], other.id[k]) if from_r else (other.id[k], mine.id[row])
                out.append((int(pair[0]), int(pair[1]), d))
        own.push(code, row)
        peak = max(peak, len(stack_r.rows) + len(stack_s.rows))
    return out, peak, tested


def merge_one(f: Fragments, spec: JoinSpec, bits: int) -> tuple[list[tuple[int, int, float]], int, int]:
    """The self-join needs one stack: test first, then push."""
    stack, out, peak, tested = _Stack(), [], 0, 0
    for row in f.order.tolist():
        stack.settle(f.code[row])
        if stack.rows:
            rows = np.array(stack.rows)
            rows = rows[f.id[rows] != f.id[row]]
            tested += len(rows)
            found, dist = _accept(f, row, f, rows, spec, bits)
            for k, d in zip(found.tolist(), dist.tolist(), strict=True):
                x, y = int(f.id[row]), int(f.id[k])
                out.append((min(x, y), max(x, y), d))
        stack.push(f.code[row], row)
        peak = max(peak, len(stack.rows))
    return out, peak, tested


def _rows(found: list[tuple[int, int, float]], peak: int, tested: int) -> pa.RecordBatch:
    cols = list(zip(*found, strict=True)) if found else [(), (), ()]
    n = len(found)
    # one row without ids carries the counters of a group
    return pa.RecordBatch.from_arrays(
        [
            pa.array([*cols[0], None], pa.int64()),
            pa.array([*cols[1], None], pa.int64()),
            pa.array([*cols[2], None], pa.float64()),
            pa.array([0] * n + [peak], pa.int32()),
            pa.array([0] * n + [tested], pa.int64()),
        ],
        names=["r_id", "s_id", "dist", "peak", "tested"],
    )


def sweep_self(fragments: DataFrame, spec: JoinSpec, bits: int, cut: int) -> DataFrame:
    """r_id, s_id, dist of the deep fragments, plus a counter row per group (r_id null)."""
    dim = spec.dim

    def run(table: pa.Table) -> pa.Table:
        return pa.Table.from_batches([_rows(*merge_one(Fragments(table, dim), spec, bits))])

    deep = fragments.filter(F.col("level") >= cut).withColumn("pfx", F.substring("code", 1, cut * spec.digit_width))
    return deep.select("pfx", "id", "code", "level", "vec", "a", "cell").groupBy("pfx").applyInArrow(run, PAIRS)


def sweep_two(fr: DataFrame, fs: DataFrame, spec: JoinSpec, bits: int, cut: int) -> DataFrame:
    dim = spec.dim

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        return pa.Table.from_batches([_rows(*merge_two(Fragments(left, dim), Fragments(right, dim), spec, bits))])

    def keyed(f: DataFrame):
        deep = f.filter(F.col("level") >= cut).withColumn("pfx", F.substring("code", 1, cut * spec.digit_width))
        return deep.select("pfx", "id", "code", "level", "vec", "a", "cell").groupBy("pfx")

    return keyed(fr).cogroup(keyed(fs)).applyInArrow(run, PAIRS)


def run_lengths(values: Iterator, memory: int) -> list[int]:
    """Lengths of the sorted runs that replacement selection makes with room for ``memory`` values."""
    import heapq

    it, heap, out, length, run = iter(values), [], [], 0, 0
    for v in it:
        heap.append((0, v))
        if len(heap) == memory:
            break
    heapq.heapify(heap)
    while heap:
        current, value = heapq.heappop(heap)
        if current != run:
            out.append(length)
            length, run = 0, current
        length += 1
        nxt = next(it, None)
        if nxt is not None:
            heapq.heappush(heap, (current if nxt >= value else current + 1, nxt))
    return [*out, length] if length else out
