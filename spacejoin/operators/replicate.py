"""The replication engine: boxes to fragments (cell code, level) under a split policy.

Two forms with one result. ``replicate`` runs a numpy kernel over Arrow batches,
level by level for all boxes of a batch. ``replicate_sql`` is a chain of
generators and stays in the JVM. Neither shuffles. A fragment is a part of a box
that lies in one cell, so an axis is cut by at most one hyperplane a level.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import codes
from ..plans.spec import SplitPolicy


def split_boxes(
    a: np.ndarray, b: np.ndarray, bits: int, policy: SplitPolicy
) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Quadtree: (box index, level, lower, upper corner) of every fragment."""
    row = np.arange(len(a))
    out: list[tuple[np.ndarray, ...]] = []
    for level in range(bits):
        if not len(row):
            break
        shift = bits - level - 1
        hit = ((a >> shift) & 1) != ((b >> shift) & 1)
        lines = hit.sum(axis=1)
        here = np.full(len(row), level)
        if policy.cover:
            size = 1 << (bits - level)
            stop = ((b - a + 1) == size).all(axis=1)
        else:
            stop = (lines > 0) & ~policy.allows(here, lines)
        if stop.any():
            out.append((row[stop], here[stop], a[stop], b[stop]))
            go = ~stop
            row, a, b, hit = row[go], a[go], b[go], hit[go]
        for axis in range(a.shape[1]):
            cut = np.flatnonzero(hit[:, axis])
            if not len(cut):
                continue
            middle = ((a[cut, axis] >> shift) | 1) << shift
            upper_a, upper_b = a[cut].copy(), b[cut].copy()
            upper_a[:, axis] = middle
            b = b.copy()
            b[cut, axis] = middle - 1
            row = np.concatenate([row, row[cut]])
            a, b = np.concatenate([a, upper_a]), np.concatenate([b, upper_b])
            hit = np.concatenate([hit, hit[cut]])
    out.append((row, np.full(len(row), bits), a, b))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def split_binary(
    a: np.ndarray, b: np.ndarray, bits: int, policy: SplitPolicy, max_steps: int | None = None
) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Binary partitioning, axes in turn; levels count single splits."""
    dim = a.shape[1]
    steps = dim * bits if max_steps is None else min(max_steps, dim * bits)
    row = np.arange(len(a))
    out: list[tuple[np.ndarray, ...]] = []
    for step in range(steps):
        if not len(row):
            break
        axis, shift = step % dim, bits - 1 - step // dim
        hit = ((a[:, axis] >> shift) & 1) != ((b[:, axis] >> shift) & 1)
        here = np.full(len(row), step)
        if policy.cover:
            sizes = np.array([1 << (bits - step // dim - (1 if i < axis else 0)) for i in range(dim)])
            stop = ((b - a + 1) == sizes).all(axis=1)
        else:
            stop = hit & ~policy.allows(here, np.ones(len(row), np.int64))
        if stop.any():
            out.append((row[stop], here[stop], a[stop], b[stop]))
            row, a, b, hit = row[~stop], a[~stop], b[~stop], hit[~stop]
        cut = np.flatnonzero(hit)
        if len(cut):
            middle = ((a[cut, axis] >> shift) | 1) << shift
            upper_a, upper_b = a[cut].copy(), b[cut].copy()
            upper_a[:, axis] = middle
            b = b.copy()
            b[cut, axis] = middle - 1
            row = np.concatenate([row, row[cut]])
            a, b = np.concatenate([a, upper_a]), np.concatenate([b, upper_b])
    out.append((row, np.full(len(row), steps), a, b))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


_HEX = np.frombuffer(b"0123456789ABCDEF", np.uint8)


def quad_codes(a: np.ndarray, level: np.ndarray, bits: int) -> pa.Array:
    """Codes of the cells that hold corner ``a``, as strings."""
    n, dim = a.shape
    width = (dim + 3) // 4
    deepest = int(level.max(initial=0))
    chars = np.zeros((n, deepest, width), np.uint8)
    pad = width * 4 - dim
    for i in range(deepest):
        bit = ((a >> (bits - i - 1)) & 1).astype(np.uint8)
        nibbles = np.concatenate([np.zeros((n, pad), np.uint8), bit], axis=1).reshape(n, width, 4)
        chars[:, i] = _HEX[nibbles @ np.array([8, 4, 2, 1], np.uint8)]
    return _strings(chars.reshape(n, deepest * width), level * width)


def binary_codes(a: np.ndarray, level: np.ndarray, bits: int) -> pa.Array:
    n, dim = a.shape
    deepest = int(level.max(initial=0))
    chars = np.zeros((n, deepest), np.uint8)
    for step in range(deepest):
        chars[:, step] = 48 + ((a[:, step % dim] >> (bits - 1 - step // dim)) & 1)
    return _strings(chars, level)


def _strings(chars: np.ndarray, sizes: np.ndarray) -> pa.Array:
    keep = np.arange(chars.shape[1])[None, :] < sizes[:, None]
    offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
    return pa.Array.from_buffers(pa.string(), len(sizes), [None, pa.py_buffer(offsets), pa.py_buffer(chars[keep].tobytes())])


def cell_coordinates(a: np.ndarray, level: np.ndarray, bits: int, kind: str) -> np.ndarray:
    """Per axis, the cell's index on the grid of its own level."""
    if kind == "quad":
        return a >> (bits - level)[:, None]
    dim = a.shape[1]
    depth = (level[:, None] + dim - 1 - np.arange(dim)[None, :]) // dim
    return a >> (bits - depth)


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.int64).reshape(-1, dim)


def _lists(values: np.ndarray) -> pa.Array:
    n, dim = values.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * dim), pa.array(values.astype(np.int32).reshape(-1)))


def replicate(
    df: DataFrame, dim: int, bits: int, policy: SplitPolicy, kind: str = "quad", max_steps: int | None = None, corners: bool = False
) -> DataFrame:
    """Input columns, then code, level, cell (and fa, fb with ``corners``): one row per fragment."""
    names = df.columns
    at_a, at_b = names.index("a"), names.index("b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, 4096):
                part = batch.slice(start, 4096)
                a, b = _matrix(part.column(at_a), dim), _matrix(part.column(at_b), dim)
                if kind == "binary":
                    row, level, fa, fb = split_binary(a, b, bits, policy, max_steps)
                    code = binary_codes(fa, level, bits)
                else:
                    row, level, fa, fb = split_boxes(a, b, bits, policy)
                    code = quad_codes(fa, level, bits)
                taken = part.take(pa.array(row))
                more = [code, pa.array(level.astype(np.int32)), _lists(cell_coordinates(fa, level, bits, kind))]
                more += [_lists(fa), _lists(fb)] if corners else []
                extra = ["code", "level", "cell", *(["fa", "fb"] if corners else [])]
                yield pa.RecordBatch.from_arrays([*taken.columns, *more], names=[*names, *extra])

    types = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)
    tail = ", code string, level int, cell array<int>" + (", fa array<int>, fb array<int>" if corners else "")
    return df.mapInArrow(run, types + tail)


def replicate_sql(df: DataFrame, dim: int, bits: int, policy: SplitPolicy) -> DataFrame:
    """The same fragments by one generator a level (quadtree, policies with an SQL form)."""
    width = (dim + 3) // 4
    names = df.columns
    step = df.withColumn("_f", F.expr("named_struct('fa', a, 'fb', b, 'level', 0, 'done', false)"))
    for level in range(bits):
        shift = bits - level - 1
        hit = f"zip_with(_f.fa, _f.fb, (x, y) -> (shiftright(x, {shift}) & 1) ^ (shiftright(y, {shift}) & 1))"
        step = step.withColumn("_hit", F.expr(hit)).withColumn("_q", F.expr("aggregate(_hit, 0, (s, x) -> s + x)"))
        # number of hit axes before each axis: which bit of the part number decides it
        step = step.withColumn("_rank", F.expr("transform(_hit, (x, i) -> aggregate(slice(_hit, 1, i), 0, (s, y) -> s + y))"))
        middle = f"shiftleft(shiftright(v.fa, {shift}) | 1, {shift})"
        axes = "transform(_hit, (h, i) -> named_struct('h', h, 'r', _rank[i], 'fa', _f.fa[i], 'fb', _f.fb[i]))"
        part = (
            f"named_struct('fa', transform({axes}, v -> CASE WHEN v.h = 1 AND (shiftright(m, v.r) & 1) = 1 THEN {middle} ELSE v.fa END), "
            f"'fb', transform({axes}, v -> CASE WHEN v.h = 1 AND (shiftright(m, v.r) & 1) = 0 THEN {middle} - 1 ELSE v.fb END), "
            f"'level', {level + 1}, 'done', false)"
        )
        nxt = (
            "CASE WHEN _f.done THEN array(_f) "
            f"WHEN _q = 0 THEN array(named_struct('fa', _f.fa, 'fb', _f.fb, 'level', {level + 1}, 'done', false)) "
            f"WHEN {policy.sql(str(level), '_q')} THEN transform(sequence(0, shiftleft(1, _q) - 1), m -> {part}) "
            f"ELSE array(named_struct('fa', _f.fa, 'fb', _f.fb, 'level', {level}, 'done', true)) END"
        )
        step = step.select(*names, F.explode(F.expr(nxt)).alias("_f"))
    point = codes.point_code(F.col("_f.fa"), bits, bits, width)
    return step.select(
        *names,
        F.substring(point, F.lit(1), F.col("_f.level") * width).alias("code"),
        F.col("_f.level").alias("level"),
        F.expr(f"transform(_f.fa, x -> shiftright(x, {bits} - _f.level))").alias("cell"),
        F.col("_f.fa").alias("fa"),
        F.col("_f.fb").alias("fb"),
    )
