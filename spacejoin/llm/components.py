"""Connected components over an edge table: union-find in each task, then star rounds."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch


def local_forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Union-find over one batch of edges: (node, smallest node of its local component), roots left out."""
    names, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    parent = list(range(len(names)))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for x, y in zip(flat[: len(u)].tolist(), flat[len(u) :].tolist(), strict=True):
        x, y = root(x), root(y)
        if x != y:
            parent[max(x, y)] = min(x, y)
    roots = np.fromiter((root(x) for x in range(len(parent))), np.int64, len(parent))
    some = roots != np.arange(len(parent))
    return names[some], names[roots[some]]


def _forest_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        node, top = local_forest(batch.column(0).to_numpy(), batch.column(1).to_numpy())
        yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(top)], names=["u", "v"])


def connected_components(edges: DataFrame, tmp: Scratch) -> DataFrame:
    """(node, comp): comp is the smallest node reachable. Nodes without an edge are absent.

    Each round links every node to the smallest of its neighbourhood, first over
    the larger neighbours and then over the smaller ones; the number of rounds is
    logarithmic in the size of a component. Both steps are an aggregation and an
    equi-join, so a node with any number of neighbours is split like any skewed key.
    """
    edges = edges.filter("u <> v").select(F.col("u").cast("long"), F.col("v").cast("long"))
    edges = tmp.save(edges.mapInArrow(_forest_batches, "u long, v long").distinct(), "edges")
    before = None
    while True:
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        lower = large.filter("u > v")
        top = lower.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            lower.join(top, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(top.select("u", F.col("m").alias("v")))
        ).filter("u <> v").distinct()
        edges = tmp.save(small, "edges")
        mark = edges.agg(
            F.count(F.lit(1)).alias("n"), F.expr("bit_xor(xxhash64(u, v))").alias("x"), F.countDistinct("u").alias("nodes")
        ).first()
        if (mark["n"], mark["x"]) == before or mark["n"] == 0:
            break
        before = (mark["n"], mark["x"])
    tops = edges.groupBy("u").agg(F.min("v").alias("comp"))
    roots = tops.select(F.col("comp").alias("node")).distinct()
    return tmp.save(tops.select(F.col("u").alias("node"), "comp").union(roots.select("node", F.col("node").alias("comp"))), "components")
