"""Measured counterparts of the cost model, on fragments."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import metrics
from ..operators import refcell
from .api import Prepared, _near, _once, candidates


def level_histogram(fragments: DataFrame) -> DataFrame:
    """level, n, share."""
    counts = fragments.groupBy("level").agg(F.count(F.lit(1)).alias("n"))
    total = counts.agg(F.sum("n").alias("total"))
    return counts.join(F.broadcast(total)).select(F.col("level").cast("long"), "n", (F.col("n") / F.col("total")).alias("share"))


def replication(fragments: DataFrame) -> DataFrame:
    """objects, fragments, factor: one row."""
    per = fragments.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.count(F.lit(1)).alias("objects"), F.sum("n").alias("fragments")).select(
        "objects", "fragments", (F.col("fragments") / F.col("objects")).alias("factor")
    )


def observed_dc(p: Prepared) -> DataFrame:
    """Nested pairs of fragments of different objects, each once, before any filter: column dc.

    Counted per code, never built: the fragments of a cell times those on the way up.
    """
    width = p.spec.digit_width

    def per_code(f: DataFrame) -> DataFrame:
        return f.groupBy("code", "level").agg(F.count(F.lit(1)).alias("n"))

    if p.s is None:
        cells = per_code(p.r)
        levels = sorted(p.counts_r) or [0]
        up = cells.withColumn("at", F.explode(F.filter(F.array(*[F.lit(v) for v in levels]), lambda v: v < F.col("level"))))
        up = up.select(F.substring(F.col("code"), F.lit(1), F.col("at") * width).alias("code"), F.col("n").alias("below"))
        nested = up.groupBy("code").agg(F.sum("below").alias("below")).join(cells, "code")
        across = nested.agg(F.coalesce(F.sum(F.col("below") * F.col("n")), F.lit(0)).alias("v"))
        within = cells.agg(F.coalesce(F.sum(F.col("n") * (F.col("n") - 1) / 2), F.lit(0)).cast("long").alias("v"))
        # fragments of one object never nest, so no pair of an object with itself is in these sums
        return across.union(within).agg(F.sum("v").cast("long").alias("dc"))
    r, s = per_code(p.r), per_code(p.s)

    def probes(x: DataFrame, levels: list[int], strict: bool) -> DataFrame:
        keep = lambda v: v < F.col("level") if strict else v <= F.col("level")
        x = x.withColumn("at", F.explode(F.filter(F.array(*[F.lit(v) for v in levels]), keep)))
        return x.select(F.substring(F.col("code"), F.lit(1), F.col("at") * width).alias("code"), F.col("n").alias("below"))

    one = probes(r, sorted(p.counts_s) or [0], False).join(s, "code")
    two = probes(s, sorted(p.counts_r) or [0], True).join(r, "code")
    return one.select((F.col("below") * F.col("n")).alias("v")).union(two.select((F.col("below") * F.col("n")).alias("v"))).agg(
        F.coalesce(F.sum("v"), F.lit(0)).cast("long").alias("dc")
    )


def dc_from_levels(levels_r: DataFrame, levels_s: DataFrame, n_children: float) -> DataFrame:
    """Expected nested pairs from two level histograms: column dc (ordered; two tables of some thirty rows)."""
    x = levels_r.select(F.col("level").alias("i"), F.col("n").alias("x"))
    y = levels_s.select(F.col("level").alias("j"), F.col("n").alias("y"))
    each = F.col("x") * F.col("y") * F.pow(F.lit(float(n_children)), -F.least("i", "j").cast("double"))
    return x.join(F.broadcast(y)).agg(F.sum(each).alias("dc"))


def memory_from_levels(levels: DataFrame, n_children: float) -> DataFrame:
    """Expected stack residents as a share of the objects' fragments: column memory."""
    each = F.col("share") * F.pow(F.lit(float(n_children)), -F.col("level").cast("double"))
    return levels.agg(F.sum(each).alias("memory"))


def filter_stats(p: Prepared) -> DataFrame:
    """One row: nested pairs, those whose grids overlap, hits within eps on every axis, hits kept once, results."""
    spec = p.spec
    inside, _ = _near(spec)
    axes = metrics.within(F.col("r_vec"), F.col("s_vec"), spec.eps_axes, spec.dim)
    once = _once(spec.with_(dedup="refcell"), p.grid.bits, "r")
    if p.s is not None:
        once = F.when(F.col("deeper") == "r", once).otherwise(_once(spec.with_(dedup="refcell"), p.grid.bits, "s"))
    number = lambda c: F.sum(c.cast("long"))
    return candidates(p, overlap=False).agg(
        F.count(F.lit(1)).alias("nested"),
        number(refcell.grids_overlap(spec.dim)).alias("overlapping"),
        number(axes).alias("axis_hits"),
        number(axes & once).alias("axis_hits_once"),
        number(inside & once).alias("results"),
    ).na.fill(0)


def axis_hits(p: Prepared) -> DataFrame:
    """One row: fragment pairs of one set within eps on every axis (hits), and those of them that are kept once (kept).

    Such boxes share a grid point, so pairs whose grids don't overlap need not be met.
    """
    met = candidates(p).filter(metrics.within(F.col("r_vec"), F.col("s_vec"), p.spec.eps_axes, p.spec.dim))
    once = _once(p.spec.with_(dedup="refcell"), p.grid.bits, "r")
    return met.agg(F.count(F.lit(1)).alias("hits"), F.count(F.when(once, 1)).alias("kept"))


def timed(df: DataFrame) -> float:
    """Wall seconds of running a plan without keeping its rows."""
    start = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def dedup_overhead(with_test: DataFrame, without: DataFrame) -> float:
    """Share of the run time that the dedup takes."""
    a, b = timed(with_test), timed(without)
    return max(0.0, a - b) / a


def model_error(observed: DataFrame, expected: list[float], n: int) -> DataFrame:
    """level, observed share, model share, absolute difference (shares of all objects)."""
    spark = observed.sparkSession
    total = sum(expected)
    model = spark.createDataFrame([(i, x / total) for i, x in enumerate(expected)], "level long, model double")
    both = model.join(observed.select("level", F.col("share").alias("observed")), "level", "left").na.fill(0.0)
    return both.select("level", "observed", "model", F.abs(F.col("observed") - F.col("model")).alias("error"))


def spark_io(spark, event_log: str) -> DataFrame:
    """Bytes read, shuffled and spilled per stage, from an event log."""
    events = spark.read.json(event_log).filter("Event = 'SparkListenerTaskEnd'")
    m = "`Task Metrics`."
    return events.groupBy(F.col("Stage ID").alias("stage")).agg(
        F.sum(m + "`Input Metrics`.`Bytes Read`").alias("input_bytes"),
        F.sum(m + "`Shuffle Write Metrics`.`Shuffle Bytes Written`").alias("shuffle_bytes"),
        F.sum(m + "`Disk Bytes Spilled`").alias("spilled_bytes"),
    )


