"""Similarity joins and windows on streams.

The reference-cell test keeps no state, so a stream joined with a stored set needs
none either: each micro-batch is cut into fragments, meets the stored fragments,
and reports each pair once. Two streams join on time with a watermark and on the
cell of a fixed level as the hash key.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators import geometry, prefix, refcell
from ..plans import api
from ..plans.spec import JoinSpec
from ..plans.store import place


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``events`` as a file stream with ``ts`` as a timestamp (watermarks refuse the zone-less type)."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").load(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(df: DataFrame, label: str, mode: str = "append") -> DataFrame:
    """Run a stream over what there is now, into Parquet (append) or batch by batch (update, complete), and read it."""
    spark = df.sparkSession
    folder = place(spark, label)
    if mode == "append":
        writer = df.writeStream.outputMode(mode).format("parquet").option("path", f"{folder}/out")
    else:

        def keep(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{folder}/out")

        writer = df.writeStream.outputMode(mode).foreachBatch(keep)
    run: StreamingQuery = writer.option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{folder}/out")


def stream_static_join(stream: DataFrame, static: DataFrame, spec: JoinSpec) -> DataFrame:
    """(r_id of the stream, s_id of the stored set, dist), drained; ``spec.bounds`` is needed, as a stream has none."""
    if spec.bounds is None:
        raise ValueError("a stream has no bounds of its own")
    spark = stream.sparkSession
    folder = place(spark, "stream-static")
    grid = geometry.make_grid(spec, spec.bounds)
    stored = api.fragments(geometry.clean(static, spec.dim), spec, grid)
    stored.write.parquet(f"{folder}/stored")  # cut once, read by every batch
    stored = spark.read.schema(stored.schema).parquet(f"{folder}/stored")
    counts = prefix.level_counts(stored)
    inside, dist = api._near(spec)

    def join(batch: DataFrame, number: int) -> None:
        fr = api.fragments(geometry.clean(batch, spec.dim), spec, grid)
        met = prefix.prefix_join(fr, stored, spec, prefix.level_counts(fr), counts, refcell.grids_overlap(spec.dim), api.near(spec))
        once = F.when(F.col("deeper") == "r", api._once(spec, grid.bits, "r")).otherwise(api._once(spec, grid.bits, "s"))
        pairs = met.filter(once & inside).select("r_id", "s_id", dist.alias("dist"))
        # the folder is the batch's own, so a batch that is run again replaces itself
        pairs.write.mode("overwrite").parquet(f"{folder}/out/batch={number}")

    run = stream.writeStream.foreachBatch(join).option("checkpointLocation", f"{folder}/checkpoint")
    run.trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("r_id long, s_id long, dist double, batch long").parquet(f"{folder}/out").drop("batch")


def stream_stream_join(left: DataFrame, right: DataFrame, seconds: int, band: float, delay: str = "2 hours") -> DataFrame:
    """(r_id, s_id) of two streams (id, ts, value) within a time and a value band, as a stream.

    Key: bins of both bands. The left row sits in its own bin, the right one in its
    bin and the neighbours, so a pair meets in exactly one bin.
    """
    t = lambda c: F.floor(F.unix_timestamp(c) / seconds)
    v = lambda c: F.floor(F.col(c) / band)
    x = left.select(F.col("id").alias("r_id"), F.col("ts").alias("r_ts"), F.col("value").alias("r_value"))
    x = x.withWatermark("r_ts", delay).withColumn("t", t("r_ts")).withColumn("v", v("r_value"))
    y = right.select(F.col("id").alias("s_id"), F.col("ts").alias("s_ts"), F.col("value").alias("s_value"))
    y = y.withWatermark("s_ts", delay)
    for name, bin_ in (("t", t("s_ts")), ("v", v("s_value"))):
        y = y.withColumn(name, F.explode(F.array(bin_ - 1, bin_, bin_ + 1)))
    near = (F.abs(F.unix_timestamp("r_ts") - F.unix_timestamp("s_ts")) <= seconds) & (
        F.abs(F.col("r_value") - F.col("s_value")) <= band
    )
    span = F.expr(f"s_ts BETWEEN r_ts - INTERVAL {seconds + 1} SECONDS AND r_ts + INTERVAL {seconds + 1} SECONDS")
    joined = x.join(y, (x["t"] == y["t"]) & (x["v"] == y["v"]) & span & near & (F.col("r_id") < F.col("s_id")))
    return joined.select("r_id", "s_id")


def windows(stream: DataFrame, length: str, slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Counts and sums per (sliding) window and event type."""
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    return (
        stream.withWatermark("ts", delay)
        .groupBy(window.alias("w"), "event_type")
        .agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
        .select(F.col("w.start").alias("start"), "event_type", "n", "total")
    )


def sessions(stream: DataFrame, gap: str, delay: str = "1 hour") -> DataFrame:
    """Sessions per user: events closer than ``gap``."""
    return (
        stream.withWatermark("ts", delay)
        .groupBy(F.session_window("ts", gap).alias("w"), "user_id")
        .agg(F.count(F.lit(1)).alias("n"))
        .select("user_id", F.col("w.start").alias("start"), "n")
    )


def deduplicated(stream: DataFrame, keys: list[str], delay: str = "1 hour") -> DataFrame:
    """The stateful baseline: first row per key within the watermark."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def on_time(stream: DataFrame, keys: list[str], delay: str) -> DataFrame:
    """The rows of a stream that the watermark on ``ts`` lets through, drained; late ones are gone."""
    return drain(stream.withWatermark("ts", delay).dropDuplicates([*keys, "ts"]), "on-time")


def running_levels(stream: DataFrame, spec: JoinSpec) -> DataFrame:
    """level, n over all that has come: what a policy is chosen from again between batches (update mode)."""
    grid = geometry.make_grid(spec, spec.bounds)
    return api.fragments(geometry.clean(stream, spec.dim), spec, grid).groupBy("level").agg(F.count(F.lit(1)).alias("n"))
