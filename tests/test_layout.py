"""What is written for later joins, and what the event log says of a run."""

import json

from pyspark.sql import functions as F

from spacejoin.operators import prefix
from spacejoin.plans import api, measures
from spacejoin.plans.spec import JoinSpec, SplitPolicy
from spacejoin.sources import io


def vectors(spark, n=400):
    return spark.range(n).select("id", F.array(*[F.rand(i) for i in range(4)]).alias("vec"))


def prepared(spark):
    return api.prepare(vectors(spark), None, JoinSpec(eps=0.05, dim=4, mode="unit", policy=SplitPolicy.both(2, 1)))


def test_codes_are_sorted_inside_each_task(spark):
    rows = prefix.codesort(prepared(spark).r, 1, 1).select(F.spark_partition_id().alias("part"), "pfx", "code", "id").collect()
    homes = {}
    for a, b in zip(rows, rows[1:]):
        homes.setdefault(a["pfx"], set()).add(a["part"])
        assert a["part"] != b["part"] or (a["pfx"], a["code"], a["id"]) <= (b["pfx"], b["code"], b["id"])
    assert all(len(x) == 1 for x in homes.values())


def test_bucketed_fragments_join_without_a_shuffle(spark):
    f = prepared(spark).r
    io.write_fragments(f.filter("level > 0").select("id", "code", "level"), "sj_layout_fragments", 1, buckets=4)
    try:
        x = spark.table("sj_layout_fragments")
        y = x.select("pfx", F.col("id").alias("other"))
        plan = x.hint("merge").join(y, "pfx")._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin" in plan and "Exchange" not in plan
    finally:
        spark.sql("DROP TABLE sj_layout_fragments")


def test_pairs_are_written(spark, tmp_path):
    pairs = api.rqj(vectors(spark), None, JoinSpec(eps=0.05, dim=4, mode="unit"))
    io.write_pairs(pairs, str(tmp_path / "pairs"))
    assert spark.read.parquet(str(tmp_path / "pairs")).count() == pairs.count()


def test_bytes_of_stages_from_an_event_log(spark, tmp_path):
    task = lambda stage, read, shuffled, spilled: json.dumps({
        "Event": "SparkListenerTaskEnd",
        "Stage ID": stage,
        "Task Metrics": {"Input Metrics": {"Bytes Read": read}, "Shuffle Write Metrics": {"Shuffle Bytes Written": shuffled}, "Disk Bytes Spilled": spilled},
    })
    (tmp_path / "log").write_text("\n".join([task(0, 5, 7, 0), task(0, 6, 1, 2), task(1, 0, 0, 3), json.dumps({"Event": "Other"})]))
    got = {r["stage"]: tuple(r)[1:] for r in measures.spark_io(spark, str(tmp_path / "log")).collect()}
    assert got == {0: (11, 8, 2), 1: (0, 0, 3)}


def test_salts_follow_the_level_counts():
    spec = JoinSpec(eps=0.1, dim=16, pairs_a_task=1000)
    small, large = prefix.choose_cut({0: 10, 3: 90}, spec, 16), prefix.choose_cut({0: 30_000, 3: 70_000}, spec, 16)
    assert small.small and not large.small and large.salts == 100_000
    assert prefix.choose_cut({0: 30_000, 3: 70_000}, spec.with_(pairs_a_task=50_000_000), 16).salts == 60
    assert not prefix.choose_cut({0: 15_000}, spec.with_(dim=1000), 1000).small  # few rows, many bytes
