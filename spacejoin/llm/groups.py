"""Joins of rows with the group they belong to, where a group may hold any share of all rows.

A group is *hot* if it holds more than a thousandth of the rows, so there are
fewer than ``SHARE`` hot ones whatever the table: those are joined by broadcast
and their rows stay where they are read. The other groups, none of which can fill
a task, are joined by a shuffle.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .idfilter import mark, maybe
from .scratch import Scratch

SHARE = 1000


def hot_keys(counts: DataFrame, key: str, held: str = "held") -> DataFrame:
    """(key, held) of the groups that hold more than a thousandth of what all groups hold."""
    total = counts.agg(F.sum(held)).first()[0] or 0
    return counts.filter(F.col(held) * SHARE > total).select(key, held)


def join_by(rows: DataFrame, table: DataFrame, key: str, hot: DataFrame, how: str = "left") -> DataFrame:
    """``rows`` joined with ``table``, whose keys are distinct; ``hot`` are the keys that many rows have."""
    few = F.broadcast(table.join(F.broadcast(hot.select(key)), key, "left_semi"))
    tagged = rows.join(F.broadcast(hot.select(key, F.lit(True).alias("is_hot"))), key, "left")
    near = tagged.filter("is_hot").drop("is_hot").join(few, key, how)
    far = tagged.filter("is_hot IS NULL").drop("is_hot").join(table, key, how)
    return near.unionByName(far)


def with_first(rows: DataFrame, key: str, tmp: Scratch) -> tuple[DataFrame, DataFrame]:
    """(rows with ``first``, the smallest doc_id of their key, and ``held``, the rows of it; both null for a single row; hot keys).

    Groups are formed by partial aggregation, and only those of two or more rows are written.
    """
    groups = rows.groupBy(key).agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("held")).filter("held > 1")
    groups = tmp.save(groups, "groups")
    hot = hot_keys(groups, key).drop("held")
    return join_by(rows, groups, key, hot), hot


def beside_leader(texts: DataFrame, pairs: DataFrame, tmp: Scratch) -> DataFrame:
    """(a, salt, role, id, text, extra columns of the pairs), sorted by a, salt, role: a leader's text, then those of its members.

    ``pairs`` are (a, b, ...) of ids, ``texts`` (id, text). A leader's text is sent
    once to every task that holds members of it, never once a pair; the members of
    a hot leader are dealt to several tasks.
    """
    pairs = tmp.save(pairs, "pairs")
    extra = [c for c in pairs.columns if c not in ("a", "b")]
    counts = pairs.groupBy("a").agg(F.count(F.lit(1)).alias("held"))
    total = counts.agg(F.sum("held")).first()[0] or 0
    salts = counts.filter(F.col("held") * SHARE > total).select("a", F.ceil(F.col("held") * SHARE / F.lit(max(total, 1))).alias("salts"))
    members = pairs.join(F.broadcast(salts), "a", "left").select(
        "a", F.expr("coalesce(pmod(xxhash64(b), salts), 0L)").alias("salt"), F.lit(1).alias("role"), F.col("b").alias("id"), *extra
    )
    leaders = members.groupBy("a", "salt").agg(F.lit(0).alias("role")).withColumn("id", F.col("a"))
    both = members.unionByName(leaders, allowMissingColumns=True)
    some = maybe(texts, "id", mark(pairs.select(F.col("a").alias("id")).union(pairs.select(F.col("b").alias("id"))), "id"))
    return (
        both.join(some, "id")
        .select("a", "salt", "role", "id", "text", *extra)
        .repartition("a", "salt")
        .sortWithinPartitions("a", "salt", "role")
    )
