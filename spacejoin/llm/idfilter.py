"""A bitmap of ids, of fixed size, that spares rows a shuffle.

``mark`` folds any number of ids into one megabyte; ``maybe`` keeps the rows of a
scan whose id may be among them, by a join with that broadcast megabyte. It never
loses a row, so an exact join behind it decides; when there are too many ids it
only lets more rows through. Helper columns take names that the rows don't have.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BITS = 1 << 23


def fresh(taken: list[str], *names: str) -> list[str]:
    """The names, made longer until none is taken (in any case of letters)."""
    used, out = {c.lower() for c in taken}, []
    for name in names:
        while name.lower() in used:
            name += "_"
        used.add(name.lower())
        out.append(name)
    return out


def columns_of(df: DataFrame) -> list[Column]:
    return [F.col(f"`{c}`") for c in df.columns]


def _slot(column: Column) -> Column:
    return F.pmod(F.xxhash64(column), F.lit(BITS))


def mark(ids: DataFrame, name: str) -> DataFrame:
    """(bucket, bits): at most BITS / 32768 rows of 4 KB."""
    slot = ids.filter(F.col(name).isNotNull()).select(_slot(F.col(name)).alias("slot"))
    return slot.groupBy(F.bitmap_bucket_number("slot").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("slot")).alias("bits"))


def _split(rows: DataFrame, name: str, marks: DataFrame) -> tuple[DataFrame, Column]:
    slot, bucket, bits = fresh(rows.columns, "slot", "bucket", "bits")
    tagged = rows.withColumn(slot, _slot(F.col(f"`{name}`").cast("long"))).withColumn(bucket, F.bitmap_bucket_number(F.col(slot)))
    marks = marks.select(F.col("bucket").alias(bucket), F.col("bits").alias(bits))
    tagged = tagged.join(F.broadcast(marks), bucket, "left")
    inside = F.expr(
        f"coalesce((cast(conv(hex(substring({bits}, cast(bitmap_bit_position({slot}) div 8 as int) + 1, 1)), 16, 10) as int)"
        f" & shiftleft(1, cast(bitmap_bit_position({slot}) % 8 as int))) <> 0, false)"
    )
    return tagged, inside


def maybe(rows: DataFrame, name: str, marks: DataFrame) -> DataFrame:
    """The rows whose id may be marked (all of those that are, and few others)."""
    tagged, inside = _split(rows, name, marks)
    return tagged.filter(inside).select(*columns_of(rows))


def surely_not(rows: DataFrame, name: str, marks: DataFrame) -> DataFrame:
    """The rest: rows whose id is certainly not marked (null ids among them)."""
    tagged, inside = _split(rows, name, marks)
    return tagged.filter(~inside).select(*columns_of(rows))
