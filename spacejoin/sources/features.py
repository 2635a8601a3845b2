"""Feature views over the given tables, as SQL that Spark and DuckDB read alike.

Each view is a list of axis expressions over a table. ``vectors`` makes (id, vec)
of it in Spark, ``duck`` a SELECT with columns id, v0, v1, ... for the oracles.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LETTERS = "etaoinsrhldcumfp"


@dataclass(frozen=True)
class View:
    table: str
    id: str
    axes: tuple[str, ...]
    where: str = "true"
    duck_axes: tuple[str, ...] | None = None
    costly: bool = False

    @property
    def dim(self) -> int:
        return len(self.axes)

    def vectors(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        df = spark.read.parquet(f"{sf_dir}/{self.table}.parquet").filter(self.where)
        axes = F.array(*[F.expr(f"cast({a} as double)") for a in self.axes])
        # a generator keeps the optimiser from copying costly axes into every expression that uses them
        vec = F.explode(F.array(axes)) if self.costly else axes
        return df.select(F.expr(f"cast({self.id} as bigint)").alias("id"), vec.alias("vec"))

    def duck(self) -> str:
        axes = ", ".join(f"cast({a} as double) AS v{i}" for i, a in enumerate(self.duck_axes or self.axes))
        return f"SELECT cast({self.id} as bigint) AS id, {axes} FROM {self.table} WHERE {self.where}"


def _letter(c: str) -> str:
    up = c.upper()
    return (
        f"(cast(length(text) as double) - cast(length(replace(replace(text, '{c}', ''), '{up}', '')) as double))"
        " / cast(length(text) as double)"
    )


_LETTER_AXES = tuple(_letter(c) for c in LETTERS)
DOC16 = View("documents", "doc_id", _LETTER_AXES, "length(text) > 0", costly=True)
DOC16_10 = View("documents", "doc_id", _LETTER_AXES, "length(text) > 0 AND doc_id % 10 = 0", costly=True)
BENCH16 = View("benchmark", "item_id", _LETTER_AXES, "length(text) > 0", costly=True)


def emb(d: int) -> View:
    """The first d axes of the embeddings."""
    return View(
        "embeddings",
        "vec_id",
        tuple(f"embedding[{i}]" for i in range(d)),
        duck_axes=tuple(f"embedding[{i + 1}]" for i in range(d)),
    )


_LINE_ID = "l_orderkey * 1000000000 + l_partkey * 10000 + (l_suppkey % 1000) * 10 + l_linenumber"
_LINE_AXES = (
    "(l_quantity - 1.0) / cast(49 as double)",
    "(l_extendedprice - 900.0) / cast(104100 as double)",
    "l_discount / cast(0.1 as double)",
    "l_tax / cast(0.08 as double)",
)
LINE4 = View("lineitem", _LINE_ID, tuple(_LINE_AXES))
LINE4_10 = View("lineitem", _LINE_ID, tuple(_LINE_AXES), "l_orderkey % 10 = 0")


def uniform_axis(key: str, i: int) -> str:
    """Pseudo-uniform in [0, 1): the first 32 bits of a digest."""
    return f"cast(conv(substring(md5(concat(cast({key} as string), ':', '{i}')), 1, 8), 16, 10) as double) / 4294967296D"


def uniform_axis_duck(key: str, i: int) -> str:
    return f"cast(cast('0x' || substring(md5(concat(cast({key} as varchar), ':', '{i}')), 1, 8) as bigint) as double) / 4294967296::double"


def u10(where: str = "true") -> View:
    return View(
        "orders",
        "o_orderkey",
        tuple(uniform_axis("o_orderkey", i) for i in range(10)),
        where,
        tuple(uniform_axis_duck("o_orderkey", i) for i in range(10)),
    )


EVT2 = View(
    "events",
    "event_id",
    ("unix_timestamp(cast(ts as timestamp))", "value"),
    duck_axes=("floor(epoch(ts))", "value"),
)
EVT3 = View(
    "events",
    "event_id",
    ("unix_timestamp(cast(ts as timestamp)) / cast(3600 as double)", "value", "user_id"),
    duck_axes=("floor(epoch(ts)) / 3600::double", "value", "user_id"),
)
CUST1 = View("customer", "c_custkey", ("c_acctbal",))
SUPP1 = View("supplier", "s_suppkey", ("s_acctbal",))
PART2 = View("part", "p_partkey", ("p_size / cast(50 as double)", "p_retailprice / cast(100 as double)"))


def order_boxes(spark: SparkSession, sf_dir: str, days: int = 3, price: float = 100.0) -> DataFrame:
    """[date, date + days] x [price - p, price + p]."""
    day = "cast(datediff(cast(o_orderdate as date), date'1970-01-01') as double)"
    df = spark.read.parquet(f"{sf_dir}/orders.parquet")
    return df.select(
        F.col("o_orderkey").alias("id"),
        F.expr(f"array({day}, o_totalprice - {price}D)").alias("lo"),
        F.expr(f"array({day} + {days}, o_totalprice + {price}D)").alias("hi"),
    )


def event_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """[ts, ts + value seconds] x [value - 0.5, value + 0.5]."""
    at = "cast(unix_timestamp(cast(ts as timestamp)) as double)"
    df = spark.read.parquet(f"{sf_dir}/events.parquet").filter("value IS NOT NULL")
    return df.select(
        F.col("event_id").alias("id"),
        F.expr(f"array({at}, value - 0.5D)").alias("lo"),
        F.expr(f"array({at} + greatest(value, 0D), value + 0.5D)").alias("hi"),
    )
