"""Tables, vector files in several formats, sinks, and a simulator as a data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

VECTORS = T.StructType([T.StructField("id", T.LongType()), T.StructField("vec", T.ArrayType(T.DoubleType()))])
BOXES = T.StructType(
    [
        T.StructField("id", T.LongType()),
        T.StructField("lo", T.ArrayType(T.DoubleType())),
        T.StructField("hi", T.ArrayType(T.DoubleType())),
    ]
)
PAIRS = T.StructType(
    [T.StructField("r_id", T.LongType()), T.StructField("s_id", T.LongType()), T.StructField("dist", T.DoubleType())]
)


def load(spark: SparkSession, sf_dir: str, name: str, schema: T.StructType | None = None) -> DataFrame:
    """A table of a folder; with ``schema`` a missing or differently typed column is an error, not a null."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if schema is not None:
        have = {f.name: f.dataType for f in df.schema.fields}
        wrong = [f.name for f in schema.fields if have.get(f.name) != f.dataType]
        if wrong:
            raise ValueError(f"{name}: columns {wrong} are missing or of another type")
        df = df.select(*schema.names)
    return df


def write_vectors(df: DataFrame, path: str, fmt: str) -> None:
    """Vectors as parquet, orc, json, csv or text (arrays as JSON text in the last two)."""
    if fmt in ("csv", "text"):
        flat = df.select("id", F.to_json("vec").alias("vec"))
        if fmt == "text":
            flat.select(F.concat_ws("\t", F.col("id").cast("string"), "vec").alias("value")).write.mode("overwrite").text(path)
            return
        flat.write.mode("overwrite").csv(path, sep="|", header=True)
        return
    df.write.mode("overwrite").format(fmt).save(path)


def read_vectors(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    if fmt == "text":
        cut = F.split("value", "\t")
        raw = spark.read.text(path).select(cut[0].cast("long").alias("id"), cut[1].alias("vec"))
    elif fmt == "csv":
        raw = spark.read.csv(path, sep="|", header=True, schema="id long, vec string")
    else:
        return spark.read.format(fmt).schema(VECTORS).load(path)
    return raw.select("id", F.from_json("vec", "array<double>").alias("vec"))


def write_fragments(df: DataFrame, table: str, width: int, buckets: int = 16, cut: int = 1) -> None:
    """Fragments of a set that is joined again and again: bucketed and sorted by prefix, so joins skip its shuffle.

    Fragments built for one eps serve any smaller one.
    """
    pfx = df.withColumn("pfx", F.substring("code", 1, cut * width))
    pfx.write.mode("overwrite").bucketBy(buckets, "pfx").sortBy("pfx", "code").saveAsTable(table)


def write_pairs(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").parquet(path)


class _CubeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.dim = int(options.get("rows", 1000)), int(options.get("dim", 10))
        self.seed, self.parts = int(options.get("seed", 1)), int(options.get("partitions", 4))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition):
        import numpy as np

        i = partition.value
        lo, hi = i * self.n // self.parts, (i + 1) * self.n // self.parts
        values = np.random.default_rng([self.seed, i]).random((hi - lo, self.dim))
        for k in range(hi - lo):
            yield (lo + k, values[k].tolist())


class UniformCubes(DataSource):
    """``spark.read.format("uniform_cubes")``: centres of simulated cubes; options rows, dim, seed, partitions."""

    @classmethod
    def name(cls) -> str:
        return "uniform_cubes"

    def schema(self) -> str:
        return "id bigint, vec array<double>"

    def reader(self, schema) -> DataSourceReader:
        return _CubeReader(self.options)


def uniform_cubes(spark: SparkSession, rows: int, dim: int, seed: int = 1) -> DataFrame:
    spark.dataSource.register(UniformCubes)
    return spark.read.format("uniform_cubes").option("rows", rows).option("dim", dim).option("seed", seed).load()
