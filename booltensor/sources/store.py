"""Readers and writers of coordinate files, tensor and factor stores, and a data source of random tensors."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.tensor import MODES, BinaryTensor

COO = "i long, j long, k long"


def read_coo(spark: SparkSession, path: str, fmt: str = "csv", sep: str = "\t") -> DataFrame:
    """(i, j, k) rows of CSV, JSON, text, ORC or Parquet files with a fixed schema; incomplete rows are left out, repeated ones count once."""
    if fmt == "csv":
        d = spark.read.schema(COO).option("sep", sep).csv(path)
    elif fmt == "text":
        x = F.split("value", r"\s+")
        d = spark.read.text(path).select(*(F.try_element_at(x, F.lit(n)).try_cast("long").alias(m) for n, m in enumerate(MODES, 1)))
    else:
        d = getattr(spark.read.schema(COO), fmt)(path)
    return d.dropna().distinct()


def save_tensor(t: BinaryTensor, path: str, cluster: str = "k", buckets: int = 16) -> None:
    """Parquet folders by hash bucket of one mode, sorted by it inside, so that slices prune files and row groups; sizes go to a file of their own."""
    b = F.pmod(F.xxhash64(cluster), F.lit(buckets)).cast("int")
    t.df.withColumn("bucket", b).repartition(buckets, "bucket").sortWithinPartitions("bucket", cluster).write.partitionBy("bucket").parquet(f"{path}/ones")
    t.df.sparkSession.createDataFrame([(json.dumps(list(t.dims)),)], "value string").coalesce(1).write.text(f"{path}/dims")


def load_tensor(spark: SparkSession, path: str) -> BinaryTensor:
    dims = tuple(json.loads(spark.read.text(f"{path}/dims").first()[0]))
    return BinaryTensor(spark.read.parquet(f"{path}/ones").select(*MODES), dims)


def save_bucketed(t: BinaryTensor, name: str, mode: str, buckets: int = 16) -> None:
    """A table bucketed and sorted by one mode: joins and row histograms of that mode read it without an exchange."""
    t.df.write.bucketBy(buckets, mode).sortBy(mode).mode("overwrite").saveAsTable(name)


def save_factors(factors, path: str) -> None:
    for m, f in zip(MODES, factors, strict=True):
        f.write.parquet(f"{path}/{m}")


def load_factors(spark: SparkSession, path: str):
    return tuple(spark.read.parquet(f"{path}/{m}") for m in MODES)


def save_trace(spark: SparkSession, errors: list[int], path: str) -> None:
    spark.createDataFrame(list(enumerate(errors, 1)), "iter int, error long").coalesce(1).write.json(path)


class RandomTensorSource(DataSource):
    """``spark.read.format("random_tensor").option("dims", "8,8,8").option("ones", "40").load()``: hashed coordinates, repeats included."""

    @classmethod
    def name(cls) -> str:
        return "random_tensor"

    def schema(self) -> str:
        return COO

    def reader(self, schema):
        return _RandomReader([int(x) for x in self.options["dims"].split(",")], int(self.options["ones"]), int(self.options.get("seed", "1")))


class _RandomReader(DataSourceReader):
    def __init__(self, dims, ones, seed):
        self.dims, self.ones, self.seed = dims, ones, seed

    def partitions(self):
        step = 100_000
        return [InputPartition((a, min(a + step, self.ones))) for a in range(0, self.ones, step)]

    def read(self, partition):
        import hashlib

        for n in range(*partition.value):
            yield tuple(int(hashlib.md5(f"{self.seed}|{m}|{n}".encode()).hexdigest()[:8], 16) % d for m, d in zip("ijk", self.dims, strict=True))
