"""Random and planted tensors, and noise, by hashes: the same on any layout."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bits import hash01, hash32
from .algebra import reconstruct
from .starts import init_bernoulli
from .tensor import MODES, BinaryTensor


def first_rows(df: DataFrame, order: Column, upper: int, ties: list[str], n: int, most: int = 100_000) -> DataFrame:
    """The ``n`` rows that come first by ``order`` (whole numbers from 0 below ``upper``), then by ``ties``.

    Up to ``most`` it is a top-k. Beyond, a histogram of 4096 ranges of ``order`` says which rows are in and which range
    is cut; only that range is put in order, so no task handles more than a few thousandths of the rows.
    """
    if n <= most:
        return df.orderBy(order, *ties).limit(n)
    held = df.withColumn("_o", order).persist()
    width = -(-upper // 4096)
    sizes = sorted(held.groupBy(F.expr(f"_o div {width}L").alias("b")).agg(F.count("*").alias("n")).collect())  # 4096 rows at most
    before, cut = 0, 0
    for b, size in sizes:
        if before + size >= n:
            cut = b
            break
        before += size
    else:
        return held.drop("_o")
    whole = held.filter(F.col("_o") < cut * width)
    part = held.filter((F.col("_o") >= cut * width) & (F.col("_o") < (cut + 1) * width)).orderBy("_o", *ties).limit(n - before)
    return whole.unionByName(part).drop("_o")


def random_tensor(spark: SparkSession, dims, density: float, seed: int = 1) -> BinaryTensor:
    """Exactly round(density · cells) ones at random places (fewer than half the cells).

    Places are drawn by hash, a few more than needed; of the different ones the first by draw are kept. Nothing is made
    of the zeros.
    """
    want = round(density * dims[0] * dims[1] * dims[2])
    drawn = int(want * (1.15 + 2 * density)) + 64
    draws = spark.range(drawn)
    at = draws.select("id", *(F.pmod(hash32(seed, m, F.col("id")), F.lit(n).cast("long")).alias(m) for m, n in zip(MODES, dims, strict=True)))
    first = at.groupBy(*MODES).agg(F.min("id").alias("id"))
    return BinaryTensor(first_rows(first, F.col("id"), drawn, [], want).select(*MODES), tuple(dims))


def planted_factors(spark: SparkSession, dims, rank: int, p: float, seed: int = 1):
    return tuple(init_bernoulli(spark, n, rank, p, seed, 900, m) for m, n in enumerate(dims, 1))


def planted_tensor(spark: SparkSession, dims, rank: int, p: float, seed: int = 1) -> BinaryTensor:
    """The noise-free tensor of planted random factors."""
    return reconstruct(*planted_factors(spark, dims, rank, p, seed), rank, tuple(dims))


def delete_noise(t: BinaryTensor, n: int, seed: int = 1) -> BinaryTensor:
    """Without the ``n`` ones that come first by hash."""
    gone = first_rows(t.df, hash32(seed, "del", *(F.col(m) for m in MODES)), 1 << 32, list(MODES), n)
    return BinaryTensor(t.df.join(gone, list(MODES), "left_anti"), t.dims)


def add_noise(t: BinaryTensor, n: int, seed: int = 1, nnz: int | None = None) -> BinaryTensor:
    """With ``n`` more ones at places that were zero: places drawn by hash, those taken thrown away, the first by draw kept."""
    nnz = t.df.count() if nnz is None else nnz
    if n > t.cells - nnz:
        raise ValueError("more noise than zeros")
    share = (nnz + n) / max(t.cells, 1)
    drawn = int(n * (1.5 + 2 * share) / max(1 - share, 0.02)) + 256
    draws = t.df.sparkSession.range(drawn)
    at = draws.select("id", *(F.pmod(hash32(seed, "add", m, F.col("id")), F.lit(k).cast("long")).alias(m) for m, k in zip(MODES, t.dims, strict=True)))
    fresh = at.groupBy(*MODES).agg(F.min("id").alias("id")).join(t.df, list(MODES), "left_anti")
    return BinaryTensor(t.df.unionByName(first_rows(fresh, F.col("id"), drawn, [], n).select(*MODES)), t.dims)


def noisy(t: BinaryTensor, add: float, delete: float, seed: int = 1) -> BinaryTensor:
    """Additive and destructive noise, both as shares of the noise-free ones; zeros and ones are drawn from the noise-free tensor."""
    n = t.df.count()
    more = add_noise(t, round(add * n), seed, n).df.join(t.df, list(MODES), "left_anti")
    return BinaryTensor(delete_noise(t, round(delete * n), seed).df.unionByName(more), t.dims)


def sample(t: BinaryTensor, fraction: float, seed: int = 1) -> BinaryTensor:
    """Ones whose hash is below ``fraction``."""
    return BinaryTensor(t.df.filter(hash01(seed, *(F.col(m) for m in MODES)) < fraction), t.dims)


def enumerated_zeros(t: BinaryTensor) -> DataFrame:
    """All zeros, for small tensors in tests."""
    grid = reduce(DataFrame.crossJoin, [t.df.sparkSession.range(n).select(F.col("id").alias(m)) for m, n in zip(MODES, t.dims, strict=True)])
    return grid.join(t.df, list(MODES), "left_anti")
