"""Column ranges of unfolded tensors and their blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .tensor import BinaryTensor, role_columns

#: Kinds of block: inside one copy, its tail, all of it, its head.
INTERIOR, TAIL, FULL, HEAD = 1, 2, 3, 4


def column_ranges(spark: SparkSession, q: int, n: int) -> DataFrame:
    """(pid, lo, hi): ``n`` consecutive ranges over ``q`` columns whose widths differ by one at most."""
    base, rest = divmod(q, n)
    lo = lambda p: p * F.lit(base).cast("long") + F.least(p, F.lit(rest).cast("long"))
    return spark.range(n).select(F.col("id").cast("int").alias("pid"), lo(F.col("id")).alias("lo"), lo(F.col("id") + 1).alias("hi"))


def partition_of(col: Column, q: int, n: int) -> Column:
    """Range that a column lies in, by arithmetic."""
    base, rest = divmod(q, n)
    wide = rest * (base + 1)
    c = col.cast("long")
    in_wide = F.floor(c / F.lit(base + 1))
    return (F.when(c < wide, in_wide).otherwise(rest + F.floor((c - wide) / F.lit(max(base, 1))))).cast("int")


def blocks(ranges: DataFrame, s: int) -> DataFrame:
    """(pid, q, s_lo, s_hi, kind): ranges cut where one copy of the fast factor (``s`` rows) ends."""
    width = F.lit(s).cast("long")
    b = ranges.filter("hi > lo").select("pid", "lo", "hi", F.explode(F.sequence(F.expr(f"lo div {s}L"), F.expr(f"(hi - 1) div {s}L"))).alias("q"))
    b = b.select("pid", "q", (F.greatest("lo", F.col("q") * width) - F.col("q") * width).alias("s_lo"), (F.least("hi", (F.col("q") + 1) * width) - F.col("q") * width).alias("s_hi"))
    first, last = F.col("s_lo") == 0, F.col("s_hi") == s
    return b.select("*", F.when(first & last, FULL).when(first, HEAD).when(last, TAIL).otherwise(INTERIOR).alias("kind"))


def block_census(b: DataFrame) -> DataFrame:
    """(pid, n_blocks, n_kinds, n_partial) of each range."""
    return b.groupBy("pid").agg(F.count("*").alias("n_blocks"), F.count_distinct("kind").alias("n_kinds"), F.sum((F.col("kind") != FULL).cast("long")).alias("n_partial"))


def partition_unfolded(t: BinaryTensor, mode: int, n: int) -> DataFrame:
    """(pid, q, p, row), dealt out by range once and sorted inside each: the layout of the cached engine. Widths go by whole copies where they can."""
    row, slow, fast = role_columns(mode)
    dims = dict(zip("ijk", t.dims, strict=True))
    col = F.col(slow) * F.lit(dims[fast]).cast("long") + F.col(fast)
    d = t.df.select(partition_of(col, dims[slow] * dims[fast], n).alias("pid"), F.col(slow).alias("q"), F.col(fast).alias("p"), F.col(row).alias("row"))
    return d.repartition(n, "pid").sortWithinPartitions("pid", "q", "row")


def engine_layout(t: BinaryTensor, mode: int, n: int) -> DataFrame:
    """partition_unfolded with a first row of nulls in each range, since ranges without ones count too: what the cached engine reads for every bit. Persist it, and the ones are moved once."""
    row, slow, fast = role_columns(mode)
    dims = dict(zip("ijk", t.dims, strict=True))
    col = F.col(slow) * F.lit(dims[fast]).cast("long") + F.col(fast)
    d = t.df.select(partition_of(col, dims[slow] * dims[fast], n).alias("pid"), F.col(slow).alias("q"), F.col(fast).alias("p"), F.col(row).alias("row"))
    every = t.df.sparkSession.range(n).select(F.col("id").cast("int").alias("pid"), *(F.lit(None).cast("long").alias(x) for x in ("q", "p", "row")))
    return d.unionByName(every).repartition(n, "pid").sortWithinPartitions("pid", F.asc_nulls_first("q"), "row")


def partition_load(t: BinaryTensor, mode: int, n: int) -> DataFrame:
    """(pid, ones, rows) of each range with ones."""
    row, slow, fast = role_columns(mode)
    dims = dict(zip("ijk", t.dims, strict=True))
    col = F.col(slow) * F.lit(dims[fast]).cast("long") + F.col(fast)
    return t.df.groupBy(partition_of(col, dims[slow] * dims[fast], n).alias("pid")).agg(F.count("*").alias("ones"), F.count_distinct(row).alias("rows"))
