"""Starting factors."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bits import hash01, hash32
from .algebra import to_masks
from .pairs import PairTensor, pair_fibre, pair_seeds
from .tensor import MODES, BinaryTensor


def init_bernoulli(spark: SparkSession, n: int, rank: int, p: float, seed: int, set_id: int, mode: int) -> DataFrame:
    """(idx, mask): each bit is one with probability ``p``, by a hash of (seed, set, mode, index, bit)."""
    on = [F.when(hash01(seed, set_id, mode, F.col("id"), r) < p, F.lit(1 << r).cast("long")).otherwise(F.lit(0).cast("long")) for r in range(rank)]
    return spark.range(n).select(F.col("id").alias("idx"), reduce(lambda a, b: a.bitwiseOR(b), on).alias("mask"))


def fiber_seeds(t: BinaryTensor, rank: int, seed: int, set_id: int = 0) -> DataFrame:
    """(r, i, j, k): the ``rank`` ones that come first by hash; a top-k, not a sort. Of a tensor of pairs, whose ones aren't written out: places drawn by hash."""
    if isinstance(t, PairTensor):
        return pair_seeds(t, rank, seed, set_id)
    first = t.df.orderBy(hash32(seed, set_id, *(F.col(m) for m in MODES)), *MODES).limit(rank)
    rows = [(r, x.i, x.j, x.k) for r, x in enumerate(first.collect())]  # rank rows
    return t.df.sparkSession.createDataFrame(rows, "r int, i long, j long, k long")


def init_fibers(t: BinaryTensor, rank: int, seed: int = 42, set_id: int = 0) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Factors from the three fibres through ``rank`` ones: component r starts as the ones that share two indices with seed r.

    Unlike independent random bits, this doesn't start in components that cover almost no one and die out at once.
    """
    seeds, out = fiber_seeds(t, rank, seed, set_id), []
    for m, n in zip(MODES, t.dims, strict=True):
        others = [x for x in MODES if x != m]
        own = pair_fibre(t, seeds, m) if isinstance(t, PairTensor) else t.df.join(F.broadcast(seeds.select("r", *others)), others).select(F.col(m).alias("idx"), "r")
        every = t.df.sparkSession.range(n).select(F.col("id").alias("idx"))
        out.append(every.join(to_masks(own), "idx", "left").select("idx", F.coalesce("mask", F.lit(0)).cast("long").alias("mask")))
    return tuple(out)


def init_given(a: DataFrame, b: DataFrame, c: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Factors as they are."""
    return a, b, c


def empty_components(a: DataFrame, b: DataFrame, c: DataFrame, rank: int) -> list[int]:
    """Components that have no one in some factor, so they cover nothing."""
    alive = (1 << rank) - 1
    for m in (a, b, c):
        alive &= m.agg(F.bit_or("mask")).first()[0] or 0
    return [r for r in range(rank) if not alive >> r & 1]
