"""Error and quality of factors, from mask histograms; no cell of the reconstruction is ever written out."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import meet
from .lattice import DENSE_RANK, common_masks, dense, subset_sums
from .tensor import MODES, BinaryTensor

#: Rows up to which a factor or dictionary (16 bytes a row, 64 MB) is broadcast; larger ones are joined by shuffle.
BROADCAST_ROWS = 4_000_000


def attach(ones: DataFrame, factor: DataFrame, col: str, name: str, rows: int) -> DataFrame:
    """``ones`` with the factor's mask for index ``col`` as ``name``; broadcast only if the mode's size, which is known, allows."""
    f = factor.select(F.col("idx").alias(col), F.col("mask").alias(name))
    return ones.join(F.broadcast(f) if rows <= BROADCAST_ROWS else f, col)


def mask_hist(m: DataFrame) -> DataFrame:
    """(mask, n): how many rows have each mask; at most 2^rank rows."""
    return m.groupBy("mask").agg(F.count("*").alias("n"))


def global_hist(f: DataFrame, s: DataFrame) -> DataFrame:
    """(g, cells): how many index pairs of two factors have each common mask; from the pairs of different masks, not of rows.

    The distributed form, for masks too many to gather; engines take lattice.common_masks while they are few.
    """
    a, b = mask_hist(f).select(F.col("mask").alias("ma"), F.col("n").alias("na")), mask_hist(s)
    return a.crossJoin(b).groupBy(meet(F.col("ma"), F.col("mask")).alias("g")).agg(F.sum(F.col("na") * F.col("n")).alias("cells"))


def covered_cells(a: DataFrame, b: DataFrame, c: DataFrame, most_masks: int = 1 << 20) -> DataFrame:
    """One row: recon, the number of ones of the reconstruction.

    While each factor has few different masks (at most ``most_masks``, and 2^rank in any case), their histograms are
    gathered; common masks come from an AND-convolution and the cells that a mask covers from subset sums. Otherwise
    pairs of different masks are counted in Spark.
    """
    sides = [mask_hist(m).limit(most_masks + 1).toArrow() for m in (a, b, c)]  # 16 bytes a mask
    sides = [(h.column("mask").to_numpy().astype(np.int64), h.column("n").to_numpy().astype(np.int64)) for h in sides]
    rank = max((int(m.max()).bit_length() for m, _ in sides if len(m)), default=0)
    few = all(len(m) <= most_masks for m, _ in sides)
    if few and (rank <= DENSE_RANK or len(sides[1][0]) * len(sides[2][0]) <= most_masks):
        g, cells = common_masks(sides[1], sides[2], max(rank, 1))
        if rank <= DENSE_RANK:
            inside, full = subset_sums(dense(g, cells, max(rank, 1))), (1 << max(rank, 1)) - 1
            recon = sum(int(n) * (int(cells.sum()) - int(inside[full & ~int(m)])) for m, n in zip(*sides[0], strict=True))
        else:
            recon = sum(int(n) * int(cells[(g & m) != 0].sum()) for m, n in zip(*sides[0], strict=True))
        return a.sparkSession.range(1).select(F.lit(recon).cast("long").alias("recon"))
    h = global_hist(b, c)
    both = mask_hist(a).crossJoin(h).filter(meet(F.col("mask"), F.col("g")) != 0)
    return both.agg(F.coalesce(F.sum(F.col("n") * F.col("cells")), F.lit(0)).cast("long").alias("recon"))


def error_split(t: BinaryTensor, a: DataFrame, b: DataFrame, c: DataFrame) -> DataFrame:
    """One row: error (cells that differ), missed (ones not covered), extra (zeros covered), hits, recon, nnz."""
    ones = t.df
    for m, f, n in zip(MODES, (a, b, c), t.dims, strict=True):
        ones = attach(ones, f, m, f"m{m}", n)
    hit = (meet(F.col("mi"), F.col("mj"), F.col("mk")) != 0).cast("long")
    got = ones.agg(F.count("*").alias("nnz"), F.coalesce(F.sum(hit), F.lit(0)).alias("hits")).crossJoin(covered_cells(a, b, c))
    return got.select((F.col("nnz") + F.col("recon") - 2 * F.col("hits")).alias("error"), (F.col("nnz") - F.col("hits")).alias("missed"), (F.col("recon") - F.col("hits")).alias("extra"), "hits", "recon", "nnz")


def reconstruction_error(t: BinaryTensor, a: DataFrame, b: DataFrame, c: DataFrame) -> int:
    """Cells in which tensor and reconstruction differ."""
    return int(error_split(t, a, b, c).first()["error"])


def truth_error(noise_free: BinaryTensor, a: DataFrame, b: DataFrame, c: DataFrame) -> int:
    """Differing cells against the tensor before noise, which the factors never saw."""
    return reconstruction_error(noise_free, a, b, c)


def quality(t: BinaryTensor, a: DataFrame, b: DataFrame, c: DataFrame) -> DataFrame:
    """error_split with relative error, precision, recall and F1."""
    s = error_split(t, a, b, c)
    p, r = F.try_divide("hits", "recon"), F.try_divide("hits", "nnz")
    return s.select("*", F.round(F.try_divide("error", "nnz"), 6).alias("relative"), F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(F.try_divide(2 * p * r, p + r), 6).alias("f1"))


def factor_density(m: DataFrame, rank: int) -> DataFrame:
    return m.agg(F.round(F.avg(F.bit_count("mask")) / rank, 6).alias("density"))


def average_runs(runs: DataFrame, by: list[str]) -> DataFrame:
    """Mean and spread of the error over seeds."""
    return runs.groupBy(*by).agg(F.avg("error").alias("error"), F.stddev("error").alias("spread"), F.count("*").alias("runs"))
