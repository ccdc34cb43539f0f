"""Factor matrices as row masks, and Boolean products of them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import meet
from .tensor import BinaryTensor, unfold


def to_coo(m: DataFrame, rank: int) -> DataFrame:
    """(idx, r) of the ones of a mask matrix (idx, mask)."""
    return m.select("idx", F.explode(F.expr(f"filter(sequence(0, {rank - 1}), r -> getbit(mask, r) = 1)")).alias("r"))


def to_masks(coo: DataFrame) -> DataFrame:
    """(idx, mask) from (idx, r); partial aggregation by OR."""
    return coo.groupBy("idx").agg(F.bit_or(F.expr("shiftleft(1L, r)")).alias("mask"))


def to_words(coo: DataFrame, rank: int) -> DataFrame:
    """(idx, words): masks of any rank as arrays of 62-bit words."""
    n = -(-rank // 62)
    return coo.groupBy("idx").agg(F.array(*(F.coalesce(F.bit_or(F.when(F.expr("r div 62") == w, F.expr("shiftleft(1L, r % 62)"))), F.lit(0).cast("long")) for w in range(n))).alias("words"))


def words_meet(a, b):
    """AND of two word arrays."""
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(y))


def arith_factor(spark, n: int, rank: int, mul: int, add: int) -> DataFrame:
    """(idx, mask) with mask = (mul·idx + add) mod 2^rank: start factors that any engine can state."""
    return spark.range(n).select(F.col("id").alias("idx"), F.expr(f"(id * {mul}L + {add}L) % {1 << rank}L").alias("mask"))


def arith_start(spark, dims, rank: int, shift: int = 0) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Arithmetic factors for the three modes; ``shift`` gives further sets."""
    return tuple(arith_factor(spark, n, rank, m, a + shift) for n, m, a in zip(dims, (7, 3, 5), (0, 1, 2), strict=True))


def bool_sum_m(a: DataFrame, b: DataFrame) -> DataFrame:
    """Entrywise OR of two mask matrices."""
    return a.unionByName(b).groupBy("idx").agg(F.bit_or("mask").alias("mask"))


def pointwise_rows(m: DataFrame, mask: int) -> DataFrame:
    """Columns switched off where ``mask`` has no bit; the factor's own columns stay in place."""
    return m.select("idx", F.col("mask").bitwiseAND(F.lit(mask).cast("long")).alias("mask"))


def kron(a: DataFrame, b: DataFrame, b_rows: int, b_cols: int) -> DataFrame:
    """(row, col) of the Kronecker product of two coordinate matrices (row, col)."""
    x = a.select(F.col("row").alias("r1"), F.col("col").alias("c1"))
    return x.crossJoin(b).select((F.col("r1") * b_rows + F.col("row")).alias("row"), (F.col("c1") * b_cols + F.col("col")).alias("col"))


def khatri_rao(slow: DataFrame, fast: DataFrame, n_fast: int, rows: tuple[int, int] | None = None) -> DataFrame:
    """(row, mask) of the columnwise Kronecker product, row = q·n_fast + p. With ``rows`` only that range is made: bounds on q first, then on the row."""
    s, f = slow.select(F.col("idx").alias("q"), F.col("mask").alias("mq")), fast.select(F.col("idx").alias("p"), F.col("mask").alias("mp"))
    if rows:
        s = s.filter(F.col("q").between(rows[0] // n_fast, (rows[1] - 1) // n_fast))
    row = F.col("q") * F.lit(n_fast).cast("long") + F.col("p")
    both = s.crossJoin(f)
    if rows:
        both = both.filter((row >= rows[0]) & (row < rows[1]))
    return both.select(row.alias("row"), meet(F.col("mq"), F.col("mp")).alias("mask"))


def bool_matmul(m: DataFrame, n: DataFrame) -> DataFrame:
    """(i, col) with a one where the mask of row i meets the mask of column ``col``: the OR over the shared index.

    Only different masks (at most 2^rank a side) are held against each other; rows and columns then come by equality of masks.
    """
    a, b = m.select(F.col("idx").alias("i"), F.col("mask").alias("ma")), n.select(F.col("row").alias("col"), F.col("mask").alias("mb"))
    kinds = a.select("ma").distinct().crossJoin(b.select("mb").distinct()).filter(meet(F.col("ma"), F.col("mb")) != 0)
    return a.join(kinds, "ma").join(b, "mb").select("i", "col")


def transpose(coo: DataFrame) -> DataFrame:
    return coo.select(F.col("col").alias("row"), F.col("row").alias("col"))


def reconstruct_real(a: DataFrame, b: DataFrame, c: DataFrame, rank: int) -> DataFrame:
    """(i, j, k, cnt): how many components cover a cell, the sum of outer products over the integers."""
    fs = [to_coo(m, rank).select(F.col("idx").alias(x), "r") for m, x in zip((a, b, c), "ijk", strict=True)]
    return fs[0].join(fs[1], "r").join(fs[2], "r").groupBy("i", "j", "k").agg(F.count("*").alias("cnt"))


def reconstruct(a: DataFrame, b: DataFrame, c: DataFrame, rank: int, dims) -> BinaryTensor:
    """Cells that some component covers. Writes them all out: for measures use the histogram forms, which don't."""
    return BinaryTensor(reconstruct_real(a, b, c, rank).select("i", "j", "k"), dims)


def unfold_identity_gap(a: DataFrame, b: DataFrame, c: DataFrame, rank: int, dims) -> int:
    """Cells in which the unfolded reconstruction and factor times transposed Khatri-Rao product differ, over all modes (0 by the identity)."""
    rec, gap = reconstruct(a, b, c, rank, dims), 0
    for mode, (own, slow, fast, n) in enumerate(((a, c, b, dims[1]), (b, c, a, dims[0]), (c, b, a, dims[0])), 1):
        left = unfold(rec, mode)
        right = bool_matmul(own, khatri_rao(slow, fast, n)).select(F.col("i").alias("row"), "col")
        gap += left.exceptAll(right).count() + right.exceptAll(left).count()
    return gap
