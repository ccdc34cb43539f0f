"""Binary three-way tensors as coordinate frames, and their primitives."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from ..functions.session import ensure_checkpoint_dir

MODES = ("i", "j", "k")
WINDOW_ROWS = 4_000_000  # labels that one task may sort
BROADCAST_LABELS = 100_000  # labels of a dictionary that is broadcast


@dataclass(frozen=True)
class BinaryTensor:
    """The ones of a 0/1 tensor: distinct rows (i, j, k), zero-based. Sizes are given, never taken from what happens to be there."""

    df: DataFrame
    dims: tuple[int, int, int]

    @property
    def cells(self) -> int:
        return self.dims[0] * self.dims[1] * self.dims[2]

    def persist(self) -> BinaryTensor:
        return replace(self, df=self.df.persist())

    def unpersist(self) -> None:
        self.df.unpersist()

    @property
    def is_cached(self) -> bool:
        return self.df.storageLevel != StorageLevel.NONE

    def count(self) -> int:
        return self.df.count()


def require_tensor(t: BinaryTensor) -> BinaryTensor:
    """Raise unless coordinates are non-null, within the sizes and distinct."""
    d = t.df
    bad = reduce(lambda a, b: a | b, (F.col(c).isNull() | (F.col(c) < 0) | (F.col(c) >= n) for c, n in zip(MODES, t.dims, strict=True)))
    n, out, distinct = d.agg(F.count("*"), F.coalesce(F.sum(bad.cast("long")), F.lit(0)), F.count_distinct("i", "j", "k")).first()
    if out or n != distinct:
        raise ValueError(f"not a binary tensor: {out} rows out of range or null, {n - distinct} repeated")
    return t


def encode_mode(df: DataFrame, col: str) -> DataFrame:
    """(label, idx): dense zero-based numbers of the labels in their order; nulls have none.

    Only distinct labels are sorted. For label sets beyond one task see encode_mode_ranged.
    """
    labels = df.select(F.col(col).alias("label")).filter("label IS NOT NULL").distinct()
    return labels.select("label", (F.row_number().over(W.orderBy("label")) - 1).cast("long").alias("idx"))


def encode_mode_ranged(df: DataFrame, col: str) -> DataFrame:
    """The same numbers by a range exchange: numbered inside each range, then shifted by the sizes of the ranges before.

    The ranged labels are checkpointed, so both reads see one layout; only a row a range is gathered.
    """
    ensure_checkpoint_dir(df.sparkSession)
    labels = df.select(F.col(col).alias("label")).filter("label IS NOT NULL").distinct().repartitionByRange("label")
    part = labels.select("label", F.spark_partition_id().alias("p")).checkpoint()
    sizes = part.groupBy("p").agg(F.count("*").alias("n"))
    before = sizes.select("p", F.coalesce(F.sum("n").over(W.orderBy("p").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("shift"))
    nth = F.row_number().over(W.partitionBy("p").orderBy("label"))
    return part.withColumn("nth", nth).join(F.broadcast(before), "p").select("label", (F.col("nth") - 1 + F.col("shift")).cast("long").alias("idx"))


def encode_sized(df: DataFrame, col: str) -> tuple[DataFrame, int]:
    """(dictionary, size): encode_mode while the labels are few enough for one task (WINDOW_ROWS), else encode_mode_ranged; the numbers are the same."""
    n = df.select(col).dropna().distinct().count()
    return (encode_mode if n <= WINDOW_ROWS else encode_mode_ranged)(df, col), n


def from_facts(facts: DataFrame, cols: Sequence[str], dicts: Sequence[DataFrame] | None = None, encode=None, distinct: bool = False) -> tuple[BinaryTensor, list[DataFrame]]:
    """(tensor, dictionaries) of the distinct combinations of three columns; facts with a null among them are left out.

    Sizes are those of the dictionaries. encode: a function of (facts, column) to use in place of encode_sized.
    distinct: the facts are distinct and without nulls as they are.
    """
    rows = facts.select(*(F.col(c).alias(f"_{m}") for c, m in zip(cols, MODES, strict=True)))
    rows = rows if distinct else rows.dropna().distinct()
    if dicts or encode:
        dicts = list(dicts) if dicts else [encode(rows, f"_{m}") for m in MODES]
        dims = tuple(int(d.agg(F.coalesce(F.max("idx") + 1, F.lit(0))).first()[0]) for d in dicts)
    else:
        dicts, dims = zip(*(encode_sized(rows, f"_{m}") for m in MODES), strict=True)
    for m, d, n in zip(MODES, dicts, dims, strict=True):
        labels = d.select(F.col("label").alias(f"_{m}"), F.col("idx").alias(m))
        rows = rows.join(F.broadcast(labels) if n <= BROADCAST_LABELS else labels, f"_{m}")
    return BinaryTensor(rows.select(*MODES), dims), list(dicts)


def stats(t: BinaryTensor) -> DataFrame:
    """One row: nnz, cells, density, frobenius (the root of nnz, as entries are 0 or 1)."""
    n = F.count("*")
    return t.df.agg(n.alias("nnz"), F.lit(t.cells).cast("long").alias("cells"), F.round(n / F.lit(float(max(t.cells, 1))), 6).alias("density"), F.round(F.sqrt(n), 6).alias("frobenius"))


def entry_at(t: BinaryTensor, i: int, j: int, k: int) -> DataFrame:
    return t.df.filter((F.col("i") == i) & (F.col("j") == j) & (F.col("k") == k)).agg(F.count("*").alias("value"))


def fiber(t: BinaryTensor, mode: int, fixed: tuple[int, int]) -> DataFrame:
    """Indices along ``mode`` of the ones at the two other, fixed indices."""
    a, b = (m for n, m in enumerate(MODES) if n != mode - 1)
    return t.df.filter((F.col(a) == fixed[0]) & (F.col(b) == fixed[1])).select(F.col(MODES[mode - 1]).alias("idx"))


def fiber_sizes(t: BinaryTensor) -> DataFrame:
    """(mode, fixed1, fixed2, cnt) of all fibres with ones."""
    out = []
    for n, _ in enumerate(MODES, 1):
        a, b = (m for x, m in enumerate(MODES, 1) if x != n)
        out.append(t.df.groupBy(F.col(a).alias("fixed1"), F.col(b).alias("fixed2")).agg(F.count("*").alias("cnt")).select(F.lit(n).alias("mode"), "fixed1", "fixed2", "cnt"))
    return reduce(DataFrame.unionByName, out)


def slice_at(t: BinaryTensor, mode: int, idx: int) -> DataFrame:
    return t.df.filter(F.col(MODES[mode - 1]) == idx)


def slice_sizes(t: BinaryTensor) -> DataFrame:
    """(mode, fixed1, cnt) of all slices with ones."""
    return reduce(DataFrame.unionByName, [t.df.groupBy(F.col(m).alias("fixed1")).agg(F.count("*").alias("cnt")).select(F.lit(n).alias("mode"), "fixed1", "cnt") for n, m in enumerate(MODES, 1)])


def unfold(t: BinaryTensor, mode: int) -> DataFrame:
    """(row, col): the tensor as a matrix of ``mode``; the earlier of the two other modes runs fastest along the columns."""
    a, b = (m for n, m in enumerate(MODES, 1) if n != mode)
    width = t.dims[MODES.index(a)]
    return t.df.select(F.col(MODES[mode - 1]).alias("row"), (F.col(a) + F.col(b) * F.lit(width).cast("long")).alias("col"))


def fold(u: DataFrame, mode: int, dims: tuple[int, int, int]) -> BinaryTensor:
    """The tensor back from unfold."""
    a, b = (m for n, m in enumerate(MODES, 1) if n != mode)
    width = dims[MODES.index(a)]
    cols = {MODES[mode - 1]: F.col("row"), a: F.pmod("col", F.lit(width).cast("long")), b: F.expr(f"col div {width}L")}
    return BinaryTensor(u.select(*(cols[m].alias(m) for m in MODES)), dims)


def unfolded_range(t: BinaryTensor, mode: int, lo: int, hi: int) -> DataFrame:
    """unfold for columns from ``lo`` below ``hi``: the range becomes bounds on the two indices, which reach the scan."""
    a, b = (m for n, m in enumerate(MODES, 1) if n != mode)
    s = t.dims[MODES.index(a)]
    q0, q1 = lo // s, (hi - 1) // s
    keep = F.col(b).between(q0, q1) & ((F.col(b) > q0) | (F.col(a) >= lo - q0 * s)) & ((F.col(b) < q1) | (F.col(a) < hi - q1 * s))
    return unfold(BinaryTensor(t.df.filter(keep), t.dims), mode)


def bool_sum(*ts: BinaryTensor) -> BinaryTensor:
    """Cells that are one in any."""
    return BinaryTensor(reduce(DataFrame.unionByName, [t.df for t in ts]).distinct(), ts[0].dims)


def intersect(a: BinaryTensor, b: BinaryTensor) -> BinaryTensor:
    return BinaryTensor(a.df.join(b.df, list(MODES), "left_semi"), a.dims)


def xor(a: BinaryTensor, b: BinaryTensor) -> BinaryTensor:
    """Cells that differ; one shuffle of both."""
    both = a.df.withColumn("_s", F.lit(1)).unionByName(b.df.withColumn("_s", F.lit(2)))
    return BinaryTensor(both.groupBy(*MODES).agg(F.bit_or("_s").alias("_s")).filter("_s < 3").select(*MODES), a.dims)


def outer(a: DataFrame, b: DataFrame, c: DataFrame) -> DataFrame:
    """Ones of the rank-1 tensor of three index sets (idx)."""
    return a.select(F.col("idx").alias("i")).crossJoin(b.select(F.col("idx").alias("j"))).crossJoin(c.select(F.col("idx").alias("k")))


def is_rank1(t: BinaryTensor) -> bool:
    n, a, b, c = t.df.agg(F.count("*"), *(F.count_distinct(m) for m in MODES)).first()
    return n > 0 and n == a * b * c


def mode_cube(t: BinaryTensor) -> DataFrame:
    """Counts of ones over all subsets of the modes; null where a mode is summed out."""
    return t.df.cube(*MODES).agg(F.count("*").alias("cnt"))


def subtensor(t: BinaryTensor, keep: dict[str, list[int]]) -> BinaryTensor:
    """Ones whose indices are among the given ones (an isin that reaches the scan)."""
    return BinaryTensor(t.df.filter(reduce(lambda a, b: a & b, (F.col(m).isin(v) for m, v in keep.items()))), t.dims)


def crop(t: BinaryTensor, dims: tuple[int, int, int]) -> BinaryTensor:
    """The first indices of each mode."""
    return BinaryTensor(t.df.filter(reduce(lambda a, b: a & b, (F.col(m) < n for m, n in zip(MODES, dims, strict=True)))), dims)


def role_columns(mode: int) -> tuple[str, str, str]:
    """(row, slow, fast) coordinates when the factor of ``mode`` is updated: slow runs over copies of the fast factor."""
    return {1: ("i", "k", "j"), 2: ("j", "k", "i"), 3: ("k", "j", "i")}[mode]
