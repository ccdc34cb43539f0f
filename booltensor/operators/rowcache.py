"""Tables of OR-sums of factor rows, by subset of components."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def plan_groups(rank: int, bits: int) -> list[tuple[int, int]]:
    """(first, width) of the groups of components: one while the rank is at most ``bits``, else ceil(rank/bits) of sizes that differ by one at most."""
    n = 1 if rank <= bits else -(-rank // bits)
    base, rest = divmod(rank, n)
    out, first = [], 0
    for g in range(n):
        width = base + (g < rest)
        out.append((first, width))
        first += width
    return out


def group_plans(spark: SparkSession, pairs: list[tuple[int, int]]) -> DataFrame:
    """(rank, bits, grp, first, width) for several ranks and table sizes."""
    rows = [(r, v, g, first, width) for r, v in pairs for g, (first, width) in enumerate(plan_groups(r, v))]
    return spark.createDataFrame(rows, "rank int, bits int, grp int, first int, width int")


def row_sums(m: DataFrame, rank: int, bits: int) -> DataFrame:
    """(grp, key, s): rows ``s`` of the factor in the OR-sum of subset ``key`` of each group; the table written out, for checks."""
    spark, out = m.sparkSession, None
    for g, (first, width) in enumerate(plan_groups(rank, bits)):
        keys = spark.range(1 << width).select(F.col("id").alias("key"))
        own = m.select(F.col("idx").alias("s"), F.shiftright("mask", first).bitwiseAND(F.lit((1 << width) - 1).cast("long")).alias("own")).filter("own <> 0")
        part = keys.crossJoin(own).filter(F.col("key").bitwiseAND(F.col("own")) != 0).select(F.lit(g).alias("grp"), "key", "s")
        out = part if out is None else out.unionByName(part)
    return out


def cache_keys(a: DataFrame, f: DataFrame, rank: int, bits: int) -> DataFrame:
    """(i, q, grp, key): for a row of the factor at work and a copy, which sum each group's table is asked for."""
    both = a.select(F.col("idx").alias("i"), F.col("mask").alias("ma")).crossJoin(f.select(F.col("idx").alias("q"), F.col("mask").alias("mf")))
    parts = F.array(*(F.struct(F.lit(g).alias("grp"), F.shiftright(F.col("ma").bitwiseAND(F.col("mf")), first).bitwiseAND(F.lit((1 << width) - 1).cast("long")).alias("key")) for g, (first, width) in enumerate(plan_groups(rank, bits))))
    return both.select("i", "q", F.explode(parts).alias("x")).select("i", "q", "x.grp", "x.key")


def fetch(keys: DataFrame, table: DataFrame) -> DataFrame:
    """(i, q, s): the row of the reconstruction for each asked sum, ORed over the groups."""
    return keys.join(table, ["grp", "key"]).select("i", "q", "s").distinct()


class RowSums:
    """The tables as bits, one row a subset, built from the sum of the subset without its lowest component."""

    def __init__(self, masks: np.ndarray, rank: int, bits: int):
        self.groups = plan_groups(rank, bits)
        self.n = len(masks)
        self.tables = []
        for first, width in self.groups:
            t = np.zeros((1 << width, -(-self.n // 8)), np.uint8)
            for r in range(width):
                own = np.packbits((masks >> (first + r)) & 1 != 0)
                t[1 << r : 2 << r] = t[: 1 << r] | own
            self.tables.append(t)

    def sums(self, keys: np.ndarray, lo: int, hi: int) -> np.ndarray:
        """0/1 rows of the sums for masks ``keys``, cut to places lo..hi."""
        a, z = lo // 8, -(-hi // 8)
        got = None
        for (first, width), t in zip(self.groups, self.tables, strict=True):
            part = t[(keys >> first) & ((1 << width) - 1), a:z]
            got = part if got is None else got | part
        return np.unpackbits(got, axis=1)[:, lo - 8 * a : hi - 8 * a]
