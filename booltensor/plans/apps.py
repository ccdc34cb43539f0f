"""What factors are used for: clusters, concepts, synonyms, recommendation, link prediction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.bits import hash01
from ..operators.algebra import to_coo
from ..operators.measures import attach
from ..operators.tensor import MODES, BinaryTensor


def cluster_members(m: DataFrame, labels: DataFrame, rank: int) -> DataFrame:
    """(component, label) of one mode: overlapping clusters."""
    return to_coo(m, rank).join(labels, "idx").select(F.col("r").alias("component"), F.col("label").cast("string").alias("label"))


def concept_labels(t: BinaryTensor, factors, dicts, rank: int, top: int = 3) -> DataFrame:
    """(component, mode, label, ones): for each component and mode the ``top`` labels with most covered ones of it."""
    ones = t.df
    for m, f, n in zip(MODES, factors, t.dims, strict=True):
        ones = attach(ones, f, m, f"m{m}", n)
    hit = F.col("mi").bitwiseAND(F.col("mj")).bitwiseAND(F.col("mk"))
    covered = ones.withColumn("mask", hit).filter("mask <> 0").select(*MODES, F.explode(F.expr(f"filter(sequence(0, {rank - 1}), r -> getbit(mask, r) = 1)")).alias("component"))
    out = None
    for n, (m, d) in enumerate(zip(MODES, dicts, strict=True), 1):
        c = covered.groupBy("component", F.col(m).alias("idx")).agg(F.count("*").alias("ones")).join(d, "idx")
        c = c.select("component", F.lit(n).alias("mode"), F.col("label").cast("string").alias("label"), "ones")
        c = c.withColumn("nth", F.row_number().over(W.partitionBy("component").orderBy(F.desc("ones"), "label"))).filter(F.col("nth") <= top).drop("nth")
        out = c if out is None else out.unionByName(c)
    return out


def synonyms(m: DataFrame, labels: DataFrame) -> DataFrame:
    """(mask, labels): labels of one mode whose memberships are the same and not empty."""
    g = m.filter("mask <> 0").join(labels, "idx").groupBy("mask").agg(F.sort_array(F.collect_list(F.col("label").cast("string"))).alias("l"))
    return g.filter(F.size("l") > 1).select("mask", F.array_join("l", ",").alias("labels"))


def recommend(t: BinaryTensor, factors, who: list[int] | None = None) -> DataFrame:
    """(i, j, k) that the components predict and the tensor doesn't have; for all indices of the first mode, or those in ``who``.

    Only different masks are held against each other; indices then come by equality of masks.
    """
    a, b, c = (f.select(F.col("idx").alias(x), F.col("mask").alias(f"m{x}")) for f, x in zip(factors, MODES, strict=True))
    a = a if who is None else a.filter(F.col("i").isin(who))
    both = a.select("mi").distinct().crossJoin(b.select("mj").distinct()).filter(F.col("mi").bitwiseAND(F.col("mj")) != 0)
    kinds = both.crossJoin(c.select("mk").distinct()).filter(F.col("mi").bitwiseAND(F.col("mj")).bitwiseAND(F.col("mk")) != 0)
    return a.join(kinds, "mi").join(b, "mj").join(c, "mk").select(*MODES).join(t.df, list(MODES), "left_anti")


def holdout(t: BinaryTensor, share: float, seed: int) -> tuple[BinaryTensor, BinaryTensor]:
    """(kept, held out) ones, by hash."""
    h = hash01(seed, *(F.col(m) for m in MODES))
    return BinaryTensor(t.df.filter(h >= share), t.dims), BinaryTensor(t.df.filter(h < share), t.dims)


def link_prediction(held: BinaryTensor, factors) -> DataFrame:
    """One row (held, hits): held-out ones that the components predict."""
    ones = held.df
    for m, f, n in zip(MODES, factors, held.dims, strict=True):
        ones = attach(ones, f, m, f"m{m}", n)
    hit = (F.col("mi").bitwiseAND(F.col("mj")).bitwiseAND(F.col("mk")) != 0).cast("long")
    return ones.agg(F.count("*").alias("held"), F.coalesce(F.sum(hit), F.lit(0)).alias("hits"))
