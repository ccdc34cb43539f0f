"""Tensors of pairs that meet: (i, j, k) is a one if i and j are two members of group k. Kept as the members; the pairs are never written out."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from ..functions.bits import meet
from .tensor import MODES, BinaryTensor, encode_sized


@dataclass(frozen=True)
class PairTensor(BinaryTensor):
    """``members`` (u, k): each once, in groups of two at least. ``df`` has the pairs for whoever must read them one by one; it grows with the squares of groups."""

    members: DataFrame

    def persist(self) -> PairTensor:
        return replace(self, members=self.members.persist())

    def unpersist(self) -> None:
        self.members.unpersist()

    @property
    def is_cached(self) -> bool:
        return self.members.storageLevel != StorageLevel.NONE

    def count(self) -> int:
        return int(_sizes(self.members).agg(F.coalesce(F.sum("pairs"), F.lit(0))).first()[0])


def _sizes(members: DataFrame) -> DataFrame:
    """(k, n, pairs) of each group."""
    return members.groupBy("k").agg(F.count("*").alias("n")).withColumn("pairs", F.col("n") * (F.col("n") - 1))


def pair_tensor(members: DataFrame, dims: tuple[int, int, int]) -> PairTensor:
    """The tensor of groups (u, k) of numbered members; both first sides have one numbering."""
    a, b = members.select(F.col("u").alias("i"), "k"), members.select(F.col("u").alias("j"), "k")
    return PairTensor(a.join(b, "k").filter("i <> j").select(*MODES), dims, members)


def pairs_from_facts(facts: DataFrame, member: str, group: str) -> tuple[PairTensor, list[DataFrame]]:
    """(tensor, dictionaries) as from_facts has them of the pairs of members of a group: nulls and groups of one are left out, so are members of these only."""
    rows = facts.select(F.col(member).alias("_u"), F.col(group).alias("_k")).dropna().distinct()
    more = rows.groupBy("_k").agg(F.count("*").alias("n")).filter("n > 1").select("_k")
    rows = rows.join(more, "_k", "left_semi")
    (users, n), (groups, m) = (encode_sized(rows, c) for c in ("_u", "_k"))
    own = rows.join(users.select(F.col("label").alias("_u"), F.col("idx").alias("u")), "_u").join(groups.select(F.col("label").alias("_k"), F.col("idx").alias("k")), "_k")
    return pair_tensor(own.select("u", "k"), (n, n, m)), [users, users, groups]


def _masked(members: DataFrame, masks: DataFrame, col: str, name: str) -> DataFrame:
    return members.join(masks.select(F.col("idx").alias(col), F.col("mask").alias(name)), col)


def pair_row_hist(t: PairTensor, mode: int, slow: DataFrame, fast: DataFrame) -> DataFrame:
    """(row, g, cnt) as row_hist has it. A group's masks are counted once and read by all its members, less what each would meet in itself: work is members times different masks of a group."""
    if mode == 3:  # rows are groups: masks of its members as j with those as i
        own = _masked(_masked(t.members, slow, "u", "mj"), fast, "u", "mi")
        a, b = (own.groupBy("k", m).agg(F.count("*").alias(n)) for m, n in (("mj", "nj"), ("mi", "ni")))
        every = a.join(b, "k").select(F.col("k").alias("row"), meet(F.col("mj"), F.col("mi")).alias("g"), (F.col("nj") * F.col("ni")).alias("x"))
        self_ = own.select(F.col("k").alias("row"), meet(F.col("mj"), F.col("mi")).alias("g"), F.lit(-1).cast("long").alias("x"))
    else:  # rows are members, of the groups they are in; slow is the factor of groups, fast that of the other members
        own = _masked(_masked(t.members, slow, "k", "mk"), fast, "u", "mu").select("u", "k", meet(F.col("mk"), F.col("mu")).alias("g"))
        group = own.groupBy("k", "g").agg(F.count("*").alias("x"))
        every = t.members.join(group, "k").select(F.col("u").alias("row"), "g", "x")
        self_ = own.select(F.col("u").alias("row"), "g", F.lit(-1).cast("long").alias("x"))
    return every.unionByName(self_).groupBy("row", "g").agg(F.sum("x").alias("cnt")).filter("cnt > 0")


def pair_seeds(t: PairTensor, rank: int, seed: int, set_id: int = 0) -> DataFrame:
    """(r, i, j, k): ``rank`` different ones (all, if fewer) drawn by hash from the places of all ones, group by group."""
    total = t.count()
    places: list[int] = []
    n = 0
    while len(places) < min(rank, total):
        p = int.from_bytes(hashlib.md5(f"{seed}|{set_id}|{n}".encode()).digest()[:12]) % total
        places += [p] if p not in places else []
        n += 1
    spark = t.members.sparkSession
    at = spark.createDataFrame(list(enumerate(places)), "r int, place long")
    before = F.sum("pairs").over(W.orderBy("k").rowsBetween(W.unboundedPreceding, -1))  # a row a group
    groups = _sizes(t.members).withColumn("lo", F.coalesce(before, F.lit(0)))
    found = groups.join(F.broadcast(at), (F.col("place") >= F.col("lo")) & (F.col("place") < F.col("lo") + F.col("pairs")))
    found = found.selectExpr("r", "k", "(place - lo) div (n - 1) AS a", "(place - lo) % (n - 1) AS b").selectExpr("r", "k", "a", "IF(b < a, b, b + 1) AS b")
    found = spark.createDataFrame(found.toArrow())  # rank rows
    nth = (F.row_number().over(W.partitionBy("k").orderBy("u")) - 1).alias("nth")
    order = t.members.join(F.broadcast(found.select("k").distinct()), "k", "left_semi").select("u", "k", nth)
    i, j = (order.select("k", F.col("nth").alias(x), F.col("u").alias(m)) for x, m in (("a", "i"), ("b", "j")))
    out = found.join(i, ["k", "a"]).join(j, ["k", "b"]).select("r", *(F.col(m).cast("long") for m in MODES))
    return spark.createDataFrame(out.toArrow())


def pair_fibre(t: PairTensor, seeds: DataFrame, mode: str) -> DataFrame:
    """(idx, r): the ones along ``mode`` that share their two other indices with seed r."""
    if mode == "k":
        i, j = (t.members.select(F.col("u").alias(m), "k") for m in ("i", "j"))
        s = F.broadcast(seeds.select("r", "i", "j"))
        return i.join(s, "i").join(j, ["j", "k"]).select(F.col("k").alias("idx"), "r")
    other = "j" if mode == "i" else "i"
    return t.members.join(F.broadcast(seeds.select("r", other, "k")), "k").filter(F.col("u") != F.col(other)).select(F.col("u").alias("idx"), "r")
