"""Connected components of an edge table by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import dropped, staged


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of ``edges`` (a, b); component is the smallest node reachable.

    Each half round is one partial aggregate (the smallest neighbour) and one join back; the graph shrinks to stars
    in a logarithmic number of rounds. Rounds are staged in the shared folder, so a lost executor costs one round.
    Null ends and self loops are ignored, repeated edges count once. Raises if ``max_rounds`` were not enough.
    """
    now = staged(_tidy(edges.select(F.col("a").alias("u"), F.col("b").alias("v"))), "edges")
    state = _state(now)
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        mid = staged(_tidy(large), "star")
        low = mid.groupBy("u").agg(F.min("v").alias("m"))
        hooked = mid.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        new = staged(_tidy(hooked.unionByName(low.select("u", F.col("m").alias("v")))), "edges")
        dropped(now, mid)
        now, before, state = new, state, _state(new)
        if state == before:
            pairs = now.select(F.col("u").alias("node"), F.col("v").alias("component"))
            return pairs.unionByName(pairs.select(F.col("component").alias("node"), "component").distinct())
    raise RuntimeError(f"components: no end after {max_rounds} rounds")


def _tidy(e: DataFrame) -> DataFrame:
    return e.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def _state(e: DataFrame) -> tuple:
    return tuple(e.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v")), F.sum(F.xxhash64("u", "v") % 1_000_003)).first())
