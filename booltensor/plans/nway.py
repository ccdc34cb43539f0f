"""Tensors of any number of modes, and exhaustive Boolean rank of tiny ones."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from itertools import combinations, product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import meet
from ..functions.session import hold
from ..operators.measures import attach, mask_hist
from ..operators.tensor import BinaryTensor, encode_sized
from .engines import Greedy


def common_hist(factors: Sequence[DataFrame]) -> DataFrame:
    """(g, cells): index tuples of several factors by common mask, folded in one factor at a time so that at most 2^rank rows meet a factor's masks."""
    h = mask_hist(factors[0]).select(F.col("mask").alias("g"), F.col("n").alias("cells"))
    for f in factors[1:]:
        h = h.crossJoin(mask_hist(f)).groupBy(meet(F.col("g"), F.col("mask")).alias("g")).agg(F.sum(F.col("cells") * F.col("n")).alias("cells"))
    return h


def encode_modes(facts: DataFrame, cols: Sequence[str]) -> tuple[DataFrame, list[int], list[DataFrame]]:
    """(ones, sizes, dictionaries) of the distinct combinations of any number of columns; facts with a null among them are left out."""
    rows = facts.select(*cols).dropna().distinct()
    dicts, dims = zip(*(encode_sized(rows, c) for c in cols), strict=True)
    out = rows
    for c, d in zip(cols, dicts, strict=True):
        out = out.join(d.select(F.col("label").alias(c), F.col("idx").alias(f"_{c}")), c)
    return out.select(*(F.col(f"_{c}").alias(c) for c in cols)), list(dims), list(dicts)


def update_mode(ones: DataFrame, cols: Sequence[str], dims: Sequence[int], at: int, factors: Sequence[DataFrame], rank: int) -> DataFrame:
    """(idx, mask, err) of the factor of mode ``at`` of a tensor with the modes ``cols``: the histogram engine with more partners."""
    others = [m for m in range(len(cols)) if m != at]
    d = ones
    for m in others:
        d = attach(d, factors[m], cols[m], f"_m{m}", dims[m])
    hist = d.groupBy(F.col(cols[at]).alias("row"), meet(*(F.col(f"_m{m}") for m in others)).alias("g")).agg(F.count("*").alias("cnt"))
    got = common_hist([factors[m] for m in others]).toArrow()  # at most 2^rank rows
    table = (got.column("g").to_numpy().astype(np.int64), got.column("cells").to_numpy().astype(np.int64), rank, "zero")
    lists = hist.groupBy("row").agg(F.collect_list(F.struct("g", "cnt")).alias("h")).select(F.col("row").alias("idx"), F.col("h.g").alias("g"), F.col("h.cnt").alias("n"))
    rows = factors[at].select("idx", "mask").join(lists, "idx", "left")

    def run(batches):
        decide = Greedy(*table).decide
        for b in batches:
            out = [decide(a, np.array(g or [], np.int64), np.array(n or [], np.int64)) for a, g, n in zip(*(b.column(k).to_pylist() for k in (1, 2, 3)), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([x[0] for x in out], pa.int64()), pa.array([x[1] for x in out], pa.int64())], names=["idx", "mask", "err"])

    return rows.select("idx", "mask", "g", "n").mapInArrow(run, "idx long,mask long,err long")


def factorize_nway(ones: DataFrame, cols: Sequence[str], dims: Sequence[int], factors: Sequence[DataFrame], rank: int, max_iter: int = 5) -> tuple[list[DataFrame], list[int]]:
    """(factors, errors) by sweeps over all modes from given starts, until the error stops falling."""
    now, errors = list(factors), []
    for _ in range(max_iter):
        for m in range(len(cols)):
            done = hold(update_mode(ones, cols, dims, m, now, rank), dims[m])
            now[m] = done.select("idx", "mask")
        errors.append(int(done.agg(F.coalesce(F.sum("err"), F.lit(0))).first()[0]))
        if len(errors) > 1 and errors[-1] >= errors[-2]:
            break
    return now, errors


def boolean_rank_exhaustive(t: BinaryTensor, max_rank: int = 4) -> int | None:
    """Fewest rank-1 tensors whose OR is ``t``, by trying all; None if more than ``max_rank``. Only up to 4 x 4 x 4 cells.

    A component may only cover ones, so the candidates are the blocks of ones that no other block of ones contains.
    """
    if max(t.dims) > 4:
        raise ValueError("only tensors of at most 4 x 4 x 4 cells are searched through")
    ones = {(r.i, r.j, r.k) for r in t.df.collect()}  # at most 64
    if not ones:
        return 0
    sides = [[c for n in range(1, d + 1) for c in combinations(range(d), n)] for d in t.dims]
    blocks = {frozenset(product(*s)) for s in product(*sides)}
    inside = [b for b in blocks if b <= ones]
    largest = [b for b in inside if not any(b < c for c in inside)]
    for r in range(1, max_rank + 1):
        if any(reduce(frozenset.union, pick) == ones for pick in combinations(largest, r)):
            return r
    return None
