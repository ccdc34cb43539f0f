"""The alternating factorisation: starts, sweeps over the three factors, the stop test."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.session import hold
from ..operators.measures import reconstruction_error
from ..operators.partition import engine_layout
from ..operators.starts import empty_components, init_bernoulli, init_fibers
from ..operators.tensor import BinaryTensor
from .engines import ENGINES, update_sets

MODE_ROLES = {1: (2, 1), 2: (2, 0), 3: (1, 0)}  # mode: places of the slow and the fast factor among the three


@dataclass
class FactorResult:
    factors: tuple[DataFrame, DataFrame, DataFrame]
    errors: list[int] = field(default_factory=list)
    iterations: int = 0
    converged: bool = False
    start_errors: list[int] = field(default_factory=list)


def update_factor(t: BinaryTensor, mode: int, factors, rank: int, engine: str = "histogram", **options) -> DataFrame:
    """(idx, mask, err) of the factor of ``mode`` against the two others."""
    slow, fast = MODE_ROLES[mode]
    return ENGINES[engine](t, mode, factors[mode - 1].select("idx", "mask"), factors[slow].select("idx", "mask"), factors[fast].select("idx", "mask"), rank, **options)


def update_factors(t: BinaryTensor, factors, rank: int, engine: str = "histogram", layouts: dict | None = None, **options):
    """(factors, error) after the three updates in turn, each against the newest others. The last one's row errors add up to the error of all."""
    now, error = list(factors), 0
    for mode in (1, 2, 3):
        more = options | ({"unfolded": layouts[mode]} if layouts else {})
        done = hold(update_factor(t, mode, now, rank, engine, **more), t.dims[mode - 1])
        now[mode - 1] = done.select("idx", "mask")
        if mode == 3:
            error = int(done.agg(F.coalesce(F.sum("err"), F.lit(0))).first()[0])
    return tuple(now), error


def converged(before: int, now: int, tol: float = 0.0, rel_tol: float = 0.0) -> bool:
    return before - now <= max(tol, rel_tol * before)


def starting_sets(t: BinaryTensor, rank: int, n_starts: int, init: str, seed: int, density: float):
    for s in range(n_starts):
        if init == "fibers":
            yield init_fibers(t, rank, seed, s)
        elif init == "bernoulli":
            yield tuple(init_bernoulli(t.df.sparkSession, n, rank, density, seed, s, m) for m, n in enumerate(t.dims, 1))
        else:
            raise ValueError(f"no start named {init}")


def first_sweeps(t: BinaryTensor, sets: list, rank: int, **options) -> list[tuple[tuple, int]]:
    """(factors, error) of each set of factors after one sweep, all sets in the same three jobs."""
    now = []
    for mode in range(3):
        parts = [f[mode].select(F.lit(n).cast("int").alias("set_id"), "idx", "mask") for n, f in enumerate(sets)]
        now.append(hold(reduce(DataFrame.unionByName, parts), t.dims[mode] * len(sets)))
    for mode in (1, 2, 3):
        slow, fast = MODE_ROLES[mode]
        done = hold(update_sets(t, mode, now[mode - 1], now[slow], now[fast], rank, **options), t.dims[mode - 1] * len(sets))
        now[mode - 1] = done.select("set_id", "idx", "mask")
    errors = {r.set_id: int(r.e) for r in done.groupBy("set_id").agg(F.sum("err").alias("e")).collect()}  # a row a set
    return [(tuple(m.filter(F.col("set_id") == n).select("idx", "mask") for m in now), errors.get(n, 0)) for n in range(len(sets))]


def factorize(t: BinaryTensor, rank: int, max_iter: int = 10, n_starts: int = 1, n_parts: int | None = None, cache_bits: int = 15, tol: float = 0, rel_tol: float = 0.0, engine: str = "histogram", init="fibers", seed: int = 42, density: float = 0.1, tie: str = "zero", persist: bool = True, reseed: bool = False) -> FactorResult:
    """Factors of rank ``rank`` by at most ``max_iter`` sweeps, from the best of ``n_starts`` starts after one sweep each.

    init: "fibers", "bernoulli" (of ``density``), or a list of factor triples. Stops when the error falls by no more than
    ``tol`` (or ``rel_tol`` of it). With the histogram engine all starts are swept in the same jobs. reseed: components that die out in the first sweep start anew from fibres, once.
    """
    options: dict = {"tie": tie}
    layouts = None
    if engine == "cached":
        parts = n_parts or t.df.sparkSession.sparkContext.defaultParallelism
        options |= {"parts": parts, "bits": cache_bits}
        if persist:
            layouts = {m: engine_layout(t, m, parts).persist() for m in (1, 2, 3)}
    keep = persist and not t.is_cached  # what the caller has persisted stays so
    own = t.persist() if keep else t
    try:
        best, error, starts = None, None, []
        sets = list(init if isinstance(init, list) else starting_sets(own, rank, n_starts, init, seed, density))
        if engine == "histogram" and len(sets) > 1:
            swept = first_sweeps(own, sets, rank, **options)
        else:
            held = (tuple(hold(f.select("idx", "mask"), n) for f, n in zip(factors, t.dims, strict=True)) for factors in sets)  # a start is read by several jobs, and made from all ones
            swept = (update_factors(own, factors, rank, engine, layouts, **options) for factors in held)
        for got, e in swept:
            starts.append(e)
            if error is None or e < error:
                best, error = got, e
        if reseed and (dead := empty_components(*best, rank)):
            best, error = _reseeded(own, best, dead, rank, engine, layouts, options, seed)
        result = FactorResult(best, [error], 1, False, starts)
        while result.iterations < max_iter and not result.converged:
            got, e = update_factors(own, result.factors, rank, engine, layouts, **options)
            result.converged = converged(result.errors[-1], e, tol, rel_tol)
            result.factors = got
            result.errors.append(e)
            result.iterations += 1
        return result
    finally:
        if keep:
            own.unpersist()
        for x in (layouts or {}).values():
            x.unpersist()


def _reseeded(t, factors, dead, rank, engine, layouts, options, seed):
    """One more sweep with dead components replaced by fibre starts."""
    fresh = init_fibers(t, rank, seed + 1)
    lost = sum(1 << r for r in dead)
    mixed = tuple(a.join(b.select("idx", F.col("mask").alias("new")), "idx").select("idx", a["mask"].bitwiseAND(F.lit(~lost).cast("long")).bitwiseOR(F.col("new").bitwiseAND(F.lit(lost).cast("long"))).alias("mask")) for a, b in zip(factors, fresh, strict=True))
    return update_factors(t, mixed, rank, engine, layouts, **options)


def members(result: FactorResult, dicts, rank: int) -> DataFrame:
    """(mode, idx, label, mask, components) of all indices that belong to some component."""
    out = None
    for mode, (m, d) in enumerate(zip(result.factors, dicts, strict=True), 1):
        part = m.join(d, "idx").filter("mask <> 0").select(F.lit(mode).alias("mode"), "idx", F.col("label").cast("string").alias("label"), "mask", F.expr(f"array_join(filter(sequence(0, {rank - 1}), r -> getbit(mask, r) = 1), ',')").alias("components"))
        out = part if out is None else out.unionByName(part)
    return out


def check_trace(t: BinaryTensor, result: FactorResult) -> bool:
    """The reported error is the measured one, and errors never rise."""
    return result.errors[-1] == reconstruction_error(t, *result.factors) and all(a >= b for a, b in zip(result.errors, result.errors[1:], strict=False))
