"""Many small factorisations at once: each row of a settings table is one run in one task.

The accuracy experiments repeat tiny tensors (10^4 ones) over settings, seeds and starts. Distributing each of them would
cost thousands of jobs of milliseconds, so here the unit of distribution is the run; inside it works the same histogram
update as in engines, on arrays.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .engines import Greedy

ROLES = {0: (2, 1), 1: (2, 0), 2: (1, 0)}


def planted(n: int, rank: int, p: float, rng: np.random.Generator) -> np.ndarray:
    """Cube of the OR of ``rank`` random blocks."""
    a, b, c = (rng.random((n, rank)) < p for _ in range(3))
    return np.einsum("ir,jr,kr->ijk", a.astype(np.int32), b.astype(np.int32), c.astype(np.int32)) > 0


def with_noise(x: np.ndarray, add: float, delete: float, rng: np.random.Generator) -> np.ndarray:
    """Both shares are of the noise-free ones."""
    out, flat = x.copy().reshape(-1), x.reshape(-1)
    ones, zeros = np.flatnonzero(flat), np.flatnonzero(~flat)
    out[rng.choice(zeros, min(round(add * len(ones)), len(zeros)), replace=False)] = True
    out[rng.choice(ones, round(delete * len(ones)), replace=False)] = False
    return out.reshape(x.shape)


def sweep(ones: np.ndarray, factors: list[np.ndarray], rank: int) -> int:
    """Update the three factors in place; the error after it."""
    error = 0
    for mode in range(3):
        s, f = ROLES[mode]
        g, cells = np.unique(factors[s][:, None] & factors[f][None, :], return_counts=True)
        decide = Greedy(g, cells, rank, "zero").decide
        row, key = ones[:, mode], factors[s][ones[:, s]] & factors[f][ones[:, f]]
        order = np.lexsort((key, row))
        row, key = row[order], key[order]
        edges = np.searchsorted(row, np.arange(len(factors[mode]) + 1))
        error = 0
        for i in range(len(factors[mode])):
            gg, nn = np.unique(key[edges[i] : edges[i + 1]], return_counts=True)
            factors[mode][i], e = decide(int(factors[mode][i]), gg, nn)
            error += e
    return error


def fiber_start(ones: np.ndarray, dims, rank: int, rng: np.random.Generator) -> list[np.ndarray]:
    out = [np.zeros(n, np.int64) for n in dims]
    for r, seed in enumerate(ones[rng.choice(len(ones), min(rank, len(ones)), replace=False)]):
        for m in range(3):
            a, b = (x for x in range(3) if x != m)
            out[m][ones[(ones[:, a] == seed[a]) & (ones[:, b] == seed[b]), m]] |= 1 << r
    return out


def factorize_array(x: np.ndarray, rank: int, iters: int, starts: int, rng: np.random.Generator) -> tuple[list[np.ndarray], int]:
    ones, best, error = np.argwhere(x), None, None
    for _ in range(starts):
        f = fiber_start(ones, x.shape, rank, rng)
        e = sweep(ones, f, rank)
        if error is None or e < error:
            best, error = f, e
    for _ in range(iters - 1):
        e = sweep(ones, best, rank)
        if e >= error:
            break
        error = e
    return best, error


def walk_array(x: np.ndarray, rank: int, rng: np.random.Generator, length: int = 5, threshold: float = 0.85, side: int = 4, starts: int = 200, restarts: int = 8, merge: float | None = None) -> int:
    """Error of the dense blocks found by short random walks over ones that share two indices; merged while the density allows if ``merge`` is given."""
    ones, free, blocks = np.argwhere(x), x.copy(), []
    for s in ones[rng.choice(len(ones), min(starts, len(ones)), replace=False)]:
        if not free[tuple(s)]:
            continue
        seen = [np.zeros(n, int) for n in x.shape]
        for _ in range(restarts):
            at = s.copy()
            for _ in range(length):
                m = rng.integers(3)
                line = [at[0], at[1], at[2]]
                line[m] = slice(None)
                at[m] = rng.choice(np.flatnonzero(x[tuple(line)]))
                for k in range(3):
                    seen[k][at[k]] += 1
        sets = [np.flatnonzero(v >= 2) for v in seen]
        for m in range(3):
            sub = x[np.ix_(*(v if k != m else np.arange(x.shape[m]) for k, v in enumerate(sets)))]
            if sub.size:
                sets[m] = np.flatnonzero(sub.mean(axis=tuple(k for k in range(3) if k != m)) >= threshold)
        if min(map(len, sets)) >= side and x[np.ix_(*sets)].mean() >= threshold:
            blocks.append(sets)
            free[np.ix_(*sets)] = False
    while merge is not None:
        best = None
        for a in range(len(blocks)):
            for b in range(a + 1, len(blocks)):
                if all(np.intersect1d(u, v).size for u, v in zip(blocks[a], blocks[b], strict=True)):
                    u = [np.union1d(p, q) for p, q in zip(blocks[a], blocks[b], strict=True)]
                    d = x[np.ix_(*u)].mean()
                    if d >= merge and (best is None or d > best[0]):
                        best = (d, a, b, u)
        if best is None:
            break
        _, a, b, u = best
        blocks = [v for k, v in enumerate(blocks) if k not in (a, b)] + [u]
    blocks.sort(key=lambda v: -int(x[np.ix_(*v)].sum()))
    rec = np.zeros_like(x)
    for v in blocks[:rank]:
        rec[np.ix_(*v)] = True
    return int((rec != x).sum())


def accuracy(spark: SparkSession, settings: list[dict], n: int, starts: int, iters: int, seeds: int) -> DataFrame:
    """(name, value, method, error): mean over seeds of the differing cells of each method, for settings with density, rank, add and delete."""
    rows = [(s["name"], float(s["value"]), s["density"], s["rank"], s["add"], s["delete"], seed) for s in settings for seed in range(seeds)]
    table = spark.createDataFrame(rows, "name string, value double, density double, rank int, add double, delete double, seed int").repartition(len(rows), "name", "value", "seed")

    def run(frames):
        for frame in frames:
            for s in frame.itertuples():
                rng = np.random.default_rng([s.seed, int(s.value * 1000)])
                x = with_noise(planted(n, s.rank, s.density, rng), s.add, s.delete, rng)
                cut = 1 - (s.delete + 0.05)
                got = {"ours": factorize_array(x, s.rank, iters, starts, rng)[1], "walk": walk_array(x, s.rank, np.random.default_rng(s.seed), threshold=cut), "walk merged": walk_array(x, s.rank, np.random.default_rng(s.seed), threshold=cut, merge=cut)}
                yield pd.DataFrame([(s.name, s.value, k, int(e), int(x.sum())) for k, e in got.items()], columns=["name", "value", "method", "error", "ones"])

    out = table.mapInPandas(run, "name string, value double, method string, error long, ones long")
    return out.groupBy("name", "value", "method").agg(F.round(F.avg("error"), 3).alias("error"), F.round(F.avg("ones"), 3).alias("ones"))
