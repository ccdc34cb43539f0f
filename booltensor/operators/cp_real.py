"""Ordinary CP factorisation over the reals, for comparison: least squares or non-negative multiplicative updates."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tensor import MODES, BinaryTensor


def cp_real(t: BinaryTensor, rank: int, iters: int = 10, seed: int = 1, nonneg: bool = False) -> tuple[list[np.ndarray], list[float]]:
    """(factors, fits): fit is 1 minus the relative residual, and never falls.

    Of the tensor only products with factor columns are taken, as one aggregate over its ones; the systems of rank x rank
    equations are solved on the driver, which holds the factors.
    """
    rng = np.random.default_rng(seed)
    f = [rng.random((n, rank)) for n in t.dims]
    ones = t.df.persist()
    norm2, fits = float(ones.count()), []
    for _ in range(iters):
        for m in range(3):
            a, b = (x for x in range(3) if x != m)
            mttkrp = _products(ones, m, a, b, f, t.dims[m], rank)
            gram = (f[a].T @ f[a]) * (f[b].T @ f[b])
            f[m] = f[m] * mttkrp / np.maximum(f[m] @ gram, 1e-12) if nonneg else np.linalg.lstsq(gram, mttkrp.T, rcond=None)[0].T
        whole = (f[0].T @ f[0]) * (f[1].T @ f[1]) * (f[2].T @ f[2])
        rest = norm2 - 2 * float((mttkrp * f[2]).sum()) + float(whole.sum())
        fits.append(1 - np.sqrt(max(rest, 0) / max(norm2, 1)))
    ones.unpersist()
    return f, fits


def _products(ones: DataFrame, m: int, a: int, b: int, f, n: int, rank: int) -> np.ndarray:
    spark = ones.sparkSession
    side = lambda x: spark.createDataFrame([(i, v) for i, v in enumerate(f[x].tolist())], f"{MODES[x]} long, v{x} array<double>")
    j = ones.join(side(a), MODES[a]).join(side(b), MODES[b])
    sums = [F.sum(F.col(f"v{a}")[r] * F.col(f"v{b}")[r]).alias(f"s{r}") for r in range(rank)]
    got = j.groupBy(MODES[m]).agg(*sums).toPandas()
    out = np.zeros((n, rank))
    out[got[MODES[m]].to_numpy()] = got[[f"s{r}" for r in range(rank)]].to_numpy()
    return out
