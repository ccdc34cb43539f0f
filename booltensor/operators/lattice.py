"""Sums over sub- and supersets of component masks, for all masks of a rank at once: R passes over 2^R numbers."""

from __future__ import annotations

import numpy as np

DENSE_RANK = 20  # ranks up to which an array over all masks (8 MB) is made


def dense(masks: np.ndarray, values: np.ndarray, rank: int) -> np.ndarray:
    """values by mask, summed where a mask repeats, as an array over all 2^rank masks."""
    out = np.zeros(1 << rank, np.int64)
    np.add.at(out, masks, values)
    return out


def subset_sums(x: np.ndarray) -> np.ndarray:
    """out[m]: the sum of x over all masks inside m."""
    out = x.copy()
    for b in range(len(x).bit_length() - 1):
        v = out.reshape(-1, 2, 1 << b)
        v[:, 1] += v[:, 0]
    return out


def superset_sums(x: np.ndarray) -> np.ndarray:
    """out[m]: the sum of x over all masks that m is inside of."""
    out = x.copy()
    for b in range(len(x).bit_length() - 1):
        v = out.reshape(-1, 2, 1 << b)
        v[:, 0] += v[:, 1]
    return out


def and_convolution(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """out[g]: the sum of x[a]·y[b] over all a & b = g; superset sums turn it into a product, which is then undone."""
    out = superset_sums(x) * superset_sums(y)
    for b in range(len(out).bit_length() - 1):
        v = out.reshape(-1, 2, 1 << b)
        v[:, 0] -= v[:, 1]
    return out


def common_masks(a: tuple, b: tuple, rank: int, most_pairs: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """(g, cells) from two histograms (masks, counts): by pairs of different masks while they are few, else by and_convolution. The result is the same."""
    if len(a[0]) * len(b[0]) <= most_pairs or rank > DENSE_RANK:
        g, inv = np.unique((a[0][:, None] & b[0][None, :]).reshape(-1), return_inverse=True)
        cells = np.zeros(len(g), np.int64)
        np.add.at(cells, inv, (a[1][:, None] * b[1][None, :]).reshape(-1))
        return g, cells
    both = and_convolution(dense(*a, rank), dense(*b, rank))
    g = np.flatnonzero(both)
    return g, both[g]
