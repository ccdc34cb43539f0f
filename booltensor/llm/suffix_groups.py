"""Linear suffix sorting by groups of Lyndon prefixes."""

from __future__ import annotations

import numpy as np


def suffix_order(codes: np.ndarray) -> np.ndarray:
    """Starts of the suffixes of ``codes`` (integers) in lexicographic order; an end counts as smaller than any code.

    First phase: suffixes begin grouped by their first code. Groups are taken from the largest down; each suffix of a
    group points to the nearest suffix before it in a smaller group. The suffixes pointed to leave their groups for new
    ones next to them, the further up the more pointers they got. In the end a group holds the suffixes with one Lyndon
    prefix. Second phase: from the smallest suffix on, what stands before it, and then along the pointers, goes to the
    next free place of its group. Nothing is renamed, and there is no recursion.
    """
    n = len(codes)
    if not n:
        return np.zeros(0, np.int64)
    sa_ = np.argsort(codes, kind="stable")
    ranked = codes[sa_]
    starts = np.flatnonzero(np.concatenate([[True], ranked[1:] != ranked[:-1]]))
    size_ = np.diff(np.concatenate([starts, [n]]))
    group_ = np.empty(n, np.int64)
    group_[sa_] = np.repeat(starts, size_)
    place_ = np.empty(n, np.int64)
    place_[sa_] = np.arange(n)
    sa, group, place, prev = sa_.tolist(), group_.tolist(), place_.tolist(), [-1] * n
    size = dict(zip(starts.tolist(), size_.tolist(), strict=True))

    end = n
    while end > 0:
        g = group[sa[end - 1]]
        if end - g == 1:
            i = sa[g]
            p = i - 1
            while p >= 0 and group[p] >= g:
                p = prev[p]
            prev[i] = p
            moved = ((p,),) if p >= 0 else ()
        else:
            times: dict[int, int] = {}
            for i in sorted(sa[g:end]):
                p = i - 1
                while p >= 0 and group[p] >= g:
                    p = prev[p]
                prev[i] = p
                if p >= 0:
                    times[p] = times.get(p, 0) + 1
            if not times:
                moved = ()
            elif len(times) == 1:
                moved = (tuple(times),)
            else:
                by: dict[int, list[int]] = {}
                for p, k in times.items():
                    by.setdefault(k, []).append(p)
                moved = [by[k] for k in sorted(by, reverse=True)]
        end = g
        for ps in moved:
            taken: dict[int, int] = {}
            for p in ps:  # to the end of its group
                old = group[p]
                k = taken[old] = taken.get(old, 0) + 1
                last = old + size[old] - k
                q, at = sa[last], place[p]
                sa[at], sa[last] = q, p
                place[q], place[p] = at, last
            for old, k in taken.items():
                rest = size[old] - k
                if rest:
                    size[old] = rest
                    size[old + rest] = k
                    for p in sa[old + rest : old + rest + k]:
                        group[p] = old + rest

    free = {g: g for g in size}
    out = [-1] * n
    done = bytearray(n)
    j = n - 1  # the end stands before all suffixes
    while j >= 0 and not done[j]:
        done[j] = 1
        out[free[group[j]]] = j
        free[group[j]] += 1
        j = prev[j]
    for i in range(n):
        j = out[i] - 1
        while j >= 0 and not done[j]:
            done[j] = 1
            g = group[j]
            out[free[g]] = j
            free[g] += 1
            j = prev[j]
    return np.array(out, np.int64)
