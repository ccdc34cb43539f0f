"""Finite-state transducers over the tropical semiring: rewriting rules, lexicons, composition with an input, shortest paths."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np

INF = float("inf")


class Trie:
    """States and labelled arcs of a set of strings; state 0 is the start, ``final`` has what each accepting state writes."""

    def __init__(self, strings: dict[str, object]):
        self.arcs: list[dict[str, int]] = [{}]
        self.final: dict[int, object] = {}
        for s, out in strings.items():
            at = 0
            for c in s:
                if c not in self.arcs[at]:
                    self.arcs[at][c] = len(self.arcs)
                    self.arcs.append({})
                at = self.arcs[at][c]
            self.final[at] = out

    def matches(self, text: str, start: int) -> Iterator[tuple[int, object]]:
        """(end, output) of every string that stands at ``start``, shortest first."""
        at, arcs, final = 0, self.arcs, self.final
        for i in range(start, len(text)):
            at = arcs[at].get(text[i], -1)
            if at < 0:
                return
            if at in final:
                yield i + 1, final[at]


class Rewriter:
    """A transducer that rewrites the longest source at each place, from left to right; other letters pass. ``keep``: strings that pass as they are before any rule."""

    def __init__(self, rules: dict[str, str], keep: Iterable[str] = ()):
        self.rules, self.keep = Trie(rules), Trie({k: k for k in keep})
        self.firsts = {s[0] for s in (*rules, *keep)}

    def pieces(self, text: str) -> Iterator[str]:
        """Outputs, one for each step."""
        i, n = 0, len(text)
        while i < n:
            if text[i] not in self.firsts:
                yield text[i]
                i += 1
                continue
            found = None
            for trie in (self.keep, self.rules):
                for found in trie.matches(text, i):
                    pass
                if found:
                    break
            i, out = found or (i + 1, text[i])
            yield out

    def apply(self, text: str) -> str:
        return text if self.firsts.isdisjoint(text) else "".join(self.pieces(text))


def charsmap_rules(blob: bytes) -> dict[str, str]:
    """Rewriting rules of a model file's compiled map: the size of a double-array trie, its units, then the outputs, each ended by a zero byte."""
    if not blob:
        return {}
    size = int.from_bytes(blob[:4], "little")
    units, outs = np.frombuffer(blob, "<u4", size // 4, 4).astype(np.int64), blob[4 + size :]
    step = lambda u: (u >> 10) << ((u & (1 << 9)) >> 6)
    every, rules, todo = np.arange(1, 256), {}, [(step(int(units[0])), b"")]
    while todo:
        at, key = todo.pop()
        places = at ^ every
        hit = every[(places < len(units)) & ((units[np.minimum(places, len(units) - 1)] & 0x800000FF) == every)]
        for c in hit.tolist():
            unit = int(units[at ^ c])
            below = (at ^ c) ^ step(unit)
            if unit >> 8 & 1:
                value = int(units[below]) & 0x7FFFFFFF
                rules[(key + bytes([c])).decode()] = outs[value : outs.index(b"\0", value)].decode()
            todo.append((below, key + bytes([c])))
    return rules


Arc = tuple[object, object, object, float]  # from, to, output, weight


def tropical_path(arcs: Iterable[Arc], start: object, ends: Callable[[object], bool]) -> tuple[float, list]:
    """(weight, outputs) of the least path: weights add along it, and the minimum is taken over paths. Arcs come in an order in which every state is left after all arcs into it."""
    best: dict[object, tuple[float, object, object]] = {start: (0.0, None, None)}
    for a, b, out, w in arcs:
        if a in best and best[a][0] + w < best.get(b, (INF,))[0]:
            best[b] = (best[a][0] + w, a, out)
    weight, at = min(((v[0], s) for s, v in best.items() if ends(s)), key=lambda x: x[0], default=(INF, None))
    path = []
    while at is not None and at != start:
        _, before, out = best[at]
        path.append(out)
        at = before
    return weight, path[::-1]
