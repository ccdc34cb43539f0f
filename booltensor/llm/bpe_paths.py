"""Exact byte-pair segmentations of every prefix by dynamic programming over compatible token pairs.

If BPE splits a string into t1..tk, it splits the text of t1..tj into t1..tj. So the last token of a prefix decides the
rest, and a token t may follow a token s exactly if BPE splits the text of s and t together into s, t. That makes the
segmentation of all prefixes one left-to-right pass with a table of pairs, and long words share the work of their prefixes.
"""

from __future__ import annotations

END = "</w>"


class Memo(dict):
    """A dict that fills itself. It holds two generations of at most ``most`` entries; what the younger one asks the older for stays.

    Keys longer than ``longest`` are computed each time, so that memory is bounded whatever the keys are.
    """

    def __init__(self, fill, most: int, longest: int | None = None):
        super().__init__()
        self.fill, self.most, self.longest, self.old = fill, most, longest, {}

    def __missing__(self, key):
        if self.longest and len(key) > self.longest:
            return self.fill(key)
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        out = self.old.get(key)
        if out is None:
            out = self.fill(key)
        self[key] = out
        return out


class PairPaths:
    """Segmentations under a merge table.

    rank(a, b): priority of merging two neighbouring symbols (smaller first), or None. tokens: all token strings.
    end: mark that a word's last symbol carries (None: none).
    """

    def __init__(self, rank, tokens, end: str | None = None, most: int = 400_000):
        self.rank, self.tokens, self.end = rank, tokens, end
        self.longest = max((len(t.removesuffix(end)) if end else len(t)) for t in tokens)
        self.fits = Memo(self._fits, most)
        self.grown = Memo(self._edges, 200_000)
        self.ends, self.closing = self._ends(""), self._ends(end) if end else None

    def _ends(self, mark: str) -> Memo:
        """For up to four last letters the lengths, longest first, of the tokens (with ``mark`` behind them) that may end there; those beyond four are to be looked up."""
        longer: dict[str, set[int]] = {}
        for t in self.tokens:
            if t.endswith(mark) and (mark or not (self.end and t.endswith(self.end))) and len(t) - len(mark) > 4:
                longer.setdefault(t[: len(t) - len(mark)][-4:], set()).add(len(t) - len(mark))
        tokens = self.tokens
        return Memo(lambda last: (*sorted(longer.get(last, ()), reverse=True), *(m for m in range(len(last), 0, -1) if last[-m:] + mark in tokens)), 1 << 18)

    def symbols(self, token: str) -> list[str]:
        if self.end and token.endswith(self.end) and token != self.end:
            own = token[: -len(self.end)]
            return [*own[:-1], own[-1] + self.end]
        return list(token)

    def merged(self, s: list[str]) -> list[str]:
        """Plain BPE, the definition that the pair table rests on."""
        s = list(s)
        while len(s) > 1:
            best, at = None, -1
            for i in range(len(s) - 1):
                r = self.rank(s[i], s[i + 1])
                if r is not None and (best is None or r < best):
                    best, at = r, i
            if at < 0:
                break
            s[at : at + 2] = [s[at] + s[at + 1]]
        return s

    def _edges(self, token: str):
        """How a token's ends look while BPE makes it: for the right and the left end, (symbol, rank that made it, rank that takes it in), the token first; None if it isn't made, or not in the order of ranks."""
        s, born = self.symbols(token), []
        right, left = [(s[-1], -1)], [(s[0], -1)]
        while len(s) > 1:
            best, i = min(((r, i) for i in range(len(s) - 1) if (r := self.rank(s[i], s[i + 1])) is not None), default=(None, -1))
            if i < 0 or (born and best < born[-1]):
                return None
            born.append(best)
            s[i : i + 2] = [s[i] + s[i + 1]]
            if i == len(s) - 1:
                right.append((s[-1], best))
            if i == 0:
                left.append((s[0], best))
        return tuple([(x, r, taken) for (x, r), taken in zip(chain, [*(r for _, r in chain[1:]), float("inf")], strict=True)][::-1] for chain in (right, left))

    def _fits(self, pair: tuple) -> bool:
        """Whether BPE leaves two tokens as they are side by side.

        Until a merge goes over their border, each is made as it would be alone, in the order of ranks. Such a merge comes
        if it has a rank, and both of its symbols stand at the border at that rank; of equal ranks the left one goes first.
        """
        a, b = pair
        left = self.grown[b]
        if a is None:
            return left is not None
        right = self.grown[a]
        if left is None or right is None:
            return self.merged(self.symbols(a) + self.symbols(b)) == [a, b]
        rank = self.rank
        for x, made, taken in right[0]:
            for y, made_, taken_ in left[1]:
                r = rank(x, y)
                if r is not None:
                    when = max(r, made, made_)
                    if taken > when and taken_ >= when:
                        return False
        return True

    def lasts(self, word: str) -> list:
        """lasts[i]: the last token of the first i symbols, where none of them ends its word."""
        tokens, fits, ends, out = self.tokens, self.fits, self.ends, [None]
        for i in range(1, len(word) + 1):
            for m in ends[word[i - 4 : i] if i > 3 else word[:i]]:
                if m <= i and (token := word[i - m : i]) in tokens and fits[out[i - m], token]:
                    out.append(token)
                    break
            else:
                out.append(word[i - 1])  # a symbol outside the vocabulary stands alone
        return out

    def _final(self, word: str, lasts: list, i: int) -> int:
        """Letters of the last token of the first ``i`` letters, where they are a whole word."""
        tokens, fits = self.tokens, self.fits
        for m in self.closing[word[i - 4 : i] if i > 3 else word[:i]]:
            if m <= i and (token := word[i - m : i] + self.end) in tokens and fits[lasts[i - m], token]:
                return m
        return 1

    def counts(self, word: str) -> list[int]:
        """Tokens of every beginning of a word (of 0, 1 ... letters), each taken as a word of its own: one pass, nothing is split twice."""
        if not self.end:
            inside = [0]
            for i, last in enumerate(self.lasts(word)[1:], 1):
                inside.append(inside[i - len(last)] + 1)
            return inside
        tokens, fits, ends, closing, end = self.tokens, self.fits, self.ends, self.closing, self.end
        lasts, inside, out = [None], [0], [0]
        for i in range(1, len(word) + 1):
            key = word[i - 4 : i] if i > 3 else word[:i]
            for m in closing[key]:
                if m <= i and (token := word[i - m : i] + end) in tokens and fits[lasts[i - m], token]:
                    out.append(inside[i - m] + 1)
                    break
            else:
                out.append(inside[i - 1] + 1)
            for m in ends[key]:
                if m <= i and (token := word[i - m : i]) in tokens and fits[lasts[i - m], token]:
                    lasts.append(token)
                    inside.append(inside[i - m] + 1)
                    break
            else:
                lasts.append(word[i - 1])
                inside.append(inside[i - 1] + 1)
        return out

    def split(self, word: str) -> list[str]:
        """The tokens of a word, followed from its last one back through the prefixes."""
        if not word:
            return []
        at, out = len(word), []
        lasts = self.lasts(word[:-1] if self.end else word)
        if self.end:
            m = self._final(word, lasts, at)
            out.append(word[at - m :] + self.end)
            at -= m
        while at:
            out.append(lasts[at])
            at -= len(lasts[at])
        return out[::-1]
