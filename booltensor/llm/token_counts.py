"""Exact token counts at every prefix of a text, by prefix dynamic programming."""

from __future__ import annotations

import functools
import json
import unicodedata

import numpy as np
import zstandard
from pyspark.sql import DataFrame

from .bpe_paths import END, Memo, PairPaths
from .common import docs_of, map_rows


def byte_letters() -> list[str]:
    """The printable letter for each byte in byte-level vocabularies: printable Latin-1 bytes stand for themselves, the others follow from U+0100."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    other = iter(range(0x100, 0x200))
    return [chr(b) if b in plain else chr(next(other)) for b in range(256)]


class PrefixCounter:
    """Counts of a word-end BPE tokenizer file (normaliser: NFC, white space to one space, lower case by code point).

    A text's stream is its normalised form, in which special strings stand as they are: they count one token each and
    separate what stands around them, as the library has it. Counts are exact for every prefix of the stream.
    """

    def __init__(self, path: str, most: int = 400_000):
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        ranks = {tuple(m if isinstance(m, list) else m.split(" ")): i for i, m in enumerate(model["merges"])}
        self.paths = PairPaths(lambda a, b: ranks.get((a, b)), model["vocab"], END, most)
        self.words = regex.compile(next(x["pattern"]["Regex"] for x in spec["pre_tokenizer"]["pretokenizers"] if x["type"] == "Split"))
        marks = sorted((t["content"] for t in spec["added_tokens"]), key=len, reverse=True)
        self.special = regex.compile("(" + "|".join(map(regex.escape, marks)) + ")") if marks else None
        self.marks = marks
        self.letters = byte_letters()
        self.known = Memo(self._word, most // 2, 64)
        self.pieces = Memo(self._piece, most // 2, 64)

    def _word(self, word: str) -> list[int]:
        """Tokens of every beginning of a word, by code points."""
        if word[0] == "'" and word[1:].isalpha():  # a clitic, whose beginnings are cut into several words
            return [0, *(sum(self._word(w)[-1] for w in self.words.findall(word[:i])) for i in range(1, len(word))), self.paths.counts(word)[-1]]
        if word.isascii():
            return self.paths.counts(word)
        spelled, ends = [], [0]
        for c in word:
            own = c.encode("utf-8", "replace")
            spelled += [self.letters[b] for b in own]
            ends.append(len(spelled))
        counts = self.paths.counts("".join(spelled))
        return [counts[i] for i in ends]

    def _piece(self, piece: str) -> bytes:
        """Tokens of every beginning of what stands between two spaces, which no word reaches over, as 32-bit integers."""
        if piece.isalpha():
            return np.array(self.known[piece], "<i4").tobytes()
        out = [0]
        for m in self.words.finditer(piece):
            before = out[-1]
            if len(out) <= m.start():
                out += [before] * (m.start() + 1 - len(out))
            out += [before + n for n in self.known[m[0]][1:]] if before else self.known[m[0]][1:]
        out += [out[-1]] * (len(piece) + 1 - len(out))
        return np.array(out, "<i4").tobytes()

    @staticmethod
    def normal(text: str) -> str:
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")  # lower() would look at what follows the letter
        return text.lower()

    def stream(self, text: str) -> str:
        """The text that prefixes are taken of."""
        if not any(m in text for m in self.marks):
            return self.normal(text)
        return "".join(p if n % 2 else self.normal(p) for n, p in enumerate(self.special.split(text)))

    def _plain(self, norm: str) -> np.ndarray:
        """Counts at every prefix of a normalised text without special strings: the tables of its pieces, each raised by those before."""
        pieces = norm.split(" ")
        counts = np.frombuffer(b"".join(map(self.pieces.__getitem__, pieces)), "<i4")
        if len(pieces) == 1:
            return counts
        size = np.fromiter(map(len, pieces), np.int64, len(pieces)) + 1
        own = counts[np.cumsum(size) - 1]
        return counts + np.repeat(np.cumsum(own, dtype=np.int32) - own, size)

    def prefix_counts(self, text: str) -> np.ndarray:
        """counts[i]: tokens of the first i code points of the stream, for i from 0 to its length."""
        if not any(m in text for m in self.marks):
            return self._plain(self.normal(text))
        parts = self.special.split(text)
        out, before = [], 0
        for part, mark in zip(parts[::2], [*parts[1::2], ""], strict=True):
            norm = self.normal(part)
            counts = self._plain(norm + mark)  # the beginnings of a special string are ordinary text
            out.append(before + counts[: len(norm) + len(mark)])
            before += int(counts[len(norm)]) + (1 if mark else 0)
        return np.concatenate([*out, [before]]).astype(np.int32)

    def count(self, text: str) -> int:
        """Tokens of the whole text."""
        return int(self.prefix_counts(text)[-1])

    def longest_within(self, text: str, budget: int) -> int:
        """Code points of the longest prefix of the stream that takes at most ``budget`` tokens."""
        return longest_within(self.prefix_counts(text), budget)


def longest_within(counts: np.ndarray, budget: int) -> int:
    """Last place where the count is within the budget; inside words counts can fall as they go on, so places before it may not be."""
    return int(np.flatnonzero(counts <= budget)[-1]) if budget >= 0 else 0


def packed(counts: np.ndarray) -> bytes:
    """Counts at every prefix as compressed steps of 16 bits (a step is bounded by the longest token or special string)."""
    return zstandard.ZstdCompressor(3).compress(np.diff(counts).astype("<i2").tobytes())


def unpacked(table: bytes | None) -> np.ndarray:
    steps = np.frombuffer(zstandard.ZstdDecompressor().decompress(table), "<i2") if table else np.zeros(0, "<i2")
    return np.concatenate([[0], np.cumsum(steps, dtype=np.int64)])


@functools.lru_cache(maxsize=2)
def counter(path: str) -> PrefixCounter:
    """One counter a worker process."""
    return PrefixCounter(path)


def token_counts(docs: DataFrame, path: str, limit: int = 2048) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit, fits): the count at the last prefix of every whole text, and the code points of its stream within ``limit`` tokens.

    Both are read off the text's table of counts at every prefix. Null texts are empty (0 bytes, 0 tokens); repeated
    doc_ids give repeated rows; an empty table gives none; other columns are not read.
    """

    def make():
        c = counter(path)

        def fn(ids, texts):
            size = [len(t) if t.isascii() else len(t.encode("utf-8", "replace")) for t in texts]
            total, fits = [], []
            for t in texts:
                counts = c.prefix_counts(t)
                total.append(int(counts[-1]))
                fits.append(len(counts) - 1 if total[-1] <= limit else longest_within(counts, limit))
            return ids, size, total, [n > limit for n in total], fits

        return fn

    return map_rows(docs_of(docs), make, "doc_id long,n_bytes long,n_tokens long,over_limit boolean,fits long")


def prefix_tables(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, n_chars, n_tokens, counts): of every text the exact count at every prefix of its stream, packed, to answer any later question.

    n_chars is the stream's length. Null texts are empty; repeated rows stay; an empty table gives none.
    """

    def make():
        c = counter(path)

        def fn(ids, texts):
            tables = [c.prefix_counts(t) for t in texts]
            return ids, [len(t) - 1 for t in tables], [int(t[-1]) for t in tables], [packed(t) for t in tables]

        return fn

    return map_rows(docs_of(docs), make, "doc_id long,n_chars long,n_tokens long,counts binary")


def within_budget(tables: DataFrame, budget: int) -> DataFrame:
    """(doc_id, n_tokens, keep_chars): the longest prefix of each stream within ``budget`` and its count, from the stored tables only.

    A negative budget keeps nothing, as 0 does; null tables count as empty texts.
    """

    def make():
        def fn(ids, tables):
            counts = [unpacked(t) for t in tables]
            keep = [longest_within(c, budget) for c in counts]
            return ids, [int(c[k]) for c, k in zip(counts, keep, strict=True)], keep

        return fn

    return map_rows(tables.select("doc_id", "counts"), make, "doc_id long,n_tokens long,keep_chars long")


def counts_at(tables: DataFrame, at: str) -> DataFrame:
    """(doc_id, at, n_tokens): tokens of the first ``at`` (a column) code points of each stream, from the stored tables only; null where there is no such prefix."""

    def make():
        def fn(ids, tables, places):
            counts = [unpacked(t) for t in tables]
            return ids, places, [int(c[p]) if p is not None and 0 <= p < len(c) else None for c, p in zip(counts, places, strict=True)]

        return fn

    return map_rows(tables.selectExpr("doc_id", "counts", f"CAST(`{at}` AS BIGINT) AS at"), make, "doc_id long,at long,n_tokens long")


def op3_query(spark, sf_dir: str) -> DataFrame:
    """token_counts of ``documents`` with a limit of 2048 tokens; see there for nulls and repeated rows."""
    from booltensor import _tokenizer_assets

    from .common import table

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), 2048)
