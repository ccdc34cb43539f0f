"""Benchmark decontamination by typed templates: numbers, names and units become placeholders, windows are hash-joined, slots checked."""

from __future__ import annotations

import re
from dataclasses import dataclass
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe_paths import Memo
from .common import docs_of, map_filter, map_rows

TOKEN = re.compile(r"\d+(?:[.,:/]\d+)*|[^\W\d_]+|[.!?\n]")
NUMBER, UNIT, NAME, END = -1, -2, -3, -4  # codes of the placeholders, and of a sentence's end
CAPITAL = 1 << 40  # added to the code of a word that begins with a capital
PLACES = 4  # number of the codes below 0
#: Fixed word list: units and number words that count as such.
UNITS = frozenset("km m cm mm mi mile miles foot feet ft inch inches yard yards kg g mg lb lbs pound pounds ounce ounces ton tons l ml liter liters litre litres gallon gallons second seconds minute minutes hour hours day days week weeks month months year years dollar dollars euro euros cent cents usd eur percent degree degrees".split())
NUMBERS = frozenset("zero two three four five six seven eight nine ten eleven twelve twenty thirty forty fifty sixty seventy eighty ninety hundred thousand million".split())


@dataclass(frozen=True)
class Rules:
    """window: words of a template window. literal: least share of a window's words that are no placeholders.
    cover: share of an item's words under matching windows, or run: so many of them side by side, from which a document holds the item.
    units, numbers: lower-case words that count as such; the defaults are English.
    """

    window: int = 8
    literal: float = 0.5
    cover: float = 0.5
    run: int = 13
    units: frozenset = UNITS
    numbers: frozenset = NUMBERS


def titled(word: str) -> bool:
    """A capital and then other than capitals; words in capitals only, and single letters, are read as lower case."""
    return word[0].isupper() and not word.isupper()


@dataclass(frozen=True)
class Vocabulary:
    """Numbers (from 1, alphabetically) of the words of a whole benchmark, whatever blocks it is searched in.

    known: words in lower case that are not names only; exact: all words and numbers in lower case.
    """

    known: dict
    exact: dict

    @staticmethod
    def of(benchmark: DataFrame) -> Vocabulary:
        """Learned in Spark from all texts; a row for each distinct word is gathered."""

        def run(batches):
            for b in batches:
                found: dict[str, list[bool]] = {}
                for text in b.column(0).to_pylist():
                    before = None
                    for w in TOKEN.findall(text):
                        if w[0].isalnum():
                            low, capital = w.lower(), w[0].isalpha() and titled(w)
                            own = found.setdefault(low, [False, False])
                            own[0] |= not capital
                            own[1] |= capital and before not in (None, ".", "!", "?", "\n")
                        before = w
                yield pa.RecordBatch.from_arrays([pa.array(list(found), pa.string()), *(pa.array([f[k] for f in found.values()], pa.bool_()) for k in (0, 1))], names=["word", "plain", "name"])

        rows = benchmark.filter("text IS NOT NULL").select("text").mapInArrow(run, "word string,plain boolean,name boolean")
        rows = rows.groupBy("word").agg(F.max("plain").alias("plain"), F.max("name").alias("name")).toArrow().to_pylist()
        every = sorted(r["word"] for r in rows)
        names = {r["word"] for r in rows if r["name"] and not r["plain"]}
        return Vocabulary({w: k for k, w in enumerate((w for w in every if w[0].isalpha() and w not in names), 1)}, {w: k for k, w in enumerate(every, 1)})


def word_code(word: str, known: dict[str, int], rules: Rules) -> int:
    """Placeholder, or the known number of the lower-case word (0: no benchmark has it), with a mark for a capital."""
    if word[0].isdigit():
        return NUMBER
    if not word[0].isalpha():
        return END
    low = word.lower()
    if low in rules.units:
        return UNIT
    if low in rules.numbers:
        return NUMBER
    return known.get(low, 0) + (CAPITAL if titled(word) else 0)


def template(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(template, places): a word with a capital that begins no sentence, or that the benchmark never has but as a name, is a name; places index the tokens that stay."""
    ends = codes == END
    begins = np.concatenate([[True], ends[:-1]])
    out = np.where(codes >= CAPITAL, np.where(begins & (codes > CAPITAL), codes - CAPITAL, NAME), codes)
    places = np.flatnonzero(~ends)
    return out[places], places


def window_keys(t: np.ndarray, n: int, first: np.ndarray | None = None) -> np.ndarray:
    """Key of the ``n`` template words from each place on; ``first`` has other readings of the words that begin a window."""
    h = np.zeros(len(t) - n + 1, np.uint64)
    u, v = (x.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) for x in (t, t if first is None else first))
    for k in range(n):
        h = (h ^ (h >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93) + (v if k == 0 else u)[k : len(u) - n + 1 + k]
    return h


def unpacked(p: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(word codes, exact numbers of the lower-case words) of what TemplateIndex.packed gives."""
    return (p & 0xFFFFFFFF) - PLACES + np.where(p >> 32 & 1, CAPITAL, 0), p >> 33


def indexed(found: dict[int, dict[int, list]]) -> dict[int, tuple[np.ndarray, dict[int, list]]]:
    """Sorted keys of the windows of each length, with the windows."""
    return {n: (np.array(sorted(d), np.uint64), d) for n, d in found.items()}


def looked_up(windows: dict, t: np.ndarray, first: np.ndarray | None = None):
    """(item, start in the item, place in ``t``, length) of the windows of ``t`` whose keys an item has; to be verified."""
    gaps = np.concatenate([[0], np.cumsum(t == 0)])
    for n, (keys, by_key) in windows.items():
        if len(t) < n:
            continue
        at = np.flatnonzero(gaps[n:] == gaps[:-n])  # windows of words that the benchmark has
        if first is not None:
            at = at[first[at] != t[at]]
        if not len(at):
            continue
        h = window_keys(t, n, first)[at]
        k = np.searchsorted(keys, h)
        for j in np.flatnonzero(keys[np.minimum(k, len(keys) - 1)] == h).tolist():
            for item, start in by_key[int(h[j])]:
                yield item, start, int(at[j]), n


class TemplateIndex:
    """Windows of a block of benchmark items by key, as templates and as exact words in lower case, with what it takes to verify them."""

    def __init__(self, items: list[tuple[int, str]], rules: Rules, words: Vocabulary):
        """items: (item_id, text); several texts of one id are entries of their own, whose results are those of the id."""
        self.rules, self.known, self.exact_known = rules, words.known, words.exact
        self.ids = [i for i, _ in items]
        self.items: dict[int, tuple[np.ndarray, list[str], np.ndarray]] = {}
        found: dict[int, dict[int, list]] = {}
        exact: dict[int, dict[int, list]] = {}
        for i, ts in enumerate(TOKEN.findall(t) for _, t in items):
            if not ts:
                continue
            codes, words_ = unpacked(np.array([self.packed(w) for w in ts], np.int64))
            t, places = template(codes)
            n = min(rules.window, len(t))
            if not n:
                continue
            e = words_[places]
            self.items[i] = (t, [ts[p] for p in places], e)
            for at, key in enumerate(window_keys(e, n).tolist()):
                exact.setdefault(n, {}).setdefault(key, []).append((i, at))
            if n < rules.window // 2:
                continue
            for at, key in enumerate(window_keys(t, n).tolist()):
                if (t[at : at + n] > 0).sum() >= rules.literal * n:
                    found.setdefault(n, {}).setdefault(key, []).append((i, at))
        self.windows, self.exact = indexed(found), indexed(exact)

    def packed(self, word: str) -> int:
        """word_code and the exact number of the lower-case word (0: no benchmark has it) in one number."""
        code = word_code(word, self.known, self.rules)
        capital = code >= CAPITAL
        return (self.exact_known.get(word.lower(), 0) << 33) + (capital << 32) + code - capital * CAPITAL + PLACES

    def matches(self, text: str, code: Memo) -> list[tuple[int, float]]:
        """(item_id, covered share) of the items that ``text`` holds, each id once."""
        tokens = TOKEN.findall(text)
        if not tokens:
            return []
        codes, words = unpacked(np.fromiter(map(code.__getitem__, tokens), np.int64, len(tokens)))
        t, places = template(codes)
        e = words[places]
        hits: dict[tuple[int, int], list[tuple[int, int]]] = {}
        verbatim: dict[int, list[tuple[int, int]]] = {}
        for item, start, at, n in looked_up(self.windows, t):
            if (self.items[item][0][start : start + n] == t[at : at + n]).all():
                hits.setdefault((item, at - start), []).append((start, n))
        plain = np.where((t == NAME) & (codes[places] > CAPITAL), codes[places] - CAPITAL, t)  # an item pasted inside a sentence
        for item, start, at, n in looked_up(self.windows, t, plain):
            own = self.items[item][0]
            if start == 0 and own[0] == plain[at] and (own[1:n] == t[at + 1 : at + n]).all():
                hits.setdefault((item, at), []).append((start, n))
        for item, start, at, n in looked_up(self.exact, e):
            if (self.items[item][2][start : start + n] == e[at : at + n]).all():
                verbatim.setdefault(item, []).append((start, n))
        covered: dict[int, np.ndarray] = {}
        for (item, shift), starts in hits.items():
            own, values, _ = self.items[item]
            mark = np.zeros(len(own), bool)
            for start, n in starts:
                mark[start : start + n] = True
            if self._consistent(own, values, mark, [tokens[p] for p in places[np.flatnonzero(mark) + shift].tolist()]):
                covered[item] = covered.get(item, False) | mark
        for item, starts in verbatim.items():
            mark = covered.setdefault(item, np.zeros(len(self.items[item][0]), bool))
            for start, n in starts:
                mark[start : start + n] = True
        out: dict[int, float] = {}
        for item, mark in covered.items():
            edges = np.flatnonzero(np.diff(np.concatenate([[0], mark.view(np.int8), [0]])))
            if mark.mean() >= self.rules.cover or (edges[1::2] - edges[::2]).max() >= self.rules.run:
                out[self.ids[item]] = max(out.get(self.ids[item], 0.0), float(mark.mean()))
        return list(out.items())

    @staticmethod
    def _consistent(own: np.ndarray, values: list[str], mark: np.ndarray, said: list[str]) -> bool:
        """One filling for each slot value: wherever the item repeats a number, name or unit, the text repeats its own."""
        filled: dict[tuple[int, str], str] = {}
        for p, word in zip(np.flatnonzero(mark).tolist(), said, strict=True):
            if own[p] < 0 and filled.setdefault((int(own[p]), values[p]), word) != word:
                return False
        return True


def contaminated(docs: DataFrame, benchmark: DataFrame, rules: Rules = Rules(), block: int = 20_000) -> DataFrame:  # noqa: B008
    """(doc_id, contaminated, n_items, best_item, coverage) for every row of ``docs``.

    The benchmark is a query set. Its words are learned from all of it; then it is read in blocks of at most ``block``
    texts, and each block's windows (bounded by the block) are the broadcast side of a hash join with the windows of all
    documents, in one narrow pass for each block. Every row carries what it matched from pass to pass, so the size of the blocks
    changes no result, rows that repeat stay rows of their own, and rows without a doc_id too. A document is contaminated
    if it holds an item by ``rules``; best_item is the item with the largest share (ties: the smallest id), null and 0.0 if
    none. Windows match as templates, or word for word in lower case whatever they consist of. Null texts are empty and match
    nothing; shorter items than a window count as one window, and those of fewer than half a window's words match word for
    word only (an item of one word is in every text with that word); items without an id, a text or words are not looked
    for; several texts of one item_id are one item, held where one of them is; an empty benchmark leaves all rows clean.
    """
    state = docs_of(docs, F.array().cast("array<long>").alias("items"), F.lit(None).cast("long").alias("best_item"), F.lit(0.0).alias("coverage"))
    for index in _indexes(benchmark, rules, block):
        state = _against(state, index)
    return state.select("doc_id", (F.size("items") > 0).alias("contaminated"), F.size("items").cast("long").alias("n_items"), "best_item", "coverage")


def _indexes(benchmark: DataFrame, rules: Rules, block: int):
    """Indexes of the benchmark's blocks; none for an empty benchmark."""
    texts = benchmark.filter("item_id IS NOT NULL AND text IS NOT NULL").select(F.col("item_id").cast("long").alias("item_id"), "text").distinct()
    words = Vocabulary.of(texts)
    items = ((r.item_id, r.text) for r in texts.orderBy("item_id", "text").toLocalIterator())
    while chunk := list(islice(items, block)):
        yield TemplateIndex(chunk, rules, words)


def _against(state: DataFrame, index: TemplateIndex) -> DataFrame:
    """One pass: rows (doc_id, text, items, best_item, coverage) with the block's items added."""
    shipped = state.sparkSession.sparkContext.broadcast(index)

    def make():
        own = shipped.value
        code = Memo(own.packed, 400_000)

        def fn(ids, texts, items, best, coverage):
            for k, t in enumerate(texts):
                found = own.matches(t, code)
                items[k] = sorted({*items[k], *(i for i, _ in found)})
                for i, share in found:
                    if (share, -i) > (coverage[k], float("-inf") if best[k] is None else -best[k]):
                        best[k], coverage[k] = i, share
            return ids, texts, items, best, coverage

        return fn

    return map_rows(state, make, "doc_id long,text string,items array<long>,best_item long,coverage double", 512)


def without_contaminated(docs: DataFrame, benchmark: DataFrame, rules: Rules = Rules(), block: int = 20_000) -> DataFrame:  # noqa: B008
    """Rows of ``docs`` that hold no item of the benchmark, with all their columns; one narrow pass for each block of items.

    The same rows as contaminated finds clean: null texts stay, repeated rows stay or go together, an empty benchmark keeps all.
    """
    for index in _indexes(benchmark, rules, block):
        shipped = docs.sparkSession.sparkContext.broadcast(index)

        def make(shipped=shipped):
            own = shipped.value
            code = Memo(own.packed, 400_000)
            return lambda texts: [not own.matches(t or "", code) for t in texts]

        docs = map_filter(docs, make, "text")
    return docs


def op10_query(spark, sf_dir: str) -> DataFrame:
    """contaminated of ``documents`` against ``benchmark``; see there for nulls, empty tables and repeated rows."""
    from .common import table

    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
