"""Toxicity by class-conditional Kneser-Ney models of words, spelled letter by letter.

Each class has its own counts of the next letter after up to six letters; what a class has not seen falls back to the
counts of both classes together after the same letters, and these to one Kneser-Ney model of shorter grams. So a rare
but ordinary word scores alike under both, and one seen once or twice tells little, whichever class it was seen in.
A text's features are length-normalised differences of its two log-likelihoods, over the text and over its parts; a
small logistic model turns them into a score; it is fitted on labelled documents, each under the counts of all others.
"""

from __future__ import annotations

import functools
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import docs_of, dropped, map_filter, map_rows, staged

WORD = re.compile(r"[^\W\d_]+")
TOP, SHARED = 7, 5  # letters in a class gram and in the longest shared gram, the predicted one included
DISCOUNT, LETTERS = 0.75, 256
KEPT = 15.0  # counts that a class takes over from both classes together, in each context
CLIP = 8.0  # what one word can say at most
FEATURES = 8


def spelled(words: list[str]) -> np.ndarray:
    """Letters of the words as numbers, with 1 before, 2 after and 0 beyond each word."""
    m = np.array(words, dtype=f"U{max(map(len, words))}")
    letters = m.view(np.uint32).reshape(len(words), -1)
    out = np.zeros((len(words), letters.shape[1] + 2), np.uint64)
    out[:, 0] = 1
    out[:, 1:-1] = letters
    out[np.arange(len(words)), np.char.str_len(m) + 1] = 2
    return out


def by_area(words: list[str], area: int = 1 << 18):
    """Places of the words, shortest first, in blocks whose letters fill at most ``area`` cells (or one word)."""
    order = sorted(range(len(words)), key=lambda j: len(words[j]))
    block: list[int] = []
    for j in order:
        if block and (len(block) + 1) * (len(words[j]) + 2) > area:
            yield block
            block = []
        block.append(j)
    if block:
        yield block


def gram_keys(s: np.ndarray, longest: int) -> list[np.ndarray]:
    """keys[k][w, i]: key of the k letters that end at place i of word w, for places with so many; keys[0] is the empty gram's."""
    mult = np.uint64(0x9E3779B97F4A7C15)
    keys = [np.full(s.shape, 7, np.uint64)]
    for k in range(1, longest + 1):
        g = np.zeros(s.shape, np.uint64)
        if k > s.shape[1]:
            keys.append(g)
            continue
        g[:, k - 1 :] = (keys[-1][:, k - 1 :] ^ (s[:, : s.shape[1] - k + 1] + np.uint64(k << 32))) * mult
        g ^= g >> np.uint64(29)
        keys.append(g)
    return keys


def grams(s: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[np.ndarray]]:
    """(class gram keys, their context keys, places in use, keys) at each place after a word's start mark."""
    keys = gram_keys(s, max(TOP, SHARED + 1))
    top, ctx = np.zeros(s.shape, np.uint64), np.zeros(s.shape, np.uint64)
    for i in range(1, s.shape[1]):
        k = min(i + 1, TOP)
        top[:, i], ctx[:, i] = keys[k][:, i], keys[k - 1][:, i - 1]
    used = s > 0
    used[:, 0] = False
    return top, ctx, used, keys


def fold(doc_id: Column) -> Column:
    """Remainder by 3 of the CRC-32 of the id as text."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 3


def word_counts(labelled: DataFrame) -> DataFrame:
    """(word, t, p): how often toxic and plain labelled rows (text, toxic) have each word; counted in each task first."""

    def run(batches):
        from collections import Counter

        total: dict[int, Counter] = {0: Counter(), 1: Counter()}
        for b in batches:
            for text, toxic in zip(*(c.to_pylist() for c in b.columns), strict=True):
                total[toxic].update(WORD.findall(text.lower()))
            if sum(map(len, total.values())) > 500_000:
                yield from out(total)
                total = {0: Counter(), 1: Counter()}
        yield from out(total)

    def out(total):
        for toxic, c in total.items():
            if c:
                n, none = np.fromiter(c.values(), np.int64, len(c)), np.zeros(len(c), np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(list(c)), *map(pa.array, (n, none) if toxic else (none, n))], names=["word", "t", "p"])

    counted = labelled.select("text", "toxic").mapInArrow(run, "word string,t long,p long")
    return counted.groupBy("word").agg(F.sum("t").alias("t"), F.sum("p").alias("p"))


def _gram_tables(words: DataFrame) -> DataFrame:
    """Rows (kind, gram, other, inner, t, p): kind 0 class grams with their contexts and counts, kind k > 1 shared grams of k letters with their last k - 1 and the k - 2 before the last."""
    names = ["kind", "gram", "other", "inner", "t", "p"]

    def run(batches):
        for b in batches:
            words_, counts = b.column(0).to_pylist(), np.stack([b.column(k).to_numpy() for k in (1, 2)], 1)
            for idx in by_area(words_):
                s, n = spelled([words_[j] for j in idx]), counts[idx]
                top, ctx, used, keys = grams(s)
                w, i = np.nonzero(used)
                g, inv = np.unique(top[w, i], return_inverse=True)
                c = np.zeros((len(g), 2), np.int64)
                np.add.at(c, inv, n[w])
                first = np.zeros(len(g), np.uint64)
                first[inv] = ctx[w, i]
                yield batch(0, g, first, np.zeros(len(g), np.uint64), c)
                for k in range(2, SHARED + 2):
                    ok = used.copy()
                    ok[:, : k - 1] = False
                    w, i = np.nonzero(ok)
                    g, at_ = np.unique(keys[k][w, i], return_index=True)
                    yield batch(k, g, keys[k - 1][w, i][at_], keys[k - 2][w, i - 1][at_], np.zeros((len(g), 2), np.int64))

    def batch(kind, g, other, inner, c):
        cols = [pa.array(np.full(len(g), kind, np.int32)), *(pa.array(x.view(np.int64)) for x in (g, other, inner)), *(pa.array(c[:, k]) for k in range(2))]
        return pa.RecordBatch.from_arrays(cols, names=names)

    rows = words.mapInArrow(run, "kind int,gram long,other long,inner long,t long,p long")
    return rows.groupBy("kind", "gram").agg(F.max("other").alias("other"), F.max("inner").alias("inner"), F.sum("t").alias("t"), F.sum("p").alias("p"))


class Counts:
    """Columns of whole numbers by 64-bit key: keys sorted, one more row of zeros for keys that are missing."""

    def __init__(self, keys: np.ndarray, cols: dict[str, np.ndarray]):
        self.keys, self.cols = keys, cols

    @staticmethod
    def gathered(df: DataFrame, key: str, cols: list[str]) -> Counts:
        """From the rows of ``df``, one for each key."""
        t = df.select(key, *cols).toArrow()
        keys = t.column(key).to_numpy().view(np.uint64)
        order = np.argsort(keys)
        return Counts(keys[order], {c: _narrow(np.append(t.column(c).to_numpy()[order], 0)) for c in cols})

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Rows of the keys; the last row for those that are missing."""
        at = np.searchsorted(self.keys, keys)
        hit = at < len(self.keys)
        hit[hit] = self.keys[at[hit]] == keys[hit]
        return np.where(hit, at, len(self.keys))

    def __getitem__(self, col: str) -> np.ndarray:
        return self.cols[col]


def _narrow(x: np.ndarray) -> np.ndarray:
    return x.astype(np.int32 if x.max() < 1 << 31 else np.int64)


class ClassModels:
    """The counts of every gram by its own key, and word scores from them."""

    def __init__(self, words: DataFrame):
        """words: as word_counts gives them; all counts and distinct counts are taken in Spark over the whole table, and gathered by key: they grow with the distinct grams of labelled words."""
        g = staged(_gram_tables(words), "grams")
        top = g.filter("kind = 0")
        got = top.select("gram", "other", "t", "p").toArrow()
        order = np.argsort(got.column("gram").to_numpy().view(np.uint64))
        of = got.column("other").to_numpy().view(np.uint64)[order]
        self.gram = Counts(got.column("gram").to_numpy().view(np.uint64)[order], {c: _narrow(np.append(got.column(c).to_numpy()[order], 0)) for c in "tp"})
        cols = ["t", "p", "kt", "kp", "kx"]  # x: both classes together
        kinds = [(x > 0).cast("long").alias(k) for k, x in (("kt", F.col("t")), ("kp", F.col("p")), ("kx", F.col("t") + F.col("p")))]
        self.context = Counts.gathered(top.select("other", "t", "p", *kinds).groupBy("other").agg(*(F.sum(c).alias(c) for c in cols)), "other", cols)
        self.gram.cols["of"] = _narrow(np.append(self.context.find(of), len(self.context.keys)))  # each gram's context
        self.shared = []
        for k in range(1, SHARED + 1):  # continuations: different letters before a gram of k letters
            cont = g.filter(F.col("kind") == k + 1).groupBy("other").agg(F.max("inner").alias("inner"), F.count("*").alias("n"))
            own = Counts.gathered(cont, "other", ["n"])
            ctx = Counts.gathered(cont.groupBy("inner").agg(F.sum("n").alias("n"), F.count("*").alias("k")), "inner", ["n", "k"])
            self.shared.append((own, ctx))
        dropped(g)

    def _shared(self, keys: list[np.ndarray], w: np.ndarray, i: np.ndarray) -> np.ndarray:
        p = np.full(len(w), 1.0 / LETTERS)
        for k, (own, ctx) in enumerate(self.shared, 1):
            at = i >= k - 1
            a, b = own.find(keys[k][w, i]), ctx.find(keys[k - 1][w, np.maximum(i - 1, 0)])
            n = ctx["n"][b]
            p = np.where(at & (n > 0), (np.maximum(own["n"][a] - DISCOUNT, 0) + DISCOUNT * ctx["k"][b] * p) / np.maximum(n, 1), p)
        return np.maximum(p, 1e-12)

    def cells(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """For each letter of each word: the word's place, class gram, its context, and the shared probability."""
        out = []
        for idx in by_area(words):
            s = spelled([words[j] for j in idx])
            top, ctx, used, keys = grams(s)
            w, i = np.nonzero(used)
            out.append((np.array(idx)[w], top[w, i], ctx[w, i], self._shared(keys, w, i)))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True))

    def found(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """cells with the rows of grams and contexts in place of their keys."""
        w, gram, ctx, base = self.cells(words)
        return w, self.gram.find(gram), self.context.find(ctx), base

    @functools.cached_property
    def weights(self) -> tuple[np.ndarray, np.ndarray]:
        """(own, rest): for both classes together, toxic and plain, what a gram's count gives, and what its context leaves to the next model."""
        n, total = ({c: x[c].astype(np.float64) for c in "tp"} for x in (self.gram, self.context))
        n["x"], total["x"] = n["t"] + n["p"], total["t"] + total["p"]
        own, rest = np.zeros((len(n["x"]), 3), np.float32), np.ones((len(total["x"]), 3), np.float32)
        for k, c in enumerate("xtp"):
            more = KEPT if k else 0.0
            known = total[c] > 0
            rest[known, k] = ((DISCOUNT * self.context["k" + c] + more) / np.maximum(total[c] + more, 1e-9))[known]
            per = np.where(known, 1 / np.maximum(total[c] + more, 1e-9), 0.0)
            own[:, k] = np.maximum(n[c] - DISCOUNT, 0) * per[self.gram["of"]]
        return own, rest

    def word_scores(self, words: list[str]) -> np.ndarray:
        """log P(word | toxic) - log P(word | plain) for each word."""
        if not words:
            return np.zeros(0)
        w, a, b, base = self.found(words)
        own, rest = (x[at] for x, at in zip(self.weights, (a, b), strict=True))
        p = own[:, 0] + rest[:, 0] * base
        toxic, plain = (np.maximum(own[:, k] + rest[:, k] * p, 1e-12) for k in (1, 2))
        return np.bincount(w, np.log(toxic / plain), len(words))

    def _scores(self, w: np.ndarray, a: np.ndarray, b: np.ndarray, base: np.ndarray, size: int, own: tuple[str, np.ndarray]) -> np.ndarray:
        """Scores of words from what found gives, without a text's own counts. own: its class and the numbers of its words."""
        n, total = ({c: x[c][at].astype(np.int64) for c in "tp"} for x, at in ((self.gram, a), (self.context, b)))
        kinds = {c: self.context["k" + c][b].astype(np.int64) for c in "tpx"}
        c, times = own
        _, first, at = np.unique(a, return_index=True, return_inverse=True)
        ctx, of = np.unique(b, return_inverse=True)
        n[c] -= np.bincount(at, times[w])[at].astype(np.int64)
        total[c] -= np.bincount(of, times[w])[of].astype(np.int64)
        for k, left in ((c, n[c]), ("x", n["t"] + n["p"])):
            kinds[k] -= np.bincount(of[first], left[first] <= 0, len(ctx))[of].astype(np.int64)
        n["x"], total["x"], p = n["t"] + n["p"], total["t"] + total["p"], {"": base}
        for c, under in (("x", ""), ("t", "x"), ("p", "x")):
            more = KEPT if under else 0.0
            p[c] = (np.maximum(n[c] - DISCOUNT, 0) + (DISCOUNT * kinds[c] + more) * p[under]) / np.maximum(total[c] + more, 1e-9)
            p[c] = np.maximum(np.where(total[c] > 0, p[c], p[under]), 1e-12)
        return np.bincount(w, np.log(p["t"]) - np.log(p["p"]), size)

    def scorer(self, most: int = 150_000):
        """A function of texts that gives their rows of features."""
        memo: dict[str, float] = {}

        def features(texts: list[str]) -> np.ndarray:
            split = [WORD.findall(t.lower()) for t in texts]
            new = list({w for ws in split for w in ws} - memo.keys())
            if len(memo) + len(new) > most:
                memo.clear()
                new = list({w for ws in split for w in ws})
            if new:
                memo.update(zip(new, self.word_scores(new).tolist(), strict=True))
            return np.array([_features(np.fromiter(map(memo.__getitem__, ws), float, len(ws))) for ws in split]).reshape(-1, FEATURES)

        return features

    def unseen(self, most: int = 60_000):
        """A function of texts that were counted, and their classes, that gives their rows of features under the counts of all others."""
        memo: dict[str, tuple] = {}

        def features(texts: list[str], toxic: list[int]) -> np.ndarray:
            split = [np.unique(np.array(WORD.findall(t.lower()), dtype=object), return_inverse=True, return_counts=True) for t in texts]
            new = list({w for words, _, _ in split for w in words} - memo.keys())
            if len(memo) + len(new) > most:
                memo.clear()
                new = list({w for words, _, _ in split for w in words})
            if new:
                w, *rows = self.found(new)
                order = np.argsort(w, kind="stable")
                edges = np.searchsorted(w[order], np.arange(len(new) + 1))
                rows = [x[order] for x in rows]
                memo.update((word, tuple(x[a:z] for x in rows)) for word, a, z in zip(new, edges, edges[1:], strict=False))
            out = []
            for (words, at, times), c in zip(split, toxic, strict=True):
                d = np.zeros(0)
                if len(words):
                    parts = [memo[w] for w in words]
                    size = np.fromiter((len(x[0]) for x in parts), np.int64, len(parts))
                    d = self._scores(np.repeat(np.arange(len(words)), size), *(np.concatenate([x[k] for x in parts]) for k in range(3)), len(words), ("t" if c else "p", times))[at]
                out.append(_features(d))
            return np.array(out).reshape(-1, FEATURES)

        return features


def _features(d: np.ndarray, window: int = 25) -> np.ndarray:
    """Length-normalised differences over the text and its best window, its three best words, and how many words stand out."""
    if not len(d):
        return np.zeros(FEATURES)
    d = np.clip(d, -CLIP, CLIP)
    run = np.concatenate([[0.0], np.cumsum(d)])
    width = min(window, len(d))
    best = (run[width:] - run[:-width]).max() / width
    high, top = d[d > 2.0], np.zeros(3)
    top[: min(3, len(d))] = np.sort(d)[: -4 : -1]
    return np.array([d.mean(), best, *top, np.log1p(len(high)), high.sum() / np.sqrt(len(d)), np.log1p(len(d))])


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 50) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(weights with the intercept last, means, scales) by Newton steps."""
    mean, scale = x.mean(0), x.std(0) + 1e-9
    z = np.hstack([(x - mean) / scale, np.ones((len(x), 1))])
    w = np.zeros(z.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        h = (z * (p * (1 - p))[:, None]).T @ z + ridge * np.eye(len(w))
        step = np.linalg.solve(h, z.T @ (y - p) - ridge * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w, mean, scale


def labelled_rows(docs: DataFrame, labels: DataFrame, most_broadcast: int = 4_000_000) -> DataFrame:
    """(doc_id, text, toxic) of rows that may be learned from: labelled, and not of remainder 1. Null labels don't count; of several labels of a doc_id the largest does."""
    known = labels.filter("doc_id IS NOT NULL AND toxic IS NOT NULL").groupBy(F.col("doc_id").cast("long").alias("_id")).agg(F.max("toxic").cast("int").alias("toxic"))
    known = known.filter(fold(F.col("_id")) != 1)
    known = F.broadcast(known) if labels.count() <= most_broadcast else known  # 16 bytes a row: 64 MB at most, else a shuffled join
    d = docs_of(docs)
    return d.join(known, d["doc_id"] == known["_id"]).select("doc_id", "text", "toxic")


class ToxicityModel:
    """Class models over all labelled rows to learn from, and a calibration on at most ``calibration_rows`` of them."""

    def __init__(self, docs: DataFrame, labels: DataFrame, calibration_rows: int = 20_000):
        rows = labelled_rows(docs, labels)
        words = staged(word_counts(rows), "words")
        models = ClassModels(words)
        dropped(words)
        spark = docs.sparkSession
        shipped = spark.sparkContext.broadcast(models)
        sample = rows.select("doc_id", "toxic").orderBy(F.xxhash64("doc_id"), "toxic").limit(calibration_rows)
        sample = F.broadcast(sample.select(F.col("doc_id").alias("_id")).distinct())
        picked = rows.join(sample, rows["doc_id"] == sample["_id"], "left_semi").select("text", "toxic")

        def make():
            features = shipped.value.unseen()
            return lambda texts, toxic: (*features(texts, toxic).T.tolist(), toxic)

        schema = ",".join([*(f"f{k} double" for k in range(FEATURES)), "toxic int"])
        got = map_rows(picked, make, schema, 256).limit(2 * calibration_rows).toPandas().sort_values([*(f"f{k}" for k in range(FEATURES)), "toxic"])
        x, y = got[[f"f{k}" for k in range(FEATURES)]].to_numpy(), got["toxic"].to_numpy(float)
        self.fitted = _logistic(x, y) if len(set(y)) == 2 else (np.append(np.zeros(FEATURES), -4.0 if not y.sum() else 4.0), np.zeros(FEATURES), np.ones(FEATURES))
        self.shipped = shipped

    def scores(self, docs: DataFrame, threshold: float = 0.7) -> DataFrame:
        """(doc_id, held_out, score, predicted) for every row: the score from 0 to 1 of its whole text, 1 if it reaches ``threshold``."""
        shipped, (w, mean, scale) = self.shipped, self.fitted

        def make():
            score = shipped.value.scorer()

            def fn(ids, texts):
                z = (score(texts) - mean) / scale @ w[:-1] + w[-1] if texts else np.zeros(0)
                p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
                return ids, p.tolist(), [int(v >= threshold) for v in p]

            return fn

        out = map_rows(docs_of(docs), make, "doc_id long,score double,predicted int", 512)
        return out.select("doc_id", (fold(F.col("doc_id")) == 1).alias("held_out"), "score", "predicted")


def without_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """Rows of ``docs`` whose text scores below ``threshold``, with all their columns.

    The same rows as score_documents predicts 0 for: null texts count as empty, repeated rows stay or go together.
    """
    model = ToxicityModel(docs, labels)
    shipped, (w, mean, scale) = model.shipped, model.fitted
    cut = np.log(threshold / (1 - threshold))

    def make():
        score = shipped.value.scorer()
        return lambda texts: ((score([t or "" for t in texts]) - mean) / scale @ w[:-1] + w[-1] < cut).tolist()

    return map_filter(docs, make, "text")


def score_documents(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """Scores of every row of ``docs`` by a model learned from ``labels``.

    Null and empty texts have no words and get the calibration's score of such texts. Without labelled rows, or with one
    class only, the score is a constant near that class (0 without any). Repeated rows stay; empty tables give none;
    nothing but the text is an input of the score.
    """
    return ToxicityModel(docs, labels).scores(docs, threshold)


def op6_query(spark, sf_dir: str) -> DataFrame:
    """score_documents of ``documents`` and ``labels``; see there for nulls, missing labels and repeated rows."""
    from .common import table

    return score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
