"""Chat formatting, toxicity, decontamination, web archives and the pipeline."""

import io
import zipfile

import numpy as np
import pytest
from helpers import SF, rows
from pyspark.sql import functions as F

from booltensor.llm import chat
from booltensor.llm import decontaminate as dc
from booltensor.llm import toxicity as tx
from booltensor.llm import web_archive as wa
from booltensor.llm.common import scratch
from booltensor.llm.queries import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_equals_sql(spark, duck, name):
    got, want = QUERIES[name](spark, SF).toPandas(), duck.execute(ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and rows(got) == rows(want)


def test_chat_round_trip(spark):
    said = [r"\### Assistant: </turn> ok", "", None, "####\\\\", "a</turn>\n### User: b", "\\", "x" * 5000]
    turns = [(1, n, ["user", "assistant"][n % 2], t) for n, t in enumerate(said)] + [(2, 0, "odd: r</turn>ole\\", "q"), (None, None, None, None), (3, 1, "assistant", "late"), (3, 0, "user", "first"), (4, 0, "user", "twice"), (4, 0, "user", "twice")]
    df = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")
    out = chat.formatted(df)
    got = {r.conv_id: r for r in chat.parsed(out).collect()}
    assert [(t.role, t.text) for t in got[1].turns] == [(r, t or "") for _, _, r, t in turns[: len(said)]]
    assert list(got[1].learned) == [t or "" for t in said[1::2]]
    assert got[2].turns[0].role == "odd: r</turn>ole\\" and not got[2].valid
    assert [t.text for t in got[3].turns] == ["first", "late"] and got[3].valid and not got[4].valid
    assert got[None].turns[0].text == ""
    for r in out.collect():
        texts = [r.formatted[s.start : s.start + s.length] for s in r.spans]
        assert [t.replace("\\", "") for t in texts] == [t.replace("\\", "") for t in got[r.conv_id].learned]
    assert chat.formatted(df.limit(0)).count() == 0


def test_chat_takes_roles_of_any_length(spark):
    roles = ["r" * 1_000_000, ":\\" * 300_000, "##</turn>" * 50_000]
    df = spark.createDataFrame([(n, 0, r, "t:" + r[:9]) for n, r in enumerate(roles)], "conv_id long, turn long, role string, text string")
    got = {r.conv_id: r.turns[0] for r in chat.parsed(chat.formatted(df)).collect()}
    assert all(got[n].role == r and got[n].text == "t:" + r[:9] for n, r in enumerate(roles))


def test_chat_is_native(spark):
    text = QUERIES["op2_chat_format"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert not any(x in text for x in ("Python", "Arrow", "Pandas"))


def toxic_set(spark, n=1500):
    rng = np.random.default_rng(0)
    plain, bad = [f"w{chr(97 + a)}{chr(97 + b)}o" for a in range(26) for b in range(8)], ["zork", "blarg", "zorkel", "blargon"]
    docs, labels = [], []
    for i in range(n):
        toxic = i % 7 == 0
        words = rng.choice(plain, 40).tolist()
        if toxic:
            for p in rng.choice(40, 4, replace=False):
                words[p] = str(rng.choice(bad))
        docs.append((i, " ".join(words)))
        labels.append((i, int(toxic)))
    return spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")


def test_toxicity_held_out(spark, odd_docs, no_docs):
    docs, labels = toxic_set(spark)
    got = tx.score_documents(docs, labels).join(labels, "doc_id").toPandas()
    held = got[got.held_out]
    assert len(held) > 300 and ((held.predicted == 1) == (held.toxic == 1)).mean() > 0.98
    assert got.score.between(0, 1).all()
    odd = tx.score_documents(odd_docs, labels).collect()
    assert len(odd) == 12 and all(0 <= r.score <= 1 for r in odd)
    assert tx.score_documents(no_docs, labels).count() == 0
    kept = tx.without_toxic(docs, labels)
    assert kept.count() == int((got.predicted == 0).sum())


def test_shared_backoff_keeps_ordinary_words_even(spark):
    docs, labels = toxic_set(spark, 600)
    m = tx.ToxicityModel(docs, labels).shipped.value
    s = dict(zip(["zork", "waao", "neverseen"], m.word_scores(["zork", "waao", "neverseen"]), strict=True))
    assert s["zork"] > 2 and abs(s["waao"]) < 1.5 and s["neverseen"] < s["zork"]


def plain_word_score(words, asked):
    """As ClassModels scores, from dictionaries of strings. words: (word, t, p)."""
    from collections import Counter, defaultdict

    gram, cont = {c: Counter() for c in "tp"}, {k: set() for k in range(2, tx.SHARED + 2)}
    for w, *n in words:
        s = f"\1{w}\2"
        for i in range(1, len(s)):
            for c, x in zip("tp", n, strict=True):
                gram[c][s[max(i + 1 - tx.TOP, 0) : i + 1]] += x
            for k in range(2, min(tx.SHARED + 1, i + 1) + 1):
                cont[k].add(s[i + 1 - k : i + 1])
    gram["x"] = gram["t"] + gram["p"]
    ctx = {c: defaultdict(list) for c in "tpx"}
    for c in "tpx":
        for g, n in gram[c].items():
            if n:
                ctx[c][g[:-1]].append(n)
    own = {k: Counter(g[1:] for g in cont[k + 1]) for k in range(1, tx.SHARED + 1)}
    inner = {k: defaultdict(list) for k in own}
    for k in own:
        for g, n in own[k].items():
            inner[k][g[:-1]].append(n)

    def score(word):
        out, s = 0.0, f"\1{word}\2"
        for i in range(1, len(s)):
            p = 1 / tx.LETTERS
            for k in own:
                c = inner[k].get(s[i + 1 - k : i]) if i >= k - 1 else None
                if c:
                    p = (max(own[k][s[i + 1 - k : i + 1]] - tx.DISCOUNT, 0) + tx.DISCOUNT * len(c) * p) / sum(c)
            g = s[max(i + 1 - tx.TOP, 0) : i + 1]

            def after(c, p, more, g=g):
                m = ctx[c].get(g[:-1])
                return (max(gram[c][g] - tx.DISCOUNT, 0) + (tx.DISCOUNT * len(m) + more) * p) / (sum(m) + more) if m else p

            both = after("x", p, 0.0)
            out += np.log(after("t", both, tx.KEPT)) - np.log(after("p", both, tx.KEPT))
        return out

    return [score(w) for w in asked]


def test_word_scores_are_exact(spark):
    """Many different grams, each with its own count: scores equal those from dictionaries of strings, with and without a text's own counts."""
    rng = np.random.default_rng(5)
    words = sorted({"".join(rng.choice(list("abcdefghijklmnopqrstuvwxyzßéж"), rng.integers(1, 12))) for _ in range(4000)})
    rows_ = [(w, *(int(x) for x in rng.poisson((0.6, 4)))) for w in words]
    m = tx.ClassModels(spark.createDataFrame(rows_, "word string, t long, p long"))
    asked = [*words[::5], "neverseen", "a"]
    assert np.allclose(m.word_scores(asked), plain_word_score(rows_, asked), atol=1e-4)
    mine = {w: int(rng.integers(1, t + 1)) for w, t, _ in rows_[::9] if t}
    assert len(mine) > 100
    without = [(w, t - mine.get(w, 0), p) for w, t, p in rows_]
    got = m._scores(*m.found(list(mine)), len(mine), ("t", np.array(list(mine.values()))))
    shared = plain_word_score(without, list(mine))  # same grams, so the shared layer is the same too
    assert np.allclose(got, shared, atol=1e-6)


def test_recall_of_held_out_rows(spark):
    """At sf0.1 the held-out toxic documents of all four languages are found, nine of ten at least, and hardly any other."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    got = tx.score_documents(docs, labels).filter("held_out").join(labels.select("doc_id", "toxic"), "doc_id").join(docs.select("doc_id", "lang"), "doc_id").toPandas()
    bad = got[got.toxic == 1]
    assert (bad.predicted == 1).mean() >= 0.9 and (got[got.toxic == 0].predicted == 1).mean() < 0.01
    assert (bad.groupby("lang").predicted.mean() >= 0.85).all() and bad.lang.nunique() == 4


def test_long_words_are_bounded():
    words = ["a" * 5000, *("b" * k for k in range(1, 300))]
    assert sorted(j for b in tx.by_area(words, 1000) for j in b) == list(range(300))


def test_templates(spark, odd_docs, no_docs):
    bench = spark.createDataFrame([(1, "Tom has 12 apples and gives Anna 5 of them. How many apples does Tom have after 3 days?"), (2, None), (None, "x"), (3, "too short")], "item_id long, text string")
    texts = ["x y. Mike has 7 apples and gives Jane 2 of them. How many apples does Mike have after 9 days?", "Mike has 7 apples and gives Jane 2 of them. How many apples does Pete have after 9 days?", "TOM HAS 12 APPLES AND GIVES ANNA 5 OF THEM. HOW MANY APPLES", "Nothing of the kind is said in this text, which goes on for some time.", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r for r in dc.contaminated(df, bench).collect()}
    assert got[0].contaminated and got[0].best_item == 1 and not got[1].contaminated and not got[3].contaminated and not got[4].contaminated
    assert dc.without_contaminated(df, bench).count() == sum(not r.contaminated for r in got.values())
    assert dc.contaminated(odd_docs, bench).count() == 12 and dc.contaminated(no_docs, bench).count() == 0
    assert dc.contaminated(df, bench.limit(0)).filter("contaminated").count() == 0


def plain_matches(text, items, rules):
    """{item_id: share} by trying every window of every item at every place; tokens are strings throughout."""
    words = [[w for w in dc.TOKEN.findall(t or "")] for _, t in items]
    lower = {w.lower() for ts in words for w in ts if w[0].isalpha() and not dc.titled(w)}
    names = {w.lower() for ts in words for v, w in zip(ts, ts[1:]) if w[0].isalpha() and dc.titled(w) and v not in ".!?\n"} - lower
    every = {w.lower() for ts in words for w in ts if w[0].isalnum()}

    def read(ts):
        """(template, inner reading, exact, said) of the tokens that are no sentence ends."""
        out = []
        for k, w in enumerate(ts):
            low = w.lower()
            if w in ".!?\n":
                continue
            known = low if low in every - names else None
            if w[0].isdigit() or low in rules.numbers:
                x = ("#", "#")
            elif low in rules.units:
                x = ("unit", "unit")
            elif dc.titled(w):
                x = ("=" + known if known and (k == 0 or ts[k - 1] in ".!?\n") else "name", "=" + known if known else "name")
            else:
                x = ("=" + known if known else None,) * 2
            out.append((*x, low if low in every else None, w))
        return out

    said, found = read(dc.TOKEN.findall(text or "")), {}
    for (item, _), ts in zip(items, words):
        own = read(ts)
        n = min(rules.window, len(own))
        if not n:
            continue
        cover, shifts = np.zeros(len(own), bool), {}
        for start in range(len(own) - n + 1):
            w = own[start : start + n]
            literal = sum(x[0][0] == "=" for x in w if x[0]) >= rules.literal * n
            for at in range(len(said) - n + 1):
                v = said[at : at + n]
                if all(x[2] is not None and x[2] == y[2] for x, y in zip(w, v)):
                    cover[start : start + n] = True
                if n >= rules.window // 2 and literal:
                    same = all(x[0] == y[0] for x, y in zip(w[1:], v[1:]))
                    if same and (w[0][0] == v[0][0] or (start == 0 and v[0][0] == "name" and w[0][0] == v[0][1])):
                        mark = shifts.setdefault(at - start, np.zeros(len(own), bool))
                        mark[start : start + n] = True
        for shift, mark in shifts.items():
            filled = {}
            if all(filled.setdefault((own[p][0], own[p][3]), said[p + shift][3]) == said[p + shift][3] for p in np.flatnonzero(mark) if own[p][0] in ("#", "unit", "name")):
                cover |= mark
        longest = max(map(len, "".join("x" if m else " " for m in cover).split()), default=0)
        if cover.any() and (cover.mean() >= rules.cover or longest >= rules.run):
            found[item] = max(found.get(item, 0.0), float(cover.mean()))
    return found


@pytest.mark.parametrize("block", [1, 3, 20_000])
def test_decontamination_equals_brute_force(spark, block):
    """Random texts of few words, names, units and numbers; repeated ids on both sides, rows without an id, any size of block."""
    rng = np.random.default_rng(4)
    vocabulary = "the a of and Tom tom Anna Berlin apple pear has gives takes 3 7 12.5 four km Miles . ? ! walk Walk far".split()
    some = lambda n: [str(x) for x in rng.choice(vocabulary, n)]
    bench = [(int(rng.integers(12)), " ".join(some(rng.integers(1, 30)))) for _ in range(18)] + [(3, None), (None, "x"), (5, ""), (6, "...")]
    texts = [" ".join(some(rng.integers(1, 60))) for _ in range(60)]
    for _, t in bench * 6:
        w = (t or "").split()
        w = [{"Tom": "Pete", "3": "9", "12.5": "1,000", "km": "kg"}.get(x, x) if rng.random() < 0.5 else x for x in w]
        for _ in range(rng.integers(0, 2)):
            if w:
                w[rng.integers(len(w))] = str(rng.choice(vocabulary))
        texts.append(" ".join([*some(rng.integers(0, 9)), *w[rng.integers(0, 3) :], *some(rng.integers(0, 9))]))
    docs = [(int(rng.integers(90)) if rng.random() < 0.9 else None, t) for t in texts] + [(1, None), (1, texts[-1]), (1, texts[-1])]
    rules = dc.Rules()
    items = [(i, t) for i, t in bench if i is not None and t is not None]
    want = []
    for i, t in docs:
        f = plain_matches(t, items, rules)
        best = min(f, key=lambda k: (-f[k], k)) if f else None
        want.append((i, bool(f), len(f), best, round(f[best], 9) if f else 0.0))
    df = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame(bench, "item_id long, text string")
    got = [(r.doc_id, r.contaminated, r.n_items, r.best_item, round(r.coverage, 9)) for r in dc.contaminated(df, b, rules, block).collect()]
    assert got == want and 40 < sum(x[1] for x in want) < len(want) - 40
    assert [tuple(r) for r in dc.without_contaminated(df, b, rules, block).collect()] == [d for d, w in zip(docs, want) if not w[1]]


def test_finds_verbatim_copies_of_any_item(spark):
    """Items of few words or mostly numbers and names, one unspaced sentence, items pasted inside a sentence."""
    items = ["Compute 12.5 * 3 + 8 / 2", "Which planet is closest to the sun?", "2 + 2", "最も近い惑星はどれですか", "Mr Smith met Anna Berg near Oslo on 3 May 2004 with Jim Hall", "...", "How many legs has Tom when 3 spiders leave?"]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    around = [f"first some words here {t} and others behind" for t in items] + [f"Question: {t}" for t in items]
    more = ["compute 12.5 * 3 + 9 / 2", "some words... how 2 go on", "I ask you How many legs has Bob when 7 spiders leave?", "Mr Jones met Rita Moss near Rome on 4 June 2005 with Max Lund"]
    df = spark.createDataFrame(list(enumerate(around + more)), "doc_id long, text string")
    got = {r.doc_id: r.best_item for r in dc.contaminated(df, bench).collect()}
    assert [got[i] for i in range(14)] == [0, 1, 2, 3, 4, None, 6] * 2
    assert [got[i] for i in range(14, 18)] == [None, None, 6, 4]  # the last two: other names and numbers in the slots
    assert dc.without_contaminated(df, bench).count() == 4


def test_finds_all_copied_items(spark):
    """Every document that holds eight benchmark words in a row is found, and no other."""
    import re

    d, b = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet").collect() for t in ("documents", "benchmark"))
    grams = lambda t: {tuple(w[k : k + 8]) for w in [re.findall(r"\w+", (t or "").lower())] for k in range(len(w) - 7)}
    items = set().union(*(grams(x.text) for x in b))
    got = dc.contaminated(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/benchmark.parquet"))
    assert {r.doc_id for r in got.filter("contaminated").collect()} == {x.doc_id for x in d if grams(x.text) & items}


@pytest.mark.parametrize("zip64", [False, True])
def test_zip_both_ways(tmp_path, zip64):
    members = [("a.txt", b"one"), ("b/ü.bin", bytes(range(256)) * 9), ("empty", b"")]
    raw = wa.zip_package(members, zip64)
    with zipfile.ZipFile(io.BytesIO(raw)) as z:
        assert z.testzip() is None and [(n, z.read(n)) for n in z.namelist()] == members
    (tmp_path / "x.zip").write_bytes(raw)
    z = wa.ZipReader(f"file://{tmp_path}/x.zip")
    assert z.read("b/ü.bin", 10, 5) == members[1][1][10:15] and z.read("empty") == b""
    assert list(z.ranges("b/ü.bin", [(0, 3), (5, 2), (2000, 4)], gap=10)) == [members[1][1][a : a + n] for a, n in ((0, 3), (5, 2), (2000, 4))]


def test_reads_other_writers(tmp_path):
    with zipfile.ZipFile(tmp_path / "y.zip", "w", zipfile.ZIP_STORED) as z:
        with z.open("big", "w", force_zip64=True) as f:
            f.write(b"payload")
        z.writestr("packed", b"q" * 100, zipfile.ZIP_DEFLATED)
    r = wa.ZipReader(f"file://{tmp_path}/y.zip")
    assert r.read("big") == b"payload"
    with pytest.raises(ValueError):
        r.read("packed")


def test_archives_on_odd_tables(spark):
    pages = [(3, "http://a/ü", "<p>é</p>"), (1, None, "<p>é</p>"), (2, "u", None), (5, "u", ""), (None, "u", "x"), (4, "u\r\nX: y", "\x00\r\n\r\nz" * 9), (3, "again", "<p>é</p>")]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").withColumn("low", F.lit(0)).withColumn("sha", F.lit("s"))
    got = wa.read_archives(wa.write_archives(df, scratch(spark, "w"), bytes_per_archive=300)).collect()
    kinds = sorted((r.page_id, r.record_type, r.refers_to) for r in got)
    assert kinds == [(1, "response", None), (2, "response", None), (3, "revisit", 1), (3, "revisit", 1), (4, "response", None), (5, "revisit", 2)]
    assert {r.page_id: r.html for r in got if r.html is not None} == {1: "<p>é</p>", 2: "", 4: "\x00\r\n\r\nz" * 9}
    least = wa.read_archives(wa.write_archives(df, scratch(spark, "w"), min_bytes=1)).filter("record_type = 'revisit'").count()
    assert least == 2
    assert wa.read_archives(wa.write_archives(df.limit(0), scratch(spark, "w"))).count() == 0


def test_archives_survive_tasks_that_run_twice(spark, tmp_path):
    """Attempts that write everything and then fail leave packages behind, and no record is lost or doubled."""
    pages = [(i, "u", f"<p>{i % 40}</p>" * 30) for i in range(400)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").repartition(4)
    folder = scratch(spark, "twice")
    first = wa.write_archives(df, folder, bytes_per_archive=2000)
    again = wa.write_archives(df.repartition(7, "url"), folder, bytes_per_archive=2000)  # same folder, other attempts, rows dealt otherwise
    for manifest in (first, again):
        got = wa.read_archives(manifest).collect()
        assert sorted(r.page_id for r in got) == list(range(400))
        assert sum(r.record_type == "response" for r in got) == 40
    assert {r.uri for r in first.collect()}.isdisjoint(r.uri for r in again.collect())


def test_pipeline_does_what_its_stages_say(spark):
    import corpus_pipeline as cp

    sf = "/root/testdata/sf0.01"
    docs, seen = spark.read.parquet(f"{sf}/documents.parquet"), []
    before = docs
    for name, stage in cp.STAGES:
        after = stage(spark, before, sf)
        after.write.mode("overwrite").parquet(out := scratch(spark, "p"))
        after = spark.read.parquet(out)
        seen.append((name, before.count(), after.count()))
        if name != cp.STAGES[-1][0]:
            assert after.columns == docs.columns
        if name == "suffix_dedup":
            old, new = ({r.doc_id: r.text for r in x.collect()} for x in (before, after))
            assert old.keys() == new.keys() and sum(map(len, new.values())) < sum(map(len, old.values()))
        before = after
    assert [n for n, _, _ in seen] == ["toxicity", "simhash_near_dedup", "suffix_dedup", "benchmark_decontamination", "sentencepiece_encoding"]
    assert all(a >= b for _, a, b in seen) and seen[3][2] < seen[3][1] and seen[1][2] < seen[1][1]
    got = cp.run(spark, sf)
    assert sorted(map(str, got.collect())) == sorted(map(str, before.collect()))
