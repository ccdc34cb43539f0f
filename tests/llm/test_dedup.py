"""Exact repeats, SimHash groups, digests and components against brute force."""

import hashlib
import random
import re
import unicodedata

import numpy as np
import pytest
from pyspark.sql import functions as F

from booltensor.llm import exact_digest as ed
from booltensor.llm import exact_repeats as er
from booltensor.llm import near_copies as nc
from booltensor.llm import simhash as sh
from booltensor.llm.graph import components
from booltensor.llm.suffix_groups import suffix_order


def test_suffix_order():
    rng = np.random.default_rng(2)
    for _ in range(400):
        a = rng.integers(0, rng.integers(1, 5), rng.integers(0, 40))
        s = a.tolist()
        assert suffix_order(a).tolist() == sorted(range(len(s)), key=lambda i: s[i:])


def removed(rows, w=50):
    rows = [(i, (t or "").encode()) for i, t in rows]
    first = {}
    for i, t in rows:
        for q in range(len(t) - w + 1):
            first[t[q : q + w]] = min(i, first.get(t[q : q + w], i))
    out = []
    for i, t in rows:
        m = np.zeros(len(t), bool)
        for q in range(len(t) - w + 1):
            if first[t[q : q + w]] < i:
                m[q : q + w] = True
        edges = np.flatnonzero(np.diff(np.concatenate([[0], m.view(np.int8), [0]])))
        out.append((i, len(t), int(m.sum()), len(edges) // 2, hashlib.sha256(bytes(x for x, y in zip(t, m, strict=True) if not y)).hexdigest()))
    return sorted(out)


def test_repeats_equal_brute_force(spark, docs, odd_docs):
    rnd = random.Random(3)
    base = ["".join(rnd.choice("ab é") for _ in range(rnd.randrange(300))) for _ in range(20)] + ["ab" * 200, "a" * 500, "", "é" * 100]
    made = [(rnd.randrange(150), "".join(rnd.choice(base)[rnd.randrange(50) :][: rnd.randrange(400)] for _ in range(rnd.randrange(4)))) for _ in range(200)]
    for df in (spark.createDataFrame(made, "doc_id long, text string").repartition(5), docs.select("doc_id", "text")):
        assert sorted(map(tuple, er.removal_digests(df).collect())) == removed([tuple(r) for r in df.collect()])


@pytest.mark.parametrize(("many", "bucket"), [(32, 1 << 23), (1 << 60, 1 << 23), (32, 1 << 13), (1 << 60, 1 << 13)])
def test_frequent_passages_equal_brute_force(spark, monkeypatch, many, bucket):
    """A passage in thousands of different surroundings, with and without the way for frequent anchors, in few and many buckets."""
    rnd = random.Random(9)
    letters = "abcdefgh é"
    some = lambda n: "".join(rnd.choice(letters) for _ in range(n))
    passage, left = some(110), [some(25) for _ in range(40)]
    rows = []
    for i in range(4000):
        a = rnd.choice(left) if i % 3 else some(rnd.randrange(40))  # some surroundings are shared as well
        rows.append((rnd.randrange(3500), a + passage[rnd.randrange(3) * (i % 5 == 0) :] + some(rnd.randrange(40))))
    rows += [(9000 + i, some(rnd.randrange(200))) for i in range(200)]
    monkeypatch.setattr(er, "MANY", many)
    monkeypatch.setattr(er, "BUCKET", bucket)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(6)
    if many == 32:
        known = df.select("doc_id", F.xxhash64("text").alias("row"), "text")
        assert len(er.frequent_anchors(known, 50, len(rows))) > 1
    got = sorted(map(tuple, er.removal_digests(df).collect()))
    assert got == removed([tuple(r) for r in df.collect()])


def test_packs_keep_whole_hashes():
    """Strings that differ in any bit of either hash stay different, and only the same bits are covered."""
    n = 130
    cols = {"doc": np.arange(n), "row": np.arange(n) + 5, "pos": np.arange(n), "lo": np.full(n, 3), "hi": np.full(n, 9), "key": np.zeros(n, np.uint64), "same": np.zeros(n, np.uint64)}
    cols["key"][:64], cols["same"][64:128] = 1 << np.arange(64, dtype=np.uint64), 1 << np.arange(64, dtype=np.uint64)
    back = er._unpack(er._pack(cols))
    assert all((back[k] == cols[k]).all() for k in cols)
    c, covered = er._covered(back)
    assert c["doc"][covered].tolist() == [129]


def test_columns_named_like_helpers_stay(spark, docs):
    df = docs.limit(50).selectExpr("doc_id", "text", "n_chars", "1 AS __text_hash", "'a' AS __text_hash_", "2 AS __text_hash_d", "3 AS _row", "4 AS _kept")
    df = df.unionByName(df)
    for kept in (er.without_repeats(df), sh.one_of_each(df), nc.without_near_copies(df)):
        assert kept.columns == df.columns and {tuple(r)[3:] for r in kept.collect()} == {(1, "a", 2, 3, 4)}


def test_repeats_on_odd_tables(odd_docs, no_docs):
    got = er.removal_digests(odd_docs).collect()
    assert len(got) == 12 and not any(r.n_removed for r in got if r.doc_id in (None, 1, 2))
    assert er.removal_digests(no_docs).count() == 0
    kept = er.without_repeats(odd_docs)
    assert kept.columns == odd_docs.columns and kept.count() == 12
    assert [r.text for r in kept.filter("doc_id = 5").collect()] == ["And then?"] or kept.filter("doc_id = 5").first().text.endswith("And then?")


def plain_simhash(text):
    import xxhash

    words = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().lower())
    grams = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([b" ".join(words)] if words else [])
    h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h) > 0)


def test_simhash_groups(docs, odd_docs):
    both = docs.select("doc_id", "text").unionByName(odd_docs.select("doc_id", "text"))
    rows = [(r.doc_id, plain_simhash(r.text)) for r in both.collect() if r.doc_id is not None]
    up = list(range(len(rows)))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for n, (_, f) in enumerate(rows):
        for m, (_, g) in enumerate(rows[:n]):
            if (f ^ g).bit_count() <= 2:
                up[top(m)] = top(n)
    got = sh.near_duplicates(both).collect()
    assert sorted((r.doc_id, r.fp % (1 << 64)) for r in got) == sorted(rows)
    by_fp = {f: min(rows[m][0] for m in range(len(rows)) if top(m) == top(n)) for n, (_, f) in enumerate(rows)}
    assert all(r.component_id == by_fp[r.fp % (1 << 64)] for r in got)


def test_simhash_radius_four(spark):
    fps = [0, 0b1111, 0b11111111, 1 << 63, (1 << 63) | 7, -1]
    fps = [f - (1 << 64) if f >= 1 << 63 else f for f in fps]
    links = components(sh.ball_links(spark.createDataFrame([(f,) for f in fps], "fp long"), 4))
    assert {r.node for r in links.collect()} == set(fps[:5]) and len({r.component for r in links.collect()}) == 1
    with pytest.raises(ValueError):
        sh.ball_links(spark.createDataFrame([(1,)], "fp long"), 3)


def test_one_of_each_keeps_one(odd_docs, no_docs):
    kept = sh.one_of_each(odd_docs)
    ids = [r.doc_id for r in kept.collect()]
    assert kept.columns == odd_docs.columns and ids.count(1) == 1 and ids.count(None) == 2 and 3 not in ids and 4 not in ids
    assert sh.one_of_each(no_docs).count() == 0


def plain_groups(rows):
    """Doc_ids kept of (doc_id, text) by comparing all pairs of 5-word shingle sets."""
    sets, up = {}, {}
    for i, t in sorted(rows):
        ws = (t or "").split()
        sets[i] = {tuple(ws[k : k + 5]) for k in range(max(len(ws) - 4, 1))}
        up[i] = i

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = list(sets)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                lo, hi = sorted((top(a), top(b)))
                up[hi] = lo
    return sorted({top(i) for i in ids})


@pytest.mark.parametrize("hub_rounds", [0, 4])
def test_near_copies_equal_brute_force(spark, monkeypatch, hub_rounds):
    """All pairs of similarity 0.8 or more count, the edge itself included, in chains and in a large group too."""
    rnd = random.Random(3)
    vocabulary = [f"w{k}" for k in range(400)]
    base = [rnd.choices(vocabulary, k=rnd.randrange(1, 120)) for _ in range(30)] + [rnd.choices(vocabulary, k=104)]
    common = rnd.choices(vocabulary, k=60)
    texts = list(base)
    for t in base + [base[-1]] * 40:  # copies with some words changed, up to well beyond the limit
        c = list(t)
        for _ in range(rnd.randrange(0, 1 + len(t) // 12)):
            c[rnd.randrange(len(c))] = "new" + str(rnd.randrange(10**6))
        texts += [c, common + rnd.choices(vocabulary, k=rnd.randrange(1, 40))]
    edge = [f"e{k}" for k in range(84)]  # 80 shingles; 100 with 20 words more: exactly 0.8, and 101 with 21 just below
    texts += [edge, edge + [f"f{k}" for k in range(20)], [w + "z" for w in edge], [w + "z" for w in edge] + [f"g{k}" for k in range(21)]]
    rows = [(i, " ".join(t)) for i, t in enumerate(texts)] + [(9001, ""), (9002, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    seen = []
    monkeypatch.setattr(nc, "_verified", lambda p, s, f=nc._verified: seen.append(1) or f(p, s))
    monkeypatch.setattr(nc, "near_copy_groups", lambda d, w, f=nc.near_copy_groups: f(d, w, hub_rounds))
    got = sorted(r.doc_id for r in nc.without_near_copies(df).collect())
    assert got == plain_groups(rows) and len(got) < len(rows) - 40 and seen
    assert len(sh.one_of_each(df).collect()) > len(got)


def test_near_copies_of_pipeline(spark, docs, odd_docs, no_docs):
    import corpus_pipeline as cp

    rows = [(r.doc_id, re.sub("[A-Z]", lambda m: m[0].lower(), r.text or "")) for r in docs.collect()]
    assert sorted(r.doc_id for r in cp.simhash_near_dedup(spark, docs, "").collect()) == plain_groups(rows)
    kept = cp.simhash_near_dedup(spark, odd_docs, "")
    ids = [r.doc_id for r in kept.collect()]
    assert kept.columns == odd_docs.columns and ids.count(1) == 1 and ids.count(None) == 2 and ids.count(7) == 2 and 3 not in ids and 4 not in ids
    assert cp.simhash_near_dedup(spark, no_docs, "").count() == 0


def test_components(spark):
    rnd = random.Random(1)
    edges = [(rnd.randrange(400), rnd.randrange(400)) for _ in range(300)] + [(i, i + 1) for i in range(1000, 1200)] + [(5, 5), (None, 3)]
    up = {}

    def top(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            lo, hi = sorted((top(a), top(b)))
            up[hi] = lo
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: top(x) for x in up}


def canon(x):
    return re.sub(r"\s+", " ", unicodedata.normalize("NFC", unicodedata.normalize("NFC", x).casefold())).strip(" ")


def test_digests(spark, docs, odd_docs):
    both = docs.select("doc_id", "text").unionByName(odd_docs.select("doc_id", "text").filter("doc_id <> 7 AND doc_id <> 1"))
    both = both.groupBy("doc_id").agg(F.min("text").alias("text"))
    rows = sorted((r.doc_id, r.text or "") for r in both.collect() if r.doc_id is not None)
    got = {r.doc_id: r for r in ed.edited_against_next(both).collect()}
    assert len(got) == len(rows)
    for n, (i, t) in enumerate(rows):
        nxt = rows[(n + 1) % len(rows)][1]
        k = len(t) // 4
        e = t[: len(t) - k] + nxt[:k]
        r = got[i]
        assert (r.n_chars, r.edited_sha256) == (len(t), hashlib.sha256(e.encode()).hexdigest())
        assert r.near_edited == float(canon(t) == canon(e)) and r.near_next == float(canon(t) == canon(nxt))
    prints = {}
    for i, t in rows:
        prints.setdefault(canon(t), set()).add(got[i].fingerprint)
    assert all(len(v) == 1 for v in prints.values()) and len({min(v) for v in prints.values()}) == len(prints)


def test_digest_forms(spark, no_docs):
    forms = [unicodedata.normalize(f, "Étệ ñ Ǖ Å") for f in ("NFC", "NFD")] + [" éTệ \n Ñ ǖ Å ", "other"]
    got = [r.fingerprint for r in ed.fingerprints(spark.createDataFrame(list(enumerate(forms)), "doc_id long, text string")).orderBy("doc_id").collect()]
    assert len(set(got[:3])) == 1 and got[3] != got[0]
    assert ed.edited_against_next(no_docs).count() == 0 and ed.duplicate_groups(no_docs).count() == 0


def test_colliding_digests_are_told_apart(spark, monkeypatch):
    """With a hash that puts all texts in one bucket the bytes still decide."""
    monkeypatch.setattr(ed, "digest", lambda c: F.substring(F.md5(F.concat(c, F.lit(""))), 1, 0))
    df = spark.createDataFrame([(1, "a"), (2, "b"), (3, "A")], "doc_id long, text string")
    got = {r.doc_id: r.fingerprint for r in ed.fingerprints(df).collect()}
    assert got[1] == got[3] != got[2]
    many = spark.createDataFrame([(i, f"text {i % 1500}") for i in range(3000)], "doc_id long, text string")
    assert ed.fingerprints(many).groupBy("fingerprint").count().filter("count = 2").count() == 1500
    both = {r.doc_id: r for r in ed.edited_against_next(many.filter("doc_id % 1500 < 40")).collect()}
    assert len({r.fingerprint for r in both.values()}) == 40 and both[0].fingerprint == both[1500].fingerprint
    assert not any(r.near_edited or r.near_next for r in both.values() if r.doc_id % 1500 < 9)


def test_canonical_forms_of_random_letters(spark):
    """Marks in any order, jamo, singletons, letters that fold to several: as Python's tables have them."""
    rnd = random.Random(11)
    pool = [c for c in map(chr, [*range(0x20, 0x3000), *range(0xAC00, 0xD7A4, 7), *range(0xF900, 0xFFEF), *range(0x1D150, 0x1D170), *range(0x11080, 0x110C0)]) if unicodedata.category(c) not in ("Cn", "Cs", "Co")]
    some = [c for c in pool if unicodedata.combining(c) or unicodedata.decomposition(c) or 0x1100 <= ord(c) < 0x1200]
    texts = ["".join(rnd.choice(some if rnd.random() < 0.6 else pool) for _ in range(rnd.randrange(25))) for _ in range(4000)]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "i long, text string")
    blank = re.compile("[ \t-\r\x1c-\x1f\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]+")
    for r in ed.canonical(df, "text", "c").collect():
        x = unicodedata.normalize("NFC", unicodedata.normalize("NFC", texts[r.i]).casefold())
        assert r.c == blank.sub(" ", x).strip(" ")


def test_near_copies_are_simhash_links(spark, monkeypatch):
    """The fingerprints decide which pairs are checked: far ones never reach the exact check, whose sets are those of its pairs alone."""
    import xxhash

    rnd = random.Random(5)
    letters = lambda n: [f"v{rnd.randrange(10**6)}" for _ in range(n)]
    base, line = letters(120), letters(40)
    near = base[:60] + ["x"] + base[61:]
    rows = [(1, " ".join(base)), (2, " ".join(near))] + [(i, " ".join(line + letters(150))) for i in range(3, 12)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    met, made = [], []
    monkeypatch.setattr(nc, "_verified", lambda p, s, f=nc._verified: met.append(p.count()) or made.append(s.count()) or f(p, s))
    assert sorted(r.doc_id for r in nc.without_near_copies(df).collect()) == [1, *range(3, 12)]
    assert max(met) == 1 and max(made) == 2
    met.clear()
    monkeypatch.setattr(nc, "FAR", 0)
    assert nc.without_near_copies(df).count() == 11 and max(met) == 0
    bits = {r.doc_id: r.fp for r in nc.prefixes(df).collect()}
    grams = [b" ".join(w.encode() for w in base[k : k + 5]) for k in range(116)]
    assert sum((sum(xxhash.xxh64_intdigest(g, 42) >> b & 1 for g in grams) > 58) << b for b in range(64)) == bits[1] % 2**64


def test_pairs_of_a_large_group_stay_few(spark, monkeypatch):
    """Copies of one text, many of them edited too much to be near each other: compared in one list, few pairs of them go on to the exact check."""
    rnd = random.Random(8)
    base = [f"b{k}" for k in range(150)]
    rows = []
    for i in range(150):
        c = list(base)
        for at in rnd.sample(range(150), rnd.choice((1, 2, 5, 6, 7))):
            c[at] = f"new{rnd.randrange(10**6)}"
        rows.append((i, " ".join(c)))
    met = []
    monkeypatch.setattr(nc, "_links", lambda p, *more, f=nc._links: met.append(p.count()) or f(p, *more))
    got = sorted(r.doc_id for r in nc.without_near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == plain_groups(rows) and 30 < len(got) < 120
    assert sum(met) < 10 * len(rows)


def test_parities_bound_the_difference():
    rng = np.random.default_rng(4)
    for size, changed in ((1, 1), (60, 7), (3000, 200)):
        a = np.unique(rng.integers(0, 1 << 63, size, np.uint64))
        b = np.unique(np.concatenate([a[changed:], rng.integers(0, 1 << 63, changed, np.uint64)]))
        differ = int(np.bitwise_count(nc.parities(a) ^ nc.parities(b)).sum())
        assert differ <= len(np.setxor1d(a, b)) and (differ > 0) == (len(np.setxor1d(a, b)) > 0) and not (nc.parities(a) ^ nc.parities(a)).any()
