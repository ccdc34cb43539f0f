"""Token files, token counts and pieces against their libraries."""

import random
import zlib

import numpy as np
from booltensor import _tokenizer_assets as P
import pytest
import sentencepiece
from tokenizers import Tokenizer

from booltensor.llm import pieces as pc
from booltensor.llm import token_counts as tc
from booltensor.llm import token_files as tf
from booltensor.llm.common import scratch

BYTE, WORD, PIECE = (P.path(x) for x in ("byte_bpe_50k.json", "word_bpe_49k.json", "piece_bpe_32k.model"))
ODD = ["", " ", "a  b   c", "it're don't '", " x", "x \n", "\n x", "\n \nbar", "a\n \n b", "ΑΣ ΌΣΟΣ İ", "😀😀 日本語", "x<|endoftext|>y <|startoftext|>", "½ ²³ 12345", "　 a\tb\r\n\x00z", "a\x1cb \x1c c", "▁ ▁▁x", "ẹ́"]


@pytest.fixture(scope="module")
def texts(docs):
    rnd = random.Random(7)
    made = ["".join(rnd.choice(" \n\t'sab.é½中\xa0!1▁") for _ in range(rnd.randrange(1, 14))) for _ in range(3000)]
    return ODD + made + [r.text for r in docs.collect()]


def test_coding_round_trip():
    rng = np.random.default_rng(1)
    for _ in range(20):
        counts = rng.integers(0, 9, 12)
        v = (rng.integers(0, 1 << 32, counts.sum()) >> rng.integers(0, 32, counts.sum())).astype(np.uint32)
        parts = tf.pack(v, counts)
        assert (tf.unpack(b"".join(c for c, _ in parts), b"".join(d for _, d in parts), counts) == v).all()


def test_ids_equal_the_library(texts):
    e, lib = tf.Encoder(BYTE), Tokenizer.from_file(BYTE)
    for t in texts:
        assert np.frombuffer(e.encode(t), e.kind).tolist() == lib.encode(t, add_special_tokens=False).ids


def test_files_read_back(spark, docs, odd_docs):
    both = docs.select("doc_id", "text").unionByName(odd_docs.select("doc_id", "text"))
    folder, lib = scratch(spark, "t"), Tokenizer.from_file(BYTE)
    got = tf.read_files(tf.write_files(both, BYTE, folder, ids_per_file=20000), folder).collect()
    ids = {}
    for r in both.collect():
        if r.doc_id is not None:
            ids.setdefault(r.doc_id, []).append([*lib.encode(r.text or "", add_special_tokens=False).ids, 0])
    assert len({r.file_no for r in got}) > 1
    at = 0
    for r in sorted(got, key=lambda r: r.start):
        assert r.start == at
        at += r.n_tokens
        assert (r.n_tokens, r.ids_crc32) in [(len(x), zlib.crc32(np.array(x, "<u4").tobytes())) for x in ids[r.doc_id]]
    assert [r.doc_id for r in sorted(got, key=lambda r: r.start)] == sorted(r.doc_id for r in got)
    assert len(got) == sum(map(len, ids.values()))


def test_counts_equal_the_library(texts):
    c, lib = tc.PrefixCounter(WORD), Tokenizer.from_file(WORD)
    for t in texts:
        assert c.count(t) == len(lib.encode(t, add_special_tokens=False).ids)


def test_every_prefix(texts):
    """Stored counts equal those of encoding each prefix anew, special strings, clitics, marks and letters of several bytes included."""
    c, lib = tc.PrefixCounter(WORD), Tokenizer.from_file(WORD)
    more = ["it're o'clock, don't!", "Straße élan 123 ½!!", "unbelievable  tokenisation\n x", "hello <|startoftext|> world", "..<|endoftext|><|endoftext|>'s 日本<|start <|endoftext|>"]
    for t in [*more, *texts[::40]]:
        n = c.stream(t)[:400]
        want = [len(lib.encode(n[:i], add_special_tokens=False).ids) for i in range(len(n) + 1)]
        counts = c.prefix_counts(t)
        assert counts[: len(n) + 1].tolist() == want and len(counts) == len(c.stream(t)) + 1
        assert (tc.unpacked(tc.packed(counts)) == counts).all()
        for budget in range(-1, min(want[-1] + 1, 30)):
            assert tc.longest_within(counts[: len(n) + 1], budget) == max((i for i, w in enumerate(want) if w <= budget), default=0)


def test_pairs_fit_as_merging_says():
    """Whether two tokens stay side by side, against plain merging of their text."""
    rnd = random.Random(5)
    for paths in (tc.PrefixCounter(WORD).paths, pc.PieceTransducer(PIECE).paths):
        tokens = [t for t in paths.tokens if len(t) < 20]
        short = [t for t in tokens if len(t) < 4 and t != paths.end]
        opened = [t for t in short if not (paths.end and t.endswith(paths.end))]
        for _ in range(20000):
            a, b = rnd.choice(opened), rnd.choice(short if rnd.random() < 0.5 else tokens)
            assert paths._fits((a, b)) == (paths.merged(paths.symbols(a) + paths.symbols(b)) == [a, b])


def test_counts_on_odd_tables(odd_docs, no_docs):
    got = tc.token_counts(odd_docs, WORD, 100).collect()
    assert len(got) == 12 and all(r.n_bytes == 0 and r.n_tokens == 0 for r in got if r.doc_id in (2, 3))
    assert sum(r.over_limit for r in got) == 1
    assert tc.token_counts(no_docs, WORD).count() == 0


def test_budget_from_stored_tables(spark, docs, odd_docs):
    """Answers come from the tables alone and equal the library's count of the text that is kept."""
    both = docs.select("doc_id", "text").unionByName(odd_docs.select("doc_id", "text").filter("doc_id = 6 OR doc_id = 2"))
    t = tc.prefix_tables(both, WORD)
    c, lib = tc.counter(WORD), Tokenizer.from_file(WORD)
    texts = {}
    for d in both.collect():
        texts.setdefault(d.doc_id, set()).add(c.stream(d.text or ""))
    for r in tc.within_budget(t, 40).collect():
        assert r.n_tokens <= 40 and r.n_tokens in {len(lib.encode(x[: r.keep_chars], add_special_tokens=False).ids) for x in texts[r.doc_id]}
    assert tc.within_budget(t, 0).filter("n_tokens <> 0").count() == 0
    at = tc.counts_at(t.selectExpr("*", "n_chars div 2 AS half"), "half").collect()
    assert all(r.n_tokens in {len(lib.encode(x[: r["at"]], add_special_tokens=False).ids) for x in texts[r.doc_id]} for r in at)
    assert tc.counts_at(t.selectExpr("*", "n_chars + 1 AS off"), "off").filter("n_tokens IS NOT NULL").count() == 0


def test_pieces_equal_the_library(texts):
    t, lib = pc.PieceTransducer(PIECE), sentencepiece.SentencePieceProcessor(model_file=PIECE)
    for x in texts:
        ids = lib.encode(x)
        assert t.encode(x) == ids and t.decode(ids) == lib.decode(ids)


def hand_made(path, pieces, kind, prefix=True, collapse=True, suffix=False, fallback=False, rule=True):
    """A model file with given pieces, the library's own normalisation rules, and nothing trained."""
    from sentencepiece import sentencepiece_model_pb2 as pb

    m = pb.ModelProto()
    m.ParseFromString(sentencepiece.SentencePieceNormalizer(rule_name="nmt_nfkc").serialized_model_proto())
    if not rule:
        m.normalizer_spec.precompiled_charsmap = b""
    m.normalizer_spec.add_dummy_prefix, m.normalizer_spec.remove_extra_whitespaces, m.normalizer_spec.escape_whitespaces = prefix, collapse, True
    m.trainer_spec.model_type, m.trainer_spec.treat_whitespace_as_suffix, m.trainer_spec.byte_fallback = kind, suffix, fallback
    del m.pieces[:]
    for text, score, of in [("<unk>", 0.0, 2), ("<s>", 0.0, 3), ("</s>", 0.0, 3), *([(f"<0x{b:02X}>", 0.0, 6) for b in range(256)] if fallback else []), *((p, s, 1) for p, s in pieces)]:
        m.pieces.add(piece=text, score=score, type=of)
    path.write_bytes(m.SerializeToString())
    return str(path)


@pytest.mark.parametrize(("prefix", "collapse", "suffix", "fallback", "rule"), [(1, 1, 0, 0, 1), (0, 0, 0, 1, 1), (1, 1, 1, 1, 0), (0, 1, 0, 0, 1), (1, 0, 0, 1, 1)])
def test_unigram_models_equal_the_library(tmp_path, prefix, collapse, suffix, fallback, rule):
    """Normaliser, scores, unknown letters and byte fallback of hand-made models, against the library."""
    rnd = random.Random(8)
    letters = "abcé▁1가"
    made = {c: -8.0 - n / 4 for n, c in enumerate("abé▁1가")}
    while len(made) < 60:
        made.setdefault("".join(rnd.choice(letters) for _ in range(rnd.randrange(2, 6))), -rnd.randrange(8, 60) / 4 - len(made) / 1024)
    path = hand_made(tmp_path / "m.model", list(made.items()), pc.UNIGRAM, prefix, collapse, suffix, fallback, rule)
    t, lib = pc.PieceTransducer(path), sentencepiece.SentencePieceProcessor(model_file=path)
    norm = sentencepiece.SentencePieceProcessor(model_file=path).normalize
    for _ in range(3000):
        x = "".join(rnd.choice("abcé1 가 e\u0301①ｈｱﾞ\t\u3000½ﬁ\u200bz▁㍿") for _ in range(rnd.randrange(16)))
        assert t.norm.apply(x) == norm(x)
        assert t.encode(x) == lib.encode(x), x


def test_bpe_models_with_rules_equal_the_library(tmp_path):
    rnd = random.Random(3)
    made = {c: 0.0 for c in "abcé▁1"}
    while len(made) < 70:
        x, y = rnd.choice(list(made)), rnd.choice(list(made))
        if len(x + y) < 7:
            made.setdefault(x + y, -float(len(made)))
    path = hand_made(tmp_path / "b.model", list(made.items()), pc.BPE, fallback=True)
    t, lib = pc.PieceTransducer(path), sentencepiece.SentencePieceProcessor(model_file=path)
    for _ in range(2000):
        x = "".join(rnd.choice("aabbccé1 e\u0301①ｈ\t½z▁") for _ in range(rnd.randrange(20)))
        assert t.encode(x) == lib.encode(x), x


def test_one_path_alone_is_finite(texts):
    """The whole composition, every arc of finite weight, reaches one state at each position, and its shortest path is the encoding."""
    from booltensor.llm.transducers import tropical_path

    t = pc.PieceTransducer(PIECE)
    for x in texts[:300]:
        n = t.norm.apply(x)[:80]
        arcs = list(t.composed(n))
        reached = {}
        for _, b, _, _ in arcs:
            reached.setdefault(b[0], set()).add(b)
        assert all(len(v) == 1 for v in reached.values())
        assert tropical_path(arcs, (0, None), lambda s, n=n: s[0] == len(n))[1] == t.shortest(n)


def test_pieces_on_odd_tables(odd_docs, no_docs):
    got = pc.round_trip(odd_docs, PIECE).collect()
    assert len(got) == 12 and all(r.exact for r in got)
    assert pc.decode(pc.encode(odd_docs, PIECE), PIECE).count() == 12
    assert pc.encode(no_docs, PIECE).count() == 0
