"""SentencePiece encoding and decoding as shortest paths of a weighted transducer."""

from __future__ import annotations

import functools
import hashlib
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
from pyspark.sql import DataFrame

from .bpe_paths import Memo, PairPaths
from .common import docs_of, map_rows
from .transducers import Arc, Rewriter, Trie, charsmap_rules, tropical_path

SPACE = "▁"
#: Fixed values of the model file's piece types.
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
#: Fixed values of the model file's kinds of model.
UNIGRAM, BPE = 1, 2


class Normaliser:
    """The first transducer of a model file: its rewriting rules, runs of spaces, the added space, spaces as marks."""

    def __init__(self, spec, as_suffix: bool, symbols: Iterable[str]):
        self.rules = Rewriter(charsmap_rules(spec.precompiled_charsmap), symbols if spec.precompiled_charsmap else ())
        self.added, self.as_suffix = spec.add_dummy_prefix, as_suffix
        self.collapse, self.mark = spec.remove_extra_whitespaces, SPACE if spec.escape_whitespaces else " "

    def apply(self, text: str) -> str:
        text = self.rules.apply(text)
        if self.collapse:
            text = " ".join(x for x in text.split(" ") if x)
        if not text:
            return ""
        text = text.replace(" ", self.mark)
        if self.collapse:
            text = text.rstrip(self.mark)
        if not self.added:
            return text
        return text + self.mark if self.as_suffix else self.mark + text


class PieceTransducer:
    """A model file compiled to transducers: the normaliser, then a lexicon of pieces with byte fallback.

    Composed with an input, the states are (position, last piece), an arc reads one piece from a position on, and
    weights live in the tropical semiring. Unigram models: minus the piece's score, and a letter without a piece costs 10
    more than the worst; the last piece doesn't matter. BPE models: 1, or infinity (no arc) where the pair of pieces is one that
    merging never leaves side by side. Then one state alone is reached at each position, so the shortest path is the
    model's own segmentation, and relaxing stops at the first finite arc into each position.
    """

    def __init__(self, path: str, most: int = 300_000):
        from sentencepiece import sentencepiece_model_pb2 as pb

        model = pb.ModelProto()
        with open(path, "rb") as f:
            model.ParseFromString(f.read())
        if model.trainer_spec.model_type not in (UNIGRAM, BPE):
            raise ValueError("only unigram and BPE models are compiled")
        self.unigram = model.trainer_spec.model_type == UNIGRAM
        self.pieces = [p.piece for p in model.pieces]
        self.kinds = [p.type for p in model.pieces]
        symbols = [p.piece for p in model.pieces if p.type == USER]
        if symbols and not self.unigram:
            raise ValueError("BPE models with symbols of the user's own aren't compiled")
        self.norm = Normaliser(model.normalizer_spec, model.trainer_spec.treat_whitespace_as_suffix, symbols)
        self.ids = {p.piece: i for i, p in enumerate(model.pieces) if p.type in (NORMAL, USER)}
        self.score = {p.piece: p.score for p in model.pieces if p.type in (NORMAL, USER)}
        top = max((p.score for p in model.pieces if p.type == NORMAL), default=0.0)
        self.score |= {p: len(p.encode()) * top - 0.1 for p in symbols}
        self.bytes = {int(p.piece[3:5], 16): i for i, p in enumerate(model.pieces) if p.type == BYTE}
        self.unknown = next(i for i, p in enumerate(model.pieces) if p.type == UNKNOWN)
        order = {p: -s for p, s in self.score.items()}
        self.paths = PairPaths(lambda a, b: order.get(a + b), self.ids, None, most)
        self.lexicon = Trie({p: p for p in self.score})
        self.worst = min((p.score for p in model.pieces if p.type == NORMAL), default=0.0) - 10.0
        self.chunks = None if self.unigram else self._cuts()
        self.memo = Memo(self._chunk, most, 64)

    def _cuts(self):
        """A pattern of chunks such that no piece reaches over the border of two; None if spaces stand inside pieces.

        Borders lie before a run of spaces, around a letter of no longer piece, and where a word letter meets a sign.
        word: letters and digits that in no piece stand before a sign; mixed: those that do.
        """
        import re

        bodies = [p.lstrip(SPACE) for p in self.ids if len(p) > 1]
        if any(SPACE in b for b in bodies):
            return None
        known = {c for b in bodies for c in b}
        mixed = {x for b in bodies for x, y in zip(b, b[1:], strict=False) if x.isalnum() and not y.isalnum()}
        word = {c for c in known if c.isalnum()} - mixed
        cls = lambda cs: f"[{''.join(map(re.escape, sorted(cs)))}]" if cs else "(?!)"
        lead = cls(known - word)
        return re.compile(f"{SPACE}*{lead}*(?:{cls(word)}+(?:{cls(mixed)}{lead}*)?)+|{SPACE}*{lead}+|{SPACE}+|.", re.DOTALL)

    def composed(self, text: str) -> Iterator[Arc]:
        """All arcs of the lexicon composed with a normalised text, with finite weight, from states that are reached."""
        states: list[set] = [set() for _ in range(len(text) + 1)]
        states[0].add(None)
        for i in range(len(text)):
            found = [(j, p) for j, p in self.lexicon.matches(text, i)]
            if not any(j == i + 1 for j, _ in found):
                found.append((i + 1, text[i]))
            for last in states[i]:
                for j, p in found:
                    if self.unigram:
                        states[j].add(None)
                        yield (i, None), (j, None), p, -self.score.get(p, self.worst)
                    elif p not in self.ids or self.paths.fits[last, p]:
                        states[j].add(p)
                        yield (i, last), (j, p), p, 1.0

    def shortest(self, text: str) -> list[str]:
        """Pieces of the shortest path through the composition with a normalised text."""
        if self.unigram:
            return tropical_path(self.composed(text), (0, None), lambda s: s[0] == len(text))[1]
        return self.paths.split(text)

    def _chunk(self, chunk: str) -> bytes:
        out: list[int] = []
        lost = False
        for piece in self.shortest(chunk):
            i = self.ids.get(piece)
            if i is not None:
                out.append(i)
            elif self.bytes:
                out += [self.bytes[b] for b in piece.encode("utf-8", "replace")]
            elif not lost:
                out.append(self.unknown)  # one for a run of unknown letters
            lost = i is None
        return np.array(out, "<i4").tobytes()

    def encode_bytes(self, text: str) -> bytes:
        """Ids as little-endian 32-bit integers."""
        text = self.norm.apply(text)
        return b"".join(map(self.memo.__getitem__, self.chunks.findall(text) if self.chunks else [text] if text else []))

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.encode_bytes(text), "<i4").tolist()

    @functools.cached_property
    def output(self) -> list[bytes]:
        """What each id writes on the output side, in bytes."""
        back = {i: bytes([b]) for b, i in self.bytes.items()}
        return [back[i] if k == BYTE else b"" if k == CONTROL else " ⁇ ".encode() if k == UNKNOWN else p.replace(SPACE, " ").encode() for i, (p, k) in enumerate(zip(self.pieces, self.kinds, strict=True))]

    def decode(self, ids) -> str:
        """The text of ids; bytes that are no UTF-8 come back as U+FFFD."""
        out = b"".join(map(self.output.__getitem__, ids)).decode("utf-8", "replace")
        if not self.norm.added:
            return out
        return out.removesuffix(" ") if self.norm.as_suffix else out.removeprefix(" ")


@functools.lru_cache(maxsize=2)
def transducer(path: str) -> PieceTransducer:
    """One transducer a worker process."""
    return PieceTransducer(path)


def encode(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, ids, n_pieces) of every whole text. Null and empty texts give no ids; repeated rows stay; an empty table gives none."""

    def make():
        t = transducer(path)

        def fn(ids, texts):
            out = [np.frombuffer(t.encode_bytes(x), "<i4") for x in texts]
            return ids, out, [len(x) for x in out]

        return fn

    return map_rows(docs_of(docs), make, "doc_id long,ids array<int>,n_pieces long")


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """(doc_id, text) from (doc_id, ids); null ids give the empty text."""

    def make():
        t = transducer(path)
        return lambda ids, pieces: (ids, [t.decode(p or []) for p in pieces])

    return map_rows(encoded.select("doc_id", "ids"), make, "doc_id long,text string")


def round_trip(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, n_bytes, n_pieces, ids_crc32, decoded_sha256, exact): every text encoded, decoded from its ids, and compared.

    Null texts are empty and exact; repeated rows stay; an empty table gives none; other columns are not read.
    """

    def make():
        t = transducer(path)

        def fn(ids, texts):
            rows = []
            for x in texts:
                b = t.encode_bytes(x)
                back = t.decode(np.frombuffer(b, "<i4").tolist())
                rows.append((len(x.encode("utf-8", "replace")), len(b) // 4, zlib.crc32(b), hashlib.sha256(back.encode("utf-8", "replace")).hexdigest(), back == x))
            return ids, *(map(list, zip(*rows, strict=True)) if rows else ([], [], [], [], []))

        return fn

    return map_rows(docs_of(docs), make, "doc_id long,n_bytes long,n_pieces long,ids_crc32 long,decoded_sha256 string,exact boolean")


def op4_query(spark, sf_dir: str) -> DataFrame:
    """round_trip of ``documents``; see there for nulls and repeated rows."""
    from booltensor import _tokenizer_assets

    from .common import table

    return round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))
