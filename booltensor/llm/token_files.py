"""Token-id files: ids by frequency rank, in byte-aligned variable-length coding with separate control bytes."""

from __future__ import annotations

import functools
import itertools
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .bpe_paths import Memo
from .common import docs_of, dropped, get_file, map_rows, put_file, scratch, staged

#: Fixed values of the file format: magic string; header of a document (doc_id, number of ids, bytes of data);
#: footer (place of the index, number of documents).
MAGIC = b"FRQIDS01"
DOC, FOOT = "<qIQ", "<QQ8s"


@functools.cache
def length_table() -> np.ndarray:
    """lengths[c]: the data bytes of the four numbers that control byte c describes, two bits each, lowest first."""
    c = np.arange(256, dtype=np.uint16)
    return (((c[:, None] >> np.array([0, 2, 4, 6])) & 3) + 1).astype(np.uint8)


def _places(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(place of each number among the two-bit codes, control bytes of each list): a list begins with a control byte of its own."""
    heads = -(-counts // 4)
    shift = 4 * (np.cumsum(heads) - heads) - (np.cumsum(counts) - counts)
    return np.arange(counts.sum()) + np.repeat(shift, counts), heads


def pack(values: np.ndarray, counts: np.ndarray) -> list[tuple[bytes, bytes]]:
    """(control bytes, data bytes) of each of several lists of unsigned 32-bit numbers, ``values`` holding them in turn.

    A number takes one to four bytes; a control byte has the lengths of four numbers.
    """
    v = np.ascontiguousarray(values, "<u4")
    extra = (v > 0xFF).astype(np.uint8) + (v > 0xFFFF) + (v > 0xFFFFFF)
    width = int(extra.max()) + 1 if len(v) else 1
    wide = v.astype("<u2") if width <= 2 else v  # most vocabularies fit two bytes
    data = wide.view(np.uint8).reshape(len(v), -1)[np.arange(wide.itemsize) <= extra[:, None]].tobytes()
    at, heads = _places(counts)
    codes = np.zeros(4 * heads.sum(), np.uint8)
    codes[at] = extra
    control = (codes.reshape(-1, 4) << np.array([0, 2, 4, 6], np.uint8)).sum(axis=1, dtype=np.uint8).tobytes()
    ends = np.concatenate([[0], np.cumsum(extra.astype(np.int64) + 1)])[np.concatenate([[0], np.cumsum(counts)])].tolist()
    tops = np.concatenate([[0], np.cumsum(heads)]).tolist()
    return [(control[tops[k] : tops[k + 1]], data[ends[k] : ends[k + 1]]) for k in range(len(counts))]


def unpack(control: bytes, data: bytes, counts: np.ndarray) -> np.ndarray:
    """The numbers of several lists back, in turn: lengths by table lookup, then one gather for each of four byte places."""
    at, _ = _places(counts)
    size = length_table()[np.frombuffer(control, np.uint8)].reshape(-1)[at].astype(np.int64)
    place = np.cumsum(size) - size
    padded = np.frombuffer(data + b"\0\0\0", np.uint8)
    out = np.zeros(len(at), np.uint32)
    for k in range(int(size.max()) if len(size) else 0):
        more = np.flatnonzero(size > k) if k else slice(None)
        out[more] |= padded[place[more] + k].astype(np.uint32) << np.uint32(8 * k)
    return out


SIGNS = "!\"#$%&()*+,-./:;<=>?@[]^_`{|}~"  # signs that form one pre-token after a word


#: Fixed list: white space other than space and line end.
BLANKS = "\t\v\f\r\x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"


def even(text: str) -> bool:
    """Whether all white space is single spaces and line ends between other letters, so that each line end is a token of its own."""
    return bool(text) and not ("  " in text or "\n\n" in text or " \n" in text or "\n " in text or text[0] in " \n" or text[-1] in " \n" or any(c in text for c in BLANKS))


class Encoder:
    """Ids of whole texts by the tokenizers library.

    Byte-level files without a normaliser are taken apart here: at spaces, then into pre-tokens, whose ids the library's
    model gives once and a memo keeps. Other files, and texts with special strings, go to the library whole.
    """

    def __init__(self, path: str, most: int = 400_000):
        import json
        from array import array

        import regex
        from tokenizers import Tokenizer

        from .token_counts import byte_letters

        self.lib = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        pre = spec.get("pre_tokenizer") or {}
        self.marks = [t["content"] for t in spec["added_tokens"]]
        self.plain = spec.get("normalizer") is None and spec.get("post_processor") is None and pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space")
        #: Fixed pattern of byte-level pre-tokens.
        self.words = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
        self.straddles = regex.compile(r"\s (?!\S)")
        self.code = "I" if self.lib.get_vocab_size() > 1 << 16 else "H"
        self.kind = "<u4" if self.code == "I" else "<u2"
        self.array, self.model = array, self.lib.model
        self.letters = {b: c for b, c in enumerate(byte_letters())}
        self.token = Memo(self._token, most // 4)
        self.first, self.later = Memo(self._piece, most // 4), Memo(self._later, most)
        self.line = self._token("\n") if self.plain else b""

    def _token(self, word: str) -> bytes:
        spelled = "Ġ" + word[1:] if word.isascii() and word[1:].isalpha() and word[0] == " " else word.encode("utf-8", "replace").decode("latin-1").translate(self.letters)
        return self.array(self.code, [t.id for t in self.model.tokenize(spelled)]).tobytes()

    def _piece(self, piece: str) -> bytes:
        return self._token(piece) if piece.isalpha() else b"".join(map(self.token.__getitem__, self.words.findall(piece)))

    def _later(self, piece: str) -> bytes:
        """Ids of what follows a space, with the space: mostly a word, or a word and signs."""
        if piece.isalpha():
            return self._token(" " + piece)
        word = piece.rstrip(SIGNS)
        if word.isalpha():
            return self.later[word] + self.token[piece[len(word) :]]
        return b"".join(map(self.token.__getitem__, self.words.findall(" " + piece)))

    def encode(self, text: str) -> bytes:
        if not self.plain or any(m in text for m in self.marks):
            return self.array(self.code, self.lib.encode(text, add_special_tokens=False).ids).tobytes()
        if even(text):
            lines = text.split("\n")
        elif self.straddles.search(text):  # a run of white space that a cut at spaces would change
            return b"".join(map(self.token.__getitem__, self.words.findall(text)))
        else:
            lines = [text]
        out: list[bytes] = []
        for line in lines:
            first, *later = line.split(" ")
            out.append(self.first[first])
            out += map(self.later.__getitem__, later)
            out.append(self.line)
        return b"".join(out[:-1])


@functools.lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    """One encoder a worker process."""
    return Encoder(path)


def encode(docs: DataFrame, path: str, end_id: int = 0) -> DataFrame:
    """(doc_id, ids): each whole text's ids with ``end_id`` appended, as little-endian integers of 2 bytes (4 for large vocabularies)."""

    def make():
        e = encoder(path)
        end = np.array([end_id], e.kind).tobytes()
        return lambda ids, texts: (ids, [e.encode(t) + end for t in texts])

    return map_rows(docs_of(docs), make, "doc_id long,ids binary")


def id_counts(encoded: DataFrame, kind: str) -> DataFrame:
    """(id, n) over all ids; one row for each id and task is shuffled."""

    def run(batches):
        total = np.zeros(0, np.int64)
        for b in batches:
            c = np.bincount(np.frombuffer(b"".join(b.column(0).to_pylist()), kind))
            if len(c) > len(total):
                total = np.concatenate([total, np.zeros(len(c) - len(total), np.int64)])
            total[: len(c)] += c
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen.astype(np.int64)), pa.array(total[seen])], names=["id", "n"])

    return encoded.select("ids").mapInArrow(run, "id long,n long").groupBy("id").agg(F.sum("n").alias("n"))


def write_files(docs: DataFrame, path: str, folder: str, end_id: int = 0, ids_per_file: int = 1 << 24) -> DataFrame:
    """Write all documents in ascending doc_id order to ``folder``; return the manifest (file_no, uri, docs, n_ids, start).

    The frequency ranks are over all ids of all documents; the table is bounded by the vocabulary, and ``ranks.u4`` in the
    folder holds it (ranks.u4[r] is the id of rank r). Documents with one doc_id follow each other in the order of their
    ids. A file holds documents of one doc_id range; a task writes its file under a passing name and moves it, so a task
    that runs again replaces the file with the same bytes. Null texts are empty (the end id only); rows without a doc_id
    are left out; an empty table writes no files.
    """
    from tokenizers import Tokenizer

    size = Tokenizer.from_file(path).get_vocab_size()
    kind = "<u4" if size > 1 << 16 else "<u2"
    enc = staged(encode(docs.filter("doc_id IS NOT NULL"), path, end_id), "ids")
    found = id_counts(enc, kind).collect()  # one row an id: bounded by the vocabulary
    total = sum(r.n for r in found)
    by_rank = [r.id for r in sorted(found, key=lambda r: (-r.n, r.id))]
    put_file(f"{folder}/ranks.u4", np.array(by_rank, "<u4").tobytes())
    rank_of = np.zeros(max(by_rank, default=0) + 1, np.uint32)
    rank_of[by_rank] = np.arange(len(by_rank), dtype=np.uint32)

    def run(batches):
        from pyspark import TaskContext

        no = TaskContext.get().partitionId()
        body, index, at, n_ids = [MAGIC], [], len(MAGIC), 0
        width = np.dtype(kind).itemsize
        for b in batches:
            for k in range(0, b.num_rows, 512):
                doc_ids, ids = (c.to_pylist() for c in b.slice(k, 512).columns)
                counts = np.fromiter((len(x) // width for x in ids), np.int64, len(ids))
                for doc_id, n, (control, data) in zip(doc_ids, counts.tolist(), pack(rank_of[np.frombuffer(b"".join(ids), kind)], counts), strict=True):
                    index.append((doc_id, at))
                    body += [struct.pack(DOC, doc_id, n, len(data)), control, data]
                    at += struct.calcsize(DOC) + len(control) + len(data)
                n_ids += int(counts.sum())
        if index:
            uri = f"{folder}/ids-{no:07d}.frq"
            put_file(uri, b"".join([*body, np.array(index, "<i8").tobytes(), struct.pack(FOOT, at, len(index), MAGIC)]))
            yield pa.RecordBatch.from_arrays([pa.array([no], pa.int32()), pa.array([uri]), pa.array([len(index)], pa.int64()), pa.array([n_ids], pa.int64())], names=["file_no", "uri", "docs", "n_ids"])

    files = max(1, -(-total // ids_per_file))
    ordered = enc.repartitionByRange(files, "doc_id").sortWithinPartitions("doc_id", "ids")
    manifest = staged(ordered.mapInArrow(run, "file_no int,uri string,docs long,n_ids long"), "manifest")
    dropped(enc)
    before = F.sum("n_ids").over(W.orderBy("file_no").rowsBetween(W.unboundedPreceding, -1))  # one row a file
    return manifest.withColumn("start", F.coalesce(before, F.lit(0)))


def read_documents(uri: str, at_once: int = 512):
    """(doc_ids, counts, ranks) of a file's documents in its order, some at a time; ranks holds their lists in turn."""
    with get_file(uri) as f:
        buf = memoryview(f.read())
    index_at, n, magic = struct.unpack(FOOT, buf[-struct.calcsize(FOOT) :])
    if magic != MAGIC or bytes(buf[: len(MAGIC)]) != MAGIC:
        raise ValueError(f"{uri} is no token-id file")
    places = np.frombuffer(buf, "<i8", 2 * n, index_at).reshape(-1, 2)[:, 1].tolist()
    for k in range(0, n, at_once):
        ids, counts, control, data = [], [], [], []
        for at in places[k : k + at_once]:
            doc_id, count, size = struct.unpack_from(DOC, buf, at)
            at += struct.calcsize(DOC)
            head = at - (-count // 4)
            ids.append(doc_id)
            counts.append(count)
            control.append(buf[at:head])
            data.append(buf[head : head + size])
        yield ids, counts, unpack(b"".join(control), b"".join(data), np.array(counts, np.int64))


def read_files(manifest: DataFrame, folder: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32, file_no) of every document, from the files alone; start counts the ids before it."""

    def run(batches):
        with get_file(f"{folder}/ranks.u4") as f:
            by_rank = np.frombuffer(f.read(), "<u4")
        for b in batches:
            for no, uri, start in zip(*(c.to_pylist() for c in b.columns), strict=True):
                for doc_ids, counts, ranks in read_documents(uri):
                    own = memoryview(by_rank[ranks]).cast("B")
                    ends = [0, *itertools.accumulate(counts)]
                    crcs = [zlib.crc32(own[4 * a : 4 * z]) for a, z in itertools.pairwise(ends)]
                    cols = doc_ids, [start + a for a in ends[:-1]], counts, crcs, [no] * len(doc_ids)
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["doc_id", "start", "n_tokens", "ids_crc32", "file_no"])
                    start += ends[-1]

    n = max(1, manifest.count())
    spread = manifest.select("file_no", "uri", "start").repartition(n, "file_no")
    return spread.mapInArrow(run, "doc_id long,start long,n_tokens long,ids_crc32 long,file_no long")


def op1_query(spark, sf_dir: str) -> DataFrame:
    """``documents`` written to token files and read back; see write_files for nulls and repeated rows."""
    from booltensor import _tokenizer_assets

    from .common import table

    folder = scratch(spark, "token-files")
    manifest = write_files(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), folder)
    return read_files(manifest, folder)
