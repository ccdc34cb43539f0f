"""Exact removal of byte strings that an earlier document holds: distributed candidates, suffix orders, spans.

A string of ``width`` bytes has a content-defined anchor: the leftmost of its ``SEED``-byte pieces with the least hash.
Equal strings have equal anchors in equal places, so the strings that an anchor stands for (a stretch of consecutive
starts) meet those of equal anchors elsewhere in one bucket of the anchor's hash. Anchors with all their strings equal
need no more than the smallest doc_id; equal means equal in 128 bits of hashes. Where equal anchors stand in different
strings, at the edges of repeats, the strings' bytes are fetched. Each anchor's texts are trimmed to where they may share
strings; equal trimmed texts need no more, and different ones are put in suffix order by suffix_groups, where equal
strings are neighbours. Anchors that very many documents have are found beforehand in a sample; what surrounds them is
dealt out by its own hash and compared string by string, since no task could hold all of it.
Rows are told apart by doc_id and a hash of the text, so rows of one doc_id are judged each by itself.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import docs_of, dropped, free_name, short_batches, staged, tidied
from .suffix_groups import suffix_order

SEED = 20  # bytes of an anchor; at most width / 2
MIX1, MIX2 = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
CHUNK = 1 << 20  # bytes of text scanned at once
SORTED = 1 << 18  # bytes of text put in suffix order at once, at about 150 bytes of memory each
HELD = 1_000_000  # anchors (38 bytes each) that a task holds before it packs them
BUCKET = 1 << 23  # bytes of text whose anchors make a bucket, about half a million of them
OFTEN_ROWS = 512  # rows of one string, or a 65536th of all if that is more, from which it is broadcast
MOST_PARTS = 1 << 15  # tasks of a step at most; each takes its buckets one by one
SAMPLE, MANY = (64, 5_000, 2_000_000), 256  # one document in so many, and how many of them at least and at most; different surroundings in the sample from which an anchor is frequent
#: Columns of an anchor: its document and row, place, distances to the first and last start (see anchors), hashes of the anchor and of its strings.
FIELDS = (("doc", np.int64), ("row", np.int64), ("pos", np.uint32), ("lo", np.uint8), ("hi", np.uint8), ("key", np.uint64), ("same", np.uint64))


def _mix(h: np.ndarray, add: np.ndarray, k: int) -> np.ndarray:
    h = (h ^ add) * np.uint64((MIX1 * (2 * k + 1)) & (1 << 64) - 1)
    return h ^ (h >> np.uint64(29))


def _eights(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one number (a view)."""
    return np.ndarray((max(len(buf) - 7, 0),), "<u8", buf, 0, (1,))


def _string_hash(e: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    """64-bit hash of the ``n`` bytes from each place."""
    h = np.full(len(at), n, np.uint64)
    for k, off in enumerate([*range(0, n - 8, 8), n - 8]):
        h = _mix(h, e[at + off], k)
    return h * np.uint64(MIX2) ^ (h >> np.uint64(32))


def _least(h: np.ndarray, w: int) -> np.ndarray:
    """Least of ``w`` values from each place on, by doubling."""
    m, k = h, 1
    while 2 * k <= w:
        m = np.minimum(m[:-k], m[k:])
        k *= 2
    return np.minimum(m[: len(h) - w + 1], m[w - k : len(h) - w + 1 + w - k]) if w > k else m


def anchors(texts: list[bytes], width: int) -> dict[str, np.ndarray]:
    """Anchors of all ``width``-byte strings of each text: which text (doc), place (pos), starts before it (lo) and up to (hi, relative to pos, as a non-negative shift), hash and string hash."""
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    buf = np.frombuffer(b"".join(texts) + b"\0" * 8, np.uint8)
    first = np.cumsum(sizes) - sizes
    w = width - SEED + 1
    if sizes.sum() < width:
        return {k: np.zeros(0, t) for k, t in FIELDS}
    e = _eights(buf)
    n = int(sizes.sum()) - SEED + 1
    h = np.full(n, SEED, np.uint64)
    for k, off in enumerate([*range(0, SEED - 8, 8), SEED - 8]):
        h = _mix(h, e[off : off + n], k)
    low = _least(h, w)  # for each start of a string
    top = np.zeros(n, np.uint64)
    far = ~_least(~np.concatenate([np.zeros(w - 1, np.uint64), low, np.zeros(w - 1, np.uint64)]), w)  # largest of the leasts of the strings around a place
    top[:] = far[:n]
    cand = np.flatnonzero(h == top)
    ends = first + sizes
    long = np.flatnonzero(sizes >= width)
    starts = np.concatenate([np.arange(first[d], ends[d] - width + 1) for d in long]) if len(long) else np.zeros(0, np.int64)
    if not len(starts):
        return anchors([], width)
    at = np.searchsorted(cand, starts)
    hc, want = h[cand], low[starts]
    open_ = np.flatnonzero(hc[at] != want)
    while len(open_):
        at[open_] += 1
        open_ = open_[hc[at[open_]] != want[open_]]
    text_of = np.repeat(long, (sizes - width + 1)[long])
    cut = np.flatnonzero(np.concatenate([[True], (at[1:] != at[:-1]) | (text_of[1:] != text_of[:-1])]))
    last = np.concatenate([cut[1:], [len(starts)]]) - 1
    p, a, b = cand[at[cut]], starts[cut], starts[last]
    same = _mix(_string_hash(e, a, width) * np.uint64(MIX2), _string_hash(e, b, width), 3)
    same = _mix(same, ((p - a) * 1000 + (b - a)).astype(np.uint64), 4)
    d = text_of[cut]
    return {"doc": d, "pos": p - first[d], "row": d, "lo": p - a, "hi": b - p + w - 1, "key": h[p], "same": same}


#: Types of the columns of a pack, in their order there; doc as steps.
PACKED = (("doc", "<i8"), ("row", "<i8"), ("pos", "<u4"), ("lo", "u1"), ("hi", "u1"))


def _pack(cols: dict[str, np.ndarray]) -> bytes:
    """Anchors as bytes: their number, both hashes in full, and the other columns compressed."""
    steps = cols | {"doc": np.diff(cols["doc"].astype(np.int64), prepend=0)}
    raw = b"".join(steps[c].astype(t).tobytes() for c, t in PACKED)
    return b"".join([len(cols["doc"]).to_bytes(8, "little"), *(cols[c].astype("<u8").tobytes() for c in ("key", "same")), zstandard.ZstdCompressor(1).compress(raw)])


def _unpack(blob: bytes) -> dict[str, np.ndarray]:
    n = int.from_bytes(blob[:8], "little")
    out = {c: np.frombuffer(blob, "<u8", n, 8 + 8 * n * k) for k, c in enumerate(("key", "same"))}
    raw, at = zstandard.ZstdDecompressor().decompress(blob[8 + 16 * n :]), 0
    for c, t in PACKED:
        out[c] = np.frombuffer(raw, t, n, at)
        at += n * np.dtype(t).itemsize
    return out | {"doc": np.cumsum(out["doc"])}


def _joined(parts: list[dict[str, np.ndarray]]) -> dict[str, np.ndarray]:
    return {k: np.concatenate([p[k] for p in parts]).astype(t) for k, t in FIELDS} if parts else {k: np.zeros(0, t) for k, t in FIELDS}


def _take(cols: dict, idx: np.ndarray) -> dict:
    return {k: v[idx] for k, v in cols.items()}


def _covered(cols: dict[str, np.ndarray]) -> tuple[dict, np.ndarray]:
    """(sorted rows, covered): rows whose strings all start in a smaller document among ``cols``."""
    order = np.lexsort((cols["pos"], cols["doc"], cols["same"], cols["key"]))
    c = _take(cols, order)
    new = np.concatenate([[True], (c["key"][1:] != c["key"][:-1]) | (c["same"][1:] != c["same"][:-1])]) if len(order) else np.zeros(0, bool)
    run = np.cumsum(new) - 1
    least = c["doc"][new]
    return c, c["doc"] > least[run] if len(order) else new


def _spans(c: dict, width: int) -> dict[str, np.ndarray]:
    """Removed bytes of covered rows, merged where they touch in one row: doc, row, start, end."""
    pos = c["pos"].astype(np.int64)
    return _merged(c["doc"], c["row"], pos - c["lo"], pos + c["hi"] - (width - SEED) + width)


def _merged(doc: np.ndarray, row: np.ndarray, start: np.ndarray, end: np.ndarray) -> dict[str, np.ndarray]:
    if not len(doc):
        return {"doc": doc, "row": row, "start": start, "end": end}
    o = np.lexsort((start, row, doc))
    doc, row, start, end = doc[o], row[o], start[o], end[o]
    other = (doc[1:] != doc[:-1]) | (row[1:] != row[:-1])
    base = np.concatenate([[0], np.cumsum(other)])
    far = int(end.max()) + 2
    reach = np.maximum.accumulate(end + base * far) - base * far
    at = np.flatnonzero(np.concatenate([[True], other | (start[1:] > reach[:-1])]))
    return {"doc": doc[at], "row": row[at], "start": start[at], "end": reach[np.concatenate([at[1:], [len(doc)]]) - 1]}


OUT = "kind int,bucket long,doc long,row long,a long,b long,blob binary"
NAMES = ["kind", "bucket", "doc", "row", "a", "b", "blob"]
SPAN, PACK, NEED, SPREAD, WIDE = range(5)  # a span; a bucket's anchors; one whose bytes are needed; and the two latter for frequent anchors


def _rows(kind: int, bucket, doc=None, row=None, a=None, b=None, blob=None) -> pa.RecordBatch:
    n = len(bucket)
    zero = np.zeros(n, np.int64)
    cols = [pa.array(np.full(n, kind, np.int32)), *(pa.array(zero if x is None else np.asarray(x, np.int64)) for x in (bucket, doc, row, a, b)), pa.array(blob if blob is not None else [None] * n, pa.binary())]
    return pa.RecordBatch.from_arrays(cols, names=NAMES)


def _span_rows(s: dict, buckets: int):
    """Spans as rows, dealt out evenly."""
    if len(s["doc"]):
        yield _rows(SPAN, s["doc"] % buckets, s["doc"], s["row"], s["start"], s["end"])


def _slices(batches, rows: int = 256):
    """Parts of record batches: texts become Python objects a few at a time."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def _parts(buckets: int) -> int:
    return min(buckets, MOST_PARTS)


def _by_chunk(batches):
    """((doc_ids, row hashes), texts as bytes) of rows (doc_id, row, text), about CHUNK bytes at a time."""
    for b in _slices(batches):
        ids, texts, size = [], [], 0
        for i, r, t in zip(*(c.to_pylist() for c in b.columns), strict=True):
            t = t.encode("utf-8", "surrogatepass")
            ids.append((i, r))
            texts.append(t)
            size += len(t)
            if size >= CHUNK:
                yield ids, texts
                ids, texts, size = [], [], 0
        if texts:
            yield ids, texts


def frequent_anchors(docs: DataFrame, width: int, rows: int) -> np.ndarray:
    """Sorted hashes of the anchors with at least MANY different surroundings in a sample of the documents.

    They decide how rows are dealt out and nothing else. The sample and so the list are bounded: SAMPLE's last number
    times the anchors of a document, over MANY.
    """
    share, least, most = SAMPLE
    every = max(1, rows // min(max(rows // share, least), most))

    def run(batches):
        for _, texts in _by_chunk(batches):
            a = anchors(texts, width)
            pairs = np.unique(np.stack([a["key"], a["same"]], 1).view(np.int64), axis=0)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["key", "same"])

    picked = docs.filter(F.pmod(F.xxhash64("doc_id"), F.lit(every)) == 0)
    pairs = picked.mapInArrow(lambda batches: tidied(run(batches)), "key long,same long").distinct()
    got = pairs.groupBy("key").agg(F.count("*").alias("n")).filter(F.col("n") >= MANY).select("key").toArrow()
    return np.sort(got.column("key").to_numpy().view(np.uint64))


def _scan(docs: DataFrame, width: int, buckets: int, frequent: np.ndarray) -> DataFrame:
    """First step, a narrow one: anchors of all documents, packed by bucket; rows that their own task already proves covered become spans."""
    shipped = docs.sparkSession.sparkContext.broadcast(frequent)

    def run(batches):
        kept, held = [], 0
        for ids, texts in _by_chunk(batches):
            kept.append(found(ids, texts))
            held += len(kept[-1]["doc"])
            if held > HELD:
                yield from out(kept)
                kept, held = [], 0
        yield from out(kept)

    def found(ids, texts):
        a = anchors(texts, width)
        own = np.array(ids, np.int64).reshape(-1, 2)
        a["row"], a["doc"] = own[a["doc"], 1], own[a["doc"], 0]
        return {k: a[k].astype(t) for k, t in FIELDS}

    def out(kept):
        c, covered = _covered(_joined(kept))
        yield from _span_rows(_spans(_take(c, np.flatnonzero(covered)), width), buckets)
        c = _take(c, np.flatnonzero(~covered))
        if not len(c["doc"]):
            return
        wide = np.isin(c["key"], shipped.value) if len(shipped.value) else np.zeros(len(c["key"]), bool)
        where = (np.where(wide, _mix(c["key"], c["same"], 7), c["key"]) >> np.uint64(40)) % np.uint64(buckets)
        slot = 2 * where + wide.astype(np.uint64)
        o = np.lexsort((c["pos"], c["doc"], slot))
        c, slot = _take(c, o), slot[o]
        slots, first = np.unique(slot, return_index=True)
        for k, a, z in zip(slots.tolist(), first.tolist(), [*first[1:].tolist(), len(slot)], strict=True):
            yield _rows(SPREAD if k % 2 else PACK, [k // 2], blob=[_pack(_take(c, slice(a, z)))])

    return docs.mapInArrow(lambda batches: tidied(run(batches)), OUT)


def _match(scanned: DataFrame, width: int, buckets: int) -> DataFrame:
    """Second step: each bucket's anchors meet, one bucket at a time. Spans of rows with all strings in a smaller document, and what needs its bytes compared."""

    def run(batches):
        now, packs = None, {PACK: [], SPREAD: []}
        for b in batches:
            kind, bucket = b.column(0).to_numpy(), b.column(1).to_numpy()
            spans = np.flatnonzero(kind == SPAN)
            if len(spans):
                yield b.take(pa.array(spans))
            for j in np.flatnonzero(kind != SPAN).tolist():
                if bucket[j] != now:
                    yield from met(packs)
                    now, packs = bucket[j], {PACK: [], SPREAD: []}
                packs[int(kind[j])].append(b.column(6)[j].as_py())
        yield from met(packs)

    def met(packs):
        for kind, blobs in packs.items():
            if not blobs:
                continue
            c, covered = _covered(_joined([_unpack(x) for x in blobs]))
            yield from _span_rows(_spans(_take(c, np.flatnonzero(covered)), width), buckets)
            c = _take(c, np.flatnonzero(~covered))
            if not len(c["doc"]):
                continue
            if kind == PACK:
                new = np.concatenate([[True], c["key"][1:] != c["key"][:-1]])
                run_ = np.cumsum(new) - 1
                lo, hi = np.minimum.reduceat(c["doc"], np.flatnonzero(new)), np.maximum.reduceat(c["doc"], np.flatnonzero(new))
                several = np.concatenate([[False], (c["same"][1:] != c["same"][:-1]) & ~new[1:]])
                mixed = np.bincount(run_, several, len(lo)) > 0
                c = _take(c, np.flatnonzero((mixed & (lo < hi))[run_]))
            if len(c["doc"]):
                shape = c["lo"].astype(np.int64) << 8 | c["hi"].astype(np.int64)
                yield _rows(NEED if kind == PACK else WIDE, c["key"].view(np.int64), c["doc"], c["row"], c["pos"].astype(np.int64), shape)

    dealt = scanned.repartition(_parts(buckets), "bucket").sortWithinPartitions("bucket")
    return dealt.mapInArrow(lambda batches: tidied(run(batches)), OUT)


def _contexts(docs: DataFrame, needs: DataFrame, width: int) -> DataFrame:
    """(key, doc, row, pos, lo, text, wide): the bytes of all strings of each needed anchor, cut from its document."""
    per_doc = needs.groupBy("doc", "row").agg(F.collect_list(F.struct("bucket", "a", "b", (F.col("kind") == WIDE).alias("wide"))).alias("need"))
    per_doc = per_doc.select(F.col("doc").alias("_d"), F.col("row").alias("_r"), "need")
    docs = _compressed(docs)
    joined = docs.join(per_doc, (docs["doc_id"] == per_doc["_d"]) & (docs["row"] == per_doc["_r"])).dropDuplicates(["doc_id", "row"])
    joined = joined.select("doc_id", "row", "text", F.col("need.bucket").alias("key"), F.col("need.a").alias("pos"), F.col("need.b").alias("shape"), F.col("need.wide").alias("wide"))

    def run(batches):
        unpack = zstandard.ZstdDecompressor().decompress
        for b in _slices(batches):
            for doc, row, text, keys, pos, shapes, wide in zip(*(c.to_pylist() for c in b.columns), strict=True):
                raw = unpack(text)
                cut = [raw[p - (s >> 8) : p + (s & 255) - (width - SEED) + width] for p, s in zip(pos, shapes, strict=True)]
                n = len(keys)
                cols = [pa.array(keys, pa.int64()), pa.array([doc] * n, pa.int64()), pa.array([row] * n, pa.int64()), pa.array(pos, pa.int64()), pa.array([s >> 8 for s in shapes], pa.int64()), pa.array(cut, pa.binary()), pa.array(wide, pa.bool_())]
                yield pa.RecordBatch.from_arrays(cols, names=["key", "doc", "row", "pos", "lo", "text", "wide"])

    return joined.mapInArrow(run, "key long,doc long,row long,pos long,lo long,text binary,wide boolean")


def trimmed(keys: np.ndarray, docs: np.ndarray, lo: np.ndarray, texts: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """(first, last) string of each text that a text of another doc may share, by hashes of aligned strings of equal keys; last < first if none."""
    size = np.fromiter(map(len, texts), np.int64, len(texts))
    begin = np.cumsum(size) - size
    e = _eights(np.frombuffer(b"".join(texts) + b"\0" * 8, np.uint8))
    n = size - width + 1
    row = np.repeat(np.arange(len(texts)), n)
    nth = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
    h = _mix(_string_hash(e, begin[row] + nth, width), keys[row].view(np.uint64), 5)
    h = _mix(h, (nth - lo[row] + 4096).astype(np.uint64), 6)
    order = np.argsort(h, kind="stable")
    h, d = h[order], docs[row[order]]
    new = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
    shared = np.minimum.reduceat(d, new) < np.maximum.reduceat(d, new)
    hit = order[np.repeat(shared, np.diff(np.concatenate([new, [len(h)]])))]
    first, last = np.full(len(texts), 1 << 20), np.full(len(texts), -1)
    np.minimum.at(first, row[hit], nth[hit])
    np.maximum.at(last, row[hit], nth[hit])
    return first, last


def repeated_starts(texts: list[bytes], docs: np.ndarray, width: int) -> list[np.ndarray]:
    """For each text, which of its ``width``-byte strings also start in a text of a smaller doc; by one suffix order of all different texts."""
    own: dict[bytes, int] = {}
    number = [own.setdefault(t, len(own)) for t in texts]
    least = np.full(len(own), np.iinfo(np.int64).max)
    np.minimum.at(least, number, docs)
    order = list(own)
    size = np.fromiter(map(len, order), np.int64, len(order)) + 1
    codes = np.frombuffer(b"".join(t + b"\0" for t in order), np.uint8).astype(np.int64) + 1
    ends = np.cumsum(size) - 1
    codes[ends] = 0
    first = ends - size + 1
    text_of = np.repeat(np.arange(len(order)), size)
    s = suffix_order(codes)
    s = s[ends[text_of[s]] - s >= width]
    if not len(s):
        return [np.zeros(0, bool) for _ in texts]
    e = _eights(np.concatenate([(codes - 1).astype(np.uint8), np.zeros(8, np.uint8)]))
    equal = np.ones(len(s) - 1, bool)  # neighbours in suffix order with equal strings, by their bytes
    for off in [*range(0, width - 8, 8), width - 8]:
        equal &= e[s[1:] + off] == e[s[:-1] + off]
    group = np.concatenate([[0], np.cumsum(~equal)])
    low = np.full(group[-1] + 1, np.iinfo(np.int64).max)
    np.minimum.at(low, group, least[text_of[s]])
    by_start = np.full(len(codes), np.iinfo(np.int64).max)
    by_start[s] = low[group]
    out = []
    for k, d in zip(number, docs.tolist(), strict=True):
        n = max(0, int(size[k]) - 1 - width + 1)
        out.append(by_start[first[k] : first[k] + n] < d)
    return out


def _compare(contexts: DataFrame, width: int, buckets: int) -> DataFrame:
    """Third step: texts of equal anchors, trimmed; spans of the strings that start in a smaller document. Whole anchors at a time, about a megabyte of text."""

    def run(batches):
        held, size = [], 0
        for b in batches:
            held.append(b)
            size += b.column(5).nbytes
            if size > CHUNK:
                key = pa.concat_arrays([x.column(0) for x in held]).to_numpy()
                end = int(np.searchsorted(key, key[-1]))  # the last anchor may go on in the next batch
                if end:
                    whole = pa.Table.from_batches(held)
                    yield from one(whole.slice(0, end))
                    held = whole.slice(end).combine_chunks().to_batches()
                    size = sum(x.column(5).nbytes for x in held)
        if held:
            yield from one(pa.Table.from_batches(held))

    def one(t):
        key, doc, row, pos, lo = (t.column(k).to_numpy() for k in range(5))
        if len(key):
            yield from judged(key, doc, row, pos, lo, t.column(5).to_pylist())

    def judged(key, doc, row, pos, lo, raw):
        first, last = trimmed(key, doc, lo, raw, width)
        on = np.flatnonzero(last >= first)
        if not len(on):
            return
        short = [raw[j][first[j] : last[j] + width] for j in on.tolist()]
        start = pos[on] - lo[on] + first[on]
        edges = np.flatnonzero(np.concatenate([[True], key[on][1:] != key[on][:-1]])).tolist() + [len(on)]
        hit_row, hit_at, hit_end, left = [], [], [], []
        size = 0
        for a, b in zip(edges, edges[1:], strict=False):
            if len(set(short[a:b])) == 1:
                late = a + np.flatnonzero(doc[on[a:b]] > doc[on[a:b]].min())
                hit_row.append(late)
                hit_at.append(start[late])
                hit_end.append(start[late] + len(short[a]))
            else:
                left += range(a, b)
                size += sum(map(len, short[a:b]))
            if left and (size > SORTED or b == len(on)):
                hits = repeated_starts([short[j] for j in left], doc[on[left]], width)
                for j, h in zip(left, hits, strict=True):
                    s = np.flatnonzero(h) + start[j]
                    hit_row.append(np.full(len(s), j))
                    hit_at.append(s)
                    hit_end.append(s + width)
                left, size = [], 0
        r = on[np.concatenate(hit_row)]
        yield from _span_rows(_merged(doc[r], row[r], np.concatenate(hit_at), np.concatenate(hit_end)), buckets)

    dealt = contexts.drop("wide").repartition(_parts(buckets), "key").sortWithinPartitions("key")
    return dealt.mapInArrow(lambda batches: tidied(run(batches)), OUT)


def _compare_wide(contexts: DataFrame, width: int) -> tuple[DataFrame, DataFrame]:
    """(spans, staged table that they read): third step for frequent anchors, all whose strings, as bytes, meet by value.

    The smallest document of each is pre-aggregated in each task. The few strings that very many rows have are broadcast,
    and their rows dealt out at random, so no task gets all rows of one string.
    """

    def run(batches):
        for b in _slices(batches):
            doc, row, pos, lo = (b.column(k).to_numpy() for k in range(1, 5))
            cut = [(t[k : k + width], j, k) for j, t in enumerate(b.column(5).to_pylist()) for k in range(len(t) - width + 1)]
            j, k = (np.array([x[n] for x in cut], np.int64) for n in (1, 2))
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in cut], pa.binary()), *(pa.array(x) for x in (doc[j], row[j], pos[j] - lo[j] + k))], names=["s", "doc", "row", "a"])

    each = contexts.mapInArrow(run, "s binary,doc long,row long,a long")
    first = each.groupBy("s").agg(F.min("doc").alias("least"), F.max("doc").alias("most"), F.count("*").alias("n")).filter("least < most")
    first = staged(first.select(F.col("s").alias("_s"), "least", "n"), "first")
    rows = first.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    often = F.col("n") >= max(OFTEN_ROWS, rows >> 16)  # so there are 2^16 such strings at most
    common = F.broadcast(first.filter(often).select(F.col("_s").alias("_c"), F.col("least").alias("_least")))
    marked = each.join(common, F.col("s") == F.col("_c"), "left")
    spread = F.concat("s", F.encode(F.pmod(F.xxhash64("doc"), F.lit(256)).cast("string"), "UTF-8"))  # longer than any string, so it meets none
    marked = marked.withColumn("_k", F.when(F.col("_c").isNull(), F.col("s")).otherwise(spread))
    late = marked.join(first.filter(~often).select("_s", "least"), F.col("_k") == F.col("_s"), "left").filter(F.col("doc") > F.coalesce("_least", "least"))
    none = F.lit(None).cast("binary")
    return late.select(F.lit(SPAN).alias("kind"), F.lit(0).cast("long").alias("bucket"), "doc", "row", "a", (F.col("a") + width).alias("b"), none.alias("blob")), first


def spans(docs: DataFrame, width: int = 50) -> DataFrame:
    """(span_doc, span_row, starts, ends): for each row with any, its removed byte ranges; they may touch or overlap.

    docs: (doc_id, row, text), row a hash of the text. A byte is removed if a ``width``-byte string over it also starts in a document of a smaller doc_id.
    """
    if width < 2 * SEED:
        raise ValueError(f"a width of at least {2 * SEED} bytes is needed")
    spark = docs.sparkSession
    short_batches(spark)
    rows, total = docs.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    buckets = max(8, total // BUCKET)
    frequent = frequent_anchors(docs, width, rows)
    found = staged(_match(_scan(docs, width, buckets, frequent), width, buckets), "matches")
    needs = found.filter(F.col("kind").isin(NEED, WIDE))
    if len(frequent):
        contexts = staged(_contexts(docs, needs, width), "contexts")
        wide, first = _compare_wide(contexts.filter("wide"), width)
        edge = _compare(contexts.filter("NOT wide"), width, buckets).unionByName(wide)
    else:
        contexts, first, edge = None, None, _compare(_contexts(docs, needs, width), width, buckets)  # read once, so it isn't written
    both = found.filter(F.col("kind") == SPAN).unionByName(edge)
    per_row = both.groupBy(F.col("doc").alias("span_doc"), F.col("row").alias("span_row")).agg(F.collect_list(F.struct("a", "b")).alias("s"))
    out = staged(per_row.select("span_doc", "span_row", F.col("s.a").alias("starts"), F.col("s.b").alias("ends")), "spans")
    dropped(found, contexts, first)
    return out


def _compressed(docs: DataFrame) -> DataFrame:
    """``docs`` with ``text`` as compressed bytes (null: null), so that exchanges of whole texts are small."""
    at = docs.columns.index("text")
    schema = T.StructType([T.StructField(f.name, T.BinaryType()) if f.name == "text" else f for f in docs.schema])

    def run(batches):
        z = zstandard.ZstdCompressor(3)
        for b in _slices(batches):
            packed = [None if x is None else z.compress(x.encode("utf-8", "surrogatepass")) for x in b.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns[:at], pa.array(packed, pa.binary()), *b.columns[at + 1 :]], names=b.schema.names)

    return docs.mapInArrow(lambda batches: tidied(run(batches)), schema)


def _with_spans(docs: DataFrame, width: int) -> DataFrame:
    """``docs`` (with doc_id and text) and the spans of each row; rows without a doc_id are judged by no one and judge no one."""
    known = docs_of(docs).filter("doc_id IS NOT NULL").select("doc_id", F.xxhash64("text").alias("row"), "text")
    s, own = spans(known, width), free_name(docs, "__text_hash")
    d, r, a, z = (f"{own}_{x}" for x in "drsz")
    packed = _compressed(docs.withColumn(own, F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))))
    s = s.select(F.col("span_doc").alias(d), F.col("span_row").alias(r), F.col("starts").alias(a), F.col("ends").alias(z))
    return packed.join(s, (packed["doc_id"].cast("long") == s[d]) & (packed[own] == s[r]), "left").drop(own, d, r)


def _kept(raw: bytes, starts, ends) -> tuple[list[bytes], int]:
    """(what stays, in pieces, and how many runs go)."""
    if not starts:
        return [raw], 0
    zero = np.zeros(len(starts), np.int64)
    m = _merged(zero, zero, np.array(starts, np.int64), np.array(ends, np.int64))
    kept, at = [], 0
    for a, z in zip(m["start"], m["end"], strict=True):
        kept.append(raw[at:a])
        at = z
    return [*kept, raw[at:]], len(m["start"])


def _cut(docs: DataFrame, width: int, schema: str, make) -> DataFrame:
    joined = _with_spans(docs, width)

    def run(batches):
        unpack = zstandard.ZstdDecompressor().decompress
        for b in _slices(batches):
            out = []
            for doc, text, starts, ends in zip(*(c.to_pylist() for c in b.columns), strict=True):
                raw = unpack(text)
                out.append(make(doc, raw, *_kept(raw, starts, ends)))
            yield pa.RecordBatch.from_pylist(out, schema=arrow)

    from .common import _arrow_schema

    arrow = _arrow_schema(schema)
    return joined.mapInArrow(run, schema)


def removal_digests(docs: DataFrame, width: int = 50) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) for each row of ``docs``.

    Texts are judged as UTF-8 bytes on the input, so what is removed elsewhere doesn't matter; null texts are empty;
    strings within one document, or shared by rows of one doc_id, are no repeats of an earlier document; an empty table
    gives no rows; other columns are not read.
    """

    def make(doc, raw, kept, n):
        rest = b"".join(kept)
        return {"doc_id": doc, "n_bytes": len(raw), "n_removed": len(raw) - len(rest), "n_spans": n, "kept_sha256": hashlib.sha256(rest).hexdigest()}

    return _cut(docs_of(docs), width, "doc_id long,n_bytes long,n_removed long,n_spans long,kept_sha256 string", make)


def without_repeats(docs: DataFrame, width: int = 50) -> DataFrame:
    """``docs`` with the repeats cut out of ``text`` and all other columns as they were (n_chars, if there, counts anew).

    A character of which only a part is left goes as a whole; null texts stay null; rows without a doc_id stay as they are.
    """
    joined = _with_spans(docs, width)
    at = docs.columns.index("text")

    def run(batches):
        unpack = zstandard.ZstdDecompressor().decompress
        for b in _slices(batches):
            n = len(b.columns) - 2
            out = []
            for text, starts, ends in zip(b.column(at).to_pylist(), b.column(n).to_pylist(), b.column(n + 1).to_pylist(), strict=True):
                out.append(None if text is None else "".join(k.decode("utf-8", "ignore") for k in _kept(unpack(text), starts, ends)[0]))
            cols = [*b.columns[:at], pa.array(out, pa.string()), *b.columns[at + 1 : n]]
            yield pa.RecordBatch.from_arrays(cols, names=b.schema.names[:n])

    done = joined.mapInArrow(run, docs.schema)
    return done.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else done


def op5_query(spark, sf_dir: str) -> DataFrame:
    """removal_digests of ``documents`` with strings of 50 bytes; see there for nulls and repeated rows."""
    from .common import table

    return removal_digests(table(spark, sf_dir, "documents"))
