"""Web-archive records inside ZIP packages: written with stored members and an index, read by range without extraction."""

from __future__ import annotations

import base64
import gzip
import hashlib
import json
import struct
import zlib

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import put_file, scratch, short_batches, staged

#: Fixed values of the ZIP format: signatures and fixed-size parts of its structures.
LOCAL, CENTRAL, END, END64, LOCATOR = b"PK\x03\x04", b"PK\x01\x02", b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07"
LOCAL_F, CENTRAL_F, END_F, END64_F, LOCATOR_F = "<4s5H3L2H", "<4s6H3L5H2L", "<4s4H2LH", "<4sQ2H2L4Q", "<4sLQL"
STORED, BIG16, BIG32 = 0, 0xFFFF, 0xFFFFFFFF

DATA, INDEX = "archive/data.warc.gz", "indexes/index.cdxj"


def payload_digest(payload: bytes) -> str:
    """Bare upper-case base32 of the SHA-1."""
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def warc_record(kind: str, page_id: int, url: str, payload: bytes, digest: str, size: int, refers_to: int | None) -> bytes:
    """One record as a gzip member of its own. A revisit holds no payload; its headers keep the full payload's size and digest."""
    head = {
        "WARC-Type": kind,
        "WARC-Record-ID": f"<urn:page:{page_id}>",
        "WARC-Target-URI": " ".join(url.split()),
        "WARC-Date": "2024-01-01T00:00:00Z",
        "WARC-Payload-Digest": f"sha1:{digest}",
        "X-Payload-Length": str(size),
        "Content-Type": "text/html; charset=utf-8",
    }
    if kind == "revisit":
        head |= {"WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "WARC-Refers-To": f"<urn:page:{refers_to}>"}
    block = payload if kind == "response" else b""
    text = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head.items()) + f"Content-Length: {len(block)}\r\n\r\n"
    return gzip.compress(text.encode("utf-8", "replace") + block + b"\r\n\r\n", 6, mtime=0)


def parse_record(raw: bytes) -> tuple[dict, bytes]:
    """(headers in lower case, block) of one record."""
    plain = gzip.decompress(raw)
    head, _, rest = plain.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("no WARC record")
    headers = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
    n = int(headers["content-length"])
    if len(rest) != n + 4:
        raise ValueError("the block's length differs from its header")
    return headers, rest[:n]


def zip_package(members: list[tuple[str, bytes]], zip64: bool = False) -> bytes:
    """A ZIP archive of stored members; ZIP64 structures where a size, place or count needs them, or on request."""
    out, central, at = [], [], 0
    for name, data in members:
        raw, crc, big = name.encode(), zlib.crc32(data), zip64 or max(len(data), at) >= BIG32
        extra = struct.pack("<2H2Q", 1, 16, len(data), len(data)) if big else b""
        shown = BIG32 if big else len(data)
        head = struct.pack(LOCAL_F, LOCAL, 45 if big else 20, 0x800, STORED, 0, 33, crc, shown, shown, len(raw), len(extra)) + raw + extra
        place = struct.pack("<2H3Q", 1, 24, len(data), len(data), at) if big else b""
        central.append(struct.pack(CENTRAL_F, CENTRAL, 45, 45 if big else 20, 0x800, STORED, 0, 33, crc, shown, shown, len(raw), len(place), 0, 0, 0, 0, BIG32 if big else at) + raw + place)
        out += [head, data]
        at += len(head) + len(data)
    body, n = b"".join(central), len(members)
    tail = b""
    if zip64 or max(at, len(body)) >= BIG32 or n >= BIG16:
        tail = struct.pack(END64_F, END64, 44, 45, 45, 0, 0, n, n, len(body), at) + struct.pack(LOCATOR_F, LOCATOR, 0, at + len(body), 1)
        end = struct.pack(END_F, END, 0, 0, BIG16, BIG16, BIG32, BIG32, 0)
    else:
        end = struct.pack(END_F, END, 0, 0, n, n, len(body), at, 0)
    return b"".join([*out, body, tail, end])


class ZipReader:
    """Members of a ZIP archive by range reads: the end records, the central directory (ZIP64 too), then only what is asked for."""

    def __init__(self, uri: str):
        fs, path = pafs.FileSystem.from_uri(uri)
        self.file = fs.open_input_file(path)
        size = self.file.size()
        tail_at = max(0, size - (1 << 16) - 22 - 20)
        tail = self._read(tail_at, size - tail_at)
        at = tail.rfind(END)
        if at < 0:
            raise ValueError(f"{uri} has no end of a central directory")
        _, _, _, _, n, length, start, _ = struct.unpack_from(END_F, tail, at)
        if at >= 20 and tail[at - 20 : at - 16] == LOCATOR and (n == BIG16 or length == BIG32 or start == BIG32):
            where = struct.unpack_from(LOCATOR_F, tail, at - 20)[2]
            _, _, _, _, _, _, _, n, length, start = struct.unpack(END64_F, self._read(where, struct.calcsize(END64_F)))
        self.members = dict(self._entries(self._read(start, length), n))

    def _read(self, at: int, n: int) -> bytes:
        self.file.seek(at)
        return self.file.read(n)

    @staticmethod
    def _entries(raw: bytes, n: int):
        at = 0
        for _ in range(n):
            sig, _, _, _, method, _, _, _, packed, size, ln, le, lc, _, _, _, where = struct.unpack_from(CENTRAL_F, raw, at)
            if sig != CENTRAL:
                raise ValueError("broken central directory")
            at += struct.calcsize(CENTRAL_F)
            name, extra = raw[at : at + ln].decode(), raw[at + ln : at + ln + le]
            at += ln + le + lc
            while len(extra) >= 4:
                kind, width = struct.unpack_from("<2H", extra)
                if kind == 1:
                    wide = iter(struct.unpack_from(f"<{width // 8}Q", extra, 4))
                    size = next(wide) if size == BIG32 else size
                    packed = next(wide) if packed == BIG32 else packed
                    where = next(wide) if where == BIG32 else where
                extra = extra[4 + width :]
            yield name, (method, where, packed)

    def place(self, name: str) -> tuple[int, int]:
        """(place, length) of a stored member's bytes in the archive."""
        method, where, packed = self.members[name]
        if method != STORED:
            raise ValueError(f"{name} is compressed as a member; only stored members can be read by range")
        head = self._read(where, struct.calcsize(LOCAL_F))
        if head[:4] != LOCAL:
            raise ValueError("broken local header")
        ln, le = struct.unpack_from("<2H", head, 26)
        return where + len(head) + ln + le, packed

    def read(self, name: str, at: int = 0, n: int | None = None) -> bytes:
        start, size = self.place(name)
        return self._read(start + at, size - at if n is None else n)

    def ranges(self, name: str, places: list[tuple[int, int]], gap: int = 1 << 16, most: int = 1 << 24):
        """Bytes of several (place, length) ranges of a member; near ranges share a read of at most ``most`` bytes (or one range)."""
        start, _ = self.place(name)
        group: list[tuple[int, int]] = []
        for p in [*places, None]:
            if group and (p is None or p[0] > group[-1][0] + group[-1][1] + gap or p[0] < group[0][0] or p[0] + p[1] - group[0][0] > most):
                low = group[0][0]
                raw = self._read(start + low, group[-1][0] + group[-1][1] - low)
                yield from (raw[a - low : a - low + n] for a, n in group)
                group = []
            if p is not None:
                group.append(p)

    def close(self) -> None:
        self.file.close()


def first_of_equal(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """(page_id, url, payload, payload_bytes, response_id, sha): of equal payloads of ``min_bytes`` or more, the smallest page_id is the response.

    html in UTF-8 is the payload (null: empty); a null url is empty; rows without a page_id are left out; rows that repeat
    a page_id with one payload are all of its kind. The smallest id is pre-aggregated by SHA-1, so only
    digests and ids are shuffled for it, and equal payloads of any number are one row a task.
    """
    p = pages.filter("page_id IS NOT NULL").select(F.col("page_id").cast("long").alias("page_id"), F.coalesce("url", F.lit("")).alias("url"), F.encode(F.coalesce("html", F.lit("")), "UTF-8").alias("payload"))
    p = p.select("*", F.octet_length("payload").cast("long").alias("payload_bytes"), F.sha1("payload").alias("sha"))
    low = p.filter(F.col("payload_bytes") >= min_bytes).groupBy("sha").agg(F.min("page_id").alias("low"))
    return p.join(low, "sha", "left").select("page_id", "url", "payload", "payload_bytes", F.when(F.col("payload_bytes") >= min_bytes, F.col("low")).otherwise(F.col("page_id")).alias("response_id"), "sha")


def write_archives(pages: DataFrame, folder: str, min_bytes: int = 0, bytes_per_archive: int = 48 << 20) -> DataFrame:
    """Write every page as a WARC record into ZIP packages in ``folder``; return the manifest (uri, records).

    A package holds the records as one stored member (each record a gzip member, so it can be read alone) and a sorted
    index with each record's place. A task closes a package when it is full; it writes under a passing name and moves it.
    Every attempt of a task writes packages of its own, and the manifest, whose rows come from the attempt that counts,
    names them: what a lost or speculative attempt left behind is never read. Records of a task go by (page_id, SHA-1).
    An empty table gives an empty manifest; see first_of_equal for nulls and repeated rows.
    """

    def run(batches):
        from pyspark import TaskContext

        task, no, size, body, index = TaskContext.get(), 0, 0, [], []

        def close():
            uri = f"{folder}/pages-{task.partitionId():06d}-{task.taskAttemptId()}-{no:04d}.wacz"
            lines = "".join(f"{k} {json.dumps(v)}\n" for k, v in sorted(index, key=lambda x: (x[0], x[1]["offset"])))
            put_file(uri, zip_package([(DATA, b"".join(body)), (INDEX, lines.encode())]))
            return pa.RecordBatch.from_arrays([pa.array([uri]), pa.array([len(index)], pa.int64())], names=["uri", "records"])

        for b in batches:
            for page_id, url, payload, n, response in zip(*(c.to_pylist() for c in b.columns), strict=True):
                kind = "response" if response == page_id else "revisit"
                digest = payload_digest(payload)
                raw = warc_record(kind, page_id, url, payload, digest, n, response)
                index.append((digest, {"page": page_id, "offset": size, "length": len(raw)}))
                body.append(raw)
                size += len(raw)
                if size >= bytes_per_archive:
                    yield close()
                    no, size, body, index = no + 1, 0, [], []
        if index:
            yield close()

    short_batches(pages.sparkSession)
    ordered = first_of_equal(pages, min_bytes).sortWithinPartitions("page_id", "sha").drop("sha")
    return staged(ordered.mapInArrow(run, "uri string,records long"), "archives")


def read_archives(manifest: DataFrame) -> DataFrame:
    """(page_id, url, payload_bytes, payload_digest, record_type, refers_to, html) of every record of the packages.

    The index member gives the records' places; records are read by range and parsed, and a response's payload is held
    against its digest. html is null for revisits. Only packages that the manifest names are read; an empty one gives no rows.
    """

    def run(batches):
        names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "html"]
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()]
        for b in batches:
            for uri in b.column(0).to_pylist():
                z = ZipReader(uri)
                places = sorted((v["offset"], v["length"]) for v in (json.loads(x.partition(" ")[2]) for x in z.read(INDEX).decode().splitlines()))
                rows = []
                for raw in z.ranges(DATA, places):
                    h, block = parse_record(raw)
                    kind, digest = h["warc-type"], h["warc-payload-digest"].removeprefix("sha1:")
                    if kind == "response" and payload_digest(block) != digest:
                        raise ValueError(f"{uri}: a payload differs from its digest")
                    refers = int(h["warc-refers-to"].strip("<>").rpartition(":")[2]) if kind == "revisit" else None
                    rows.append((int(h["warc-record-id"].strip("<>").rpartition(":")[2]), h["warc-target-uri"], int(h["x-payload-length"]), digest, kind, refers, block.decode("utf-8", "replace") if kind == "response" else None))
                    if len(rows) == 256:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
                z.close()

    n = max(1, manifest.count())
    return manifest.select("uri").repartition(n, "uri").mapInArrow(run, "page_id long,url string,payload_bytes long,payload_digest string,record_type string,refers_to long,html string")


def op9_query(spark, sf_dir: str) -> DataFrame:
    """``pages`` written to archives in the shared folder and read back; see first_of_equal for nulls and repeated rows."""
    from .common import table

    manifest = write_archives(table(spark, sf_dir, "pages"), scratch(spark, "archives"))
    return read_archives(manifest).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def _base32_sql(hexed: str) -> str:
    """DuckDB text of the base32 form of 40 hex digits: five digits are four letters."""
    number = "CAST('0x' || substr({h}, {at}, 5) AS BIGINT)"
    letter = "substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(((" + number + " >> {by}) & 31) + 1 AS INTEGER), 1)"
    return " || ".join(letter.format(h=hexed, at=5 * g + 1, by=by) for g in range(8) for by in (15, 10, 5, 0))


OP9_SQL = f"""
WITH p AS (SELECT CAST(page_id AS BIGINT) AS page_id, coalesce(html, '') AS html FROM pages),
q AS (SELECT *, min(page_id) OVER (PARTITION BY html) AS low, sha1(html) AS hex FROM p)
SELECT page_id, CAST(strlen(html) AS BIGINT) AS payload_bytes, {_base32_sql("hex")} AS payload_digest,
  CASE WHEN low = page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN low = page_id THEN NULL ELSE low END AS refers_to
FROM q
"""
