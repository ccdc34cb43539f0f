"""SimHash near-duplicates by meet-in-the-middle ball hashing."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import docs_of, dropped, free_name, map_rows, staged
from .graph import components

BITS = 64


def text_fingerprint(text: str, width: int = 3, seed: int = 42) -> int:
    """Majority bits of the XXH64 of all ``width``-word shingles (A-Z lower-cased, ASCII white space), as a signed 64-bit integer."""
    return _fingerprint(text, width, seed)


def _fingerprint(text: str, width: int, seed: int) -> int:
    import numpy as np
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: only A-Z change, only ASCII white space splits
    if not words:
        return 0
    n = len(words) - width + 1
    grams = [b" ".join(words)] if n < 2 else map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))
    digest = xxhash.xxh64_intdigest
    return majority(np.fromiter((digest(g, seed) for g in grams), np.uint64, max(n, 1)))


def majority(h) -> int:
    """The bits set in over half of the 64-bit hashes of an array, as a signed 64-bit integer."""
    import numpy as np

    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(h), 1 << 16):
        ones += np.unpackbits(h[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view(np.int64)[0])


def fingerprints(docs: DataFrame, width: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, row, fp): one 64-bit SimHash for each row of ``docs``, of its whole text (null or blank: 0); row is a hash of the text.

    Rows without a doc_id can't be named in a result and give none.
    """

    def make():
        return lambda ids, texts, row: (ids, row, [_fingerprint(t, width, seed) for t in texts])

    known = docs_of(docs, F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit(""))).alias("row")).filter("doc_id IS NOT NULL")
    return map_rows(known, make, "doc_id long,row long,fp long")


def ball_links(nodes: DataFrame, radius: int = 2) -> DataFrame:
    """Links (a, b) between distinct fingerprints of ``nodes`` (fp) so that linked sets equal those of all pairs within ``radius``.

    Every fingerprint emits all variants that differ from it in at most radius/2 bits. Two fingerprints within the
    radius share a variant, and those sharing a variant are within the radius of each other, so each variant's set is
    linked as a star to its smallest member; no pairs are spread out. A set has at most ball-size members (65 for 2).
    """
    if radius < 0 or radius % 2:
        raise ValueError("the radius must be even, so that both halves meet in the middle")
    masks = [sum(1 << b for b in c) for k in range(radius // 2 + 1) for c in combinations(range(BITS), k)]
    ball = F.array(*(F.lit(m - (1 << 64) if m >= 1 << 63 else m) for m in masks))
    out = nodes.select("fp", F.explode(ball).alias("m")).select("fp", F.col("fp").bitwiseXOR(F.col("m")).alias("variant"))
    met = out.withColumn("first", F.min("fp").over(W.partitionBy("variant"))).filter("fp <> first")
    return met.filter(F.bit_count(F.col("fp").bitwiseXOR(F.col("first"))) <= radius).select(F.col("fp").alias("a"), F.col("first").alias("b")).distinct()


def near_duplicates(docs: DataFrame, radius: int = 2, width: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, row, fp, component_id) for each row with a doc_id: fingerprint and the smallest doc_id reachable over links of ``radius`` bits or fewer.

    Null or empty texts have fingerprint 0 and link as any other. Rows with one fingerprint are folded to their
    smallest doc_id first, so a group of exact copies of any size is one node. Repeated doc_ids give repeated rows, each
    judged by its own text; an empty table gives none. Other columns of ``docs`` are not read.
    """
    fps = staged(fingerprints(docs, width, seed), "simhash")
    nodes = staged(fps.groupBy("fp").agg(F.min("doc_id").alias("rep")), "nodes")
    comps = components(ball_links(nodes, radius))
    named = staged(nodes.join(comps, nodes.fp == comps.node, "left").select("fp", "rep", F.coalesce("component", "fp").alias("component")), "named")
    named = named.join(named.groupBy("component").agg(F.min("rep").alias("component_id")), "component").select("fp", "component_id")
    out = staged(fps.join(named, "fp").select("doc_id", "row", "fp", "component_id"), "simhash-out")
    dropped(fps, nodes)
    return out


def one_of_each(docs: DataFrame, radius: int = 2) -> DataFrame:
    """One row of ``docs`` for each near-duplicate component: that with the smallest doc_id (of several, that with the smallest text hash).

    Rows without a doc_id stay.
    """
    first = near_duplicates(docs, radius).filter("doc_id = component_id").groupBy("doc_id").agg(F.min("row").alias("_row"))
    keep = first.select(F.col("doc_id").alias("_kept"), "_row")
    row = F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))
    own = docs.filter("doc_id IS NOT NULL").withColumn(name := free_name(docs, "__text_hash"), row)
    own = own.join(keep, (own["doc_id"] == keep["_kept"]) & (own[name] == keep["_row"]), "left_semi")
    return own.dropDuplicates(["doc_id", name]).drop(name).unionByName(docs.filter("doc_id IS NULL"))


def op8_query(spark, sf_dir: str) -> DataFrame:
    """near_duplicates of ``documents``, fingerprints as 16 hex digits; see there for nulls and repeated rows."""
    from .common import table

    out = near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
