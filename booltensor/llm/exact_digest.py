"""Canonical exact digests of texts; DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import docs_of, dropped, staged

SALT = 32  # parts that the rows of one digest are dealt to

#: Fixed list: white space as Unicode has it, with the separators of ASCII.
BLANK = r"\t-\r\x{1c}-\x{1f}\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}"


def composed(text: Column) -> Column:
    """Normal form C: marks in canonical order, letters and Hangul syllables composed.

    Spark has no function of its own for it, but ships the Unicode library that its collations use; java_method calls
    it inside the JVM. Only texts with letters from U+0300 on can change.
    """
    nfc = F.java_method(F.lit("com.ibm.icu.text.Normalizer"), F.lit("compose"), text, F.lit(False))
    return F.when((F.octet_length(text) > F.char_length(text)) & text.rlike(r"[\x{300}-\x{10ffff}]"), nfc).otherwise(text)


def folded(text: Column) -> Column:
    """Full Unicode case folding (so that sharp s equals ss); ASCII texts need only lower case."""
    fold = F.java_method(F.lit("com.ibm.icu.lang.UCharacter"), F.lit("foldCase"), text, F.lit(True))
    return F.when(F.octet_length(text) > F.char_length(text), fold).otherwise(F.lower(text))


def canonical(docs: DataFrame, col: str, out: str) -> DataFrame:
    """``docs`` with ``out`` in place of ``col``: composed, case folded, composed again, white space folded to single spaces without any at the ends.

    Each step is a projection of its own, so that none is evaluated twice. Line ends become spaces first; only texts
    that then hold other white space or runs are folded by pattern.
    """
    rest = [c for c in docs.columns if c != col]
    for step in (composed, folded, composed, lambda c: F.replace(c, F.lit("\n"), F.lit(" "))):
        docs = docs.select(*rest, step(F.col(col)).alias(col))
    plain = F.col(col)
    return docs.select(*rest, F.trim(F.when(plain.rlike(f"[{BLANK}]|  "), F.regexp_replace(plain, f"[ {BLANK}]+", " ")).otherwise(plain)).alias(out))


def digest(canon: Column) -> Column:
    """128 bits of XXH64 under two seeds, as 32 hex digits."""
    return F.lower(F.concat(F.lpad(F.hex(F.xxhash64(canon)), 16, "0"), F.lpad(F.hex(F.xxhash64(F.lit(1), canon)), 16, "0")))


def shared(digests: DataFrame) -> DataFrame:
    """(_id): the doc_ids among ``digests`` (doc_id, digest) with a digest that several rows have.

    Digests are counted with partial sums, and the rows of a frequent one are dealt to SALT parts.
    """
    many = digests.groupBy("digest").agg(F.count("*").alias("n")).filter("n > 1")
    many = many.select("digest", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))).alias("salt"))
    dealt = digests.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALT)).cast("int"))
    return dealt.join(many, ["digest", "salt"], "left_semi").select(F.col("doc_id").alias("_id")).distinct()


def collisions(texts: DataFrame) -> DataFrame:
    """(hit): digests that different canonical texts of ``texts`` (c) share, as a small table (empty, short of a broken hash).

    Bytes are compared inside every bucket: its smallest and largest text are pre-aggregated in each task, so a bucket of
    any size shuffles one pair a task; they differ exactly if its texts do.
    """
    ends = texts.groupBy(digest(F.col("c")).alias("hit")).agg(F.min("c").alias("lo"), F.max("c").alias("hi"))
    return staged(ends.filter("lo <> hi").select("hit"), "collisions")


def named(rows: DataFrame, hits: DataFrame, col: str, sha: str, out: str) -> DataFrame:
    """``rows`` with ``out``: the digest ``col``, and for digests among ``hits``, whatever their number, the text's SHA-256 behind it."""
    found = rows.join(hits, F.col(col) == F.col("hit"), "left")
    name = F.when(F.col("hit").isNotNull(), F.concat(F.col(col), F.lit("-"), F.col(sha))).otherwise(F.col(col))
    return found.select(*(c for c in rows.columns if c not in (col, sha)), name.alias(out))


def _prints(docs: DataFrame, col: str, digest_as: str, sha_as: str) -> DataFrame:
    """``docs`` with digest and SHA-256 of the canonical form in place of ``col``."""
    c = canonical(docs, col, "c")
    return c.select(*(x for x in c.columns if x != "c"), digest(F.col("c")).alias(digest_as), F.sha2("c", 256).alias(sha_as))


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint): equal exactly for rows with equal canonical texts.

    The digest alone, unless different texts share it; those carry their SHA-256 too. Null texts are empty. Repeated rows
    stay; an empty table gives none; other columns are not read.
    """
    base = docs_of(docs)
    d = staged(_prints(base, "text", "digest", "sha"), "digests")
    ids = shared(d.select("doc_id", "digest"))
    hits = collisions(canonical(base.join(ids, base["doc_id"].eqNullSafe(ids["_id"]), "left_semi").select("text"), "text", "c"))
    return named(d, hits, "digest", "sha", "fingerprint")


def duplicate_groups(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint, first_id): the smallest doc_id with the same fingerprint."""
    f = fingerprints(docs)
    return f.join(f.groupBy("fingerprint").agg(F.min("doc_id").alias("first_id")), "fingerprint").select("doc_id", "fingerprint", "first_id")


def successors(ids: DataFrame) -> DataFrame:
    """(doc_id, next_id) over distinct doc_ids, ascending, the last one followed by the first.

    Ids are dealt out by range; inside a range the next id is the window's lead, at its end the next range's first.
    Only the table of ranges, a row a task, is ever in one task.
    """
    r = staged(ids.select("doc_id").distinct().repartitionByRange("doc_id").select("doc_id", F.spark_partition_id().alias("r")), "id-ranges")
    heads = r.groupBy("r").agg(F.min("doc_id").alias("head"))  # a row a range
    after = F.coalesce(F.lead("head").over(W.orderBy("r")), F.min("head").over(W.partitionBy(F.lit(1))))
    heads = heads.select("r", after.alias("after"))
    lead = F.lead("doc_id").over(W.partitionBy("r").orderBy("doc_id"))
    out = staged(r.withColumn("lead", lead).join(heads, "r").select("doc_id", F.coalesce("lead", "after").alias("next_id")), "follow")
    dropped(r)
    return out


def edited_against_next(docs: DataFrame) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next).

    The edited text replaces the last quarter (rounded down) of the code points by as many of the next document's first.
    Likeness of two exact fingerprints is 1 where they are equal and 0 otherwise. A doc_id's next document is that of the
    next larger id (of its rows, that with the smallest beginning); rows that share a doc_id have the same next document.
    A lone document is its own next. Rows without a doc_id have no place in the order and give no row; null texts are
    empty; an empty table gives no rows. Texts and edited texts are told apart where any of them share a digest.
    """
    base = docs_of(docs).filter("doc_id IS NOT NULL")
    n, k = F.char_length("text"), F.expr("char_length(text) div 4").cast("int")
    ids = staged(base.groupBy("doc_id").agg(F.max(n).alias("n")), "ids")
    follow = successors(ids)
    takes = follow.join(ids, "doc_id").select(F.col("next_id"), F.col("doc_id").alias("for_id"), F.expr("n div 4").cast("int").alias("k"))
    heads = base.join(takes, base["doc_id"] == takes["next_id"]).select("for_id", F.substring(F.col("text"), F.lit(1), F.col("k")).alias("head"))
    heads = staged(heads.groupBy("for_id").agg(F.min("head").alias("head")), "heads")
    dropped(ids)

    def edited(rows: DataFrame) -> DataFrame:
        joined = rows.join(heads, rows["doc_id"] == heads["for_id"])
        return joined.select("doc_id", "text", F.concat(F.substring(F.col("text"), F.lit(1), n - k), F.substring(F.col("head"), F.lit(1), k)).alias("edit"))

    both = edited(base).select("doc_id", n.cast("long").alias("n_chars"), F.sha2("edit", 256).alias("edited_sha256"), "text", "edit")
    rows = staged(_prints(_prints(both, "text", "digest", "sha"), "edit", "edited_digest", "edited_sha"), "digests")
    every = rows.select("doc_id", "digest").unionByName(rows.select("doc_id", F.col("edited_digest").alias("digest")))
    alike = shared(every)
    texts = edited(base.join(alike, base["doc_id"] == alike["_id"], "left_semi")).select(F.explode(F.array("text", "edit")).alias("text"))
    hits = collisions(canonical(texts, "text", "c"))
    dropped(heads)
    rows = named(named(rows, hits, "digest", "sha", "fingerprint"), hits, "edited_digest", "edited_sha", "edited_fingerprint")
    per_id = rows.groupBy("doc_id").agg(F.min("fingerprint").alias("next_print")).withColumnRenamed("doc_id", "next_id")
    nexts = follow.join(per_id, "next_id").select(F.col("doc_id").alias("_id"), "next_print")
    same = lambda a, b: (F.col(a) == F.col(b)).cast("double")
    out = rows.join(nexts, rows["doc_id"] == nexts["_id"])
    return out.select("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", same("fingerprint", "edited_fingerprint").alias("near_edited"), same("fingerprint", "next_print").alias("near_next"))


def op7_query(spark, sf_dir: str) -> DataFrame:
    """edited_against_next of ``documents``; see there for nulls and repeated rows."""
    from .common import table

    return edited_against_next(table(spark, sf_dir, "documents"))
