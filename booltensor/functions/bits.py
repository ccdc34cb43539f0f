"""Column helpers on bit masks and hashes, and the same as SQL functions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def bit(c: Column | str, r: int) -> Column:
    """Bit ``r`` of a mask as 0 or 1."""
    c = F.col(c) if isinstance(c, str) else c
    return F.shiftright(c, r).bitwiseAND(F.lit(1).cast("long"))


def one(r: int) -> Column:
    return F.lit(1 << r).cast("long")


def with_bit(c: Column, r: int) -> Column:
    return c.bitwiseOR(one(r))


def without_bit(c: Column, r: int) -> Column:
    return c.bitwiseAND(F.lit(~(1 << r)).cast("long"))


def meet(*cs: Column) -> Column:
    """AND of masks; what all of them have."""
    return reduce(lambda a, b: a.bitwiseAND(b), cs)


def hash32(*parts) -> Column:
    """First 32 bits of the MD5 of the parts joined by ``|``: the same number in any engine, on any layout."""
    text = F.concat_ws("|", *(p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def hash01(*parts) -> Column:
    """hash32 scaled to [0, 1)."""
    return hash32(*parts) / F.lit(float(1 << 32))


def register(spark: SparkSession) -> list[str]:
    """Mask functions with SQL bodies, which Catalyst inlines; returns their names."""
    bodies = {
        "bt_setbit(a BIGINT, r INT)": "a | shiftleft(1L, r)",
        "bt_clearbit(a BIGINT, r INT)": "a & ~shiftleft(1L, r)",
        "bt_hit(a BIGINT, f BIGINT, s BIGINT)": "(a & f & s) <> 0",
        "bt_key(a BIGINT, f BIGINT, first INT, width INT)": "shiftright(a & f, first) & (shiftleft(1L, width) - 1)",
        "bt_hash32(t STRING)": "CAST(conv(substr(md5(t), 1, 8), 16, 10) AS BIGINT)",
    }
    for head, body in bodies.items():
        kind = "BOOLEAN" if "hit" in head else "BIGINT"
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS {kind} RETURN {body}")
    return [h.partition("(")[0] for h in bodies]
