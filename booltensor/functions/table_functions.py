"""Table functions and a vectorised function, for SQL text."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import LongType


@udtf(returnType="q: long, s_lo: long, s_hi: long, kind: int")
class BlocksOfRange:
    """``bt_blocks(lo, hi, s)``: a column range cut where copies of ``s`` rows end."""

    def eval(self, lo: int, hi: int, s: int):
        for q in range(lo // s, -(-hi // s)):
            a, z = max(lo - q * s, 0), min(hi - q * s, s)
            yield q, a, z, 3 if (a, z) == (0, s) else 4 if a == 0 else 2 if z == s else 1


@udtf(returnType="key: long, lowest: int, rest: long")
class SubsetKeys:
    """``bt_subsets(width)``: every subset of ``width`` components with its lowest one and what is left: the order in which tables are built."""

    def eval(self, width: int):
        for key in range(1 << width):
            low = key & -key
            yield key, low.bit_length() - 1, key ^ low


@pandas_udf(LongType())
def words_count(words: pd.Series) -> pd.Series:
    """Ones in masks of several words."""
    return words.map(lambda ws: sum(int(w).bit_count() for w in ws) if ws is not None else 0)


def register_tables(spark: SparkSession) -> None:
    spark.udtf.register("bt_blocks", BlocksOfRange)
    spark.udtf.register("bt_subsets", SubsetKeys)
    spark.udf.register("bt_words_count", words_count)
