"""Upkeep of a factorisation while cells arrive: per-row state, and refits by micro-batch."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.measures import global_hist
from ..operators.tensor import BinaryTensor
from ..plans.engines import Greedy
from .windows import refit_mode


def redecide_rows(cells: DataFrame, slow: DataFrame, fast: DataFrame, rank: int) -> DataFrame:
    """(idx, mask, err, ones) of every row that a batch touches, from a stream of new, distinct cells (row, g) with their common masks.

    The state of a row is its histogram over common masks: at most 2^rank counts, whatever has arrived.
    """
    got = global_hist(slow, fast).toArrow()
    table = (got.column("g").to_numpy().astype(np.int64), got.column("cells").to_numpy().astype(np.int64), rank, "zero")

    def decide(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        hist = dict(zip(*state.get, strict=True)) if state.exists else {}
        for f in frames:
            for g, n in f["g"].value_counts().items():
                hist[int(g)] = hist.get(int(g), 0) + int(n)
        gs, ns = list(hist), list(hist.values())
        state.update((gs, ns))
        mask, err = Greedy(*table).decide(0, np.array(gs, np.int64), np.array(ns, np.int64))
        yield pd.DataFrame({"idx": [key[0]], "mask": [mask], "err": [err], "ones": [sum(ns)]})

    return cells.groupBy("row").applyInPandasWithState(decide, "idx long, mask long, err long, ones long", "g array<long>, n array<long>", "update", "NoTimeout")


def refit_on_batches(cells: DataFrame, store: str, dims, factors, mode: int, rank: int, out: str):
    """A writer (start it with ``.start()``) that adds each batch's new cells to the tensor store and refits one mode against the fixed others.

    A batch that is run again adds nothing new, as cells that the store has are left out.
    """

    def fit(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        fresh = batch.select("i", "j", "k").distinct()
        try:
            fresh = fresh.join(spark.read.parquet(store), ["i", "j", "k"], "left_anti")
        except Exception as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
        fresh.write.mode("append").parquet(store)
        t = BinaryTensor(spark.read.parquet(store), tuple(dims))
        refit_mode(t, factors, mode, rank).withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return cells.writeStream.foreachBatch(fit)
