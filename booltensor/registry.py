"""Queries of the engine's own operators and their DuckDB twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .plans import catalog_engines, catalog_more, catalog_primitives
from .plans.factorize import factorize, members
from .sources.tables import tensor

_PARTS = (catalog_primitives, catalog_engines, catalog_more)


def flagship(spark: SparkSession, sf_dir: str, rank: int = 4, max_iter: int = 3) -> DataFrame:
    """(mode, idx, label, mask, components): user x event type x day factorised, with the labels of every member."""
    t, dicts = tensor(spark, sf_dir, "t_user_type_day")
    return members(factorize(t, rank, max_iter), dicts, rank)


QUERIES: dict = {k: v for p in _PARTS for k, v in p.QUERIES.items()} | {"f_factorize": flagship}
ORACLES: dict[str, str] = {k: v for p in _PARTS for k, v in p.ORACLES.items()}
ORACLES["s_refit"] = ORACLES["u_factor_c"]
