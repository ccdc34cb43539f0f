"""Assertions on physical plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count_nodes(df: DataFrame, name: str) -> int:
    return len(re.findall(rf"\b{name}\b", plan_text(df)))


def require(df: DataFrame, *, has: tuple[str, ...] = (), hasnt: tuple[str, ...] = (), most_exchanges: int | None = None) -> None:
    """Raise unless the plan has and lacks the named nodes and has at most so many hash exchanges."""
    text = plan_text(df)
    for x in has:
        if x not in text:
            raise AssertionError(f"the plan lacks {x}\n{text}")
    for x in hasnt:
        if x in text:
            raise AssertionError(f"the plan has {x}\n{text}")
    n = len(re.findall(r"Exchange hashpartitioning", text))
    if most_exchanges is not None and n > most_exchanges:
        raise AssertionError(f"{n} hash exchanges, more than {most_exchanges}\n{text}")
