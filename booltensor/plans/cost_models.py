"""Cost bounds of the cached method, term by term, and measured runs."""

from __future__ import annotations

import json
import time
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

from ..operators.rowcache import plan_groups


def groups(rank: int, bits: int) -> tuple[int, int]:
    """(number of tables, components of the largest)."""
    plan = plan_groups(rank, bits)
    return len(plan), max(w for _, w in plan)


def time_terms(nnz: int, side: int, rank: int, parts: int, bits: int) -> dict[str, int]:
    """Work of one sweep's terms over a cube of ``side``: unfolding once, then tables, fetches, comparisons and decisions for each factor."""
    g, w = groups(rank, bits)
    return {
        "unfold": nnz,
        "tables": parts * g * 2**w * side,
        "fetch": side * rank * g * min(bits, rank) * max(side, parts) + (side * rank * (g - 1) * side**2 if rank > bits else 0),
        "compare": side * rank * side**2,
        "decide": parts * side * rank,
    }


def time_model(nnz: int, side: int, rank: int, parts: int, starts: int, iters: int, bits: int) -> int:
    t = time_terms(nnz, side, rank, parts, bits)
    return t["unfold"] + (starts + iters) * (t["tables"] + t["fetch"] + t["compare"] + t["decide"])


def memory_terms(nnz: int, side: int, rank: int, parts: int, machines: int, bits: int) -> dict[str, int]:
    g, w = groups(rank, bits)
    return {"unfoldings": 3 * nnz, "tables": parts * side * g * 2**w, "factors": machines * rank * side, "errors": parts * side}


def shuffle_init(nnz: int) -> int:
    """Partitioning moves each one of the three unfoldings once."""
    return 3 * nnz


def shuffle_iter(side: int, rank: int, parts: int, machines: int, iters: int) -> int:
    """Broadcast factors and returned errors of all iterations."""
    return iters * rank * side * (machines + parts)


def op_count(side: int, rank: int, iters: int) -> int:
    """Row sums that the engine without tables makes: two values of each bit, three factors."""
    return 6 * iters * rank * side


def model_table(spark: SparkSession, configs: list[tuple[int, int, int, int, int, int, int]]) -> DataFrame:
    """(nnz, side, rank, bits, parts, machines, iters and each bound) for several settings."""
    rows = []
    for nnz, side, rank, bits, parts, machines, iters in configs:
        m = memory_terms(nnz, side, rank, parts, machines, bits)
        rows.append((nnz, side, rank, bits, parts, machines, iters, time_model(nnz, side, rank, parts, 1, iters, bits), sum(m.values()), shuffle_init(nnz), shuffle_iter(side, rank, parts, machines, iters), op_count(side, rank, iters)))
    return spark.createDataFrame(rows, "nnz long, side long, rank int, bits int, parts long, machines long, iters long, time_bound long, memory_bound long, shuffle_once long, shuffle_iters long, row_sums long")


def speedups(spark: SparkSession, times: list[tuple[str, float]], base: str) -> DataFrame:
    """(method, seconds, ratio): each method's time over that of ``base``; null where that is missing or 0."""
    own = dict(times).get(base)
    return spark.createDataFrame([(m, float(s), round(s / own, 6) if own else None) for m, s in times], "method string, seconds double, ratio double")


def run_timed(spark: SparkSession, fn: Callable[[], object], budget_s: float) -> tuple[str, float, object]:
    """(status, seconds, result): ok, "out of time" (jobs of the run are cancelled, also those that it starts afterwards) or "out of memory"."""
    import threading

    sc, group, over = spark.sparkContext, f"timed-{time.time_ns()}", threading.Event()

    def stop() -> None:
        if not over.wait(budget_s):
            while not over.is_set():
                sc.cancelJobsWithTag(group)
                over.wait(0.3)

    sc.addJobTag(group)
    watch, began = threading.Thread(target=stop, daemon=True), time.time()
    watch.start()
    try:
        out = fn()
        return ("ok" if time.time() - began <= budget_s else "out of time"), time.time() - began, out
    except MemoryError:
        return "out of memory", time.time() - began, None
    except Exception:
        if time.time() - began < budget_s:
            raise
        return "out of time", time.time() - began, None
    finally:
        over.set()
        watch.join()
        sc.removeJobTag(group)


def shuffle_bytes(event_log: str) -> int:
    """Shuffled bytes that a Spark event log (JSON lines) records."""
    total = 0
    for line in Path(event_log).read_text(errors="replace").splitlines():
        if '"SparkListenerTaskEnd"' in line:
            m = json.loads(line).get("Task Metrics") or {}
            total += m.get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0)
    return total
