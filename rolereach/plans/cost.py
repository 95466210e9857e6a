"""Cost and accuracy measures."""

from __future__ import annotations

import re
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.operators.incremental import deletion_parts
from rolereach.operators.minimal import conflict_violations, redundant_arcs, reducible_pairs
from rolereach.operators.relations import differences
from rolereach.operators.stores import CallLog
from rolereach.sources import shared

__all__ = ["CallLog", "elapsed", "join_count", "joins_of", "shuffle_count", "slope", "speed_up", "exactness", "minimality", "legality", "over_deletion"]


def elapsed(make: Callable[[], DataFrame], runs: int = 3, warm: int = 1) -> float:
    """Median seconds of building and running a plan into a sink that keeps nothing."""
    took = []
    for k in range(warm + runs):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        if k >= warm:
            took.append(time.perf_counter() - began)
    return statistics.median(took)


def speed_up(recompute: float, incremental: float) -> float:
    """Z2."""
    return recompute / incremental


def slope(sizes: list[float], seconds: list[float]) -> float:
    """Z3: seconds per further unit of batch size, by least squares; near zero if flat."""
    mx, my = statistics.mean(sizes), statistics.mean(seconds)
    return sum((x - mx) * (y - my) for x, y in zip(sizes, seconds, strict=True)) / sum((x - mx) ** 2 for x in sizes)


def join_count(df: DataFrame) -> int:
    """Joins in the optimized plan; the same at any scale."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    return sum(bool(re.search(r"\bJoin\b", line)) for line in plan.splitlines())


def joins_of(call: Callable[[], DataFrame]) -> int:
    """Z4 of a whole call: joins of its result's plan and of all plans it writes on the way."""
    shared.RECORD = []
    try:
        out = call()
        return join_count(out) + sum(map(join_count, shared.RECORD))
    finally:
        shared.RECORD = None


def shuffle_count(df: DataFrame) -> int:
    """Exchanges in the physical plan before adaptive re-planning."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return sum(bool(re.search(r"\bExchange\b", line)) for line in plan.splitlines())


def exactness(maintained: DataFrame, recomputed: DataFrame) -> int:
    """Pairs that only one of the two holds."""
    return differences(maintained, recomputed).count()


def minimality(arcs: DataFrame, closure: DataFrame, masks: DataFrame | None = None) -> tuple[int, int]:
    """Redundant arcs and reducible pairs."""
    return redundant_arcs(arcs, closure).count(), 0 if masks is None else reducible_pairs(masks).count()


def legality(closure: DataFrame, restricted: DataFrame) -> int:
    """Forbidden pairs held."""
    return conflict_violations(closure, restricted).count()


def over_deletion(arcs: DataFrame, closure: DataFrame, update: DataFrame) -> DataFrame:
    """One row (suspects, trusted, repaired) of a deletion."""
    n = lambda df, name: df.agg(F.count("*").alias(name))
    s, t, r = deletion_parts(arcs, closure, update)
    return n(s, "suspects").crossJoin(n(t, "trusted")).crossJoin(n(r, "repaired"))
