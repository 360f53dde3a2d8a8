"""Cost measures of the experiments."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame

from kshell.operators.construct import core_nested, core_single
from kshell.plans.rounds import Metrics


def time_run(run: Callable[[], DataFrame | None]) -> tuple[float, object]:
    """(seconds, result) of a run; a returned frame is counted, so that it is worked out."""
    began = time.time()
    out = run()
    if isinstance(out, DataFrame):
        out.count()
    return time.time() - began, out


def construction_times(edges: DataFrame, ks: Iterable[int]) -> dict:
    """Seconds of each k alone and of the nested run, their ratio, and the edge visits of both."""
    base, nested = Metrics("base"), Metrics("nested")
    each = {int(k): time_run(lambda k=k: core_single(edges, k, strategy="rescan", metrics=base))[0] for k in ks}
    seconds, _ = time_run(lambda: core_nested(edges, ks, metrics=nested).vertices)
    return {"each": each, "nested": seconds, "speedup": speedup_construction(each.values(), seconds), "visits_each": base.total(), "visits_nested": nested.total()}


def speedup_construction(each: Iterable[float], nested: float) -> float:
    """Seconds of all single runs over those of the nested one; the number of ks bounds it in theory."""
    return sum(each) / nested


def mean_update_time(seconds: float, operations: int) -> float:
    return seconds / max(1, operations)


def speedup_maintenance(rebuild_seconds: float, mean_update_seconds: float) -> float:
    return rebuild_seconds / mean_update_seconds


def speedup_batch_individual(individual_seconds: float, batch_seconds: float) -> float:
    return individual_seconds / batch_seconds


def speedup_batch_rebuild(rebuild_seconds: float, batch_seconds: float, operations: int) -> dict[str, float]:
    """Both readings: a rebuild for each operation, and one for the batch."""
    return {"per_operation": operations * rebuild_seconds / batch_seconds, "per_batch": rebuild_seconds / batch_seconds}


def speedup_spread(speedups: Iterable[float]) -> float:
    """Coefficient of variation over graphs."""
    x = list(speedups)
    mean = sum(x) / len(x)
    return (sum((s - mean) ** 2 for s in x) / len(x)) ** 0.5 / mean
