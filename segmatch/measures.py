"""Measures of the experiments."""

from __future__ import annotations

import math
import signal
import time
from collections.abc import Callable
from statistics import median
from typing import Any

from .api import count_candidates

__all__ = ["best_share", "count_candidates", "TimedOut", "limited", "median_of_medians", "ndcg", "q_error", "slowdown", "speedup", "timed"]


def timed(run: Callable[[], Any]) -> tuple[float, Any]:
    t = time.perf_counter()
    out = run()
    return time.perf_counter() - t, out


class TimedOut(Exception):
    """A run that took longer than it may."""


def limited(run: Callable[[], Any], limit_s: float) -> tuple[float, Any]:
    """Seconds and result, or (infinity, None) where the run is stopped after ``limit_s``; for the main thread only."""

    def stop(*_: Any) -> None:
        raise TimedOut

    before = signal.signal(signal.SIGALRM, stop)
    signal.setitimer(signal.ITIMER_REAL, limit_s)
    try:
        return timed(run)
    except TimedOut:
        return math.inf, None
    finally:
        signal.setitimer(signal.ITIMER_REAL, 0)
        signal.signal(signal.SIGALRM, before)


def slowdown(times: dict[str, float]) -> dict[str, float]:
    """Each plan's time over that of the fastest."""
    best = min(times.values())
    return {k: v / best for k, v in times.items()}


def speedup(ours: float, other: float) -> float:
    """How many times faster ours is; negative for how many times slower."""
    return other / ours if other >= ours else -ours / other


def median_of_medians(groups: dict[str, list[float]]) -> float:
    return median(median(v) for v in groups.values())


def ndcg(costs: list[float], times: list[float]) -> float:
    """Agreement of the order by cost with that by time: gains are fastest / time, discounts log2 of the rank."""
    best = min(times)
    gain = [best / t for t in times]

    def total(order: list[int]) -> float:
        return sum(gain[i] / math.log2(rank + 2) for rank, i in enumerate(order))

    n = range(len(times))
    return total(sorted(n, key=lambda i: costs[i])) / total(sorted(n, key=lambda i: times[i]))


def best_share(chosen: list[float], others: list[list[float]], slack: float = 1.0) -> float:
    """Share of instances where the chosen plan is as fast as the best (within a factor)."""
    return sum(c <= slack * min([c, *o]) for c, o in zip(chosen, others, strict=True)) / len(chosen)


def q_error(estimated: float, actual: float) -> float:
    a, b = max(estimated, 1.0), max(actual, 1.0)
    return max(a / b, b / a)
