"""From measured runs on some machines to runs on other numbers of machines."""

from __future__ import annotations

import math


def efficiency(t_half: float, t_full: float) -> float:
    """Of twice the machines: 1 if they take half the time."""
    return t_half / (2 * t_full)


def implied_efficiency(speedup: float, nodes: int) -> float:
    """Of each doubling, if it is the same for all and this many machines make up for a single one that is faster than one of them by this factor."""
    return speedup ** (1 / math.log2(nodes)) / 2


def project(times: dict[int, float], nodes: int) -> float:
    """Seconds on a number of machines: measured, between two measured ones along a line in logs, or beyond them by the efficiency of the last (or first) doubling."""
    known = sorted(times)
    if nodes in times:
        return times[nodes]
    if known[0] < nodes < known[-1]:
        lo, hi = max(k for k in known if k < nodes), min(k for k in known if k > nodes)
        share = math.log(nodes / lo) / math.log(hi / lo)
        return math.exp((1 - share) * math.log(times[lo]) + share * math.log(times[hi]))
    a, b = (known[-2], known[-1]) if nodes > known[-1] else (known[0], known[1])
    per_doubling = (times[b] / times[a]) ** (1 / math.log2(b / a))
    start = b if nodes > known[-1] else a
    return times[start] * per_doubling ** math.log2(nodes / start)


def lead_change(single: float, times: dict[int, float], most: int = 1 << 20) -> int | None:
    """The fewest machines that are as fast as the single one, measured or projected; None up to ``most`` if never."""
    n = 1
    while n <= most and project(times, n) > single:
        n *= 2
    if n > most:
        return None
    lo, hi = n // 2 + 1, n
    while lo < hi:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if project(times, mid) <= single else (mid + 1, hi)
    return hi
