"""Bytes that a version needs, as arithmetic; and projections from part of a graph to all of it."""

from __future__ import annotations

from ..plans.planner import VersionSpec, required_adjacency
from ..plans.program import Traits

#: Bytes of a lock by combiner, of a pointer and a counter of a neighbour list, of an id.
LOCK_BYTES = {"push_block": 40, "push_spin": 4, "pull": 0, "queue": 40}
POINTER, COUNTER, ID_BYTES = 8, 4, 4


def binary_size(n: int, m: int, id_bytes: int = ID_BYTES) -> int:
    return id_bytes * (n + m)


def lock_bytes(n: int, combiner: str) -> int:
    return n * LOCK_BYTES[combiner]


def neighbour_field_bytes(n: int) -> int:
    """A list's pointer and counter for each vertex: what a version that doesn't need the list saves."""
    return n * (POINTER + COUNTER)


def message_bytes(value: int, wrapped: bool = False, id_bytes: int = ID_BYTES) -> int:
    """Between machines a message also names its recipient."""
    return value + (id_bytes if wrapped else 0)


def mailbox_bytes(n: int, value: int, most_messages: int | None = None) -> int:
    """One message for each vertex; a queue holds all messages of a step."""
    return value * (n if most_messages is None else max(n, most_messages))


def version_bytes(spec: VersionSpec, traits: Traits, n: int, m: int, value: int, message: int, wasted: int = 0, most_messages: int | None = None) -> dict[str, int]:
    """What the parts of a version's vertices and lists take, and their sum."""
    need = required_adjacency(spec, traits)
    lists = int(need["out"]) + int(need["in"])
    degree_only = int(need["out_degree"] and not need["out"])
    slots = n + wasted
    parts = {
        "values": slots * value,
        "locks": lock_bytes(slots, spec.combiner),
        "mailboxes": mailbox_bytes(slots, message, most_messages if spec.combiner == "queue" else None) * (2 if spec.combiner == "pull" else 1),
        "adjacency": lists * (m * ID_BYTES + neighbour_field_bytes(slots)) + degree_only * slots * COUNTER,
        "worklist": n * ID_BYTES if spec.selection == "bypass" else 0,
    }
    return parts | {"total": sum(parts.values())}


def overhead(peak: float, binary: float) -> float:
    return peak - binary


def fit(points: list[tuple[float, float]]) -> tuple[float, float]:
    """Slope and intercept of the least-squares line."""
    mx, my = (sum(p[k] for p in points) / len(points) for k in (0, 1))
    slope = sum((x - mx) * (y - my) for x, y in points) / sum((x - mx) ** 2 for x, _ in points)
    return slope, my - slope * mx


def project(points: list[tuple[float, float]], to: float) -> float:
    slope, intercept = fit(points)
    return slope * to + intercept


def breaking_point(points: list[tuple[float, float]], budget: float, grid: tuple[float, ...] = tuple(k / 10 for k in range(1, 11))) -> float | None:
    """The largest fraction of the grid whose projected footprint is within a budget."""
    fits = [f for f in grid if project(points, f) <= budget]
    return max(fits) if fits else None
