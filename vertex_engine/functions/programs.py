"""Vertex programs."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans.program import Ctx, Step, Traits, VertexProgram

_HALTING = Traits(broadcast_only=True, always_halts=True)


def hops(source: int = 2) -> VertexProgram:
    """Least number of edges from a source; NULL where there is no way."""

    def compute(v: Ctx) -> Step:
        offered = F.least(v.inbox, F.when(v.id == source, F.lit(0)))  # least() skips NULLs
        better = offered.isNotNull() & (v.state["hops"].isNull() | (offered < v.state["hops"]))
        return Step({"hops": F.when(better, offered).otherwise(v.state["hops"])}, better, offered + 1, F.lit(True))

    return VertexProgram("hops", {"hops": "int"}, "int", compute, "min", _HALTING, falls=1)


def weighted_distance(source: int = 2) -> VertexProgram:
    """Least sum of edge weights from a source. Senders offer their own distance to all; the edge adds its weight on the way."""

    def compute(v: Ctx) -> Step:
        offered = F.least(v.inbox, F.when(v.id == source, F.lit(0.0)))
        better = offered.isNotNull() & (v.state["distance"].isNull() | (offered < v.state["distance"]))
        return Step({"distance": F.when(better, offered).otherwise(v.state["distance"])}, better, offered, F.lit(True))

    return VertexProgram("weighted_distance", {"distance": "double"}, "double", compute, "min", _HALTING, add_weight=True)


def min_label() -> VertexProgram:
    """The smallest id that reaches a vertex along edges: components, on a symmetric graph."""

    def compute(v: Ctx) -> Step:
        if v.is_first:
            return Step({"label": v.id}, F.lit(True), v.id, F.lit(True))
        better = v.inbox < v.state["label"]
        return Step({"label": F.when(better, v.inbox).otherwise(v.state["label"])}, better, v.inbox, F.lit(True))

    return VertexProgram("min_label", {"label": "bigint"}, "bigint", compute, "min", _HALTING, falls=0)


def pagerank(rounds: int = 30, damping: float = 0.85, decimal: bool = False) -> VertexProgram:
    """Rank after a number of rounds, from 1/n each. What sinks hold isn't handed on. decimal makes sums independent of their order."""
    kind = "decimal(38,18)" if decimal else "double"

    def compute(v: Ctx) -> Step:
        share = (1 - damping) / v.n_vertices
        rank = F.lit(1.0 / v.n_vertices) if v.is_first else F.lit(share) + F.lit(damping) * F.coalesce(v.inbox.cast("double"), F.lit(0.0))
        going = v.superstep < rounds
        # F.try_divide, as a sink has no neighbour to divide among, and sends nothing.
        return Step({"rank": rank.cast(kind)}, F.lit(going) & (v.out_degree > 0), F.try_divide(rank, v.out_degree).cast(kind), F.lit(not going))

    return VertexProgram("pagerank", {"rank": kind}, kind, compute, "sum", Traits(broadcast_only=True, always_halts=False, uses_out_degree=True, combine_is_exact=decimal))


def pagerank_until(tolerance: float = 1e-6, damping: float = 0.85, most: int = 1000) -> VertexProgram:
    """Rank until no vertex's rank changes by ``tolerance`` or more in a round, of ``most`` rounds at the utmost."""

    def compute(v: Ctx) -> Step:
        rank = F.lit(1.0 / max(1, v.n_vertices)) if v.is_first else F.lit((1 - damping) / max(1, v.n_vertices)) + F.lit(damping) * F.coalesce(v.inbox, F.lit(0.0))
        change = F.lit(None).cast("double") if v.is_first else F.abs(rank - v.state["rank"])
        return Step({"rank": rank, "change": change}, F.lit(v.superstep < most) & (v.out_degree > 0), F.try_divide(rank, v.out_degree), F.lit(v.superstep >= most))

    small = lambda x: x is not None and x < tolerance
    return VertexProgram("pagerank_until", {"rank": "double", "change": "double"}, "double", compute, "sum", Traits(broadcast_only=True, always_halts=False, uses_out_degree=True, combine_is_exact=False), watch=lambda: F.max("change"), until=small)


def max_value(column: str = "id") -> VertexProgram:
    """The largest id that reaches a vertex."""

    def compute(v: Ctx) -> Step:
        if v.is_first:
            return Step({"value": v.id}, F.lit(True), v.id, F.lit(True))
        better = v.inbox > v.state["value"]
        return Step({"value": F.when(better, v.inbox).otherwise(v.state["value"])}, better, v.inbox, F.lit(True))

    return VertexProgram("max_value", {"value": "bigint"}, "bigint", compute, "max", _HALTING)


def in_degree() -> VertexProgram:
    """Every vertex sends 1; the sum of what comes is the in-degree."""

    def compute(v: Ctx) -> Step:
        if v.is_first:
            return Step({"degree": F.lit(0)}, F.lit(True), F.lit(1), F.lit(True))
        return Step({"degree": v.inbox}, F.lit(False), F.lit(1), F.lit(True))

    return VertexProgram("in_degree", {"degree": "bigint"}, "bigint", compute, "sum", _HALTING)


def reach(source: int) -> VertexProgram:
    """Whether a source reaches a vertex."""

    def compute(v: Ctx) -> Step:
        here = v.inbox.isNotNull() | (v.id == source)
        new = here & ~F.coalesce(v.state["reached"], F.lit(False))
        return Step({"reached": F.coalesce(v.state["reached"], F.lit(False)) | here}, new, F.lit(1), F.lit(True))

    return VertexProgram("reach", {"reached": "boolean"}, "int", compute, "max", _HALTING)


def next_vertex_token(limit: int) -> VertexProgram:
    """A program of messages to single vertices: a token goes from vertex 0 to 1, 2, ... up to limit, and notes when it passed."""

    def compute(v: Ctx) -> Step:
        has = (v.id == 0) if v.is_first else v.inbox.isNotNull()
        go = has & (v.id < limit)
        to = F.array(F.struct((v.id + 1).alias("dst"), F.lit(v.superstep + 1).cast("bigint").alias("message")))
        return Step({"passed": F.when(has, F.lit(v.superstep)).otherwise(v.state["passed"])}, go, None, F.lit(True), to)

    return VertexProgram("token", {"passed": "bigint"}, "bigint", compute, "min", Traits(broadcast_only=False, always_halts=True))
