"""What a vertex does in a superstep, as column expressions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column


@dataclass(frozen=True)
class Traits:
    """What a program promises; versions rely on it.

    broadcast_only: a vertex sends one value to all its out-neighbours, or nothing.
    always_halts: every vertex that runs votes to halt at the end of the step.
    uses_out_degree, uses_in_degree: compute reads the degree.
    combine_is_exact: messages may be combined in any order without a change of a bit.
    """

    broadcast_only: bool = True
    always_halts: bool = False
    uses_out_degree: bool = False
    uses_in_degree: bool = False
    combine_is_exact: bool = True


@dataclass(frozen=True)
class Ctx:
    """What compute sees of its vertex. inbox is NULL when no message came, which isn't a message of value 0."""

    id: Column
    state: dict[str, Column]
    inbox: Column
    out_degree: Column
    in_degree: Column
    superstep: int
    n_vertices: int

    @property
    def is_first(self) -> bool:
        return self.superstep == 0


@dataclass(frozen=True)
class Step:
    """The vertex's new state, whether and what it sends to its out-neighbours (or to targets, an ARRAY<STRUCT<dst, message>>), and its vote."""

    state: dict[str, Column]
    send: Column
    message: Column | None
    halt: Column
    targets: Column | None = None


@dataclass(frozen=True)
class VertexProgram:
    """state: SQL type of each state column. combine: min, max or sum, or a function from a message column to an aggregate."""

    name: str
    state: dict[str, str]
    message: str
    compute: Callable[[Ctx], Step]
    combine: str | Callable[[Column], Column] = "min"
    traits: Traits = field(default_factory=Traits)
    #: Messages get this of the edge's weight added on delivery, where the graph has weights.
    add_weight: bool = False
    #: An aggregate over the vertices of a step, and whether its value ends the run after that step.
    watch: Callable[[], Column] | None = None
    until: Callable[[float], bool] | None = None
    #: What an edge adds, where the one column of state is the least of its start and what comes; such programs may run in blocks.
    falls: int | None = None
