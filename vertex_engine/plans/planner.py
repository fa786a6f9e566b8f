"""Which versions a program may run in, what they need, and which is best."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product

from pyspark.sql import SparkSession

from .graph import GraphMeta
from .program import Traits, VertexProgram

SELECTIONS = ("scan", "bypass")
COMBINERS = ("push_block", "push_spin", "pull")
ADDRESSINGS = ("lookup", "direct", "offset", "desolate")


class IncompatibleVersion(ValueError):
    """A version relies on something that the program or the graph doesn't promise."""


@dataclass(frozen=True)
class VersionSpec:
    selection: str = "scan"
    combiner: str = "push_spin"
    addressing: str = "offset"

    def __str__(self) -> str:
        return f"{self.selection}+{self.combiner}"


def validate(spec: VersionSpec, traits: Traits, meta: GraphMeta | None = None) -> None:
    if spec.selection not in SELECTIONS or spec.combiner not in (*COMBINERS, "queue", "switch") or spec.addressing not in ADDRESSINGS:
        raise IncompatibleVersion(f"no such version: {spec}, {spec.addressing}")
    if spec.selection == "bypass" and not traits.always_halts:
        raise IncompatibleVersion("the worklist has recipients only: every vertex must halt at the end of each step")
    if spec.combiner in ("pull", "switch") and not traits.broadcast_only:
        raise IncompatibleVersion("pulling reads one value of each in-neighbour: messages to single vertices can't be pulled")
    if spec.addressing == "direct" and meta is not None and meta.n and meta.base != 0:
        raise IncompatibleVersion(f"ids start at {meta.base}: they are no places without an offset")


def compatible_versions(traits: Traits) -> list[VersionSpec]:
    """Of the six versions those the program may run in: all, or three where vertices stay active."""
    out = []
    for selection, combiner in product(SELECTIONS, COMBINERS):
        spec = VersionSpec(selection, combiner)
        try:
            validate(spec, traits)
        except IncompatibleVersion:
            continue
        out.append(spec)
    return out


def required_adjacency(spec: VersionSpec, traits: Traits) -> dict[str, bool]:
    """Neighbour lists and degrees that a version stores; other fields of a vertex are left out."""
    pull, both = spec.combiner in ("pull", "switch"), spec.combiner == "switch"
    return {"out": not pull or both or spec.selection == "bypass", "in": pull, "out_degree": traits.uses_out_degree or pull, "in_degree": traits.uses_in_degree or pull and spec.selection == "bypass"}


def auto(program: VertexProgram) -> VersionSpec:
    """Pull for programs whose vertices all stay active; worklist and early combining for those that halt."""
    if program.traits.always_halts:
        return VersionSpec("bypass", "push_spin")
    return VersionSpec("scan", "pull" if program.traits.broadcast_only else "push_spin")


def next_direction(m: int, messages: int, recipients: int, tasks: int, in_degree_of_list: int | None = None, per_edge: float = 1.0, per_row: float = 3.0) -> str:
    """push or pull for the next step, by rows: pushing expands the senders' edges and shuffles combined rows; pulling reads the in-lists and ships the outbox."""
    push = per_edge * messages + per_row * min(messages, recipients * tasks)
    pull = per_edge * (m if in_degree_of_list is None else in_degree_of_list)
    return "push_spin" if push <= pull else "pull"


def from_conf(spark: SparkSession, program: VertexProgram) -> VersionSpec:
    """The session's vertexengine.selection, .combiner and .addressing, else what auto picks."""
    best = auto(program)
    spec = VersionSpec(*(spark.conf.get(f"vertexengine.{k}", v) for k, v in (("selection", best.selection), ("combiner", best.combiner), ("addressing", best.addressing))))
    validate(spec, program.traits)
    return spec
