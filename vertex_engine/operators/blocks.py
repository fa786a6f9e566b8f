"""Dense blocks: programs whose states only fall, run within a block before anything is exchanged.

Vertices are dealt into blocks of consecutive slots. A task holds a block's states as an array and runs its supersteps
over the edges inside the block until nothing falls; only then are states offered over edges between blocks, the least
for each recipient. The answer is that of supersteps; the number of exchanges is that of the block graph, which matters
where paths are long. The version holds inside: a worklist runs the blocks that have mail, and in them the vertices that
have messages; a pull reads the in-lists of all vertices of a block.
"""

from __future__ import annotations

import sys

import numpy as np
import pyarrow as pa
from pyspark.cloudpickle import register_pickle_by_value
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.graph import Graph
from ..plans.planner import IncompatibleVersion, VersionSpec, validate
from ..plans.program import Ctx, VertexProgram
from ..plans.runner import RunResult
from ..scratch import drop, stored

# What tasks run travels with the plan, so that workers need not find the package.
register_pickle_by_value(sys.modules[__name__])

#: No state yet; vertices of a block.
NONE, BLOCK_ROWS = np.iinfo(np.int64).max, 65_536


def _push(v: np.ndarray, work: np.ndarray, starts: np.ndarray, near: np.ndarray, add: int) -> None:
    """Supersteps of a worklist over out-lists: the vertices of work send, their recipients run."""
    while len(work):
        n = starts[work + 1] - starts[work]
        at = np.repeat(starts[work] - np.cumsum(n) + n, n) + np.arange(n.sum())
        to, offers = near[at], np.repeat(v[work] + add, n)
        better = offers < v[to]
        np.minimum.at(v, to[better], offers[better])
        work = np.unique(to[better])


def _pull(v: np.ndarray, work: np.ndarray, starts: np.ndarray, near: np.ndarray, add: int) -> None:
    """Supersteps that test every vertex: each reads what its in-neighbours have to send, at first those of work."""
    some = np.flatnonzero(np.diff(starts))
    sent = np.zeros(len(v), bool)
    sent[work] = True
    while sent.any() and len(some):
        outbox = np.where(sent, v + add, NONE)
        offers = np.minimum.reduceat(outbox[near], starts[some])
        better = offers < v[some]
        v[some] = np.minimum(v[some], offers)
        sent[:] = False
        sent[some[better]] = True


def _one(t: pa.Table, name: str) -> np.ndarray:
    """The array in a column of a single row; empty if it is missing."""
    return t[name].combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(np.int64)


def local_rounds(graph: Graph, start: DataFrame, add: int, block_rows: int, most: int = 10_000, selection: str = "bypass", combiner: str = "push_spin") -> tuple[DataFrame, int]:
    """(id, value), rounds: the least of a vertex's start value and, over its in-edges, the neighbour's value plus ``add``.

    start is (id, value), NULL for none: hops have 0 at the source and add 1; labels start as ids and add 0. A block and
    its inner edges must fit a task.
    """
    base, n, pull = graph.meta.base, graph.meta.n, combiner == "pull"
    parts = max(1, min(-(-n // block_rows), int(graph.vertices.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    place = lambda c: (F.floor(F.col(c) / block_rows).cast("long"), (F.col(c) % block_rows).cast("int"))
    edges = graph.edges.select(*((F.col(c) - base).alias(c) for c in ("src", "dst"))).where(f"src >= 0 AND src < {n} AND dst >= 0 AND dst < {n}")
    edges = edges.select("src", "dst", *(x.alias(y) for c, names in (("src", ("block", "from")), ("dst", ("to_block", "to"))) for x, y in zip(place(c), names)))

    def lists(t: pa.Table) -> pa.Table:
        key, other = (t[c].to_numpy() for c in (("to", "from") if pull else ("from", "to")))
        starts = np.concatenate([[0], np.cumsum(np.bincount(key, minlength=block_rows))])
        return pa.table({"block": t["block"][:1], "starts": pa.array([starts], pa.list_(pa.int64())), "near": pa.array([other[np.argsort(key, kind="stable")]], pa.list_(pa.int32()))})

    def first(t: pa.Table) -> pa.Table:
        v = np.full(block_rows, NONE)
        v[t["at"].to_numpy()] = t["value"].to_numpy()
        return pa.table({"block": t["block"][:1], "value": pa.array([v], pa.list_(pa.int64()))})

    def settled(t: pa.Table) -> pa.Table:
        v, starts = _one(t, "value").copy(), _one(t, "starts")
        before = v.copy()
        if "at" in t.column_names:
            at, offers = _one(t, "at"), _one(t, "offer")
            at, offers = at[offers < v[at]], offers[offers < v[at]]
            v[at] = offers
        else:
            at, before = np.flatnonzero(v != NONE), np.full(block_rows, NONE)
        if len(starts):
            (_pull if pull else _push)(v, at, starts, _one(t, "near"), add)
        return pa.table({"block": t["block"], "value": pa.array([v], pa.list_(pa.int64())), "fell": pa.array([np.flatnonzero(v != before)], pa.list_(pa.int32()))})

    inner = edges.where("block = to_block").select("block", "from", "to").groupBy("block").applyInArrow(lists, "block long, starts array<long>, near array<int>").repartition(parts, "block").persist()
    outer = edges.where("block <> to_block").select("src", "to_block", "to").persist()
    state = start.select((F.col("id") - base).alias("slot"), F.coalesce(F.col("value").cast("long"), F.lit(int(NONE))).alias("value"))
    block, at = place("slot")
    state = state.select(block.alias("block"), at.alias("at"), "value").groupBy("block").applyInArrow(first, "block long, value array<long>")
    mail, old = None, []
    try:
        for rounds in range(1, most + 1):
            with_mail = state if mail is None else state.join(mail, "block", "inner" if selection == "bypass" else "left")
            ran = with_mail.join(inner, "block", "left").groupBy("block").applyInArrow(settled, "block long, value array<long>, fell array<int>")
            if mail is not None and selection == "bypass":
                ran = ran.unionByName(state.join(mail, "block", "left_anti").select("block", "value", F.array().cast("array<int>").alias("fell")))
            ran = stored(ran, "state")
            sent = ran.where("size(fell) > 0").select("block", "value", F.explode("fell").alias("at")).select((F.col("block") * block_rows + F.col("at")).alias("src"), F.get("value", F.col("at")).alias("value"))
            offers = outer.join(sent, "src").groupBy(F.col("to_block").alias("block"), "to").agg((F.min("value") + add).alias("offer"))
            mail = stored(offers.groupBy("block").agg(F.collect_list(F.struct("to", "offer")).alias("all")).select("block", F.col("all.to").alias("at"), F.col("all.offer").alias("offer")), "mail")
            for df in old:
                drop(df)
            old, state = [ran, mail], ran.select("block", "value")
            if mail.isEmpty():
                rows = state.select("block", F.posexplode("value").alias("at", "value")).select((F.col("block") * block_rows + F.col("at")).alias("slot"), "value").where(F.col("slot") < n)
                return rows.select((F.col("slot") + base).alias("id"), F.when(F.col("value") != int(NONE), F.col("value")).alias("value")), rounds
    finally:
        inner.unpersist()
        outer.unpersist()
    raise RuntimeError(f"{most} rounds")


def run_in_blocks(graph: Graph, program: VertexProgram, version: VersionSpec, block_rows: int = BLOCK_ROWS) -> RunResult:
    """Runs a program whose states only fall. Its result has no counts of single supersteps."""
    validate(version, program.traits, graph.meta)
    if program.falls is None or version.combiner not in ("push_spin", "pull") or (version.selection, version.combiner) == ("bypass", "pull"):
        raise IncompatibleVersion(f"{program.name}, {version}: blocks run states that only fall, by early combining or by scan and pull")
    (name, kind), = program.state.items()
    nothing = F.lit(None)
    began = program.compute(Ctx(F.col("id"), {name: nothing.cast(kind)}, nothing.cast(program.message), nothing.cast("long"), nothing.cast("long"), 0, graph.meta.n))
    start = graph.vertices.select("id", began.state[name].alias("value"))
    found, _ = local_rounds(graph, start, program.falls, block_rows, selection=version.selection, combiner=version.combiner)
    return RunResult(found.select("id", F.col("value").cast(kind).alias(name)), [], version, graph)
