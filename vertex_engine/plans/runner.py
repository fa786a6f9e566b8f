"""Supersteps until every vertex has halted and no message is on its way.

The state is dealt by slot into as many parts as the lists are, and stays in memory (and on disk) from one step to the
next: where lists are dealt by recipient, a step takes no exchange. What is sent leaves the plan of the state that sent it: as rows that the driver holds, up to
MOST_HELD of them, else as a table. Every CUT steps the state becomes a table in the shared folder, so plans stay short
and a lost executor costs that many steps at most; tables that are superseded are deleted.

A version with a worklist runs recipients only. While a step's messages are few, its mailboxes and what became of their
vertices are rows that the driver holds, as it would to broadcast them; what changed since the base was written is
looked up there. With more messages, the changed rows stay as small tables beside the base; where recipients are a good
part of all vertices, the base is rewritten whole.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass
from functools import reduce

import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.addressing import Addressed, address
from ..operators.combine import BROADCAST_ROWS, Deliveries
from ..operators.mailboxes import with_queues
from ..scratch import drop, stored
from .graph import Graph
from .planner import VersionSpec, auto, next_direction, required_adjacency, validate
from .program import Ctx, Step, VertexProgram

#: Steps between tables of the state; tables of changes beside a base; the share of vertices that rewrites it; messages
#: of a step whose recipients the driver may hold; senders, and changed vertices, that it may; steps between tables where
#: queues are filled in place, as the state is then in a step's plan once.
CUT, MOST_CHANGES, CHANGED_SHARE, FEW, MOST_HELD, CUT_IN_PLACE = 2, 8, 0.1, 20_000, 100_000, 5


@dataclass
class StepMetrics:
    step: int
    tested: int
    ran: int
    sent: int
    messages: int
    seconds: float
    recipients: int = 0
    fetches: int = 0
    combiner: str = ""

    @property
    def combine_calls(self) -> int:
        return max(0, self.messages - self.recipients)


@dataclass
class RunResult:
    """state has id and the program's columns; steps a row for each superstep."""

    state: DataFrame
    steps: list[StepMetrics]
    version: VersionSpec
    graph: Graph

    def step_frame(self) -> DataFrame:
        rows = [(s.step, s.tested, s.ran, s.sent, s.messages, s.recipients, s.combine_calls, s.fetches, s.seconds) for s in self.steps]
        return self.state.sparkSession.createDataFrame(rows, "step long, tested long, ran long, sent long, messages long, recipients long, combine_calls long, fetches long, seconds double")

    def total(self, counter: str) -> int:
        return sum(getattr(s, counter) for s in self.steps)


class DidNotEnd(RuntimeError):
    """max_supersteps were run, and there are still active vertices or messages."""


class _Run:
    def __init__(self, graph: Graph, program: VertexProgram, spec: VersionSpec, partitions: int):
        self.program, self.spec, self.partitions = program, spec, partitions
        self.spark: SparkSession = graph.vertices.sparkSession
        self.placed: Addressed = address(graph, spec.addressing)
        self.names = list(program.state)
        need = required_adjacency(spec, program.traits)
        self.with_in = need["in_degree"]
        self.deliveries = Deliveries(self.placed, program, spec.combiner, partitions)
        self.deliveries.prepare(need["out"], need["in"])
        self.n, self.m = graph.meta.n, graph.meta.m
        # Where all may be told of all senders, queues are filled in place, from in-lists beside the state.
        self.in_place = (spec.selection, spec.combiner) == ("scan", "queue") and self.n <= BROADCAST_ROWS and self.placed.id_map is None and not self.deliveries.weighted and program.traits.broadcast_only
        self.held: list[DataFrame] = []
        self.tables: list[DataFrame] = []
        self.told: list[Broadcast] = []
        self.steps: list[StepMetrics] = []

    # -- the state's first form

    @property
    def degrees(self) -> list[str]:
        return ["out_degree", "in_degree"] if self.with_in else ["out_degree"]

    @property
    def columns(self) -> list[str]:
        return ["id", "slot", *self.beside, *self.names]

    @property
    def beside(self) -> list[str]:
        return [*self.degrees, "ins"] if self.in_place else self.degrees

    def start(self) -> DataFrame:
        ends = self.deliveries.any_edges
        state = self.placed.vertices
        for end, degree in zip(("src", "dst"), self.degrees):
            counted = self.placed.locate(ends.groupBy(end).agg(F.count("*").alias(degree)), end).withColumnRenamed(end, "slot")
            state = state.join(counted, "slot", "left").withColumn(degree, F.coalesce(degree, F.lit(0)))
        if self.in_place:
            lists = ends.groupBy(F.col("dst").alias("slot")).agg(F.collect_list("src").alias("ins"))
            state = state.join(lists, "slot", "left").withColumn("ins", F.coalesce("ins", F.array().cast("array<bigint>")))
        state = state.select("id", "slot", *self.beside, *(F.lit(None).cast(t).alias(c) for c, t in self.program.state.items()), F.lit(True).alias("active"))
        return state.repartition(self.partitions, "slot")

    def no_message(self):
        return F.lit(None).cast(f"array<{self.program.message}>" if self.spec.combiner == "queue" else self.program.message)

    # -- one step

    def compute(self, rows: DataFrame, step: int) -> DataFrame:
        """What rows with their inbox become. Rows that neither are active nor have a message stay as they are."""
        rows = rows.withColumn("inbox", self.deliveries.folded(F.col("inbox")))
        got = F.col("inbox").isNotNull()
        runs = F.lit(True) if step == 0 else F.col("active") | got
        ctx = Ctx(F.col("id"), {c: F.col(c) for c in self.names}, F.col("inbox"), F.col("out_degree"), F.col("in_degree") if self.with_in else F.lit(None).cast("long"), step, self.n)
        done: Step = self.program.compute(ctx)
        sends = runs & F.coalesce(done.send, F.lit(False))
        message = done.message if done.message is not None else F.lit(None)
        targets = [F.when(sends, done.targets).alias("targets")] if done.targets is not None else []
        return rows.select("id", "slot", *self.beside, *(F.when(runs, done.state[c]).otherwise(F.col(c)).cast(t).alias(c) if c in done.state else F.col(c) for c, t in self.program.state.items()), F.when(runs, ~done.halt).otherwise(F.col("active")).alias("active"), runs.alias("ran"), sends.alias("sent"), F.when(sends, message).cast(self.program.message).alias("message"), got.alias("got"), *targets)

    def counters(self, rows: DataFrame) -> list:
        number = F.size("targets") if "targets" in rows.columns else F.col("out_degree")
        count = lambda c: F.coalesce(F.sum(c.cast("long")), F.lit(0))
        got_in = count(F.when(F.col("got"), F.col("in_degree"))) if self.with_in else F.lit(0).cast("long")
        watched = self.program.watch() if self.program.watch else F.lit(None).cast("double")
        return [count(F.col("ran")).alias("ran"), count(F.col("sent")).alias("sent"), count(F.when(F.col("sent"), number)).alias("messages"), count(F.col("got")).alias("got"), count(F.col("active")).alias("active"), F.max(got_in).alias("got_in") if not self.with_in else got_in.alias("got_in"), watched.alias("watched")]

    def counted(self, rows: pa.Table) -> dict:
        """The counts of rows that the driver holds."""
        flag = {k: rows[k].to_numpy(zero_copy_only=False).astype(bool) for k in ("ran", "sent", "got", "active")}
        sums = {k: int(v.sum()) for k, v in flag.items()}
        number = pc.list_value_length(rows["targets"]) if "targets" in rows.column_names else rows["out_degree"]
        of = lambda column, k: int(column.to_numpy(zero_copy_only=False)[flag[k]].sum()) if sums[k] else 0
        watched = self.spark.createDataFrame(rows).agg(self.program.watch()).first()[0] if self.program.watch else None
        return sums | {"messages": of(number, "sent"), "got_in": of(rows["in_degree"], "got") if self.with_in else 0, "watched": watched}

    def keep(self, rows: DataFrame, step: int) -> tuple[DataFrame, dict]:
        """Rows held for the next step, and their counts. Now and then they become a table, which frees what came before."""
        if step and step % (CUT_IN_PLACE if self.in_place else CUT) == 0:
            before, self.tables = self.tables, [stored(rows, "state")]
            rows = self.tables[0] if self.in_place else self.tables[0].repartition(self.partitions, "slot")
        else:
            before = []
        rows = rows.persist()
        c = rows.agg(*self.counters(rows)).first().asDict()
        for old in self.held:
            old.unpersist()
        for old in before:
            drop(old)
        if before:  # the table that is kept needs no message
            for old in self.told:
                old.destroy()
            self.told = []
        self.held = [rows]
        return rows, c

    def direction(self, messages: int) -> str:
        """Of a version that switches, how the next messages travel; else the version's own way."""
        if self.spec.combiner != "switch":
            return self.spec.combiner
        return next_direction(self.m, messages, min(messages, self.n), self.partitions)

    def shipped(self, df: DataFrame, n: int) -> DataFrame:
        """df, of n rows, apart from its plan."""
        if n <= MOST_HELD:
            return self.spark.createDataFrame(df.toArrow(), df.schema)
        self.tables.append(stored(df, "outbox"))
        return self.tables[-1]

    def inbox(self, rows: DataFrame, c: dict) -> DataFrame:
        """Mailboxes (slot, inbox) of what rows send."""
        if "targets" in rows.columns:
            messages = rows.where("sent").select(F.explode("targets").alias("t")).select(F.col("t.dst").alias("dst"), F.col("t.message").cast(self.program.message).alias("message"))
            if self.placed.id_map is None:
                base = self.placed.vertices.select((F.col("id") - F.col("slot")).alias("shift")).first()
                messages = messages.withColumn("dst", F.col("dst") - (base["shift"] if base else 0))
            found = self.deliveries.merge(self.shipped(messages, c["messages"]), self.spec.combiner)
        else:
            source = "id" if self.placed.id_map is not None else "slot"
            senders = self.shipped(rows.where("sent").select(F.col(source).alias("src"), "message"), c["sent"])
            found = self.deliveries.inbox(senders, c["sent"], self.spec.selection == "bypass", self.direction(c["messages"]))
        return found.withColumnRenamed("message", "inbox")

    def with_inbox(self, state: DataFrame, inbox: DataFrame, messages: int) -> DataFrame:
        """Every row of the state with its mailbox, joined part by part: hashed where parts are small enough for that, else sorted."""
        return state.join(inbox.hint("shuffle_hash" if messages <= self.partitions * BROADCAST_ROWS else "merge"), "slot", "left")

    def note(self, tested: int, c: dict, seconds: float) -> None:
        """Adds a step's counters; its inbox also tells how many recipients the step before had."""
        if self.steps:
            last = self.steps[-1]
            last.recipients = c["got"]
            if last.combiner == "pull":
                last.fetches = c["got_in"] if self.spec.selection == "bypass" else self.m
        self.steps.append(StepMetrics(len(self.steps), tested, c["ran"], c["sent"], c["messages"], seconds, combiner=self.direction(c["messages"])))
        if self.steps[-1].combiner == "pull" and self.spec.selection == "scan":
            self.steps[-1].fetches = self.m

    def over(self, c: dict) -> bool:
        return not c["active"] and not c["messages"] or len(self.steps) > 1 and self.program.until is not None and self.program.until(c["watched"])


@contextmanager
def _parts_stay(spark: SparkSession) -> Iterator[None]:
    """Frames that are held keep the partitions they were dealt into."""
    key = "spark.sql.optimizer.canChangeCachedPlanOutputPartitioning"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "false")
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def run(graph: Graph, program: VertexProgram, version: VersionSpec | str = "auto", max_supersteps: int = 10_000, partitions: int | None = None) -> RunResult:
    """Runs a program. The state of vertices that never ran is NULL."""
    spec = auto(program) if version == "auto" else version
    validate(spec, program.traits, graph.meta)
    spark = graph.vertices.sparkSession
    partitions = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    with _parts_stay(spark):
        job = _Run(graph, program, spec, partitions)
        try:
            state = (_bypass if spec.selection == "bypass" else _scan)(job, max_supersteps)
        finally:
            job.deliveries.release()
    return RunResult(state.select("id", *job.names), job.steps, spec, graph)


def _ended(job: _Run, most: int) -> DidNotEnd:
    return DidNotEnd(f"{job.program.name}, {job.spec}: {most} supersteps")


def _scan(job: _Run, most: int) -> DataFrame:
    rows = job.start().withColumn("inbox", job.no_message())
    for step in range(most):
        began = time.perf_counter()
        state, c = job.keep(job.compute(rows, step), step)
        job.note(job.n, c, time.perf_counter() - began)
        if job.over(c):
            return state
        kept = state.select(*job.columns, "active")
        if not c["messages"]:
            rows = kept.withColumn("inbox", job.no_message())
        elif job.in_place:
            rows, told = with_queues(kept, state.where("sent").select(F.col("slot").alias("src"), "message").toArrow(), job.program.message)
            job.told.append(told)
        else:
            rows = job.with_inbox(kept, job.inbox(state, c), c["messages"])
    raise _ended(job, most)


# -- worklists


def _latest(job: _Run, changes: list[DataFrame]) -> DataFrame:
    """slot, now: each changed vertex's last state."""
    every = reduce(DataFrame.unionByName, changes)
    return every.groupBy("slot").agg(F.max_by(F.struct(*job.names), "step").alias("now"))


def _renewed(job: _Run, base: DataFrame, now: DataFrame, *more: str) -> DataFrame:
    joined = base.join(now, "slot", "left")
    return joined.select("id", "slot", *job.degrees, *(F.when(F.col("now").isNotNull(), F.col("now")[c]).otherwise(F.col(c)).alias(c) for c in job.names), *more)


class _Base:
    """All vertices' state as of some step, and what changed since: rows that the driver holds, and small tables."""

    def __init__(self, job: _Run, rows: DataFrame):
        self.job, self.rows = job, rows
        self.held: dict[int, tuple] = {}
        self.changes: list[DataFrame] = []
        self.changed = 0

    def settled(self) -> DataFrame:
        """The base with all changes."""
        job, rows = self.job, self.rows
        if self.changes:
            rows = _renewed(job, rows, _latest(job, self.changes))
        if self.held:  # later than any table
            now = F.struct(*(F.col(f"new_{c}").alias(c) for c in job.names)).alias("now")
            rows = _renewed(job, rows, F.broadcast(self._frame(self.held.items())).select("slot", now))
        return rows

    def replace(self, rows: DataFrame) -> None:
        self.rows, self.held, self.changes, self.changed = rows, {}, [], 0

    def _frame(self, items) -> DataFrame:
        types = [f"new_{c} {t}" for c, t in self.job.program.state.items()]
        return self.job.spark.createDataFrame([(slot, *now) for slot, now in items], ", ".join(["slot long", *types]))

    def listed(self, inbox: DataFrame, slots: list[int] | None = None) -> DataFrame:
        """The recipients' rows as they are now, with their mailboxes. slots are theirs, where the driver knows them."""
        job = self.job
        rows = self.rows.join(inbox, "slot")
        if self.changes:
            now = _latest(job, self.changes)
            rows = _renewed(job, rows, F.broadcast(now) if self.changed <= BROADCAST_ROWS else now, "inbox")
        known = [(s, self.held[s]) for s in slots if s in self.held] if slots is not None else list(self.held.items())
        if known:
            now = F.struct(*(F.col(f"new_{c}").alias(c) for c in job.names)).alias("now")
            rows = _renewed(job, rows, F.broadcast(self._frame(known)).select("slot", now), "inbox")
        return rows.withColumn("active", F.lit(False))


def _bypass(job: _Run, most: int) -> DataFrame:
    spark, names = job.spark, job.names
    rows, base = job.start().withColumn("inbox", job.no_message()), None
    whole, few = True, False
    for step in range(most):
        began = time.perf_counter()
        done = job.compute(rows, step)
        if few:  # as many rows as there were messages, at most
            table = done.toArrow()
            ran, c = spark.createDataFrame(table, done.schema), job.counted(table)
            base.held.update(zip(table["slot"].to_pylist(), zip(*(table[k].to_pylist() for k in names), strict=True), strict=True))
        elif whole:
            ran, c = job.keep(done, step)
            if base is None:
                base = _Base(job, ran.select(*job.columns))
            else:
                base.replace(ran.select(*job.columns))
        else:
            ran = done.persist()
            c = ran.agg(*job.counters(ran)).first().asDict()
            base.changes.append(stored(ran.select("slot", F.lit(step).alias("step"), *names), "changes"))
            base.changed += c["ran"]
        job.note(c["ran"], c, time.perf_counter() - began)
        if not c["messages"]:
            return base.settled()
        inbox = job.inbox(ran, c)
        few, whole = c["messages"] <= FEW, c["messages"] > CHANGED_SHARE * job.n
        if len(base.held) > MOST_HELD or len(base.changes) >= MOST_CHANGES or base.changed > CHANGED_SHARE * job.n:
            base.replace(stored(base.settled(), "base").repartition(job.partitions, "slot").persist())
        if few:
            mail = inbox.toArrow()
            rows = base.listed(F.broadcast(spark.createDataFrame(mail, inbox.schema)), mail["slot"].to_pylist())
        elif whole:
            rows = job.with_inbox(base.settled(), inbox, c["messages"]).withColumn("active", F.lit(False))
        else:
            if base.held:  # rows of the driver become a table, as those to come are
                base.changes.append(stored(base._frame(base.held.items()).select("slot", F.lit(step).alias("step"), *(F.col(f"new_{k}").alias(k) for k in names)), "changes"))
                base.changed, base.held = base.changed + len(base.held), {}
            rows = base.listed(F.broadcast(inbox) if c["messages"] <= BROADCAST_ROWS else inbox)
    raise _ended(job, most)
