"""How messages reach mailboxes and are merged there."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.program import VertexProgram
from .addressing import Addressed

#: Frames of up to so many rows are broadcast; their counts are known before the step.
BROADCAST_ROWS = 1_000_000
#: A recipient with more than so many times a part's mean of edges has its list split.
HUB = 1.0


def aggregate_of(program: VertexProgram) -> Callable[[Column], Column]:
    named = {"min": F.min, "max": F.max, "sum": F.sum}
    return named[program.combine] if isinstance(program.combine, str) else program.combine


class Deliveries:
    """Delivers the messages of a step's senders. inbox(slot, message) has at most one row for each recipient.

    Out-lists are dealt by edge, so that a part has as many edges as any other whatever degrees are. In-lists are dealt
    by recipient, so that merging takes no exchange; the few recipients with more in-edges than a part should have
    (there can't be more of them than parts) have theirs dealt by edge, and merged in two steps.
    """

    def __init__(self, graph: Addressed, program: VertexProgram, combiner: str, partitions: int):
        self.graph, self.program, self.combiner, self.partitions = graph, program, combiner, partitions
        self.weighted = program.add_weight and "weight" in graph.edges.columns
        columns = ["src", "dst", *(["weight"] if self.weighted else [])]
        self.out_edges = graph.edges.select(*columns)
        self.in_edges: DataFrame | None = None
        self.hub_edges: DataFrame | None = None
        self._held: list[DataFrame] = []

    def _hold(self, df: DataFrame) -> DataFrame:
        self._held.append(df.persist())
        return df

    def prepare(self, need_out: bool, need_in: bool) -> None:
        """Keeps the lists a version needs."""
        if need_out:
            self.out_edges = self._hold(self.out_edges.repartition(self.partitions, "src", "dst"))
        if need_in:
            every = self.out_edges
            lists = self._hold(every.repartition(self.partitions, "dst"))
            m = lists.count()
            most = max(1, int(HUB * m / self.partitions))
            hubs = [r.dst for r in lists.groupBy("dst").count().where(F.col("count") > most).select("dst").collect()] if m else []
            if hubs:
                self.hub_edges = self._hold(lists.where(F.col("dst").isin(hubs)).repartition(self.partitions, "src", "dst"))
                lists = lists.where(~F.col("dst").isin(hubs))
            self.in_edges = lists

    @property
    def any_edges(self) -> DataFrame:
        """All edges, from lists that are held if there are any."""
        if self.in_edges is None or self.out_edges in self._held:
            return self.out_edges
        return self.in_edges if self.hub_edges is None else self.in_edges.unionByName(self.hub_edges)

    def release(self) -> None:
        for df in self._held:
            df.unpersist()

    def _message(self) -> Column:
        return (F.col("message") + F.col("weight")).alias("message") if self.weighted else F.col("message")

    def expand(self, lists: DataFrame, senders: DataFrame, count: int) -> DataFrame:
        """dst, message of every message that senders(src, message) have in these lists."""
        small = F.broadcast(senders) if count <= BROADCAST_ROWS else senders
        return lists.join(small, "src").select("dst", self._message())

    def merge(self, messages: DataFrame, combiner: str) -> DataFrame:
        """Combines messages(dst, message) into mailboxes."""
        located = self.graph.locate(messages, "dst")
        if combiner == "queue":
            return located.groupBy(F.col("dst").alias("slot")).agg(F.collect_list("message").alias("message"))
        if combiner == "push_block":  # every message travels, and is merged where the mailbox is
            located = located.repartition(self.partitions, "dst")
        return located.groupBy(F.col("dst").alias("slot")).agg(aggregate_of(self.program)(F.col("message")).alias("message"))

    def inbox(self, senders: DataFrame, count: int, bypass: bool, combiner: str) -> DataFrame:
        """Mailboxes of what ``count`` senders(src, message) send."""
        if combiner != "pull":
            return self.merge(self.expand(self.out_edges, senders, count), combiner)
        listed = self.expand(self.out_edges, senders, count).select("dst").distinct() if bypass else None
        found = None
        for lists in (self.in_edges, self.hub_edges):
            if lists is None:
                continue
            if listed is not None:  # fetch for the recipients that senders list, not for all
                lists = lists.join(listed, "dst", "left_semi")
            mail = self.merge(self.expand(lists, senders, count), combiner)
            found = mail if found is None else found.unionByName(mail)
        return found

    def folded(self, inbox: Column) -> Column:
        """A queue's messages merged, in order, so that sums don't depend on their arrival."""
        if self.combiner != "queue":
            return inbox
        if not isinstance(self.program.combine, str):
            raise TypeError("a queue folds min, max and sum")
        fold = {"min": F.array_min, "max": F.array_max, "sum": lambda a: F.aggregate(F.sort_array(a), F.lit(0).cast(self.program.message), lambda x, y: (x + y).cast(self.program.message))}[self.program.combine]
        return F.when(inbox.isNotNull(), fold(inbox))
