"""Where a vertex is: from ids to slots."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.graph import Graph, GraphMeta


@dataclass(frozen=True)
class Addressed:
    """A graph in slots: vertices(id, slot), edges(src, dst) in slots - or in ids where deliveries look slots up in id_map(id, slot)."""

    vertices: DataFrame
    edges: DataFrame
    meta: GraphMeta
    id_map: DataFrame | None = None

    def locate(self, df: DataFrame, column: str) -> DataFrame:
        """df with the ids of a column replaced by slots, where that takes a lookup."""
        if self.id_map is None:
            return df
        rest = [c for c in df.columns if c != column]
        return df.join(self.id_map.withColumnRenamed("id", column), column).select(F.col("slot").alias(column), *rest)


def slot_of(mode: str, base: int, column: Column) -> Column:
    """direct and desolate: the id; offset: the id less the smallest."""
    return column - F.lit(base) if mode == "offset" and base else column


def address(graph: Graph, mode: str) -> Addressed:
    base, meta = graph.meta.base, graph.meta
    if mode == "lookup":
        # Any injective map would do; this one also holds for ids that aren't consecutive.
        id_map = graph.vertices.select("id", (F.col("id") - F.lit(base)).alias("slot"))
        return Addressed(id_map, graph.edges, meta, id_map)
    rest = [c for c in graph.edges.columns if c not in ("src", "dst")]
    edges = graph.edges.select(*(slot_of(mode, base, F.col(c)).alias(c) for c in ("src", "dst")), *rest)
    return Addressed(graph.vertices.select("id", slot_of(mode, base, F.col("id")).alias("slot")), edges, replace(meta, wasted_slots=base if mode == "desolate" else 0))


def block_slot(slot: Column, block_rows: int) -> tuple[Column, Column]:
    """The block of a slot and the position in it."""
    return F.floor(slot / block_rows).cast("long"), F.pmod(slot, F.lit(block_rows))


def densify(keys: DataFrame, key: str, parts: int = 32) -> DataFrame:
    """key, id: consecutive ids from 0 for the distinct keys, in order of a hash.

    Keys are counted by part of the hash's range; a part's ids start where those of the parts before it end. No task
    sees more than a part, and the running sum is over the parts.
    """
    rows = keys.select(F.col(key)).where(F.col(key).isNotNull()).distinct().withColumn("h", F.xxhash64(key))
    rows = rows.withColumn("part", F.floor((F.shiftright("h", 32) + F.lit(1 << 31)) / F.lit((1 << 32) / parts)).cast("int"))
    sizes = rows.groupBy("part").agg(F.count("*").alias("size"))
    starts = sizes.select("part", (F.sum("size").over(Window.orderBy("part")) - F.col("size")).alias("start"))
    placed = rows.withColumn("within", F.row_number().over(Window.partitionBy("part").orderBy("h", key)) - 1)
    return placed.join(F.broadcast(starts), "part").select(key, (F.col("start") + F.col("within")).alias("id"))
