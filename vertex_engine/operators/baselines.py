"""What the engine is compared with."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.graph import Graph
from ..plans.planner import VersionSpec
from ..plans.program import VertexProgram
from ..plans.runner import RunResult, run
from ..scratch import drop, stored


def partitioned_bsp(graph: Graph, program: VertexProgram, workers: int) -> RunResult:
    """The conventional distributed way: vertices hashed to workers, every vertex tested, places looked up, messages that carry their recipient and are combined where they arrive."""
    return run(graph, program, VersionSpec("scan", "push_block", "lookup"), partitions=workers)


def naive_loop(graph: Graph, source: int, rounds: int | None = None) -> DataFrame:
    """Hops without combiner, cache or frontier: all distances are offered over all edges and written anew, until nothing changes."""
    state = graph.vertices.select("id", F.when(F.col("id") == source, F.lit(0)).cast("long").alias("hops"))
    step = 0
    while rounds is None or step < rounds:
        step += 1
        offers = graph.edges.join(state.where("hops IS NOT NULL"), F.col("src") == F.col("id")).select(F.col("dst").alias("id"), (F.col("hops") + 1).alias("offer"))
        best = offers.groupBy("id").agg(F.min("offer").alias("offer"))
        state = stored(state.join(best, "id", "left").select("id", F.least("hops", "offer").alias("hops"), (F.col("offer").isNotNull() & (F.col("hops").isNull() | (F.col("offer") < F.col("hops")))).alias("new")), "naive")
        if state.where("new").isEmpty():
            break
        state = state.select("id", "hops")
    return state.select("id", "hops")


def recursive_sql(spark: SparkSession, graph: Graph, source: int, levels: int = 100) -> DataFrame:
    """Hops as one SQL statement. Each level derives from all rows of the level before, better or not, so it only suits few levels.

    LIMIT ALL lifts the session's limit on a recursion's rows. Where an edge still leads from what was found to a vertex
    that wasn't, the statement is asked again, for twice as many levels.
    """
    edges = stored(graph.edges, "recursive")
    replace(graph, edges=edges).register("recursive_graph")
    while True:
        found = stored(spark.sql(f"""
            WITH RECURSIVE found (id, hops) MAX RECURSION LEVEL {levels + 1} AS (
                SELECT CAST({int(source)} AS BIGINT), 0
                UNION ALL
                SELECT DISTINCT e.dst, f.hops + 1 FROM found f JOIN recursive_graph_out e ON e.src = f.id WHERE f.hops < {levels})
            SELECT v.id, CAST(min(f.hops) AS BIGINT) AS hops FROM recursive_graph_v v LEFT JOIN (SELECT * FROM found LIMIT ALL) f ON f.id = v.id GROUP BY v.id"""), "recursive")
        last = found.where(F.col("hops") == levels).select(F.col("id").alias("src"))
        beyond = edges.join(last, "src", "left_semi").select(F.col("dst").alias("id")).join(found.where("hops IS NULL"), "id", "left_semi")
        if beyond.isEmpty():
            drop(edges)
            return found
        drop(found)
        levels *= 2
