"""Where graphs and results go."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.graph import Graph


def save_graph(graph: Graph, name: str, buckets: int) -> DataFrame:
    """In-lists as a table bucketed by recipient: a merge by recipient reads it without an exchange."""
    graph.edges.repartition(buckets, "dst").write.mode("overwrite").bucketBy(buckets, "dst").sortBy("dst").saveAsTable(name)
    return graph.edges.sparkSession.table(name)


def save_by_block(graph: Graph, path: str, block_rows: int) -> DataFrame:
    """Out-lists partitioned by the sender's block, so that a short list of senders reads few files."""
    blocks = graph.edges.withColumn("block", F.floor(F.col("src") / block_rows))
    blocks.repartition("block").write.mode("overwrite").partitionBy("block").parquet(path)
    return graph.edges.sparkSession.read.parquet(path)


def edges_of(stored: DataFrame, senders: DataFrame, block_rows: int, most: int = 1000) -> DataFrame:
    """Edges of a list of senders(src). Where they lie in up to ``most`` blocks, only these partitions are read; else all are."""
    listed = senders.select("src", F.floor(F.col("src") / block_rows).cast("int").alias("block"))
    blocks = [r.block for r in listed.select("block").distinct().limit(most + 1).collect()]
    if len(blocks) <= most:
        stored = stored.where(F.col("block").isin(blocks))
    return stored.join(listed, ["block", "src"])


def write_state(state: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt == "noop":
        state.write.format("noop").mode("overwrite").save()
    else:
        state.write.mode("overwrite").format(fmt).save(path)
