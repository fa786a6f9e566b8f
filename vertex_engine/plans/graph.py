"""Static directed graphs as DataFrames."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class NotConsecutive(ValueError):
    """Vertex ids have gaps or repeats."""


@dataclass(frozen=True)
class GraphMeta:
    n: int
    m: int
    base: int
    wasted_slots: int = 0


@dataclass(frozen=True)
class Graph:
    """vertices(id), edges(src, dst[, weight]); ids are LONG and consecutive from meta.base."""

    vertices: DataFrame
    edges: DataFrame
    meta: GraphMeta

    @staticmethod
    def from_edges(edges: DataFrame, vertices: DataFrame | None = None, base: int | str = "auto", strict: bool = True) -> Graph:
        """Counts and checks a graph in one aggregate over each table.

        Without vertices, the ids from the smallest to the largest end of an edge are the vertices, whether an edge
        has them or not. strict refuses ids that aren't consecutive; base, if given, must be the smallest id.
        """
        keep = [c for c in ("src", "dst", "weight") if c in edges.columns]
        edges = edges.select(*(F.col(c).cast("double" if c == "weight" else "long").alias(c) for c in keep))
        if vertices is None:
            ends = edges.agg(F.min(F.least("src", "dst")), F.max(F.greatest("src", "dst"))).first()
            low, high = (0, -1) if ends[0] is None else (ends[0], ends[1])
            vertices = edges.sparkSession.range(low, high + 1).select(F.col("id"))
        vertices = vertices.select(F.col("id").cast("long").alias("id"))
        low, high, n, distinct, nulls = vertices.agg(F.min("id"), F.max("id"), F.count("id"), F.countDistinct("id"), F.count_if(F.col("id").isNull())).first()
        low = 0 if low is None else low
        if strict and (nulls or n != distinct or n and high - low + 1 != n):
            raise NotConsecutive(f"{n} ids, {distinct} distinct, from {low} to {high}")
        if base != "auto" and n and base != low:
            raise NotConsecutive(f"the smallest id is {low}, not {base}")
        return Graph(vertices, edges, GraphMeta(n, edges.count(), low))

    def density(self) -> float:
        """Edges for each vertex."""
        return self.meta.m / self.meta.n if self.meta.n else 0.0

    def reverse(self) -> Graph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return replace(self, edges=self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest))

    def symmetric(self) -> Graph:
        """Each edge both ways, once."""
        both = self.edges.select("src", "dst").union(self.edges.select("dst", "src")).distinct()
        return replace(self, edges=both, meta=replace(self.meta, m=both.count()))

    def clean(self, loops: bool = False, parallel: bool = False) -> Graph:
        """Without self loops and parallel edges, unless they are asked to stay."""
        e = self.edges if loops else self.edges.where("src <> dst")
        e = e if parallel else e.dropDuplicates(["src", "dst"])
        return replace(self, edges=e, meta=replace(self.meta, m=e.count()))

    def degrees(self) -> DataFrame:
        """id, out_degree, in_degree, with zeros."""
        out = self.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("out_degree"))
        into = self.edges.groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("in_degree"))
        both = self.vertices.join(out, "id", "left").join(into, "id", "left")
        return both.select("id", F.coalesce("out_degree", F.lit(0)).alias("out_degree"), F.coalesce("in_degree", F.lit(0)).alias("in_degree"))

    def stats(self) -> DataFrame:
        """One row: n, m, density, largest degrees, sinks, isolated vertices."""
        d = self.degrees()
        return d.agg(F.count("*").alias("n"), F.sum("out_degree").alias("m"), F.round(F.sum("out_degree") / F.count("*"), 6).alias("density"), F.max("out_degree").alias("max_out"), F.max("in_degree").alias("max_in"), F.count_if(F.col("out_degree") == 0).alias("sinks"), F.count_if((F.col("out_degree") == 0) & (F.col("in_degree") == 0)).alias("isolated"))

    def register(self, name: str) -> None:
        """Views name_v, name_out and name_in for SQL."""
        self.vertices.createOrReplaceTempView(f"{name}_v")
        self.edges.createOrReplaceTempView(f"{name}_out")
        self.reverse().edges.createOrReplaceTempView(f"{name}_in")
