"""Graphs derived from the given tables, and synthetic ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.addressing import densify
from ..operators.nearest import nearest
from ..plans.graph import Graph


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def both_ways(pairs: DataFrame) -> DataFrame:
    return pairs.select("src", "dst").union(pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


def part_trail_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From each part of an order to the next, once, without loops: dense and directed."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    steps = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"))
    return steps.where("dst IS NOT NULL AND src <> dst").distinct()


def part_trail(spark: SparkSession, sf_dir: str) -> Graph:
    return Graph.from_edges(part_trail_edges(spark, sf_dir), table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id")))


def order_trail_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Between consecutive orders of a customer, both ways: sparse paths."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    steps = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("src"), F.lead("o_orderkey").over(w).alias("dst"))
    return both_ways(steps.where("dst IS NOT NULL"))


def order_trail(spark: SparkSession, sf_dir: str) -> Graph:
    return Graph.from_edges(order_trail_edges(spark, sf_dir), table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id")))


def lattice_edges(vertices: DataFrame, width: int, n: int) -> DataFrame:
    """Ids from 0 laid out in rows of a width, each joined to its right and lower neighbour, both ways."""
    right = vertices.where((F.col("id") % width < width - 1) & (F.col("id") + 1 < n)).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    down = vertices.where(F.col("id") + width < n).select(F.col("id").alias("src"), (F.col("id") + width).alias("dst"))
    return both_ways(right.union(down))


def part_lattice(spark: SparkSession, sf_dir: str) -> Graph:
    v = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"))
    n = v.count()
    return Graph.from_edges(lattice_edges(v, max(1, int(n**0.5)), n), v)


def page_links_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From pages to what they link, by address."""
    links = table(spark, sf_dir, "pages").select(F.col("url").alias("from"), F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1))).alias("to"))
    return links.distinct()


def page_links(spark: SparkSession, sf_dir: str) -> tuple[Graph, DataFrame]:
    """The link graph, and its ids: key, id."""
    links = page_links_edges(spark, sf_dir)
    keys = table(spark, sf_dir, "pages").select(F.col("url").alias("key")).union(links.select(F.col("to").alias("key")))
    ids = densify(keys, "key").persist()
    named = links.join(ids.select(F.col("key").alias("from"), F.col("id").alias("src")), "from").join(ids.select(F.col("key").alias("to"), F.col("id").alias("dst")), "to")
    return Graph.from_edges(named.select("src", "dst"), ids.select("id")), ids


def user_hops_edges(spark: SparkSession, sf_dir: str, spans: int = 64) -> DataFrame:
    """From the user of an event to that of the next: very dense.

    The next event is found within spans of ids; the first of each span also ends the span before it.
    """
    e = table(spark, sf_dir, "events").select("event_id", "user_id")
    low, high = e.agg(F.min("event_id"), F.max("event_id")).first()
    if low is None:
        return e.select(F.col("user_id").alias("src"), F.col("user_id").alias("dst")).limit(0)
    width = max(1, (high - low + 1) // spans)
    e = e.withColumn("span", F.floor((F.col("event_id") - low) / width))
    heads = e.groupBy("span").agg(F.min_by("user_id", "event_id").alias("user_id"), F.min("event_id").alias("event_id"))
    before = heads.select((F.lag("span").over(Window.orderBy("span"))).alias("span"), "event_id", "user_id").where("span IS NOT NULL")
    w = Window.partitionBy("span").orderBy("event_id")
    steps = e.select("span", "event_id", "user_id").unionByName(before).select(F.col("user_id").alias("src"), F.lead("user_id").over(w).alias("dst"))
    return steps.where("dst IS NOT NULL AND src <> dst").distinct()


def user_hops(spark: SparkSession, sf_dir: str) -> Graph:
    return Graph.from_edges(user_hops_edges(spark, sf_dir))


def cust_supp_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From customers to their suppliers, with even and odd ids that have gaps."""
    o, line = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    return o.join(line, F.col("o_orderkey") == F.col("l_orderkey")).select((F.col("o_custkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst")).distinct()


def cust_supp(spark: SparkSession, sf_dir: str) -> tuple[Graph, DataFrame]:
    e = cust_supp_edges(spark, sf_dir)
    ids = densify(e.select(F.col("src").alias("key")).union(e.select(F.col("dst").alias("key"))), "key").persist()
    named = e.join(ids.select(F.col("key").alias("src"), F.col("id").alias("a")), "src").join(ids.select(F.col("key").alias("dst"), F.col("id").alias("b")), "dst")
    return Graph.from_edges(named.select(F.col("a").alias("src"), F.col("b").alias("dst")), ids.select("id")), ids


def geo_tree(spark: SparkSession, sf_dir: str) -> Graph:
    """World, regions, nations, customers and orders as a tree, edges both ways; each level's ids follow the one before."""
    t = lambda name: table(spark, sf_dir, name)
    r, n, c = t("region").count(), t("nation").count(), t("customer").count()
    regions, nations, customers = 1, 1 + r, 1 + r + n
    orders = customers + c
    up = t("region").select((F.col("r_regionkey") + regions).cast("long").alias("src"), F.lit(0).cast("long").alias("dst"))
    up = up.union(t("nation").select((F.col("n_nationkey") + nations).cast("long"), (F.col("n_regionkey") + regions).cast("long")))
    up = up.union(t("customer").select(F.col("c_custkey") + customers, (F.col("c_nationkey") + nations).cast("long")))
    up = up.union(t("orders").select(F.col("o_orderkey") + orders, F.col("o_custkey") + customers))
    return Graph.from_edges(both_ways(up), spark.range(orders + t("orders").count()).select("id"))


def turn_chain(spark: SparkSession, sf_dir: str) -> tuple[Graph, DataFrame]:
    """Turns of a conversation in a chain, both ways; ids: key (conv_id/turn), id."""
    w = Window.partitionBy("conv_id").orderBy("turn")
    key = lambda turn: F.concat_ws("/", F.col("conv_id").cast("string"), turn.cast("string"))
    rows = table(spark, sf_dir, "conversations").select(key(F.col("turn")).alias("key"), F.when(F.lead("turn").over(w).isNotNull(), key(F.lead("turn").over(w))).alias("next"))
    ids = densify(rows.select("key"), "key").persist()
    e = rows.where("next IS NOT NULL").join(ids.select("key", F.col("id").alias("src")), "key").join(ids.select(F.col("key").alias("next"), F.col("id").alias("dst")), "next")
    return Graph.from_edges(both_ways(e), ids.select("id")), ids


def doc_copy_edges(spark: SparkSession, sf_dir: str, least: int = 80) -> DataFrame:
    """Documents that share a long line, each with the first that has it: a star for each line, not all pairs."""
    lines = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= least)
    lines = lines.select("doc_id", F.md5(F.col("line").cast("binary")).alias("line")).distinct()
    heads = lines.groupBy("line").agg(F.min("doc_id").alias("dst"))
    return lines.join(heads, "line").where("doc_id <> dst").select(F.col("doc_id").alias("src"), "dst").distinct()


def doc_copies(spark: SparkSession, sf_dir: str) -> Graph:
    return Graph.from_edges(both_ways(doc_copy_edges(spark, sf_dir)), table(spark, sf_dir, "documents").select(F.col("doc_id").alias("id")))


def scaled(spark: SparkSession, fraction: float, n: int = 5258, m: int = 196326, factor: int = 7919, shift: int = 12345) -> Graph:
    """A synthetic graph of a fraction of n vertices and m edges, with ends from arithmetic on the edge's number."""
    v, e = max(1, int(n * fraction)), int(m * fraction)
    edges = spark.range(e).select((F.col("id") % v).alias("src"), ((F.col("id") * factor + shift) % v).alias("dst"))
    return Graph.from_edges(edges, spark.range(v).select("id"))


def weighted_part_trail(spark: SparkSession, sf_dir: str) -> Graph:
    """part_trail with the gap of keys, folded to 1..16, as weight."""
    g = part_trail(spark, sf_dir)
    return Graph.from_edges(g.edges.select("src", "dst", (F.abs(F.col("src") - F.col("dst")) % 16 + 1).cast("double").alias("weight")), g.vertices)


def vec_knn(spark: SparkSession, sf_dir: str, near: int = 10) -> Graph:
    """From each vector to the ten with the largest cosine, ties to smaller ids: all against all, in blocks."""
    v = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return Graph.from_edges(nearest(v, near).persist(), v.select(F.col("vec_id").alias("id")))


GRAPHS = {"part_trail": part_trail, "order_trail": order_trail, "part_lattice": part_lattice, "user_hops": user_hops, "geo_tree": geo_tree, "doc_copies": doc_copies, "page_links": lambda s, d: page_links(s, d)[0], "vec_knn": vec_knn, "cust_supp": lambda s, d: cust_supp(s, d)[0], "turn_chain": lambda s, d: turn_chain(s, d)[0]}
