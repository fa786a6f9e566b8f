"""Relational operators around graphs, each with the SQL that says the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources import graphs
from ..sources.graphs import table
from ..sources.sql import GRAPH_SQL, hops_sql, pagerank_sql
from .addressing import block_slot, densify
from .nearest import nearest

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
PT, OT = "part_trail", "order_trail"


def query(sql: str | None = None, graph: str | None = None):
    """Registers a function under its name. With graph, sql follows that graph's CTEs v and e."""

    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = f"WITH {GRAPH_SQL[graph]} {sql}" if graph else sql
        return f

    return add


def edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graphs.part_trail_edges(spark, sf_dir)


def degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"), "p_brand")
    return parts.join(edges(spark, sf_dir).groupBy(F.col("src").alias("id")).agg(F.count("*").alias("deg")), "id", "left").withColumn("deg", F.coalesce("deg", F.lit(0)))


_DEG = "d AS (SELECT p.p_partkey AS id, p.p_brand, count(e.src) AS deg FROM part p LEFT JOIN e ON e.src = p.p_partkey GROUP BY 1, 2)"


# --- projections and filters


@query("SELECT p_partkey AS id, upper(p_brand) AS brand, p_size::BIGINT AS size, round(p_retailprice / 100, 4) AS price FROM part")
def vertex_projection(s, d):
    return table(s, d, "part").select(F.col("p_partkey").alias("id"), F.upper("p_brand").alias("brand"), F.col("p_size").cast("long").alias("size"), F.round(F.col("p_retailprice") / 100, 4).alias("price"))


_FILTER = "(l_returnflag = 'R' OR l_returnflag LIKE 'A%') AND l_quantity BETWEEN 5 AND 30 AND l_linestatus IN ('F', 'O') AND l_discount IS NOT NULL AND NOT l_tax > 0.05"


@query(f"SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE {_FILTER}")
def subgraph_filter(s, d):
    return table(s, d, "lineitem").where(_FILTER).select("l_orderkey", "l_partkey", "l_quantity")


@query("SELECT src, dst FROM e WHERE src IN (SELECT p_partkey FROM part WHERE p_size <= 10) AND dst IN (SELECT p_partkey FROM part WHERE p_size <= 10)", PT)
def induced_subgraph(s, d):
    keep = table(s, d, "part").where("p_size <= 10").select("p_partkey")
    return edges(s, d).join(keep, F.col("src") == F.col("p_partkey"), "left_semi").join(keep, F.col("dst") == F.col("p_partkey"), "left_semi")


@query("SELECT o_orderkey AS id, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 50000 THEN 'mid' ELSE 'low' END AS band, coalesce(nullif(o_orderstatus, 'F'), 'none') AS status, greatest(o_orderkey, o_custkey) AS hi, least(o_orderkey, o_custkey) AS lo FROM orders")
def case_compute(s, d):
    return table(s, d, "orders").select(F.col("o_orderkey").alias("id"), F.when(F.col("o_totalprice") > 200000, "high").when(F.col("o_totalprice") > 50000, "mid").otherwise("low").alias("band"), F.coalesce(F.nullif("o_orderstatus", F.lit("F")), F.lit("none")).alias("status"), F.greatest("o_orderkey", "o_custkey").alias("hi"), F.least("o_orderkey", "o_custkey").alias("lo"))


@query("SELECT DISTINCT l_suppkey AS src, l_partkey AS dst FROM lineitem WHERE l_suppkey <> l_partkey")
def clean_edges(s, d):
    return table(s, d, "lineitem").select(F.col("l_suppkey").alias("src"), F.col("l_partkey").alias("dst")).where("src <> dst").distinct()


@query("SELECT dst AS src, src AS dst FROM e", PT)
def reverse_edges(s, d):
    return edges(s, d).select(F.col("dst").alias("src"), F.col("src").alias("dst"))


@query("SELECT src, dst FROM e UNION SELECT dst, src FROM e", PT)
def symmetric_edges(s, d):
    e = edges(s, d)
    return e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()


@query("SELECT p_partkey AS id FROM part WHERE p_partkey % 10 = 3")
def sample_vertices(s, d):
    return table(s, d, "part").select(F.col("p_partkey").alias("id")).where("id % 10 = 3")


# --- joins

_HOP = "SELECT e.src, e.dst, p.p_size::BIGINT AS size FROM e JOIN part p ON p.p_partkey = e.dst"


def _sized(s, d, hint):
    p = table(s, d, "part").select(F.col("p_partkey").alias("dst"), F.col("p_size").cast("long").alias("size"))
    return edges(s, d).join(p.hint(hint), "dst").select("src", "dst", "size")


@query(_HOP, PT)
def join_shuffle_hash(s, d):
    return _sized(s, d, "shuffle_hash")


@query(_HOP, PT)
def join_sort_merge(s, d):
    return _sized(s, d, "merge")


@query(_HOP, PT)
def join_broadcast(s, d):
    """For a side of a checked size: parts are counted by the caller's graph."""
    return _sized(s, d, "broadcast")


@query("SELECT v.id, count(e.src) AS inbox FROM v LEFT JOIN e ON e.dst = v.id GROUP BY v.id", PT)
def join_left_outer(s, d):
    inbox = edges(s, d).groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("inbox"))
    return table(s, d, "part").select(F.col("p_partkey").alias("id")).join(inbox, "id", "left").select("id", F.coalesce("inbox", F.lit(0)).alias("inbox"))


_FULL = "SELECT coalesce(a.k, b.k) AS k, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer WHERE c_nationkey < 15 GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier WHERE s_nationkey > 5 GROUP BY 1) b ON a.k = b.k"


@query(_FULL)
def join_full_outer(s, d):
    a = table(s, d, "customer").where("c_nationkey < 15").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    b = table(s, d, "supplier").where("s_nationkey > 5").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full").select("k", "customers", "suppliers")


@query(_FULL.replace("FULL JOIN", "RIGHT JOIN"))
def join_right_outer(s, d):
    a = table(s, d, "customer").where("c_nationkey < 15").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    b = table(s, d, "supplier").where("s_nationkey > 5").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "right").select("k", "customers", "suppliers")


@query("SELECT id FROM v WHERE EXISTS (SELECT 1 FROM e WHERE e.dst = v.id AND e.src > v.id)", PT)
def semi_recipients(s, d):
    """Vertices that a larger one sends to."""
    return table(s, d, "part").select(F.col("p_partkey").alias("id")).join(edges(s, d).where("src > dst"), F.col("id") == F.col("dst"), "left_semi")


@query("SELECT id FROM v WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.src = v.id)", "page_links")
def anti_sinks(s, d):
    links = graphs.page_links_edges(s, d)
    keys = table(s, d, "pages").select(F.col("url").alias("id")).union(links.select("to")).distinct()
    return keys.join(links, F.col("id") == F.col("from"), "left_anti")


_BANDS = "VALUES (0, 10, 'low'), (10, 25, 'mid'), (25, 1000000, 'high')"


@query(f", {_DEG} SELECT id, deg, band FROM d JOIN ({_BANDS}) b(lo, hi, band) ON deg >= lo AND deg < hi", PT)
def theta_degree_band(s, d):
    bands = s.createDataFrame([(0, 10, "low"), (10, 25, "mid"), (25, 1000000, "high")], "lo int, hi int, band string")
    return degrees(s, d).join(F.broadcast(bands), (F.col("deg") >= F.col("lo")) & (F.col("deg") < F.col("hi"))).select("id", "deg", "band")


@query("SELECT p_partkey AS id, round(1.0::DOUBLE / n, 9) AS share FROM part CROSS JOIN (SELECT count(*) AS n FROM part) t")
def cross_scalar(s, d):
    """One row on the other side."""
    p = table(s, d, "part")
    return p.crossJoin(p.agg(F.count("*").alias("n"))).select(F.col("p_partkey").alias("id"), F.round(1.0 / F.col("n"), 9).alias("share"))


@query("SELECT a.src, b.dst, count(*) AS ways FROM e a JOIN e b ON a.dst = b.src GROUP BY a.src, b.dst", PT)
def two_hop(s, d):
    e = edges(s, d)
    return e.alias("a").join(e.alias("b"), F.col("a.dst") == F.col("b.src")).groupBy(F.col("a.src").alias("src"), F.col("b.dst").alias("dst")).agg(F.count("*").alias("ways"))


_TRI = """, u AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM e) SELECT x.a, count(*) AS triangles FROM u x JOIN u y ON x.b = y.a JOIN u z ON z.a = x.a AND z.b = y.b GROUP BY x.a"""


@query(_TRI, PT)
def triangles(s, d):
    u = edges(s, d).select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    two = u.alias("x").join(u.alias("y"), F.col("x.b") == F.col("y.a")).select(F.col("x.a").alias("a"), F.col("y.b").alias("b"))
    return two.join(u, ["a", "b"]).groupBy("a").agg(F.count("*").alias("triangles"))


@query("SELECT a.l_orderkey, count(*) AS same FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber IS NOT DISTINCT FROM b.l_linenumber GROUP BY 1")
def null_safe_compare(s, d):
    line = table(s, d, "lineitem").select("l_orderkey", "l_linenumber")
    return line.alias("a").join(line.alias("b"), (F.col("a.l_orderkey") == F.col("b.l_orderkey")) & F.col("a.l_linenumber").eqNullSafe(F.col("b.l_linenumber"))).groupBy(F.col("a.l_orderkey").alias("l_orderkey")).agg(F.count("*").alias("same"))


@query("SELECT a.event_id AS src, b.event_id AS dst FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def interval_join_events(s, d):
    """A range join by buckets of the range's width: an event meets those of its own bucket and the next."""
    e = table(s, d, "events").select("event_id", "user_id", "ts", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000).alias("hour"))
    a = e.select(F.col("event_id").alias("src"), F.col("user_id").alias("u"), F.col("ts").alias("t"), F.explode(F.array(F.col("hour"), F.col("hour") + 1)).alias("h"))
    return a.join(e, (F.col("u") == F.col("user_id")) & (F.col("h") == F.col("hour"))).where((F.col("ts") > F.col("t")) & (F.col("ts") <= F.col("t") + F.expr("INTERVAL 1 HOUR"))).select("src", F.col("event_id").alias("dst"))


_MONTHS = "SELECT DISTINCT o_custkey AS k, date_trunc('month', o_orderdate) + INTERVAL 15 DAY AS t FROM orders"


@query(f"SELECT q.k, q.t, o.o_orderkey AS last_order FROM ({_MONTHS}) q ASOF LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY 1, 2) o ON o.o_custkey = q.k AND o.o_orderdate <= q.t")
def asof_orders(s, d):
    """The last order before a date: both sides in one window, no join."""
    o = table(s, d, "orders")
    asked = o.select(F.col("o_custkey").alias("k"), (F.date_trunc("month", "o_orderdate").cast("timestamp_ntz") + F.expr("INTERVAL 15 DAYS")).alias("t")).distinct()
    both = asked.select("k", "t", F.lit(None).cast("long").alias("o"), F.lit(1).alias("q")).unionByName(o.select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("t"), F.col("o_orderkey").alias("o"), F.lit(0).alias("q")))
    w = Window.partitionBy("k").orderBy("t", "q", "o")
    return both.withColumn("last_order", F.last("o", True).over(w.rowsBetween(Window.unboundedPreceding, 0))).where("q = 1").select("k", "t", "last_order")


# --- aggregates


@query(f", {_DEG} SELECT count(*) AS n, sum(deg)::BIGINT AS total, min(deg) AS low, max(deg) AS high, round(avg(deg), 6) AS mean, round(stddev_samp(deg), 6) AS dev FROM d", PT)
def degree_stats(s, d):
    return degrees(s, d).agg(F.count("*").alias("n"), F.sum("deg").alias("total"), F.min("deg").alias("low"), F.max("deg").alias("high"), F.round(F.avg("deg"), 6).alias("mean"), F.round(F.stddev_samp("deg"), 6).alias("dev"))


@query(f", {_DEG} SELECT id, deg AS out_degree FROM d", PT)
def out_degree(s, d):
    return degrees(s, d).select("id", F.col("deg").alias("out_degree"))


@query("SELECT v.id, count(e.dst) AS in_degree FROM v LEFT JOIN e ON e.dst = v.id GROUP BY v.id", PT)
def in_degree(s, d):
    return graphs.part_trail(s, d).degrees().select("id", "in_degree")


@query("SELECT count(DISTINCT dst) AS recipients, count(*) AS messages FROM e", PT)
def distinct_recipients(s, d):
    return edges(s, d).agg(F.countDistinct("dst").alias("recipients"), F.count("*").alias("messages"))


@query("SELECT count(DISTINCT src) AS sources, 0::BIGINT AS far FROM e", PT)
def approx_neighbours(s, d):
    """Distinct neighbours by a sketch: how many sources there are, and of how many it is off by more than four times its error and 2."""
    rows = edges(s, d).groupBy("src").agg(F.approx_count_distinct("dst", 0.02).alias("about"), F.countDistinct("dst").alias("exact"))
    return rows.agg(F.count("*").alias("sources"), F.count_if(F.abs(F.col("about") - F.col("exact")) > 0.08 * F.col("exact") + 2).alias("far"))


@query("SELECT e.dst AS id, min('p' || e.src) AS label FROM e GROUP BY e.dst", PT)
def minlabel_string(s, d):
    return edges(s, d).groupBy(F.col("dst").alias("id")).agg(F.min(F.concat(F.lit("p"), F.col("src").cast("string"))).alias("label"))


@query("SELECT dst AS id, string_agg(src::VARCHAR, ',' ORDER BY src) AS queue FROM e GROUP BY dst", PT)
def queue_mailbox(s, d):
    return edges(s, d).groupBy(F.col("dst").alias("id")).agg(F.array_join(F.sort_array(F.collect_list("src")).cast("array<string>"), ",").alias("queue"))


@query(hops_sql(PT, 2, ", p AS (SELECT e.dst AS id, min(e.src) AS parent FROM h JOIN e ON e.src = h.id JOIN h k ON k.id = e.dst AND k.d = h.d + 1 GROUP BY e.dst) SELECT h.id, h.d::BIGINT AS hops, p.parent FROM h LEFT JOIN p ON p.id = h.id"))
def bfs_parent(s, d):
    """Of the in-neighbours a step nearer, the smallest; a minimum over structs finds both at once."""
    from ..functions.programs import hops
    from ..plans.runner import run

    g = graphs.part_trail(s, d)
    h = run(g, hops(2)).state.where("hops IS NOT NULL").select("id", F.col("hops").cast("long").alias("hops"))
    best = g.edges.join(h.select(F.col("id").alias("src"), F.col("hops").alias("h")), "src").groupBy(F.col("dst").alias("id")).agg(F.min(F.struct("h", "src")).alias("b"))
    return h.join(best, "id", "left").select("id", "hops", F.when(F.col("hops") > 0, F.col("b.src")).alias("parent"))


@query(f", {_DEG} SELECT quantile_cont(deg, 0.5) AS p50, quantile_cont(deg, 0.9) AS p90, quantile_cont(deg, 0.99) AS p99 FROM d", PT)
def degree_percentiles(s, d):
    return degrees(s, d).agg(F.percentile("deg", 0.5).alias("p50"), F.percentile("deg", 0.9).alias("p90"), F.percentile("deg", 0.99).alias("p99"))


_GEO = "FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


@query(f"SELECT r_name, n_name, count(*) AS customers, round(sum(c_acctbal), 2) AS balance {_GEO} GROUP BY ROLLUP (r_name, n_name)")
def rollup_geo(s, d):
    return _geo(s, d).rollup("r_name", "n_name").agg(F.count("*").alias("customers"), F.round(F.sum("c_acctbal"), 2).alias("balance"))


def _geo(s, d):
    n = table(s, d, "nation").join(table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return table(s, d, "customer").join(n, F.col("c_nationkey") == F.col("n_nationkey"))


@query(f"SELECT r_name, c_mktsegment, count(*) AS customers {_GEO} GROUP BY CUBE (r_name, c_mktsegment)")
def cube_segments(s, d):
    return _geo(s, d).cube("r_name", "c_mktsegment").agg(F.count("*").alias("customers"))


_GSETS = "SELECT o_orderstatus, o_orderpriority, count(*) AS orders FROM {} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"


@query(_GSETS.format("orders"))
def gsets_orders(s, d):
    table(s, d, "orders").createOrReplaceTempView("gsets_orders_input")
    return s.sql(_GSETS.format("gsets_orders_input"))


_TYPES = ["click", "error", "purchase", "signup", "view"]


@query("SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in _TYPES) + " FROM events GROUP BY user_id")
def pivot_events(s, d):
    return table(s, d, "events").groupBy("user_id").pivot("event_type", _TYPES).count().na.fill(0).select("user_id", *_TYPES)


@query(f", {_DEG} SELECT id, deg FROM d WHERE deg > 30", PT)
def hubs(s, d):
    return edges(s, d).groupBy(F.col("src").alias("id")).agg(F.count("*").alias("deg")).where("deg > 30")


@query("SELECT DISTINCT dst AS id FROM e", PT)
def frontier_bitmap(s, d):
    """All recipients as a bitmap, and back."""
    maps = edges(s, d).select(F.bitmap_bucket_number("dst").alias("bucket"), F.bitmap_bit_position("dst").alias("bit")).groupBy("bucket").agg(F.bitmap_construct_agg("bit").alias("bits"))
    bytes_ = maps.select("bucket", F.posexplode(F.split(F.hex("bits"), "(?<=\\G..)")).alias("at", "hex")).where("hex <> '' AND hex <> '00'")
    bits = bytes_.select("bucket", "at", F.conv("hex", 16, 10).cast("int").alias("byte")).withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(7)))).where(F.expr("shiftright(byte, k) % 2 = 1"))
    # Bucket 1 starts at 1, as bitmap_bit_position counts from the number before a bucket's first; from bucket 0 down, positions count downwards from 0.
    at = F.col("at") * 8 + F.col("k")
    return bits.select(F.when(F.col("bucket") > 0, (F.col("bucket") - 1) * 32768 + at + 1).otherwise(F.col("bucket") * 32768 - at).cast("long").alias("id"))


# --- windows


@query("SELECT src, dst FROM e", PT)
def part_trail_edges(s, d):
    return edges(s, d)


@query("SELECT src, dst FROM e", OT)
def order_trail_edges(s, d):
    return graphs.order_trail_edges(s, d)


@query("SELECT src, dst FROM e", "turn_chain")
def turn_chain_edges(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn")
    key = lambda t: F.concat_ws("/", F.col("conv_id").cast("string"), t.cast("string"))
    rows = table(s, d, "conversations").select("conv_id", "turn", F.lead("turn").over(w).alias("next")).where("next IS NOT NULL")
    return graphs.both_ways(rows.select(key(F.col("turn")).alias("src"), key(F.col("next")).alias("dst")))


@query("SELECT count(*) AS n, 0::BIGINT AS low, count(*) - 1 AS high, count(*) AS ids FROM (SELECT DISTINCT url FROM pages WHERE url IS NOT NULL) t")
def dense_ids(s, d):
    """What densify gives the pages' addresses: as many ids as keys, from 0 and without gaps."""
    ids = densify(table(s, d, "pages"), "url")
    return ids.agg(F.count("*").alias("n"), F.min("id").alias("low"), F.max("id").alias("high"), F.countDistinct("id").alias("ids"))


@query(f", {_DEG} SELECT id, rank() OVER w AS r, dense_rank() OVER w AS dr FROM d WINDOW w AS (PARTITION BY p_brand ORDER BY deg DESC)", PT)
def rank_parts(s, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("deg"))
    return degrees(s, d).select("id", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"))


@query(f", {_DEG} SELECT id, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd, ntile(4) OVER w AS q FROM d WINDOW w AS (PARTITION BY p_brand ORDER BY deg, id)", PT)
def rank_distribution(s, d):
    w = Window.partitionBy("p_brand").orderBy("deg", "id")
    return degrees(s, d).select("id", F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"), F.ntile(4).over(w).cast("long").alias("q"))


@query(hops_sql(PT, 2, ", c AS (SELECT d, count(*) AS n FROM h GROUP BY d) SELECT d::BIGINT AS step, sum(n) OVER (ORDER BY d)::BIGINT AS reached FROM c"))
def cumulative_reach(s, d):
    from ..functions.programs import hops
    from ..plans.runner import run

    c = run(graphs.part_trail(s, d), hops(2)).state.where("hops IS NOT NULL").groupBy(F.col("hops").cast("long").alias("step")).agg(F.count("*").alias("n"))
    return c.select("step", F.sum("n").over(Window.orderBy("step").rowsBetween(Window.unboundedPreceding, 0)).alias("reached"))


@query("WITH c AS (SELECT date_trunc('day', ts) AS day, count(*) AS n FROM events GROUP BY 1) SELECT day, round(avg(n) OVER (ORDER BY day ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 6) AS smooth FROM c")
def active_smoothed(s, d):
    c = table(s, d, "events").groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day")).agg(F.count("*").alias("n"))
    return c.select("day", F.round(F.avg("n").over(Window.orderBy("day").rowsBetween(-3, 0)), 6).alias("smooth"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS day_count FROM events")
def range_frame_events(s, d):
    e = table(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)).alias("day_count"))


@query(f", {_DEG} SELECT id, round(deg * 1.0::DOUBLE / nullif(max(deg) OVER (PARTITION BY p_brand), 0), 6) AS share, nth_value(id, 2) OVER (PARTITION BY p_brand ORDER BY deg DESC, id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM d", PT)
def component_share(s, d):
    whole = Window.partitionBy("p_brand").orderBy(F.desc("deg"), "id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return degrees(s, d).select("id", F.round(F.try_divide(F.col("deg") * 1.0, F.max("deg").over(Window.partitionBy("p_brand"))), 6).alias("share"), F.nth_value("id", 2).over(whole).alias("second"))


# --- sorts, limits, sets


_RANKS = "SELECT id, round(rank * n.n, 6) AS rank FROM pr, n WHERE step = 10 ORDER BY rank DESC, id"


def _ranks(s, d):
    """Ranks after ten rounds, in parts of a whole of n, largest first."""
    from ..functions.programs import pagerank
    from ..plans.runner import run

    r = run(graphs.part_trail(s, d), pagerank(10))
    return r.state.select("id", F.round(F.col("rank") * r.graph.meta.n, 6).alias("rank")).orderBy(F.desc("rank"), "id")


@query(pagerank_sql(PT, 10, _RANKS))
def sorted_ranks(s, d):
    return _ranks(s, d)


@query(pagerank_sql(PT, 10, _RANKS + " LIMIT 20 OFFSET 40"))
def page_of_ranks(s, d):
    return _ranks(s, d).offset(40).limit(20)


@query(pagerank_sql(PT, 10, _RANKS + " LIMIT 10"))
def top_ranked_parts(s, d):
    return _ranks(s, d).limit(10)


@query(f", {_DEG} SELECT p_brand, id, deg FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY deg DESC, id) AS k FROM d) t WHERE k <= 3", PT)
def top_ranked_per_brand(s, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("deg"), "id")
    return degrees(s, d).withColumn("k", F.row_number().over(w)).where("k <= 3").select("p_brand", "id", "deg")


@query("SELECT o_custkey AS customer, count(*) AS size FROM orders GROUP BY 1 ORDER BY size DESC, customer LIMIT 10")
def largest_components(s, d):
    """order_trail's components are customers' orders; their labels are joined back to customers."""
    from ..functions.programs import min_label
    from ..plans.runner import run

    sizes = run(graphs.order_trail(s, d), min_label()).state.groupBy("label").agg(F.count("*").alias("size"))
    named = sizes.join(table(s, d, "orders"), F.col("label") == F.col("o_orderkey")).select(F.col("o_custkey").alias("customer"), "size")
    return named.orderBy(F.desc("size"), "customer").limit(10)


@query("SELECT src, dst FROM e INTERSECT SELECT dst, src FROM e", PT)
def mutual_edges(s, d):
    return edges(s, d).intersect(reverse_edges(s, d))


@query("SELECT src, dst FROM e EXCEPT ALL SELECT dst, src FROM e", PT)
def oneway_edges(s, d):
    return edges(s, d).exceptAll(reverse_edges(s, d))


@query("SELECT c_nationkey FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")
def shared_nations_all(s, d):
    return table(s, d, "customer").select("c_nationkey").intersectAll(table(s, d, "supplier").select("s_nationkey"))


@query(hops_sql(OT, 2, "SELECT id FROM v EXCEPT SELECT id FROM h"))
def unreached(s, d):
    from ..functions.programs import hops
    from ..plans.runner import run

    state = run(graphs.order_trail(s, d), hops(2)).state
    return state.select("id").subtract(state.where("hops IS NOT NULL").select("id"))


# --- scalar functions


@query("SELECT src, dst FROM e", "part_lattice")
def lattice_edges(s, d):
    return graphs.part_lattice(s, d).edges.select("src", "dst")


@query("SELECT o_orderkey AS id, o_orderkey // 1000 AS block, o_orderkey % 1000 AS position, round(sqrt(o_orderkey), 6) AS root, round(ln(o_orderkey + 1), 6) AS log FROM orders")
def block_slot_query(s, d):
    block, at = block_slot(F.col("id"), 1000)
    return table(s, d, "orders").select(F.col("o_orderkey").alias("id")).select("id", block.alias("block"), at.alias("position"), F.round(F.sqrt("id"), 6).alias("root"), F.round(F.ln(F.col("id") + 1), 6).alias("log"))


@query("SELECT src AS \"from\", dst AS \"to\" FROM e", "page_links")
def page_links_edges(s, d):
    return graphs.page_links_edges(s, d)


@query("SELECT src, dst FROM s", "doc_copies")
def doc_copy_edges(s, d):
    return graphs.doc_copy_edges(s, d)


@query("SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, length(url)::BIGINT AS len, md5(url) AS digest FROM pages")
def page_host(s, d):
    return table(s, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.length("url").cast("long").alias("len"), F.md5(F.col("url").cast("binary")).alias("digest"))


@query("SELECT year(o_orderdate)::BIGINT AS y, month(o_orderdate)::BIGINT AS m, count(*) AS n FROM orders GROUP BY 1, 2")
def orders_by_month(s, d):
    return table(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m")).agg(F.count("*").alias("n"))


@query("SELECT o_orderkey AS id, date_diff('day', lag(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), o_orderdate) AS gap FROM orders")
def order_gaps(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(s, d, "orders").select(F.col("o_orderkey").alias("id"), F.datediff("o_orderdate", F.lag("o_orderdate").over(w)).cast("long").alias("gap"))


@query("SELECT src AS id, string_agg(dst::VARCHAR, ' ' ORDER BY dst) AS neighbours, count(*) AS n FROM e GROUP BY src", PT)
def adjacency_lists(s, d):
    a = edges(s, d).groupBy(F.col("src").alias("id")).agg(F.sort_array(F.collect_list("dst")).alias("a"))
    return a.select("id", F.array_join(F.col("a").cast("array<string>"), " ").alias("neighbours"), F.size("a").cast("long").alias("n"))


@query("SELECT a.src AS x, b.src AS y, count(*) AS common FROM e a JOIN e b ON a.dst = b.dst AND a.src < b.src GROUP BY 1, 2", PT)
def common_neighbours(s, d):
    """By the neighbours: a pair meets only where it has one in common."""
    e = edges(s, d)
    return e.alias("a").join(e.alias("b"), (F.col("a.dst") == F.col("b.dst")) & (F.col("a.src") < F.col("b.src"))).groupBy(F.col("a.src").alias("x"), F.col("b.src").alias("y")).agg(F.count("*").alias("common"))


@query("SELECT src AS id, sum(dst)::BIGINT AS total, sum(dst) FILTER (dst % 2 = 0)::BIGINT AS even FROM e GROUP BY src", PT)
def adjacency_fold(s, d):
    a = edges(s, d).groupBy(F.col("src").alias("id")).agg(F.collect_list("dst").alias("a"))
    fold = lambda x: F.aggregate(x, F.lit(0).cast("long"), lambda p, q: p + q)
    even = F.filter("a", lambda x: x % 2 == 0)
    return a.select("id", fold(F.col("a")).alias("total"), F.when(F.size(even) > 0, fold(even)).alias("even"))


@query("SELECT a.vec_id AS src, b.vec_id AS dst FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0 QUALIFY row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) / sqrt(list_dot_product(a.embedding::DOUBLE[], a.embedding::DOUBLE[]) * list_dot_product(b.embedding::DOUBLE[], b.embedding::DOUBLE[])), 9) DESC, b.vec_id) <= 10")
def vec_knn_edges(s, d, block=2000):
    """The ten nearest, by cosine, of the vectors whose id 20 divides, as searches take them."""
    v = table(s, d, "embeddings").select("vec_id", "embedding")
    return nearest(v, 10, v.where("vec_id % 20 = 0"), block)


@query("SELECT src AS id, count(*) AS n, max(dst) AS last FROM e GROUP BY src", PT)
def neighbour_map(s, d):
    m = edges(s, d).groupBy(F.col("src").alias("id")).agg(F.map_from_entries(F.collect_list(F.struct("dst", F.lit(1).alias("w")))).alias("m"))
    return m.select("id", F.size(F.map_filter("m", lambda k, w: w == 1)).cast("long").alias("n"), F.array_max(F.map_keys("m")).alias("last"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def events_json(s, d):
    return table(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, try_cast(event_type AS BIGINT) AS n FROM events")
def events_json_path(s, d):
    return table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").try_cast("long").alias("k"), F.col("event_type").try_cast("long").alias("n"))
