"""The experiments: which programs run in which versions on which graphs, and what is reported of the runs."""

from __future__ import annotations

import statistics
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import footprint, programs, scaling
from .functions.checks import compare
from .operators import baselines
from .operators.blocks import run_in_blocks
from .plans.graph import Graph
from .plans.planner import VersionSpec, auto, compatible_versions
from .plans.program import VertexProgram
from .plans.runner import RunResult, run
from .sources import graphs, sql
from .sources.graphs import GRAPHS

Query = Callable[[SparkSession, str], DataFrame]
SHORT = {"push_block": "block", "push_spin": "spin", "pull": "pull", "queue": "queue"}


def hops_frame(r: RunResult) -> DataFrame:
    return r.state.select("id", F.col("hops").cast("long").alias("hops"))


def label_frame(r: RunResult) -> DataFrame:
    return r.state.select("id", "label")


def rank_frame(r: RunResult) -> DataFrame:
    return r.state.select("id", F.round(F.col("rank").cast("double") * r.graph.meta.n, 6).alias("rank"))


PROGRAMS: dict[str, tuple[Callable[[], VertexProgram], Callable[[RunResult], DataFrame], Callable[[str], str]]] = {
    "pagerank": (lambda: programs.pagerank(30), rank_frame, sql.pagerank_sql),
    "hops": (lambda: programs.hops(2), hops_frame, sql.hops_sql),
    "minlabel": (programs.min_label, label_frame, sql.label_sql),
}


#: Graphs of paths so long that supersteps run in blocks.
LONG = {"part_lattice", "vec_knn"}


def cell(graph: str, program: str, version: VersionSpec | str = "auto") -> Query:
    make, frame, _ = PROGRAMS[program]
    if graph in LONG and version != "auto":
        return lambda spark, sf_dir: frame(run_in_blocks(GRAPHS[graph](spark, sf_dir), make(), version))
    return lambda spark, sf_dir: frame(run(GRAPHS[graph](spark, sf_dir), make(), version))


def grid() -> tuple[dict[str, Query], dict[str, str]]:
    """Every program in every version it may run in, and with a queue, on the dense and the sparse graph; the long-diameter graph in the best and worst version."""
    found: dict[str, Query] = {}
    oracle: dict[str, str] = {}
    for graph in ("part_trail", "order_trail"):
        for name, (make, _, as_sql) in PROGRAMS.items():
            selections = {v.selection for v in compatible_versions(make().traits)}
            for spec in [*compatible_versions(make().traits), *(VersionSpec(s, "queue") for s in sorted(selections))]:
                key = f"{name}_{graph}_{spec.selection}_{SHORT[spec.combiner]}"
                found[key], oracle[key] = cell(graph, name, spec), as_sql(graph)
            if graph == "part_trail":
                found[f"auto_{name}_{graph}"], oracle[f"auto_{name}_{graph}"] = cell(graph, name), as_sql(graph)
    for name, spec in (("hops", VersionSpec("bypass", "push_spin")), ("hops", VersionSpec("scan", "pull")), ("minlabel", VersionSpec("bypass", "push_spin"))):
        key = f"{name}_part_lattice_{spec.selection}_{SHORT[spec.combiner]}"
        found[key], oracle[key] = cell("part_lattice", name, spec), PROGRAMS[name][2]("part_lattice")
    return found, oracle


def addressed(mode: str, shift: int) -> Query:
    """Hops on ids that start elsewhere, with the shift undone."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graphs.part_trail(spark, sf_dir)
        moved = Graph.from_edges(g.edges.select(*((F.col(c) + shift).alias(c) for c in ("src", "dst"))), g.vertices.select((F.col("id") + shift).alias("id")))
        r = run(moved, programs.hops(2 + shift), VersionSpec("bypass", "push_spin", mode))
        return hops_frame(r).withColumn("id", F.col("id") - shift)

    return query


def named_labels(make) -> Query:
    """Components of a graph whose vertices have keys: key, and the smallest key of its component."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, ids = make(spark, sf_dir)
        labels = run(g.symmetric(), programs.min_label()).state.join(ids, "id")
        least = labels.groupBy("label").agg(F.min("key").alias("value"))
        return labels.join(least, "label").select(F.col("key").alias("id"), "value")

    return query


_NAMED = """, u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e),
 l(id, value) USING KEY (id) AS (
   SELECT id, id FROM v UNION
   SELECT u.dst, min(l.value) FROM l JOIN u ON l.id = u.src JOIN recurring.l r ON r.id = u.dst WHERE l.value < r.value GROUP BY u.dst)
 SELECT id, value FROM l"""


def page_rank_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, ids = graphs.page_links(spark, sf_dir)
    r = run(g, programs.pagerank(30), VersionSpec("scan", "pull"))
    return rank_frame(r).join(ids, "id").select(F.col("key").alias("id"), F.col("rank").alias("value"))


# --- curves and counters


def curve(graph: str, program: str) -> Query:
    """Vertices that ran and messages that were sent, by step. The result's rows are the steps."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return run(GRAPHS[graph](spark, sf_dir), PROGRAMS[program][0]()).step_frame().select("step", "ran", "messages")

    return query


def curve_sql(graph: str, program: str) -> str:
    """Level by level: who improves in a step sends, and its recipients run in the next."""
    if program == "pagerank":
        return sql.with_graph(graph, """ SELECT range AS step, (SELECT count(*) FROM v) AS ran, CASE WHEN range < 30 THEN (SELECT count(*) FROM e) ELSE 0 END AS messages FROM range(31)""")
    if program == "hops":
        return sql.hops_sql(graph, 2, """,
 out AS (SELECT src, count(*) AS d FROM e GROUP BY src),
 m AS (SELECT h.d AS step, sum(coalesce(out.d, 0))::BIGINT AS messages FROM h LEFT JOIN out ON out.src = h.id GROUP BY h.d),
 r AS (SELECT h.d + 1 AS step, count(DISTINCT e.dst) AS ran FROM h JOIN e ON e.src = h.id GROUP BY h.d)
 SELECT s.step::BIGINT AS step, CASE WHEN s.step = 0 THEN (SELECT count(*) FROM v) ELSE r.ran END AS ran, coalesce(m.messages, 0) AS messages
 FROM (SELECT 0 AS step UNION SELECT step FROM r) s LEFT JOIN r ON r.step = s.step LEFT JOIN m ON m.step = s.step""")
    # Labels after each step; a vertex sends in a step when its label fell in it, or in the first.
    return sql.with_graph(graph, """,
 l(step, id, label, fell) AS (
   SELECT 0, id, id, true FROM v
   UNION ALL
   SELECT t.step + 1, t.id, least(min(t.own), min(t.offer)), coalesce(min(t.offer) < min(t.own), false)
   FROM (SELECT l.step, l.id, l.label AS own, NULL::BIGINT AS offer, l.fell FROM l UNION ALL SELECT l.step, e.dst, NULL, l.label, l.fell FROM l JOIN e ON e.src = l.id WHERE l.fell) t
   GROUP BY t.step, t.id HAVING (SELECT count(*) FROM v) > 0 AND t.step < 100),
 out AS (SELECT src, count(*) AS d FROM e GROUP BY src),
 m AS (SELECT step, sum(coalesce(out.d, 0))::BIGINT AS messages FROM l LEFT JOIN out ON out.src = l.id WHERE fell GROUP BY step),
 r AS (SELECT l.step + 1 AS step, count(DISTINCT e.dst) AS ran FROM l JOIN e ON e.src = l.id WHERE l.fell GROUP BY l.step)
 SELECT s.step::BIGINT AS step, CASE WHEN s.step = 0 THEN (SELECT count(*) FROM v) ELSE r.ran END AS ran, coalesce(m.messages, 0) AS messages
 FROM (SELECT 0 AS step UNION SELECT step FROM r) s LEFT JOIN r ON r.step = s.step LEFT JOIN m ON m.step = s.step""", True)


def checks(graph: str) -> Query:
    """Hops in both selections: vertices tested, and tested in vain."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = GRAPHS[graph](spark, sf_dir)
        rows = []
        for selection in ("scan", "bypass"):
            r = run(g, programs.hops(2), VersionSpec(selection, "push_spin"))
            rows.append((f"{selection}+push_spin", r.total("tested"), r.total("tested") - r.total("ran")))
        return spark.createDataFrame(rows, "version string, checks long, unfruitful long")

    return query


def checks_sql(graph: str) -> str:
    return f"""WITH c AS ({curve_sql(graph, 'hops')}), t AS (SELECT sum(ran)::BIGINT AS ran, (max(ran) * count(*))::BIGINT AS tested FROM c)
 SELECT 'scan+push_spin' AS version, tested AS checks, tested - ran AS unfruitful FROM t UNION ALL SELECT 'bypass+push_spin', ran, 0 FROM t"""


def footprint_versions(graph: str) -> Query:
    """Bytes of hops' versions by the model."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = GRAPHS[graph](spark, sf_dir)
        rows = []
        for spec in compatible_versions(programs.hops(2).traits):
            b = footprint.version_bytes(spec, programs.hops(2).traits, g.meta.n, g.meta.m, 4, 4)
            rows.append((str(spec), b["locks"], b["mailboxes"], b["adjacency"], b["total"]))
        return spark.createDataFrame(rows, "version string, lock_bytes long, mailbox_bytes long, adjacency_bytes long, total_bytes long")

    return query


def footprint_versions_sql(graph: str) -> str:
    # Columns: lock bytes a vertex; outboxes; lists; degree without list; worklist.
    return sql.with_graph(graph, """, z AS (SELECT (SELECT count(*) FROM v) AS n, (SELECT count(*) FROM e) AS m),
 k AS (SELECT * FROM (VALUES ('scan+push_block', 40, 0, 1, 0, 0), ('scan+push_spin', 4, 0, 1, 0, 0), ('scan+pull', 0, 1, 1, 1, 0),
                            ('bypass+push_block', 40, 0, 1, 0, 1), ('bypass+push_spin', 4, 0, 1, 0, 1), ('bypass+pull', 0, 1, 2, 0, 1)) t(version, lock, outbox, lists, degree, work)),
 b AS (SELECT version, lock * n AS lock_bytes, (1 + outbox) * 4 * n AS mailbox_bytes, lists * (4 * m + 12 * n) + degree * 4 * n AS adjacency_bytes, work * 4 * n + 4 * n AS rest FROM k, z)
 SELECT version, lock_bytes, mailbox_bytes, adjacency_bytes, lock_bytes + mailbox_bytes + adjacency_bytes + rest AS total_bytes FROM b""")


#: Tenths of a graph's vertices, and bytes for each vertex of a machine of 8 GB that is to hold the larger social graph of 52,579,682.
TENTHS, BUDGET = tuple(range(1, 11)), (8_000_000_000, 52_579_682)


def footprint_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """PageRank's footprint, by the model, on fractions of the graph of users: the first of its vertices, with the edges that leave them (their ends folded into the fraction), so that both shrink alike."""
    return footprint_points(graphs.user_hops(spark, sf_dir)).select("fraction", "bytes")


def footprint_points(g: Graph) -> DataFrame:
    """fraction, bytes; the edges of all fractions are counted in one pass."""
    n = [g.meta.n * k // 10 for k in TENTHS]
    m = g.edges.agg(*(F.count_if(F.col("src") - g.meta.base < v).alias(f"m{k}") for k, v in zip(TENTHS, n, strict=True))).first()
    spec, traits = VersionSpec("scan", "pull"), programs.pagerank().traits
    rows = [(k / 10, footprint.version_bytes(spec, traits, v, e, 8, 8)["total"]) for k, v, e in zip(TENTHS, n, m, strict=True)]
    return g.edges.sparkSession.createDataFrame(rows, "fraction double, bytes long")


_CURVE_SQL = sql.with_graph("user_hops", """,
 z AS (SELECT count(*) AS n, min(id) AS base FROM v),
 c AS (SELECT k, n * k // 10 AS n, (SELECT count(*) FROM e WHERE e.src - base < z.n * k // 10) AS m FROM z, range(1, 11) t(k)),
 b AS (SELECT k / 10.0::DOUBLE AS fraction, 8 * n + 16 * n + 4 * m + 12 * n + 4 * n AS bytes FROM c)""")


def footprint_projection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A line through fractions up to 0.7, its value at 1, and what the full graph takes."""
    some = footprint_curve(spark, sf_dir)
    line = some.where("fraction <= 0.7").agg(F.regr_slope("bytes", "fraction").alias("slope"), F.regr_intercept("bytes", "fraction").alias("intercept"))
    full = some.where("fraction = 1.0").select(F.col("bytes").alias("measured"))
    return line.crossJoin(full).select(F.round("slope", 2).alias("slope"), F.round("intercept", 2).alias("intercept"), F.round(F.col("slope") + F.col("intercept"), 2).alias("predicted"), "measured")


def breaking_point(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The largest fraction of the graph of users whose footprint, by the model, is within the budget of its vertices."""
    g = graphs.user_hops(spark, sf_dir)
    return footprint_points(g).where(F.col("bytes") <= g.meta.n * BUDGET[0] // BUDGET[1]).agg(F.max("fraction").alias("fraction"))


# Fixed values, as published: how much faster the single machine is than one node of the distributed framework, and with how many nodes that leads.
LEAD_CHANGES = [
    ("pagerank", "hyperlink", 3.57, 11), ("pagerank", "road", 6.47, 30),
    ("hops", "hyperlink", 6.6, 13), ("hops", "road", 69.7, 15000),
    ("minlabel", "hyperlink", 6.5, 11), ("minlabel", "road", 4.91, 11),
]


#: The derived graph that stands for a published one, and numbers of workers whose loads are counted on it.
STANDS_FOR, WORKERS = {"hyperlink": "part_trail", "road": "order_trail"}, (1, 2, 4, 8, 16)


def loads(g: Graph) -> dict[int, int]:
    """By number of workers, the rows of the most loaded one, with vertices dealt by remainder: its in-edges, and once more those whose sender is elsewhere, as their messages also name the recipient."""
    e = g.edges.select("src", "dst", F.explode(F.array(*map(F.lit, WORKERS))).alias("k"))
    each = e.groupBy("k", (F.col("dst") % F.col("k")).alias("worker")).agg((F.count("*") + F.count_if(F.col("src") % F.col("k") != F.col("dst") % F.col("k"))).alias("load"))
    return {r.k: r.load for r in each.groupBy("k").agg(F.max("load").alias("load")).collect()}


def lead_change_projection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The nodes that a published speed-up of each cell calls for: as published, and the efficiency of a doubling that, kept, gives them; without loss; at the median efficiency of all cells; and as the loads of a derived graph's workers fall."""
    kept = [scaling.implied_efficiency(speedup, nodes) for *_, speedup, nodes in LEAD_CHANGES]
    counted = {name: loads(GRAPHS[graph](spark, sf_dir)) for name, graph in STANDS_FOR.items()}

    def needed(speedup: float, efficiency: float) -> int:
        return scaling.lead_change(1.0, {1: speedup, 2: speedup / (2 * efficiency)})

    rows = []
    for (program, graph, speedup, nodes), e in zip(LEAD_CHANGES, kept, strict=True):
        times = {k: speedup * load / counted[graph][1] for k, load in counted[graph].items()}
        last = scaling.efficiency(times[WORKERS[-2]], times[WORKERS[-1]])
        rows.append((program, graph, speedup, nodes, round(e, 6), needed(speedup, 1.0), needed(speedup, statistics.median(kept)), round(last, 6), scaling.lead_change(1.0, times)))
    return spark.createDataFrame(rows, "program string, graph string, speedup double, nodes long, efficiency double, nodes_without_loss long, nodes_at_median long, load_efficiency double, nodes_by_load long")


_LEAD_SQL = f"""WITH c AS (SELECT program, graph, speedup::DOUBLE AS speedup, nodes::BIGINT AS nodes, power(speedup::DOUBLE, 1 / log2(nodes)) / 2 AS e FROM (VALUES {", ".join(map(str, LEAD_CHANGES))}) t(program, graph, speedup, nodes)),
 ge AS ({" UNION ALL ".join(f"SELECT '{name}' AS graph, src, dst FROM ({sql.with_graph(graph, ' SELECT src, dst FROM e')})" for name, graph in STANDS_FOR.items())}),
 w AS (SELECT graph, k, dst % k AS worker, count(*) + count(*) FILTER (src % k <> dst % k) AS load FROM ge, (VALUES {", ".join(f"({k})" for k in WORKERS)}) t(k) GROUP BY ALL),
 l AS (SELECT graph, k, max(load) AS load FROM w GROUP BY ALL),
 p AS (SELECT c.program, c.graph, l.k, c.speedup * l.load / (SELECT load FROM l o WHERE o.graph = c.graph AND o.k = 1) AS t FROM c JOIN l ON l.graph = c.graph),
 n AS (SELECT range AS n, least(power(2, floor(log2(range))), 8)::BIGINT AS lo FROM range(1, 1048577)),
 f AS (SELECT a.program, a.graph, min(n.n) AS nodes FROM n JOIN p a ON a.k = n.lo JOIN p b ON b.program = a.program AND b.graph = a.graph AND b.k = 2 * n.lo WHERE a.t * power(b.t / a.t, log2(n.n / n.lo)) <= 1 GROUP BY ALL),
 d AS (SELECT a.program, a.graph, a.t / (2 * b.t) AS e FROM p a JOIN p b ON b.program = a.program AND b.graph = a.graph WHERE a.k = {WORKERS[-2]} AND b.k = {WORKERS[-1]})
SELECT c.program, c.graph, c.speedup, c.nodes, round(c.e, 6) AS efficiency, ceil(speedup)::BIGINT AS nodes_without_loss, ceil(power(2, ln(speedup) / ln(2 * (SELECT median(e) FROM c))))::BIGINT AS nodes_at_median, round(d.e, 6) AS load_efficiency, f.nodes AS nodes_by_load
FROM c JOIN d ON d.program = c.program AND d.graph = c.graph LEFT JOIN f ON f.program = c.program AND f.graph = c.graph"""


def density(graph: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = GRAPHS[graph](spark, sf_dir)
        if graph in LONG:  # a vertex sends in the step of its hops, and the step after the last that sends finds no message
            found = run_in_blocks(g, programs.hops(2), VersionSpec("bypass", "push_spin")).state
            last = found.join(g.edges, F.col("id") == F.col("src"), "left_semi").agg(F.max("hops")).first()[0]
            steps = 1 if last is None else last + 2
        else:
            steps = len(run(g, programs.hops(2)).steps)
        return spark.createDataFrame([(graph, round(g.density(), 6), steps)], "graph string, density double, steps long")

    return query


def density_sql(graph: str) -> str:
    body = curve_sql(graph, "hops")
    return f"WITH c AS ({body}), g AS ({sql.with_graph(graph, ' SELECT (SELECT count(*) FROM e) AS m, (SELECT count(*) FROM v) AS n')}) SELECT '{graph}' AS graph, round(m::DOUBLE / n, 6) AS density, (SELECT count(*) FROM c) AS steps FROM g"


def graph_stats(graph: str) -> Query:
    return lambda spark, sf_dir: GRAPHS[graph](spark, sf_dir).stats()


def graph_stats_sql(graph: str) -> str:
    return sql.with_graph(graph, """, o AS (SELECT src, count(*) AS d FROM e GROUP BY src), i AS (SELECT dst, count(*) AS d FROM e GROUP BY dst),
 d AS (SELECT v.id, coalesce(o.d, 0) AS a, coalesce(i.d, 0) AS b FROM v LEFT JOIN o ON o.src = v.id LEFT JOIN i ON i.dst = v.id)
 SELECT count(*) AS n, sum(a)::BIGINT AS m, round(sum(a) / count(*)::DOUBLE, 6) AS density, max(a) AS max_out, max(b) AS max_in, count(*) FILTER (a = 0) AS sinks, count(*) FILTER (a = 0 AND b = 0) AS isolated FROM d""")


def pagerank_until(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranks once no vertex's changes by a millionth of a whole of one."""
    r = run(graphs.part_trail(spark, sf_dir), programs.pagerank_until(1e-6))
    return rank_frame(r).withColumn("rounds", F.lit(len(r.steps) - 1).cast("long"))


def compare_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each version's hops against those of the version that tests and ships all."""
    g = graphs.part_trail(spark, sf_dir)
    specs = compatible_versions(programs.hops(2).traits)
    first = hops_frame(run(g, programs.hops(2), specs[0]))
    rows = [compare(first, hops_frame(run(g, programs.hops(2), s)), "id", "hops").select(F.lit(str(s)).alias("version"), "n", "missing", "different") for s in specs]
    return reduce(DataFrame.unionByName, rows)


def weighted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run(graphs.weighted_part_trail(spark, sf_dir), programs.weighted_distance(2)).state.select("id", "distance")


_WEIGHTED_SQL = sql.with_graph("part_trail", """,
 we AS (SELECT src, dst, (abs(src - dst) % 16 + 1)::DOUBLE AS w FROM e),
 h(id, d) USING KEY (id) AS (
   SELECT 2, 0.0::DOUBLE UNION
   SELECT we.dst, min(h.d + we.w) FROM h JOIN we ON h.id = we.src LEFT JOIN recurring.h r ON r.id = we.dst WHERE r.d IS NULL OR r.d > h.d + we.w GROUP BY we.dst)
 SELECT v.id, h.d AS distance FROM v LEFT JOIN h ON h.id = v.id""", True)


def queries() -> tuple[dict[str, Query], dict[str, str]]:
    found, oracle = grid()

    def add(name: str, query: Query, text: str | None) -> None:
        found[name] = query
        if text:
            oracle[name] = text

    for mode, shift in (("lookup", 1), ("direct", 0), ("offset", 1000), ("desolate", 1)):
        add(f"hops_part_trail_addr_{mode}", addressed(mode, shift), sql.hops_sql("part_trail"))
    add("hops_part_trail_partitioned_bsp", lambda s, d: hops_frame(baselines.partitioned_bsp(graphs.part_trail(s, d), programs.hops(2), 4)), sql.hops_sql("part_trail"))
    for p in ("pagerank", "minlabel"):
        add(f"{p}_part_trail_partitioned_bsp", lambda s, d, p=p: PROGRAMS[p][1](baselines.partitioned_bsp(graphs.part_trail(s, d), PROGRAMS[p][0](), 4)), PROGRAMS[p][2]("part_trail"))
    for p, selection in (("hops", "bypass"), ("minlabel", "bypass"), ("pagerank", "scan")):
        add(f"{p}_part_trail_{selection}_switch", cell("part_trail", p, VersionSpec(selection, "switch")), PROGRAMS[p][2]("part_trail"))
    add("pagerank_until_part_trail", pagerank_until, None)
    add("compare_versions_part_trail", compare_versions, sql.with_graph("part_trail", " SELECT version, (SELECT count(*) FROM v) AS n, 0::BIGINT AS missing, 0::BIGINT AS different FROM (VALUES ('scan+push_block'), ('scan+push_spin'), ('scan+pull'), ('bypass+push_block'), ('bypass+push_spin'), ('bypass+pull')) t(version)"))
    add("hops_vec_knn", cell("vec_knn", "hops", auto(programs.hops(2))), None)
    add("hops_part_trail_naive_loop", lambda s, d: baselines.naive_loop(graphs.part_trail(s, d), 2), sql.hops_sql("part_trail"))
    add("hops_part_trail_recursive_sql", lambda s, d: baselines.recursive_sql(s, graphs.part_trail(s, d), 2, 8), sql.hops_sql("part_trail"))
    add("pagerank_page_links_pull", page_rank_links, sql.pagerank_sql("page_links", 30, "SELECT id, round(rank * n.n, 6) AS value FROM pr, n WHERE step = 30"))
    add("minlabel_page_links", named_labels(graphs.page_links), sql.with_graph("page_links", _NAMED, True))
    add("minlabel_turn_chain", named_labels(graphs.turn_chain), sql.with_graph("turn_chain", _NAMED, True))
    for g in ("geo_tree", "doc_copies"):
        add(f"minlabel_{g}", cell(g, "minlabel"), sql.label_sql(g))
    add("hops_user_hops", cell("user_hops", "hops"), sql.hops_sql("user_hops"))
    for g in ("part_trail", "order_trail"):
        for p in PROGRAMS:
            add(f"active_curve_{p}_{g}", curve(g, p), curve_sql(g, p))
        add(f"checks_{g}", checks(g), checks_sql(g))
        add(f"footprint_versions_{g}", footprint_versions(g), footprint_versions_sql(g))
    for g in ("part_trail", "order_trail", "part_lattice"):
        add(f"density_{g}", density(g), density_sql(g))
    for g in GRAPHS:
        add(f"graph_stats_{g}", graph_stats(g), graph_stats_sql(g) if g in sql.GRAPH_SQL else None)
    add("footprint_curve", footprint_curve, f"{_CURVE_SQL} SELECT fraction, bytes FROM b")
    add("footprint_projection", footprint_projection, f"{_CURVE_SQL} SELECT round(regr_slope(bytes, fraction), 2) AS slope, round(regr_intercept(bytes, fraction), 2) AS intercept, round(regr_slope(bytes, fraction) + regr_intercept(bytes, fraction), 2) AS predicted, (SELECT bytes FROM b WHERE fraction = 1) AS measured FROM b WHERE fraction <= 0.7")
    add("breaking_point", breaking_point, f"{_CURVE_SQL} SELECT max(fraction) AS fraction FROM b WHERE bytes <= (SELECT n FROM z) * {BUDGET[0]} // {BUDGET[1]}")
    add("lead_change_projection", lead_change_projection, _LEAD_SQL)
    add("weighted_distance_part_trail", weighted, _WEIGHTED_SQL)
    add("pagerank_decimal", lambda s, d: rank_frame(run(graphs.part_trail(s, d), programs.pagerank(30, decimal=True))), sql.pagerank_sql("part_trail"))
    add("max_value_order_trail", lambda s, d: run(graphs.order_trail(s, d), programs.max_value()).state, sql.label_sql("order_trail").replace("min(l.label)", "max(l.label)").replace("l.label < r.label", "l.label > r.label").replace("SELECT id, label FROM l", "SELECT id, label AS value FROM l"))
    add("in_degree_program", lambda s, d: run(graphs.part_trail(s, d), programs.in_degree()).state, sql.with_graph("part_trail", " SELECT v.id, count(e.src) AS degree FROM v LEFT JOIN e ON e.dst = v.id GROUP BY v.id"))
    add("reach_order_trail", lambda s, d: run(graphs.order_trail(s, d), programs.reach(2)).state, sql.hops_sql("order_trail", 2, "SELECT v.id, h.id IS NOT NULL AS reached FROM v LEFT JOIN h ON h.id = v.id"))
    return found, oracle
