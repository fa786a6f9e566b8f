"""Sources, sinks, blocks, functions for SQL, and streams with late rows."""

import statistics

import pandas as pd
import pytest
from pyspark.sql import functions as F

from vertex_engine.functions import programs as P
from vertex_engine.functions import udfs
from vertex_engine.operators.blocks import local_rounds
from vertex_engine.plans.graph import Graph
from vertex_engine.plans.planner import VersionSpec
from vertex_engine.plans.program import Step, Traits, VertexProgram
from vertex_engine.plans.runner import run
from vertex_engine.sources import edges, graphs, sinks

SF = "/root/testdata/sf0.001"


def test_edge_lists(spark, tmp_path):
    want = [(1, 2), (2, 3)]
    (tmp_path / "e.txt").write_text("# a comment\n1 2\n\n2\t 3\n")
    assert [tuple(r) for r in edges.edge_list(spark, str(tmp_path / "e.txt")).collect()] == want
    frame = spark.createDataFrame(want, "src long, dst long")
    for fmt in ("csv", "json", "orc", "parquet"):
        frame.coalesce(1).write.format(fmt).save(str(tmp_path / fmt))
        assert sorted(tuple(r) for r in edges.edge_list(spark, str(tmp_path / fmt), fmt).collect()) == want
    frame.createOrReplaceTempView("some_edges")
    assert edges.edges_from_sql(spark, "SELECT dst, src FROM some_edges").count() == 2


def test_lattice_source(spark):
    spark.dataSource.register(edges.LatticeSource)
    got = spark.read.format("lattice").options(n=30, width=5, parts=3).load()
    want = graphs.lattice_edges(spark.range(30), 5, 30)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_bucketed_lists_merge_without_exchange(spark):
    g = graphs.part_trail(spark, SF)
    table = sinks.save_graph(g, "bucketed_lists", 4)
    plan = table.groupBy("dst").agg(F.min("src"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and table.count() == g.meta.m
    spark.sql("DROP TABLE bucketed_lists")


def test_blocks_prune(spark, tmp_path):
    g = graphs.part_trail(spark, SF)
    stored = sinks.save_by_block(g, str(tmp_path / "b"), 50)
    got = sinks.edges_of(stored, spark.createDataFrame([(3,), (60,)], "src long"), 50)
    assert got.count() == g.edges.where("src IN (3, 60)").count()
    assert "PartitionFilters: [block" in got._jdf.queryExecution().executedPlan().toString()


def test_local_rounds(spark):
    g = Graph.from_edges(graphs.lattice_edges(spark.range(120), 4, 120), spark.range(120))
    hops, rounds = local_rounds(g, g.vertices.select("id", F.when(F.col("id") == 2, 0).alias("value")), 1, 40)
    r = run(g, P.hops(2))
    assert dict(map(tuple, hops.collect())) == dict(map(tuple, r.state.collect()))
    assert rounds < len(r.steps) / 4
    labels, _ = local_rounds(g, g.vertices.select("id", F.col("id").alias("value")), 0, 40)
    assert {x.value for x in labels.collect()} == {0}


def test_programs_run_in_blocks(spark, tmp_path):
    """Versions in blocks against supersteps, on lattices, rings with chords, loops, and a source without a way; few rounds on long paths."""
    import random

    from vertex_engine import workloads
    from vertex_engine.operators import blocks

    draw = random.Random(5)
    chords = [(a, (a + 1) % 60) for a in range(50)] + [(draw.randrange(60), draw.randrange(60)) for _ in range(30)] + [(7, 7), (7, 7)]
    shifted = Graph.from_edges(spark.createDataFrame([(a + 9, b + 9) for a, b in chords], "src long, dst long"), spark.range(9, 69))
    lattice = Graph.from_edges(graphs.lattice_edges(spark.range(120), 4, 120), spark.range(120))
    worklist, pull = VersionSpec("bypass", "push_spin"), VersionSpec("scan", "pull")
    for g, program, specs in ((lattice, P.hops(2), [pull]), (shifted, P.hops(30), [worklist, pull]), (shifted, P.hops(500), [worklist]), (shifted, P.min_label(), [worklist])):
        want = sorted(map(tuple, run(g, program).state.collect()))
        for spec in specs:
            got = blocks.run_in_blocks(g, program, spec, 40).state
            assert sorted(map(tuple, got.collect())) == want and got.columns == ["id", *program.state], (program.name, spec)
    spark.range(20_000).withColumnRenamed("id", "p_partkey").coalesce(1).write.parquet(str(tmp_path / "part.parquet"))
    before = spark.sparkContext.statusTracker().getJobIdsForGroup(None)
    row = workloads.queries()[0]["density_part_lattice"](spark, str(tmp_path)).first()
    assert tuple(row) == ("part_lattice", 3.9717, 280)
    assert len(spark.sparkContext.statusTracker().getJobIdsForGroup(None)) - len(before) < 100


def test_combiner_and_compute_in_python(spark):
    """Each vertex keeps the median of what its in-neighbours send."""
    median = udfs.python_combine(lambda m: float(m.median()), "double")
    keep = udfs.python_compute(lambda a, b: b.fillna(a) if len(a) else pd.Series(dtype=float), "double")

    def compute(v):
        if v.is_first:
            return Step({"x": v.id.cast("double")}, F.lit(True), v.id.cast("double"), F.lit(True))
        return Step({"x": keep(v.state["x"], v.inbox)}, F.lit(False), v.id.cast("double"), F.lit(True))

    g = Graph.from_edges(spark.createDataFrame([(0, 3), (1, 3), (2, 3), (4, 3), (3, 0)], "src long, dst long"))
    got = dict(map(tuple, run(g, VertexProgram("median", {"x": "double"}, "double", compute, median, Traits(always_halts=True)), VersionSpec("scan", "push_block")).state.collect()))
    assert got == {0: 3.0, 1: 1.0, 2: 2.0, 3: statistics.median([0, 1, 2, 4]), 4: 4.0}


def test_functions_for_sql(spark):
    udfs.register(spark)
    assert spark.sql("SELECT count(*) FROM expand_neighbours(3, 2, 4)").first()[0] == 2
    assert spark.sql("SELECT rank_share(NULL, 2)").first()[0] == pytest.approx(0.075)


def test_late_rows_are_dropped(spark, tmp_path):
    """A row older than the watermark doesn't open its window again."""
    schema = "ts timestamp, k int"
    for n, rows in enumerate([[("2024-01-01 00:10:00", 1)], [("2024-01-02 00:00:00", 1)], [("2024-01-01 00:20:00", 1)], [("2024-01-03 00:00:00", 1)]]):
        spark.createDataFrame(rows, "ts string, k int").select(F.col("ts").cast("timestamp"), "k").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        counts = spark.readStream.schema(schema).parquet(str(tmp_path / "in")).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.sum("k").alias("n"))
        q = counts.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "c")).outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
    got = {str(r.window.start): r.n for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert got["2024-01-01 00:00:00"] == 1


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["id", "hops"]
    names = entry.queries()
    assert set(entry.oracle_sql()) <= set(names) and len(names) > 150


def test_relational_queries_over_all_ids(spark):
    """Against brute force over every edge and every 20th vector."""
    from collections import Counter, defaultdict

    import numpy as np

    from vertex_engine.operators import relational as R

    e = [tuple(r) for r in R.edges(spark, SF).select("src", "dst").collect()]
    assert max(a for a, _ in e) >= 100
    ids = [r.p_partkey for r in spark.read.parquet(f"{SF}/part.parquet").collect()]
    out, into = defaultdict(list), defaultdict(list)
    for a, b in e:
        out[a].append(b)
        into[b].append(a)
    got = {k: sorted(map(tuple, R.QUERIES[k](spark, SF).collect())) for k in ("join_left_outer", "two_hop", "semi_recipients", "distinct_recipients", "queue_mailbox", "frontier_bitmap", "common_neighbours", "neighbour_map", "vec_knn_edges")}
    assert got["join_left_outer"] == sorted((i, len(into[i])) for i in ids)
    assert got["two_hop"] == sorted((a, c, n) for (a, c), n in Counter((a, c) for a, b in e for c in out[b]).items())
    assert got["semi_recipients"] == sorted((i,) for i in ids if any(a > i for a in into[i]))
    assert got["distinct_recipients"] == [(len({b for _, b in e}), len(e))]
    assert got["queue_mailbox"] == sorted((b, ",".join(map(str, sorted(a)))) for b, a in into.items() if a)
    assert got["frontier_bitmap"] == sorted((b,) for b in {b for _, b in e})
    assert got["common_neighbours"] == sorted((x, y, n) for (x, y), n in Counter((x, y) for a in into.values() for x in a for y in a if x < y).items())
    assert got["neighbour_map"] == sorted((a, len(b), max(b)) for a, b in out.items() if b)
    rows = spark.read.parquet(f"{SF}/embeddings.parquet").toPandas()
    x, keys = np.stack(rows.embedding).astype(float), rows.vec_id.tolist()
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    want = []
    for k, q in enumerate(keys):
        if q % 20 == 0:
            cos = np.round(x @ x[k], 9)
            want += [(q, i) for _, i in sorted((-c, i) for c, i in zip(cos, keys) if i != q)[:10]]
    assert got["vec_knn_edges"] == sorted(want)
    assert sorted(map(tuple, R.vec_knn_edges(spark, SF, block=2).collect())) == sorted(want)


def test_snapshots_follow_the_events(spark, tmp_path):
    """Users beyond 2,000, steps in the order of events, and batches that add up."""
    from vertex_engine.streaming import events

    for users in ([(1, 3000), (2, 3002)], [(3, 3004), (4, 3004)], [(5, 3002)]):
        spark.createDataFrame(users, "event_id long, user_id long").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("event_id long, user_id long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = {r.id: r.label for r in events.snapshot_runs(spark, SF, stream=stream).collect()}
    assert got == {3000: 3000, 3001: 3001, 3002: 3000, 3003: 3003, 3004: 3000}


def test_state_lasts_from_batch_to_batch(spark, tmp_path):
    """Edges between batches, by the remembered user; output modes give what changed, or all."""
    from vertex_engine.streaming import events

    for rows in ([(1, 7, "a"), (2, 8, "b"), (3, 9, "a")], [(4, 7, "b"), (5, 6, "a")]):
        spark.createDataFrame(rows, "event_id long, user_id long, event_type string").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("event_id long, user_id long, event_type string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    store = spark.conf.get(events._STORE)
    got = sorted(map(tuple, events.stateful_edges(spark, SF, stream).collect()))
    assert got == [("a", 7, 9), ("a", 9, 6), ("b", 8, 7)] and spark.conf.get(events._STORE) == store
    n = stream.groupBy("event_type").count()
    assert sorted(map(tuple, events.drained(n).collect())) == [("a", 3), ("b", 2)]
    assert sorted(map(tuple, events.drained(n, "update").collect())) == [("a", 2), ("a", 3), ("b", 1), ("b", 2)]


def test_nearest_vectors_as_a_graph(spark):
    """Every vector against all, by brute force."""
    import numpy as np

    from vertex_engine.sources import graphs

    rows = spark.read.parquet(f"{SF}/embeddings.parquet").toPandas()
    x, keys = np.stack(rows.embedding).astype(float), rows.vec_id.tolist()
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    want = {(q, i) for k, q in enumerate(keys) for _, i in sorted((-c, i) for c, i in zip(np.round(x @ x[k], 9), keys, strict=True) if i != q)[:10]}
    g = graphs.vec_knn(spark, SF)
    assert {(r.src, r.dst) for r in g.edges.collect()} == want and g.meta.n == len(keys)


def test_hops_of_nearest_vectors_take_no_superstep_each(spark, tmp_path, monkeypatch):
    """Vectors along an arc, each with its neighbours: 80 supersteps from end to end, in blocks a few rounds."""
    import numpy as np

    from vertex_engine import workloads as W
    from vertex_engine.operators import blocks
    from vertex_engine.sources import graphs

    angle = np.arange(400) * np.pi / 500
    x = np.stack([np.cos(angle), np.sin(angle)], 1)
    spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>").write.parquet(str(tmp_path / "embeddings.parquet"))
    out = {}
    for a, b in graphs.vec_knn(spark, str(tmp_path)).edges.select("src", "dst").collect():
        out.setdefault(a, set()).add(b)
    want, level, k = {2: 0}, {2}, 0
    while level:
        k += 1
        level = {b for a in level for b in out[a]} - set(want)
        want |= dict.fromkeys(level, k)
    rounds, local = [], blocks.local_rounds
    monkeypatch.setattr(blocks, "local_rounds", lambda *a, **b: (found := local(*a, **b), rounds.append(found[1]))[0])
    got = {r.id: r.hops for r in W.queries()[0]["hops_vec_knn"](spark, str(tmp_path)).collect()}
    assert got == {i: want.get(i) for i in range(400)} and max(want.values()) > 70 and rounds and rounds[0] < 4


def test_nearest_of_odd_vectors(spark, tmp_path):
    """Missing vectors, vectors without length and copies, against the query's SQL."""
    import duckdb
    import numpy as np

    from vertex_engine.operators import relational as R
    from vertex_engine.sources import graphs

    x = np.random.default_rng(1).normal(size=(300, 8)).astype("float32").tolist()
    x[40:60] = [x[40]] * 20
    x[80], x[81], x[100], x[101] = None, None, [0.0] * 8, [0.0] * 8
    spark.createDataFrame(list(enumerate(x)), "vec_id long, embedding array<float>").coalesce(1).write.parquet(str(tmp_path / "embeddings.parquet"))
    duckdb.execute(f"CREATE OR REPLACE TEMP VIEW embeddings AS SELECT * FROM read_parquet('{tmp_path}/embeddings.parquet/*.parquet')")
    text = R.ORACLES["vec_knn_edges"]
    got = sorted(map(tuple, R.vec_knn_edges(spark, str(tmp_path)).collect()))
    assert got == sorted(duckdb.sql(text).fetchall()) and len(got) == 150
    edges = sorted(map(tuple, graphs.vec_knn(spark, str(tmp_path)).edges.select("src", "dst").collect()))
    assert edges == sorted(duckdb.sql(text.replace("a.vec_id % 20 = 0", "true")).fetchall())
    from vertex_engine.operators.nearest import nearest

    v = spark.read.parquet(str(tmp_path / "embeddings.parquet"))
    assert sorted(map(tuple, nearest(v, 10, block=70, rows=37).collect())) == edges


def test_answers_are_compared(spark):
    from vertex_engine.functions.checks import compare

    a = spark.createDataFrame([(1, 1.0), (2, 2.0), (3, None), (4, None), (5, 0.0)], "id long, v double")
    b = spark.createDataFrame([(1, 1.0), (2, 2.2), (3, None), (4, 1.0), (6, 0.0)], "id long, v double")
    assert compare(a, b, "id", "v").first()[:3] == (6, 2, 2)
    assert compare(a.where("id < 3"), b.where("id < 3"), "id", "v", 0.2).first()[:3] == (2, 0, 0)
    assert compare(a, a, "id", "v").first()[:3] == (5, 0, 0)
