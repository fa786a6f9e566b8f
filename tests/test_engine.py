"""Worked examples, counters, equal answers of all versions, and refusals."""

import collections

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from vertex_engine.functions import programs as P
from vertex_engine.operators.addressing import densify
from vertex_engine.operators.baselines import naive_loop, partitioned_bsp, recursive_sql
from vertex_engine.plans.graph import Graph, NotConsecutive
from vertex_engine.plans.planner import IncompatibleVersion, VersionSpec, auto, compatible_versions, next_direction, required_adjacency, validate
from vertex_engine.plans.runner import DidNotEnd, run

TRI = [(1, 2), (1, 3), (2, 3), (3, 1)]
PATH = [(a, b) for k in range(1, 5) for a, b in ((k, k + 1), (k + 1, k))]


def graph(spark, edges, ids=None, weight=False):
    frame = spark.createDataFrame(edges, "src long, dst long" + ", weight double" * weight)
    return Graph.from_edges(frame, None if ids is None else spark.createDataFrame([(i,) for i in ids], "id long"))


def values(result):
    return dict(map(tuple, result.state.collect()))


def bfs(edges, ids, source):
    found, queue = {source: 0}, collections.deque([source])
    out = collections.defaultdict(list)
    for a, b in edges:
        out[a].append(b)
    while queue:
        for b in out[x := queue.popleft()]:
            if b not in found:
                found[b] = found[x] + 1
                queue.append(b)
    return {i: found.get(i) for i in ids}


def power(edges, ids, rounds):
    ids = sorted(ids)
    at, n = {v: k for k, v in enumerate(ids)}, len(ids)
    a, out = np.zeros((n, n)), collections.Counter(s for s, _ in edges)
    for s, d in edges:
        a[at[d], at[s]] += 1 / out[s]
    x = np.full(n, 1 / n)
    for _ in range(rounds):
        x = 0.15 / n + 0.85 * a @ x
    return dict(zip(ids, x, strict=True))


def test_triangle(spark):
    g = graph(spark, TRI)
    one, two = values(run(g, P.pagerank(1))), values(run(g, P.pagerank(2)))
    assert [one[k] for k in (1, 2, 3)] == pytest.approx([1 / 3, 0.191667, 0.475], abs=1e-6)
    assert [two[k] for k in (1, 2, 3)] == pytest.approx([0.45375, 0.191667, 0.354583], abs=1e-6)
    assert values(run(g, P.hops(2))) == {1: 2, 2: 0, 3: 1}
    assert set(values(run(g, P.min_label())).values()) == {1}


def test_sink_loses_mass(spark):
    got = values(run(graph(spark, [(1, 2)]), P.pagerank(2)))
    assert got == pytest.approx({1: 0.075, 2: 0.13875})


@pytest.mark.parametrize("spec, checks, fetches", [(VersionSpec("scan", "push_spin"), 25, 0), (VersionSpec("bypass", "push_block"), 12, 0), (VersionSpec("scan", "pull"), 25, 40), (VersionSpec("bypass", "pull"), 12, 12)])
def test_path_counters(spark, spec, checks, fetches):
    r = run(graph(spark, PATH), P.hops(2), spec)
    assert values(r) == {1: 1, 2: 0, 3: 1, 4: 2, 5: 3}
    assert [s.ran for s in r.steps] == [5, 2, 2, 2, 1]
    assert [s.messages for s in r.steps] == [2, 3, 2, 1, 0]
    assert r.total("tested") == checks and r.total("combine_calls") == 1 and r.total("fetches") == fetches


@pytest.mark.parametrize("make", [lambda: P.hops(3), P.min_label, P.max_value, lambda: P.pagerank(4)])
def test_all_versions_agree(spark, make):
    rng = np.random.default_rng(4)
    edges = list({(int(a), int(b)) for a, b in rng.integers(0, 25, (60, 2))} | {(3, 4)})
    g = graph(spark, edges, range(25))
    program = make()
    specs = [*compatible_versions(program.traits), VersionSpec("scan", "queue"), VersionSpec("scan", "switch")]
    answers = [values(run(g, program, s)) for s in specs]
    assert len(specs) == (8 if program.traits.always_halts else 5)
    for a in answers[1:]:
        assert a == (pytest.approx(answers[0], abs=1e-12) if program.name == "pagerank" else answers[0])
    if program.name == "hops":
        assert answers[0] == bfs(edges, range(25), 3)
    if program.name == "pagerank":
        assert answers[0] == pytest.approx(power(edges, range(25), 4))


@pytest.mark.parametrize("mode, base", [("lookup", 7), ("offset", 1000)])
def test_queues_filled_in_place(spark, mode, base):
    """Every message is in its recipient's queue, loops and repeats too, without being dealt; graphs of more vertices, and those that look slots up, collect instead."""
    from vertex_engine.plans import runner

    edges = [(a + base, b + base) for a, b in [(0, 1), (2, 1), (2, 1), (3, 3), (4, 0), (4, 2), (4, 1)]]
    g = Graph.from_edges(spark.createDataFrame(edges, "src long, dst long"), spark.range(base, base + 7).select("id"))
    for program in (P.pagerank(6), P.pagerank(2, decimal=True), P.hops(4 + base)):
        results = []
        for most in (runner.BROADCAST_ROWS, 6):
            with pytest.MonkeyPatch.context() as patch:
                patch.setattr(runner, "BROADCAST_ROWS", most)
                if most > 6 and mode != "lookup":  # no message is dealt
                    patch.setattr(runner._Run, "inbox", None)
                results.append(values(run(g, program, VersionSpec("scan", "queue", mode))))
        spin = values(run(g, program, VersionSpec("scan", "push_spin", mode)))
        assert results[0] == results[1] and all(v == spin[i] or abs(float(v) - float(spin[i])) < 1e-12 for i, v in results[0].items())
    from vertex_engine.operators.mailboxes import _queues

    ins = pa.array([[9], [5, 7, 5], [], [8, 9], [7]], pa.list_(pa.int64()))
    want = [[3], [1, 2, 1], None, [3], [2]]
    for at in range(5):  # whole lists, and slices of them
        assert _queues(ins[at:], np.array([5, 7, 9]), pa.array([1, 2, 3])).to_pylist() == want[at:]
    assert _queues(ins, np.zeros(0, np.int64), pa.array([], pa.int64())).to_pylist() == [None] * 5


@pytest.mark.parametrize("mode, base", [("lookup", 7), ("offset", 1000), ("desolate", 1), ("direct", 0)])
def test_addressing(spark, mode, base):
    moved = [(a - 1 + base, b - 1 + base) for a, b in TRI]
    r = run(graph(spark, moved), P.hops(1 + base), VersionSpec("scan", "push_spin", mode))
    assert values(r) == {base: 2, base + 1: 0, base + 2: 1}


def test_degenerate_graphs(spark):
    assert values(run(graph(spark, [], [0]), P.hops(0))) == {0: 0}
    assert values(run(graph(spark, [(0, 0)], [0, 1]), P.hops(0))) == {0: 0, 1: None}
    assert values(run(graph(spark, [(0, 1), (0, 1)], [0, 1, 2]), P.in_degree())) == {0: 0, 1: 2, 2: 0}
    assert set(values(run(graph(spark, PATH), P.hops(99))).values()) == {None}
    assert values(run(graph(spark, [(0, 1), (1, 0), (2, 3), (3, 2)]), P.min_label())) == {0: 0, 1: 0, 2: 2, 3: 2}
    assert run(graph(spark, [], []), P.min_label()).state.count() == 0


def test_refusals(spark):
    with pytest.raises(NotConsecutive):
        graph(spark, [(0, 2)], [0, 2, 3])
    with pytest.raises(IncompatibleVersion):
        validate(VersionSpec("bypass", "push_spin"), P.pagerank().traits)
    with pytest.raises(IncompatibleVersion):
        validate(VersionSpec("scan", "pull"), P.next_vertex_token(3).traits)
    with pytest.raises(IncompatibleVersion):
        run(graph(spark, TRI), P.hops(2), VersionSpec("scan", "push_spin", "direct"))
    with pytest.raises(DidNotEnd):
        run(graph(spark, PATH), P.hops(2), max_supersteps=2)


def test_planner():
    assert len(compatible_versions(P.hops().traits)) == 6 and len(compatible_versions(P.pagerank().traits)) == 3
    assert str(auto(P.pagerank())) == "scan+pull" and str(auto(P.hops())) == "bypass+push_spin"
    assert required_adjacency(VersionSpec("bypass", "pull"), P.hops().traits) == {"out": True, "in": True, "out_degree": True, "in_degree": True}
    assert not required_adjacency(VersionSpec("scan", "push_spin"), P.hops().traits)["in"]
    assert next_direction(1000, 10, 10, 8) == "push_spin" and next_direction(1000, 1000, 900, 8) == "pull"


@pytest.mark.parametrize("selection", ["scan", "bypass"])
def test_messages_to_single_vertices(spark, selection):
    g = graph(spark, [], range(5))
    assert values(run(g, P.next_vertex_token(3), VersionSpec(selection, "push_spin"))) == {0: 0, 1: 1, 2: 2, 3: 3, 4: None}


def test_weights(spark):
    g = graph(spark, [(0, 1, 5.0), (0, 2, 1.0), (2, 1, 1.5)], None, True)
    for spec in compatible_versions(P.weighted_distance(0).traits):
        assert values(run(g, P.weighted_distance(0), spec)) == {0: 0.0, 1: 2.5, 2: 1.0}


def test_baselines(spark):
    g = graph(spark, PATH)
    want = {1: 1, 2: 0, 3: 1, 4: 2, 5: 3}
    assert values(partitioned_bsp(g, P.hops(2), 2)) == want
    assert dict(map(tuple, naive_loop(g, 2).collect())) == want
    assert dict(map(tuple, recursive_sql(spark, g, 2, 6).collect())) == want


def test_mass_is_kept_without_sinks(spark):
    assert sum(values(run(graph(spark, PATH), P.pagerank(10))).values()) == pytest.approx(1)


def test_densify(spark):
    keys = spark.createDataFrame([(f"k{i % 50}",) for i in range(200)] + [(None,)], "key string")
    ids = [r.id for r in densify(keys, "key").collect()]
    assert sorted(ids) == list(range(50))


def test_plans(spark):
    """A push with early combining aggregates before its exchange, one without doesn't; direct addressing joins no id map."""
    from vertex_engine.operators.addressing import address
    from vertex_engine.operators.combine import Deliveries

    g = graph(spark, PATH)
    senders = spark.createDataFrame([(2, 1)], "src long, message int")
    plan = {}
    for combiner in ("push_spin", "push_block"):
        d = Deliveries(address(g, "offset"), P.hops(2), combiner, 4)
        plan[combiner] = d.merge(d.expand(d.out_edges, senders, 1), combiner)._jdf.queryExecution().executedPlan().toString()
    assert plan["push_spin"].count("HashAggregate") == 2 and plan["push_spin"].index("Exchange hashpartitioning") > plan["push_spin"].index("HashAggregate")
    assert "REPARTITION_BY_NUM" in plan["push_block"] and plan["push_block"].count("Exchange hashpartitioning") == 1
    assert address(g, "offset").id_map is None


def test_pushdown(spark):
    from vertex_engine.sources import graphs

    plan = graphs.part_trail_edges(spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint,l_suppkey:bigint,l_linenumber:int>" in plan


def test_run_is_the_same_in_both_selections_step_by_step(spark):
    g = graph(spark, PATH)
    a, b = (run(g, P.min_label(), VersionSpec(s, "push_spin")) for s in ("scan", "bypass"))
    assert [s.ran for s in a.steps] == [s.ran for s in b.steps]
    assert a.step_frame().select(F.sum("messages")).first()[0] == b.total("messages")


@pytest.mark.parametrize("few, held, share, most, cut", [(0, 0, 0.0, 8, 2), (0, 0, 9.0, 2, 12), (3, 2, 9.0, 2, 3), (4, 100, 0.5, 8, 1)])
def test_worklists_of_any_size(spark, monkeypatch, few, held, share, most, cut):
    """Rows that the driver holds, tables of changes, whole rewrites, and changes from one to another."""
    from vertex_engine.plans import runner

    for k, v in (("FEW", few), ("MOST_HELD", held), ("CHANGED_SHARE", share), ("MOST_CHANGES", most), ("CUT", cut)):
        monkeypatch.setattr(runner, k, v)
    rng = np.random.default_rng(5)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 40, (30, 2))] + PATH
    g = graph(spark, [(a, b) for a, b in edges] + [(b, a) for a, b in edges], range(41))
    scan = run(g, P.min_label(), VersionSpec("scan", "push_spin"))
    for combiner in ("push_spin", "pull"):
        r = run(g, P.min_label(), VersionSpec("bypass", combiner))
        assert values(r) == values(scan) and [s.ran for s in r.steps] == [s.ran for s in scan.steps]
    r = run(g, P.hops(2), VersionSpec("bypass", "push_spin", "lookup"))
    assert values(r) == bfs([*edges, *((b, a) for a, b in edges)], range(41), 2)


def test_switch_follows_the_messages(spark):
    star = [(0, k) for k in range(1, 30)] + [(k, 0) for k in range(1, 30)]
    r = run(graph(spark, [*star, (30, 0)], range(31)), P.hops(30), VersionSpec("bypass", "switch"), partitions=1)
    assert {s.combiner for s in r.steps[:3]} == {"push_spin", "pull"} and values(r)[5] == 2


def test_hubs_are_split(spark):
    """A recipient of most edges: every part of the lists has its share, and sums are right."""
    from vertex_engine.functions.metrics import balance
    from vertex_engine.operators.addressing import address
    from vertex_engine.operators.combine import Deliveries

    edges = [(k, 0) for k in range(1, 400)] + [(0, k) for k in range(1, 400)]
    g = graph(spark, edges)
    d = Deliveries(address(g, "offset"), P.in_degree(), "pull", 4)
    d.prepare(True, True)
    assert balance(d.out_edges) < 1.5 and balance(d.hub_edges) < 1.5 and balance(d.in_edges) < 1.5 and d.hub_edges.count() == 399
    d.release()
    for spec in compatible_versions(P.in_degree().traits):
        assert values(run(g, P.in_degree(), spec, partitions=4)) == {0: 399} | dict.fromkeys(range(1, 400), 1)


def test_pull_takes_no_exchange(spark):
    """With lists and state dealt alike, a step merges and joins where the rows are."""
    from vertex_engine.plans.runner import _parts_stay, _Run

    g = graph(spark, PATH)
    with _parts_stay(spark):
        job = _Run(g, P.pagerank(3), VersionSpec("scan", "pull"), 3)
        state, c = job.keep(job.compute(job.start().withColumn("inbox", job.no_message()), 0), 0)
        rows = job.with_inbox(state.select(*job.columns, "active"), job.inbox(state, c), c["messages"])
        plan = rows._jdf.queryExecution().executedPlan().toString().split("InMemoryRelation")[0]
        job.deliveries.release()
    assert "ShuffledHashJoin" in plan and "Exchange hashpartitioning" not in plan


def test_rank_to_a_tolerance(spark):
    rng = np.random.default_rng(8)
    edges = list({(int(a), int(b)) for a, b in rng.integers(0, 20, (90, 2))} | {(k, (k + 1) % 20) for k in range(20)})
    r = run(graph(spark, edges, range(20)), P.pagerank_until(1e-5))
    rounds = next(k for k in range(1, 99) if max(abs(a - b) for a, b in zip(power(edges, range(20), k).values(), power(edges, range(20), k - 1).values(), strict=True)) < 1e-5)
    assert len(r.steps) == rounds + 1
    assert {x.id: x["rank"] for x in r.state.collect()} == pytest.approx(power(edges, range(20), rounds))


def test_combiner_laws(spark):
    """Order and grouping of messages change no bit where a program promises that."""
    rng = np.random.default_rng(9)
    for program in (P.hops(), P.min_label(), P.max_value(), P.in_degree(), P.pagerank(3, decimal=True)):
        assert program.traits.combine_is_exact
        fold = {"min": min, "max": max, "sum": lambda a, b: a + b}[program.combine]
        for a, b, c in rng.integers(-99, 99, (50, 3)).tolist():
            assert fold(a, b) == fold(b, a) and fold(fold(a, b), c) == fold(a, fold(b, c))


def test_version_from_settings(spark):
    from vertex_engine.plans.planner import from_conf

    assert from_conf(spark, P.hops()) == auto(P.hops())
    spark.conf.set("vertexengine.combiner", "pull")
    try:
        assert from_conf(spark, P.hops()) == VersionSpec("bypass", "pull")
        spark.conf.set("vertexengine.selection", "bypass")
        with pytest.raises(IncompatibleVersion):
            from_conf(spark, P.pagerank())
    finally:
        for k in ("combiner", "selection"):
            spark.conf.unset(f"vertexengine.{k}")


def test_recursive_sql_has_no_bounds(spark):
    """More rows than the session lets a recursion have, and paths longer than its levels."""
    n = 1_000_100
    star = Graph.from_edges(spark.range(1, n).select(F.lit(0).alias("src"), F.col("id").alias("dst")), spark.range(n))
    assert sorted(map(tuple, recursive_sql(spark, star, 0, 2).groupBy("hops").count().collect())) == [(0, 1), (1, n - 1)]
    path = graph(spark, [(k, k + 1) for k in range(11)] + [(20, 21)], range(22))
    assert dict(map(tuple, recursive_sql(spark, path, 1, 3).collect())) == {k: k - 1 if 1 <= k <= 11 else None for k in range(22)}
