"""The arithmetic of footprints, projections and statistics, against published figures."""

import statistics

import pytest

from vertex_engine.functions import footprint as B
from vertex_engine.functions import metrics as M
from vertex_engine.functions import scaling as S
from vertex_engine.functions.programs import hops
from vertex_engine.plans.planner import VersionSpec

W, R, T = (18_268_992, 172_183_984), (23_947_347, 58_333_344), (52_579_682, 1_963_263_821)


def test_published_bytes():
    assert B.lock_bytes(W[0], "push_block") / 1e6 == pytest.approx(730.8, abs=0.1)
    assert B.lock_bytes(W[0], "push_spin") / 1e6 == pytest.approx(73.1, abs=0.1)
    assert B.lock_bytes(R[0], "push_block") / 1e6 == pytest.approx(957.9, abs=0.1)
    assert B.lock_bytes(R[0], "pull") == 0
    assert B.binary_size(*T) / 1e9 == pytest.approx(8.06, abs=0.01)
    assert B.neighbour_field_bytes(20_000_000) == 240_000_000
    assert B.overhead(11, 8) == 3 and B.overhead(109, 8) / 3 == pytest.approx(33.7, abs=0.1) and B.overhead(264, 8) / 3 == pytest.approx(85.3, abs=0.1)
    assert B.message_bytes(4, wrapped=True) == 8 and B.mailbox_bytes(10, 8) == 80 and B.mailbox_bytes(10, 8, 50) == 400


def test_versions_take_what_they_need():
    t = hops().traits
    size = lambda s, c: B.version_bytes(VersionSpec(s, c), t, *W, 4, 4)["total"]
    assert size("scan", "push_block") > size("scan", "push_spin")
    assert size("bypass", "pull") - size("scan", "pull") > 4 * W[1]  # a second set of lists
    assert size("scan", "push_spin") < size("bypass", "push_spin")


def test_projection():
    points = [(k / 10, 1 + 10 * k / 10) for k in range(1, 8)]
    assert B.project(points, 1.0) == pytest.approx(11)
    assert B.breaking_point(points, 8.1) == 0.7 and B.breaking_point(points, 1) is None


def test_speedups():
    assert statistics.median([3.57, 6.47, 7, 69.7, 6.5, 4.91]) == pytest.approx(6.5, abs=0.02)
    assert M.speedup(220.97, 3.17) == pytest.approx(69.7, abs=0.01)
    assert M.median_speedup([(2, 1), (9, 3), (4, 1)]) == 3


def test_scaling():
    assert S.efficiency(10, 5) == 1 and S.efficiency(10, 8) == 0.625
    assert S.project({8: 10.0, 16: 8.0}, 32) == pytest.approx(6.4)
    assert S.project({8: 10.0, 16: 8.0}, 4) == pytest.approx(12.5)
    assert S.lead_change(6.4, {8: 10.0, 16: 8.0}) == 32
    assert S.lead_change(0.0, {8: 10.0, 16: 10.0}) is None
    for speedup, nodes in ((3.57, 11), (6.47, 30), (69.7, 15000)):
        e = S.implied_efficiency(speedup, nodes)
        assert 0.5 < e < 1 and S.project({1: speedup, 2: speedup / (2 * e)}, nodes) == pytest.approx(1)


def test_repetition():
    values = iter([1.0, 1.0, 1.001, 1.0, 1.0, 1.0])
    assert len(M.repeat_until(lambda: next(values))) == 5
    assert M.margin_of_error([1.0, 2.0, 3.0, 4.0, 5.0]) == pytest.approx(4.604 * statistics.stdev([1, 2, 3, 4, 5]) / 5**0.5, rel=0.02)


@pytest.mark.parametrize("name", ["footprint_curve", "footprint_projection", "breaking_point", "lead_change_projection"])
def test_projections_read_the_tables(spark, name):
    """The given tables, in two sizes, against SQL; results follow the tables."""
    import duckdb

    from vertex_engine import workloads

    query, text = (x[name] for x in workloads.queries())
    got = []
    for sf in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        with duckdb.connect() as db:
            for table in ("part", "lineitem", "orders", "events"):
                db.execute(f"CREATE VIEW {table} AS SELECT * FROM '{sf}/{table}.parquet'")
            want = db.execute(text).fetchall()
        df = query(spark, sf)
        got.append(sorted(map(tuple, df.collect())))
        assert got[-1] == sorted(want) and len(want) == {"footprint_curve": 10, "lead_change_projection": 6}.get(name, 1)
    assert got[0] != got[1]


def test_task_functions_travel(tmp_path):
    """Workers that don't find the package load what tasks run."""
    import os
    import subprocess
    import sys

    from pyspark import cloudpickle

    from vertex_engine.operators import blocks, nearest

    (tmp_path / "f").write_bytes(cloudpickle.dumps([nearest._best, blocks._push, blocks._pull, blocks._one]))
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    subprocess.run([sys.executable, "-c", "import pickle; pickle.load(open('f', 'rb'))"], cwd=tmp_path, env=env, check=True)
