"""Fingerprints and mixing, against plain Python."""

import collections
import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from vertex_engine.llm import fingerprint, mixing

from .helpers import WORD, docs, jaccard, shingles

rng = np.random.default_rng(2)


def text(n):
    return " ".join(f"W{k}" for k in rng.integers(0, 500, n))


ROWS = [(k * 3, t, s) for k, (t, s) in enumerate([(text(300), "a"), ("", "a"), (None, None), (text(40), "b"), ("one two", "b"), ("é" * 9, "b"), (text(3000), "c"), (" \t\n", "c"), (text(120), None)])] + [(9, text(5), "a")]


@pytest.fixture(scope="module")
def table(spark):
    return docs(spark, ROWS)


def test_fingerprints(spark, table):
    got = sorted(fingerprint.fingerprint_documents(table).collect(), key=lambda r: (r.doc_id, r.n_chars))
    assert len(got) == len(ROWS)
    # Rows with one key are in the order of their texts' hashes.
    order = {(r.doc_id, r.text or ""): r.h for r in table.select("doc_id", "text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("h")).collect()}
    rows = sorted(((i, t or "") for i, t, _ in ROWS), key=lambda r: (r[0], order[r]))
    by = {(r.doc_id, r.n_chars): r for r in got}
    for k, (i, t) in enumerate(rows):
        nxt = rows[(k + 1) % len(rows)][1]
        half = len(t) // 2
        edited = t[: len(t) - half] + nxt[:half]
        r = by[i, len(t)]
        assert r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        for near, other in ((r.near_edited, edited), (r.near_next, nxt)):
            want = jaccard(shingles(t), shingles(other))
            assert near == pytest.approx(want, abs=1e-9 if len(shingles(t) | shingles(other)) <= fingerprint.SKETCH_SIZE else 0.15)
    assert by[3, 0].fingerprint == by[6, 0].fingerprint == ""


def test_sketches_merge_and_estimate(spark):
    a, b = text(900), text(900)
    both = spark.createDataFrame([("k", a), ("k", b), ("j", a), ("k", None)], "key string, text string").withColumn("s", fingerprint.sketch(F.col("text")))
    merged = {r.key: r.sketch for r in fingerprint.merge_groups(both, "key", "s").collect()}
    want = both.where("key = 'k' AND text IS NOT NULL").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("s"))))).first()[0][: fingerprint.SKETCH_SIZE]
    assert merged["k"] == want
    one = spark.createDataFrame([(a, a + " " + b)], "a string, b string").select(fingerprint.sketch(F.col("a")).alias("a"), fingerprint.sketch(F.col("b")).alias("b"))
    r = one.select(fingerprint.distinct_count(F.col("b")).alias("n"), fingerprint.containment(F.col("a"), F.col("b")).alias("c")).first()
    assert r.n == pytest.approx(len(shingles(a + " " + b)), rel=0.3) and r.c > 0.7


def test_empty(spark, table):
    none = table.limit(0)
    assert fingerprint.fingerprint_documents(none).count() == 0
    assert mixing.taken_by_document(mixing.mix(none)).count() == 0


def fill(sizes, share=1.5, most=2.0, weights=(5, 2, 1)):
    """Targets by resharing what is above, until nothing is."""
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    w = {s: weights[k % 3] for k, s in enumerate(names)}
    capped, total = {}, share * sum(sizes.values())
    while True:
        free = [s for s in names if s not in capped]
        left = total - sum(capped.values())
        over = [s for s in free if left * w[s] / sum(w[x] for x in free) > most * sizes[s]]
        if not over:
            return capped | {s: left * w[s] / sum(w[x] for x in free) for s in free}
        capped |= {s: most * sizes[s] for s in over}


def test_mixture(spark):
    rows = [(k, " ".join(["w"] * int(n)), s) for k, (n, s) in enumerate(zip(rng.integers(0, 900, 120), rng.choice(["a", "b", "cc", None, "é"], 120), strict=True))] + [(500, None, "empty"), (7, "w w", "a")]
    frame = docs(spark, rows)
    got = mixing.taken_by_document(mixing.mix(frame)).collect()
    again = mixing.taken_by_document(mixing.mix(frame)).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, again)) and len(got) == len(rows)
    sizes = collections.Counter()
    for _, t, s in rows:
        sizes[s] += len(WORD.findall(t or ""))
    want = fill(sizes)
    taken = collections.Counter()
    targets = {}
    for r in got:
        assert 0 <= r.taken <= 2 * r.size
        taken[r.source_size] += r.taken
        targets[r.source_size] = r.target
    assert {sizes[s]: t for s, t in want.items()} == pytest.approx(targets)
    for s, t in want.items():
        assert abs(taken[sizes[s]] - t) <= mixing.BLOCK_WORDS


def test_permutation(spark):
    for n in (1, 2, 3, 17, 1000):
        got = spark.range(n).select(mixing.permuted(F.col("id"), F.lit(n).cast("long"), F.lit(5)).alias("p")).collect()
        assert sorted(r.p for r in got) == list(range(n))
    assert [r.p for r in got] != list(range(1000))
