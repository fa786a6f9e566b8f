"""The set join, against all pairs."""

import numpy as np
import pandas as pd
import pytest

from vertex_engine.llm import partition_join as J

from .helpers import components, docs, shingles

rng = np.random.default_rng(6)


def near(n, m, extra=0):
    """Two sets that link, if only just."""
    u = rng.integers(0, 1 << 64, 3 * (n + m), np.uint64)
    both = min(n, m, -(-3 * (n + m) // 7) + extra)
    return np.unique(u[:n]), np.unique(np.concatenate([u[:both], u[n : n + m - both]]))


def meet(a, b, cost=None):
    need = frozenset(J.signatures(a, cost=cost and cost(a))[2] + J.signatures(b, cost=cost and cost(b))[2])
    sides = [dict() for _ in range(2)]
    for side, s in zip(sides, (a, b), strict=True):
        for x, r in zip(*J.signatures(s, need, cost and cost(s))[:2], strict=True):
            side[int(x)] = side.get(int(x), 0) | int(r)
    ok = lambda p, i: p & (J.PROBE | J.PROBE_WIDE | J.PROBE_CUT) and i & J.INDEX or p & J.PROBE_WIDE and i & J.INDEX_CUT
    return any(ok(r, sides[1][x]) or ok(sides[1][x], r) for x, r in sides[0].items() if x in sides[1])


@pytest.mark.parametrize("cost", [None, lambda s: (s % np.uint64(97)).astype(np.int64) ** 2 + 1])
def test_no_linked_pair_is_missed(cost):
    tried = 0
    for _ in range(1500):
        n = int(rng.choice([4, 5, 7, 9, 12, 20, 47, 64, 65, 90, 204, 260, 500]))
        a, b = near(n, max(1, int(n * rng.uniform(0.75, 1.3))))
        if J.alike(a, b) and not np.array_equal(a, b):
            tried += 1
            assert meet(a, b, cost), (len(a), len(b))
    assert tried > 800


def test_sets_that_crowd_into_few_segments_still_meet():
    """All hashes in one half of the range: half of the segments are empty, and needed."""
    for n in (300, 600):
        u = rng.integers(0, 1 << 63, 3 * n, np.uint64)
        a = np.unique(u[:n])
        b = np.unique(np.concatenate([u[: -(-6 * n // 7)], u[n : n + n // 7]]))
        if J.alike(a, b):
            assert J.signatures(a)[2] and meet(a, b)


def test_empty_subsets_are_found_without_the_rest(monkeypatch):
    """Of wanted empty subsets a set has the signatures and roles it has among all of them, in every size and band."""
    sets = [np.unique(rng.integers(0, 1 << bits, n, np.uint64)) for n in (1, 3, 9, 40, 200, 300, 380, 600) for bits in (62, 63, 64)]
    need = frozenset(x for s in sets for x in J.signatures(s)[2])
    assert len({k for k, _ in need}) > 4
    for some in (need, frozenset(sorted(need)[::3])):
        wanted = {k: np.array([i for j, i in some if j == k], np.int64) for k, _ in some}
        asked = J.mix(J.mix(np.array([(k << 40) + i + 1 for k, i in some], np.uint64)))
        for s in sets:
            x, r, _ = J.signatures(s, some)
            assert sorted(zip(*J.empty_signatures(s, wanted), strict=True)) == sorted((a, b) for a, b in zip(x, r, strict=True) if a in asked)
    monkeypatch.setattr(J, "signatures", None)  # the pass over the texts does without
    rows = pd.DataFrame({"key": [1], "mark": [1], "text": [" ".join(words(300))]})
    assert len(pd.concat(J._emit(iter([rows]), 8, None, {J.band_of(296).number: np.arange(999)}))) > 0


def crowded(n):
    """Words whose shingles all hash into the lower half of the range."""
    w = words(4)
    while len(w) < n:
        w = next(x for x in iter(lambda: [*w, *words(1)], None) if J.shingle_set(" ".join(x[-5:]))[0] < 1 << 63)
    return w


def test_documents_that_meet_at_empty_subsets(spark):
    """Near copies whose sets crowd into half of the segments, beside others of all sizes."""
    base = crowded(300)
    rows = [" ".join(base), " ".join(base[:-20]), " ".join(base[:-60]), " ".join(base[:-230])] + [" ".join(words(n)) for n in (20, 220, 300, 300, 390, 800)]
    assert J.signatures(J.shingle_set(rows[0]))[2]
    rows = [(k + 1, t, None) for k, t in enumerate(rows)]
    sets = {i: shingles(t) for i, t, _ in rows}
    got = {r.doc_id: r.component_id for r in J.link_documents(docs(spark, rows)).collect()}
    assert got == components(sets) and got[2] == got[3] == 1 and got[4] == 4


def words(n):
    return [f"w{k}" for k in rng.integers(0, 10**6, n)]


@pytest.mark.parametrize("share_rows", [J.SHARE_ROWS, 9])
def test_documents(spark, monkeypatch, share_rows):
    """With small shares families are dealt by signature, and single signatures by cells."""
    monkeypatch.setattr(J, "SHARE_ROWS", share_rows)
    monkeypatch.setattr(J, "WANTED", share_rows)
    base = words(300)
    rows = []
    for k in range(40):  # near copies, some too far off
        w = list(base)
        for i in rng.integers(0, 300, int(rng.integers(0, 18))):
            w[i] = f"x{k}_{i}"
        rows.append(" ".join(w))
    short = words(12)
    rows += [" ".join(short), " ".join(short[:11]), "A b C", "a B c", "a b", "", None, " \t ", "x" * 5000, " ".join(words(9000)), " ".join(base[:150])]
    rows += [" ".join(words(k)) for k in (1, 4, 5, 6, 30, 200)] + [" ".join([*base[:100], *words(200)]) for _ in range(5)]
    rows = [(k * 7 % 101, t, None) for k, t in enumerate(rows)]
    frame = docs(spark, rows)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in J.link_documents(frame).collect()}
    sets = {i: shingles(t) for i, t, _ in rows}
    want = components(sets)
    assert got == {i: (len(s), want[i]) for i, s in sets.items()}
    assert len(set(want.values())) < len(rows) - 20


def test_repeats_nulls_and_nothing(spark):
    t = " ".join(words(50))
    frame = docs(spark, [(5, t, None)] * 6 + [(None, t, None), (None, "q r s t u v", None), (9, t + " more", None), (5, "other words in this one here", None)])
    got = sorted((r.doc_id or -1, r.n_shingles, r.component_id or -1) for r in J.link_documents(frame).collect())
    assert got == sorted([(5, 46, 5)] * 6 + [(-1, 46, 5), (-1, 2, -1), (9, 47, 5), (5, 2, 5)])
    assert J.link_documents(frame.limit(0)).count() == 0


def test_profiles_bound_the_difference():
    """No pair that links is refused, and coarse profiles are sums of fine ones; counts stop at 255."""
    pairs = [near(n, int(n * f), extra) for n in (3, 40, 700, 400_000) for f in (0.8, 1.0, 1.2) for extra in (0, n // 20)]
    cells = lambda s: np.minimum(np.bincount((s >> np.uint64(54)).astype(np.int64), minlength=J.CELLS), 255).astype(np.uint8)
    n, m = (np.array([len(p[k]) for p in pairs]) for k in (0, 1))
    x, y = (np.stack([cells(p[k]) for p in pairs]) for k in (0, 1))
    coarse = lambda v: v.reshape(len(v), -1, J.COARSE).sum(axis=2, dtype=np.int16)
    links = np.array([J.alike(*p) for p in pairs])
    assert links.sum() > 8 and J.near(n, m, x, y)[links].all() and J.near(n, m, coarse(x), coarse(y))[links].all()
    far = np.unique(rng.integers(0, 1 << 64, n[14], np.uint64))
    assert not J.near(n[14:15], n[14:15], x[14:15], cells(far)[None])[0]
