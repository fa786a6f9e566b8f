"""Skewed keys, clashing names, odd values, and plain versions of what SQL can't say."""

import collections
import math
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from vertex_engine.llm import additive_ann, arc_converter, fingerprint, language_id, mixing, quality_mil, url_filter
from vertex_engine.llm.common import places_in

from .helpers import WORD, docs

rng = np.random.default_rng(12)
LEAST, MOST = -(1 << 63), (1 << 63) - 1


def test_places(spark):
    values = sorted(rng.integers(0, 50, 37).tolist())
    got = spark.range(-2, 55).select("id", places_in(F.lit(values), len(values), F.col("id")).alias("p")).collect()
    assert all(r.p == sum(v < r.id for v in values) for r in got)
    assert spark.range(1).select(places_in(F.lit([7]), 0, F.col("id")).alias("p")).first().p == 0


# --- fingerprints


def ordered(rows):
    """(key, text hash) of rows in the order that fingerprints take."""
    return sorted(rows, key=lambda r: (LEAST if r[0] is None else r[0], r[1]))


@pytest.mark.parametrize("keys", [[*range(3000), 1 << 61], [*range(500), LEAST + 1, MOST, LEAST, None], [7] * 1500 + list(range(1500)), [5] * 40])
def test_ranges_hold_equally_many_rows(spark, keys):
    """A far key, both ends of the range, and a key that half of the rows have."""
    frame = docs(spark, [(k, f"text {n} of words that go on", None) for n, k in enumerate(keys)])
    rows, _ = fingerprint.with_next(frame, "doc_id", "text", rows_per_range=100)
    sizes = [r["count"] for r in rows.where("NOT extra").groupBy("ranged").count().collect()]
    assert sum(sizes) == len(keys) and max(sizes) <= 4 * max(100, np.mean(sizes))
    got = fingerprint.fingerprint_documents(frame).collect()
    texts = [(r.doc_id, r.h, r.text) for r in frame.select("doc_id", "text", F.xxhash64("text").alias("h")).collect()]
    order = ordered(texts)
    half = lambda t: len(t) // 2
    import hashlib

    want = sorted(hashlib.sha256((t[: len(t) - half(t)] + order[(k + 1) % len(order)][2][: half(t)]).encode()).hexdigest() for k, (_, _, t) in enumerate(order))
    assert sorted(r.edited_sha256 for r in got) == want


def test_ranges_by_few_rows(spark, monkeypatch):
    monkeypatch.setattr(fingerprint, "RANGE_ROWS", 2)
    frame = docs(spark, [(k // 3, f"t {k}", None) for k in range(30)])
    rows, window = fingerprint.with_next(frame, "doc_id", "text", 2)
    nexts = {r.text: r.n for r in rows.withColumn("n", F.lead("text").over(window)).where("NOT extra").collect()}
    seen, at = [], "t 0"
    while at not in seen:
        seen.append(at)
        at = nexts[at]
    assert len(seen) == 30  # one ring through all documents


# --- names and values


def test_keys_with_the_names_of_results(spark):
    frame = spark.createDataFrame([(1, "http://a.com/de/", "h")], "verdict long, url string, host string")
    rules = [url_filter.UrlRule.parse("com/de/", "block")]
    for key, out in (("verdict", "key_verdict"), ("host", "key_host"), ("url", "url")):
        row = url_filter.judge_urls(frame.withColumnRenamed("none", "x"), rules, key).first()
        assert row.asDict().keys() == {out, "host", "path", "rule", "verdict"} and row.verdict == "block" and row.host == "a.com"
    odd = spark.createDataFrame([(1, "some words", 9.0, 4, "y", 2)], "doc_id long, text string, score double, predicted int, key string, y int")
    model = quality_mil.train(odd, odd.select("doc_id", F.lit(1).alias("quality")))
    row = quality_mil.score_documents(odd, model, ["doc_id", "text", "score", "predicted", "key", "y"]).first()
    assert (row.doc_id, row.text, row.kept_score, row.kept_predicted, row.key, row.y) == (1, "some words", 9.0, 4, "y", 2) and 0 <= row.score <= 1
    found = language_id.identify(odd.withColumnRenamed("key", "lang"), language_id.train(odd, "text", "key"), "lang", "text").first()
    assert found is not None


def test_what_is_learned_from_is_bounded(spark, monkeypatch):
    """Documents with more passages than the bound teach nothing, and no more are taken beyond the sum."""
    rows = [(k, ("good words here " if k % 2 else "!! 11 ?? ") * 40, None) for k in range(60)] + [(99, "long " * 500_000, None)]
    frame = docs(spark, rows)
    labels = spark.createDataFrame([(k, k % 2) for k, _, _ in rows], "doc_id long, quality int")
    seen = []
    monkeypatch.setattr(quality_mil, "fit", lambda bags, y: seen.append([len(b) for b in bags]))
    quality_mil.train(frame, labels)
    assert seen[0] and max(seen[0]) <= quality_mil.DOC_PASSAGES
    monkeypatch.setattr(quality_mil, "TRAIN_PASSAGES", 20)
    quality_mil.train(frame, labels)
    assert 0 < sum(seen[1]) <= 20


def test_scores_as_written_out(spark):
    """A document's score, passage by passage in plain Python."""
    table = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    model = quality_mil.train(table, spark.read.parquet("/root/testdata/sf0.001/labels.parquet"))
    p = model.p
    rows = table.limit(20).collect()
    got = {r.doc_id: r.score for r in quality_mil.score_documents(table.where(F.col("doc_id").isin([r.doc_id for r in rows])), model, ["doc_id"]).collect()}
    for r in rows:
        words, weights, total = (r.text or "").encode(), [], np.zeros(quality_mil.ENCODED)
        x, _ = quality_mil.passages([words])
        for passage in x:
            h = np.tanh(sum((passage[i] - p["mean"][i]) / p["scale"][i] * p["W"][i] for i in range(len(passage))) + p["b"])
            gate = 1 / (1 + np.exp(-(h @ p["U"])))
            weights.append(math.exp(float(sum(np.tanh(h @ p["V"]) * gate * p["w"]))))
            total += weights[-1] * h
        z = float(total / sum(weights) @ p["c"][:-1] + p["c"][-1])
        assert got[r.doc_id] == pytest.approx(1 / (1 + math.exp(-z)), abs=1e-6)


# --- languages


def test_language_as_written_out(spark):
    """Likelihood, declared language, suffix and host with its domain, in plain Python."""
    rows = [(k, t, lang) for k, (t, lang) in enumerate([("the old house and the sea", "en"), ("das alte haus und das meer", "de"), ("la vieja casa y el mar", "es")] * 4)]
    model = language_id.train(docs(spark, rows).select("doc_id", "text", F.col("source").alias("lang")), "text", "lang")
    counts = {x: collections.Counter() for x in model.languages}
    for _, t, lang in rows:
        counts[lang].update(language_id.cells([t.encode()])[0].tolist())
    n = 1 << language_id.CELL_BITS
    for k, lang in enumerate(model.languages):
        total = sum(counts[lang].values())
        assert model.table[k][0] == pytest.approx(math.log((counts[lang][0] + language_id.CELL_PRIOR) / (total + language_id.CELL_PRIOR * n)))
    pages = [(1, "http://a.x.de/", "<html lang=de>das meer und das</html>"), (2, "http://a.x.de/2", "<html lang=en>haus</html>"), (3, "http://b.x.de/", "<html>house</html>"), (4, "http://c.com/", "<html lang=en>the sea and</html>"), (5, "http://c.com/", "<html>1</html>"), (6, None, "mar")]
    frame = spark.createDataFrame([(*r, "x") for r in pages], "page_id long, url string, html string, lang string")
    got = {r.page_id: r for r in language_id.identify(frame, model, "page_id", "html", url="url", markup=True).collect()}

    names = [*model.languages, "und"]
    plain = {1: "das meer und das", 2: "haus", 3: "house", 4: "the sea and", 5: "1", 6: "mar"}
    host = {i: (u or "").partition("://")[2].partition("/")[0] for i, u, _ in pages}
    domain = {i: ".".join(h.split(".")[-2:]) for i, h in host.items()}
    suffix = {i: h.rpartition(".")[2] if "." in h else "" for i, h in host.items()}
    said = {1: "de", 2: "en", 4: "en"}
    first = [(1 - language_id.UND_PRIOR) / 3] * 3 + [language_id.UND_PRIOR]
    nats, own = {}, {}
    for i, t in plain.items():
        logs = [sum(row[c] for c in language_id.cells([f" {t} ".encode()])[0]) for row in model.table]
        raw = np.array([(x - logs[-1]) * language_id.WEIGHT for x in logs])
        nats[i] = raw * min(1.0, language_id.MOST_NATS / max(language_id.MOST_NATS, np.abs(raw).max()))
        p = np.exp(nats[i] + np.log(first))
        own[i] = p / p.sum()
    add = lambda keep: sum((own[i] for i in own if keep(i)), np.zeros(4))
    share = lambda v, total: np.log((v + language_id.TABLE_PRIOR * v.sum() / max(total.sum(), 1e-9)) / (total + language_id.TABLE_PRIOR))
    for i in plain:
        s = language_id.STRENGTH
        prior = (add(lambda j: True) + s * np.array(first)) / (add(lambda j: True).sum() + s)
        for by in (domain, host):
            others = np.maximum(add(lambda j: by[j] == by[i]) - own[i], 0)
            prior = (others + s * prior) / (others.sum() + s)
        logs = nats[i] + np.log(prior)
        if i in said:
            logs = logs + share(add(lambda j: said.get(j) == said[i]), add(lambda j: j in said))
        if suffix[i]:
            logs = logs + share(add(lambda j: suffix[j] == suffix[i]), add(lambda j: suffix[j] != ""))
        p = np.exp(logs - logs.max())
        p /= p.sum()
        assert got[i].lang == names[int(p.argmax())] and got[i].posterior == pytest.approx(p.max(), abs=1e-9), i


def test_more_languages_share_the_cells(spark, monkeypatch):
    monkeypatch.setattr(language_id, "WIDE_LANGUAGES", 2)
    rows = [(k, chr(0x3B1 + k % 9) * 3 + " words", f"l{k % 9}") for k in range(90)]
    model = language_id.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"), "text", "lang")
    assert len(model.languages) == 9 and model.table.shape == (10, 1 << (language_id.CELL_BITS - 3))
    assert language_id.identify(docs(spark, [(1, chr(0x3B1 + 4) * 3, None)]), model, "doc_id", "text").first().text_lang == "l4"


# --- vectors


def test_vectors_of_other_lengths_and_sizes(spark):
    rows = [(k, rng.normal(0, 1, 4).tolist()) for k in range(50)] + [(100, [1.0]), (120, [1.0] * 5)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = additive_ann.nearest_neighbours(frame).collect()
    assert {r.query_id for r in got} == {0, 20, 40} and {r.vec_id for r in got} <= set(range(50))
    large = frame.select("vec_id", F.transform("embedding", lambda v: v * 1e200).alias("embedding"))
    again = additive_ann.nearest_neighbours(large).collect()
    assert {(r.query_id, r.vec_id) for r in again if r["rank"] == 1 or True} and len(again) == len(got)
    small = frame.select("vec_id", F.transform("embedding", lambda v: v * 1e-30).alias("embedding"))
    key = lambda rows: sorted((r.query_id, r["rank"], r.vec_id) for r in rows)
    assert key(additive_ann.nearest_neighbours(small).collect()) == key(got)


def test_recall_where_few_rows_are_reranked(spark):
    """50,000 rows, of which 3.1 % are compared exactly with a query."""
    centres = rng.normal(0, 1, (300, 32))
    x = (centres[rng.integers(0, 300, 50_000)] + rng.normal(0, 0.5, (50_000, 32))).astype(np.float32)
    frame = spark.createDataFrame([(k, v) for k, v in enumerate(x.tolist())], "vec_id long, embedding array<float>").repartition(4)
    got = collections.defaultdict(set)
    for r in additive_ann.nearest_neighbours(frame, every=500).collect():
        got[r.query_id].add(r.vec_id)
    assert additive_ann.DEPTH / additive_ann.BLOCK < 0.04 and len(got) == 100
    hits = 0
    for q, found in got.items():
        s = x.astype(float) @ x[q].astype(float)
        s[q] = -np.inf
        hits += len(found & set(np.lexsort((np.arange(len(s)), -s))[:20].tolist()))
    assert hits / 2000 >= 0.9


# --- mixture


@pytest.mark.parametrize("group, sent", [(1024, 200_000), (4, 0)])
def test_words_taken_of_each_document(spark, monkeypatch, group, sent):
    """By hand from the plan's slots; with sources drawn by groups, and joined."""
    monkeypatch.setattr(mixing, "SOURCE_GROUP", group)
    monkeypatch.setattr(mixing, "MOST_SENT", sent)
    rows = [(k, " ".join(["w"] * int(n)), f"s{k % 11}") for k, n in enumerate(rng.integers(0, 700, 90))] + [(None, "w " * 300, None), (3, "w " * 900, "s3"), (3, "w " * 900, "s3")]
    m = mixing.mix(docs(spark, rows))
    got = mixing.taken_by_document(m).collect()
    uses = collections.Counter((r.source_id, r.block) for r in m.slots.collect())
    slots = {r.source_id: r.slots for r in m.sources.collect()}
    for s, n in slots.items():
        assert sum(c for (x, _), c in uses.items() if x == s) == n
    want = []
    for r in m.documents.collect():
        words = sum(uses[r.source_id, at // m.block_words] for at in range(r.start, r.start + r.size))
        want.append((r.doc_id is None, r.doc_id or 0, r.size, words))
    assert sorted(want) == sorted((r.doc_id is None, r.doc_id or 0, r.size, r.taken) for r in got) and len(got) == len(rows)
    assert sum(r.size for r in got) == sum(len(WORD.findall(t)) for _, t, _ in rows)


# --- archives


def test_archives_say_what_they_are(spark):
    rows = [(1, "http://a/b%20c", "<p>same</p>", "x"), (2, "http://a/d e", "<p>same</p>", "x"), (3, None, "<p>same</p>", "x")]
    archives = arc_converter.pages_to_warc(spark.createDataFrame(rows, "page_id long, url string, html string, host string").coalesce(1)).collect()
    records = [w for a in archives for w in arc_converter.read_warc(a.content)]
    assert [w.headers["WARC-Type"] for w in records] == ["warcinfo", "response", "revisit", "revisit"]
    assert records[0].headers["WARC-Filename"] == archives[0].name and b"format: WARC" in records[0].block
    first = records[1].headers
    assert first["WARC-Target-URI"] == "http://a/b%20c" and records[2].headers["WARC-Target-URI"] == "http://a/d%20e"
    for w in records[2:]:
        assert w.headers["WARC-Refers-To"] == first["WARC-Record-ID"] and w.headers["WARC-Refers-To-Target-URI"] == first["WARC-Target-URI"] and w.headers["WARC-Refers-To-Date"] == first["WARC-Date"]
    data = arc_converter.write_arc([arc_converter.ArcRecord("http://x/", "0.0.0.0", "2001", "text/html", b"HTTP/1.1 200 OK\r\n\r\nhi")], "t.arc", 2)
    made = [arc_converter.convert(r) for r in arc_converter.read_arc(data, filedesc=True)]
    assert [w.headers["WARC-Type"] for w in made] == ["warcinfo", "response"] and made[0].headers["WARC-Filename"] == "t.arc" and b"description: 2 0 converter" in made[0].block


# --- stages


def test_stages_take_odd_rows(spark):
    """Null keys and texts, repeated rows, white space and a very long text, in the last two stages."""
    import corpus_pipeline

    long = "word " * 200_000
    rows = [(1, "a few words here", "en", "s", 1)] * 3 + [(None, "nobody's words", None, None, None), (2, None, "en", "s", 0), (3, "", "en", None, 0), (4, " \t\n", "en", "s", 3), (5, long, "en", "t", 5), (1, "other words of one", "en", "t", 1)]
    frame = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, lang string, source string, n_chars long, extra int")
    mixed = corpus_pipeline.mixture(spark, frame, "")
    assert mixed.columns == corpus_pipeline.COLUMNS
    out = mixed.collect()
    sizes = collections.Counter()
    for r in rows:
        sizes[r[0]] += len(WORD.findall(r[1] or ""))
    taken = collections.Counter()
    for r in out:
        taken[r.doc_id] += len(WORD.findall(r.text))
        assert r.n_chars == len(r.text)
    assert taken[5] > 0 and all(taken[k] <= 2 * sizes[k] for k in taken) and not {2, 3, 4} & taken.keys()
    packed = corpus_pipeline.packing(spark, frame, "").collect()
    whole = collections.Counter()
    for r in packed:
        whole[r.doc_id] += r.length
    assert whole[2] == whole[3] == 1 and whole[None] > 1 and whole[5] > 100_000 and sum(r.start == 0 for r in packed) == len(rows)
    for stage in (corpus_pipeline.mixture, corpus_pipeline.packing):
        assert stage(spark, frame.limit(0), "").count() == 0
    assert zlib.crc32(np.array([1], "<u4").tobytes()) in {r.ids_crc32 for r in packed if r.doc_id == 2}
