"""The other operators: round trips, brute force and held-out accuracy on small tables."""

import base64
import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from vertex_engine.llm import additive_ann, arc_converter, language_id, quality_mil, sos_packing, url_filter, wrapper_extract
from vertex_engine.llm.common import in_chunks, pieces, table

from .helpers import docs

SF = "/root/testdata/sf0.001"
rng = np.random.default_rng(3)


def pages(spark, rows):
    return spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, html string, host string")


# --- archives


def test_arc_versions_and_warc_round_trip(spark):
    rows = [(1, "http://a/ b?x=%20", "<p>é</p>"), (4, None, None), (2, "http://a/2", "<p>é</p>"), (None, "http://n/", "<p>é</p>"), (3, "http://b/", ""), (3, "http://b/", ""), (7, "dns:x", "y" * 300_000)]
    for version in (1, 2):
        archives = arc_converter.pages_to_warc(pages(spark, rows), version=version, archive_bytes=1000)
        got = sorted((r.key or -1, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to or -1) for r in arc_converter.read_records(archives).collect())
        want = []
        for key, _, html in rows:
            data = (html or "").encode()
            first = min(k for k, _, h in rows if k is not None and (h or "").encode() == data)
            kind = "response" if key == first else "revisit"
            want.append((key or -1, len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), kind, first if kind == "revisit" else -1))
        assert got == sorted(want)
    assert arc_converter.read_records(arc_converter.pages_to_warc(pages(spark, rows).limit(0))).count() == 0
    assert {r.record_type for r in arc_converter.read_records(arc_converter.pages_to_warc(pages(spark, rows), least=100)).collect()} == {"response"}


def test_arc_parsing():
    records = [arc_converter.ArcRecord("http://x/a b", "1.2.3.4", "20010203040506", "text/html", b"HTTP/1.0 200 OK\r\nA: b\r\n\r\nbody\nwith lines"), arc_converter.ArcRecord("dns:x", "0.0.0.0", "2001", "text/dns", b"1.2.3.4")]
    for version in (1, 2):
        data = arc_converter.write_arc(records, "t.arc", version)
        got = list(arc_converter.read_arc(data))
        assert [r.body for r in got] == [r.body for r in records] and got[0].url == "http://x/a%20b"
        w = [arc_converter.convert(r) for r in got]
        assert [x.headers["WARC-Type"] for x in w] == ["response", "resource"]
        assert [x.headers["WARC-Date"] for x in w] == ["2001-02-03T04:05:06Z", "2001-01-01T00:00:00Z"]
        assert [r.block for r in arc_converter.read_warc(b"".join(arc_converter.gzip_member(x.encode()) for x in w))] == [r.body for r in records]
        assert [r.block for r in arc_converter.read_warc(b"".join(x.encode() for x in w))] == [r.body for r in records]
        assert "WARC-Truncated" in arc_converter.convert(list(arc_converter.read_arc(data[:-4]))[-1]).headers
    with pytest.raises(ValueError):
        list(arc_converter.read_arc(b"http://x/ 1\nbody"))


def test_arc_files(spark, tmp_path):
    data = arc_converter.write_arc([arc_converter.ArcRecord("http://x/", "0.0.0.0", "2001", "text/html", b"HTTP/1.1 200 OK\r\n\r\nhi")], "t.arc", 1)
    (tmp_path / "t.arc").write_bytes(data)
    (row,) = arc_converter.read_records(arc_converter.read_arc_files(spark, str(tmp_path))).collect()
    assert (row.payload_bytes, row.record_type) == (2, "response")


# --- URLs


def test_url_rules(spark):
    rules = [url_filter.UrlRule.parse(t, v) for t, v in [("org/", "allow"), ("example.org/es/", "block"), ("example.org/en/1", "block"), ("com/de/", "block"), ("com/de/ok", "allow"), ("b.c/", "allow"), ("b.c/", "block"), ("x", "block")]]
    urls = ["https://www.Example.ORG/es/1?x#y", "http://example.org/en/12", "http://notexample.org/es/", "ftp://a.com/de/ok/1", "http://a.com/de", "http://com/de/", "http://a.b.c/", None, "", "no scheme", "http://x?q=/", "http://x://y/z", "http://org", "http://a.b.c"]
    want = ["example.org/es/", "example.org/en/1", "org/", "com/de/ok", None, "com/de/", "b.c/", None, None, None, "x", None, None, None]
    verdicts = ["block", "block", "allow", "allow", "allow", "block", "block", "allow", "allow", "allow", "block", "allow", "allow", "allow"]
    frame = pages(spark, [(k, u, None) for k, u in enumerate(urls)])
    for most in (32 << 20, 200):  # one block of rules, and several
        got = {r.page_id: (r.rule, r.verdict) for r in url_filter.judge_urls(frame, rules, "page_id", max_index_bytes=most).collect()}
        assert got == {k: (r, v) for k, (r, v) in enumerate(zip(want, verdicts, strict=True))}
    first = url_filter.judge_urls(frame, [], "page_id").where("page_id = 0").first()
    assert (first.host, first.path, first.rule, first.verdict) == ("www.example.org", "/es/1", None, "allow")


def test_digests_that_collide():
    words = [f"w{k}".encode() for k in range(100)]
    same = lambda s: len(s)
    array = url_filter.DigestArray.mapped(url_filter.DigestArray.pack(words, list(range(100)), same))
    assert array.find([*words, b"zz"], same).tolist() == [*range(100), -1]


# --- language and quality


def test_language(spark):
    table = spark.read.parquet(f"{SF}/documents.parquet")
    model = language_id.train(table.where("doc_id % 2 = 0"), "text", "lang")
    got = language_id.identify(table.where("doc_id % 2 = 1"), model, "doc_id", "text", group="source").join(table.select("doc_id", F.col("lang").alias("truth")), "doc_id")
    assert got.where("lang <> truth").count() <= 2 and got.where("accepted").count() >= got.count() - 1
    odd = docs(spark, [(1, None, None), (2, "", "s"), (3, "12345 !!!", "s"), (3, "the and of with " * 50_000, "s"), (None, "der und die nicht mit von das ist", None)])
    rows = language_id.identify(odd, model, "doc_id", "text", group="source").collect()
    assert len(rows) == 5 and {r.lang for r in rows if r.doc_id == 3} >= {"en"} and [r.lang for r in rows if r.doc_id is None] == ["de"]
    assert language_id.identify(odd.limit(0), model, "doc_id", "text").count() == 0


def test_every_language_is_learned(spark):
    """Rare ones among many rows too, and copies of one text don't come into the sample together."""
    rows = [(k, "the and of with that" if k % 3 else f"one two three {k}", "en") for k in range(6000)] + [(9000 + k, f"{chr(0x3B1 + k % 20) * 4} rare words {k}", f"r{k % 20}") for k in range(40)]
    rows += [(None, "only copies", "copies")] * 500
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(4)
    model = language_id.train(frame, "text", "lang", most=100)
    assert model.languages == sorted({r[2] for r in rows})
    one = docs(spark, [(1, f"{chr(0x3B1 + 3) * 4} rare words", None)])
    assert language_id.identify(one, model, "doc_id", "text").first().text_lang == "r3"


def test_evidence_is_fused(spark):
    """A text that says little takes its language from markup, suffix and host; one that says much keeps its own."""
    table = spark.read.parquet(f"{SF}/documents.parquet")
    model = language_id.train(table, "text", "lang")
    german = [r.text for r in table.where("lang = 'de'").limit(8).collect()]
    english = [r.text for r in table.where("lang = 'en'").limit(8).collect()]
    rows = [(k, f"http://h{k % 2}.x.de/", f"<html lang='de'><body>{t}</body></html>") for k, t in enumerate(german)]
    rows += [(20 + k, f"http://h{k % 2}.x.com/", f'<html lang="en-GB"><p>{t}</p></html>') for k, t in enumerate(english)]
    rows += [(50, "http://h0.x.de/", "<html lang=de>1 2</html>"), (51, "http://h0.x.com/", "<html>1 2</html>"), (52, "http://h0.x.de/", f"<html lang=de>{english[0]}</html>")]
    got = {r.page_id: r for r in language_id.identify(pages(spark, rows), model, "page_id", "html", url="url", markup=True).collect()}
    assert (got[50].lang, got[51].lang, got[52].lang) == ("de", "en", "en") and got[50].declared == "de" and got[51].declared is None


def test_quality(spark):
    table, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = quality_mil.train(table, labels)
    got = quality_mil.score_documents(table, model, ["doc_id"]).join(labels, "doc_id").withColumn("held", quality_mil.held_out(F.col("doc_id"))).collect()
    assert all((zlib.crc32(str(r.doc_id).encode()) % 5 == 0) == r.held for r in got)
    held = [r for r in got if r.held]
    assert sum(r.predicted == r.quality for r in held) / len(held) > 0.95
    odd = docs(spark, [(1, None, None), (2, "", None), (2, "", None), (None, "word " * 300_000, None)])
    scores = quality_mil.score_documents(odd, model, ["doc_id"]).collect()
    assert len(scores) == 4 and all(0 <= r.score <= 1 for r in scores) and len({r.score for r in scores if r.doc_id is not None}) == 1
    assert quality_mil.score_documents(odd.limit(0), model, ["doc_id"]).count() == 0
    nobody = quality_mil.train(odd.limit(0), labels.limit(0))
    assert quality_mil.score_documents(odd, nobody, ["doc_id"]).count() == 4


def test_gradients():
    """Against differences."""
    x = rng.normal(0, 1, (9, quality_mil.FEATURES))
    rows, y = np.array([0, 0, 0, 1, 1, 2, 2, 2, 2]), np.array([1.0, 0.0, 1.0])
    m = quality_mil.AttentionModel.start(np.zeros(quality_mil.FEATURES), np.ones(quality_mil.FEATURES))
    m.p["c"] = rng.normal(0, 1, len(m.p["c"]))

    def loss():
        s = m.score(*m.fold(x, rows, 3))
        return -np.mean(y * np.log(s) + (1 - y) * np.log(1 - s))

    for k, g in m.gradients(x, rows, y).items():
        at = tuple(rng.integers(0, n) for n in m.p[k].shape)
        m.p[k][at] += 1e-5
        up = loss()
        m.p[k][at] -= 2e-5
        down = loss()
        m.p[k][at] += 1e-5
        assert g[at] == pytest.approx((up - down) / 2e-5, abs=1e-6)


def test_chunks_keep_everything():
    texts = [b"", b"ab cd" * 1000, b"x" * 5000, b"tail"]
    back = [b"".join(p for c in in_chunks(texts, 700) for r, p in c if r == k) for k in range(4)]
    assert back == texts and all(len(p) <= 1400 for p in pieces(texts[1], 700))


# --- vectors


def brute(x, ids, q, k):
    s = (x * x[q]).sum(1)
    order = [i for i in np.lexsort((ids, -s)) if ids[i] != ids[q]][:k]
    return [int(ids[i]) for i in order]


def test_neighbours(spark):
    table = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet")
    got = additive_ann.nearest_neighbours(table).collect()
    rows = table.toPandas()
    x, ids = np.stack(rows.embedding).astype(float), rows.vec_id.to_numpy()
    found: dict = {}
    for r in sorted(got, key=lambda r: (r.query_id, r["rank"])):
        found.setdefault(r.query_id, []).append(r.vec_id)
    want = {int(i): brute(x, ids, k, 20) for k, i in enumerate(ids) if i % 20 == 0}
    assert found.keys() == want.keys()
    assert np.mean([len(set(found[i]) & set(want[i])) / 20 for i in want]) >= 0.9


def test_vectors_that_take_no_part(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, None), (3, [0.0, 0.0]), (4, [nan, 1.0]), (5, [inf, 0.0]), (6, [None, 1.0]), (7, [0.5, 0.5]), (20, [0.0, 1.0]), (None, [1.0, 1.0]), (40, [])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = sorted(map(tuple, additive_ann.nearest_neighbours(frame).collect()))
    assert got == [(0, 1, 1, 1.0), (0, 2, 7, 0.5), (0, 3, 20, 0.0), (20, 1, 7, 0.5), (20, 2, 0, 0.0), (20, 3, 1, 0.0)]
    assert additive_ann.nearest_neighbours(frame.limit(0)).count() == 0


def test_many_equal_vectors(spark):
    """More than the depth, of which the smallest ids are wanted."""
    rows = [(int(k), [1.0, 2.0, 3.0]) for k in rng.permutation(600)]
    got = additive_ann.nearest_neighbours(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).where("query_id = 0").orderBy("rank").collect()
    assert [r.vec_id for r in got] == list(range(1, 21))


# --- packing


def test_packing(spark):
    from vertex_engine import _tokenizer_assets
    from tokenizers import Tokenizer

    slow = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = [(k, " ".join(f"word{i}é" for i in rng.integers(0, 999, int(n))), None) for k, n in enumerate(rng.integers(0, 400, 150))] + [(900, None, None), (901, "", None), (3, "again", None), (902, "z " * 20_000, None), (None, "nobody's", None)]
    got = sos_packing.pack_documents(docs(spark, rows).repartition(3)).collect()
    want = sorted((i if i is not None else -1, zlib.crc32(np.array([*slow.encode(t or "", add_special_tokens=False).ids, 1], "<u4").tobytes())) for i, t, _ in rows)
    ids = {(-1 if i is None else i, len(x := [*slow.encode(t or "", add_special_tokens=False).ids, 1])): x for i, t, _ in rows}
    docs_seen, sequences = {}, {}
    for r in got:
        docs_seen.setdefault((-1 if r.doc_id is None else r.doc_id, r.doc_tokens), []).append((r.start, r.length, r.ids_crc32))
        sequences.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert len(docs_seen) == len(want) and docs_seen.keys() == ids.keys()
    for k, parts in docs_seen.items():
        at = 0
        for start, n, crc in sorted(parts):
            assert start == at and crc == zlib.crc32(np.array(ids[k][start : start + n], "<u4").tobytes())
            at += n
        assert at == k[1]
    short = 0
    for parts in sequences.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= 2048
        short += at < 2048
    assert short <= 3  # one for each partition
    assert sos_packing.pack_documents(docs(spark, rows).limit(0)).count() == 0


def test_ids_are_those_of_the_json_tokenizer():
    """Also of texts with an added token, of rare scripts and of white space."""
    from vertex_engine import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    slow, encode = Tokenizer.from_file(path), sos_packing.encoder(path, _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    assert encode("a <|endoftext|> b").tolist() == [64, 220, 50256, 275]
    texts = ["<|endoftext|>", "<|endoftext|><|endoftext|>x", "x\n<|endoftext|>\n", "<|endoftext|", "<|ENDOFTEXT|>", "", "\x00", "\ufeffbom", "e\u0301 \u00e9", "a  \t\r\n\x0b\x0c b  ", "\u00a0\u2003 \u3000x\u200b\u2028y\u0085 z", "it's IT'S \u017f's x'\u017f", "\u0661\u0662 \u00bd\u2167 9\u0663"]
    texts += ["".join(map(chr, range(at, at + 24))) + " " + " ".join(map(chr, range(at, at + 24))) for at in (*range(0x80, 0xD7F0, 97), *range(0xE000, 0x1FFF0, 197), *range(0x20000, 0x10FF00, 9973))]
    for t in texts:
        assert encode(t).tolist() == slow.encode(t, add_special_tokens=False).ids, ascii(t)


def test_placement_minimises_the_sum_of_squares():
    levels = sos_packing.SumOfSquares(10)
    counts = dict.fromkeys(range(1, 10), 0)
    for n in rng.integers(1, 10, 300).tolist():
        best = {}
        for h in (0, *(h for h in counts if counts[h] and h + n <= 10)):
            after = dict(counts)
            if h:
                after[h] -= 1
            if h + n < 10:
                after[h + n] += 1
            best[h] = sum(c * c for c in after.values())
        full = levels.place((0, 0, [0] * n))
        counts = {h: int(levels.count[h]) for h in counts}
        assert sum(c * c for c in counts.values()) == min(best.values())
        assert full is None or sum(len(p[2]) for p in full) == 10


# --- pages

PAGE = "<html><head><title>t</title><script>if (a < b) '</p>'</script></head><body><nav><ul>{menu}</ul></nav><div class='ad'>buy</div>{main}<div id=comments><p>nice</p></div><footer>&copy; me</footer></body></html>"


def test_extraction(spark):
    li = "".join(f"<li><a href=/{k}>m{k}</a></li>" for k in range(5))
    article = "<article><header><h1>A &amp; B</h1><span>by me</span></header><p>one<br>two <b>three</p><p>four<aside>x</aside><form><input>f</form></article>"
    plain = "<div class=content><h2>T</h2><p>para {k} is long enough to be text</p><p>second {k}</p></div>"
    rows = [(1, "http://a/1", PAGE.format(menu=li, main=article)), (2, "http://a/2", PAGE.format(menu=li, main="<main><p>x&nbsp;y&#33;</p></main>")), (3, "http://a/3", None), (4, None, ""), (5, None, "just text &lt; tags"), (6, "http://c/", PAGE.format(menu=li, main=article)[:-60])]
    rows += [(10 + k, "http://b/", PAGE.format(menu=li, main=plain.format(k=k))) for k in range(4)] + [(10, "http://b/", "<p>" + "w " * 100_000)]
    got = {}
    for r in wrapper_extract.extract_pages(pages(spark, rows)).collect():
        assert r.n_chars == len(r.text)
        got.setdefault(r.page_id, []).append(r.text)
    assert got[1] == got[6] == ["A & B\n\none two three\n\nfour"]
    assert got[2] == ["x y!"] and got[3] == got[4] == [""] and got[5] == ["just text < tags"]
    assert got[11] == ["T\n\npara 1 is long enough to be text\n\nsecond 1"] and len(got[10]) == 2
    assert wrapper_extract.extract_pages(pages(spark, rows).limit(0)).count() == 0


def test_wrapper():
    a = wrapper_extract.wrapper_of(wrapper_extract.parse("<ul><li>x<li>y</ul><p>c</p><i>d</i>"))
    b = wrapper_extract.wrapper_of(wrapper_extract.parse("<ul><li>x</ul><hr><p>c</p>"))
    m = wrapper_extract.merge(a, b)
    assert m.pages == 2 and [c.key for c in m.children] == ["ul", "hr", "p"] and [c.pages for c in m.children] == [2, 1, 2]
    assert m.children[0].children[0].repeated and "(<hr></hr>)?" in m.expression() and "</li>)+" in m.expression()
    pairs = wrapper_extract.wrapper_of(wrapper_extract.parse("<dl>" + "<dt>k<dd>v" * 4 + "</dl>"))
    assert pairs.children[0].children[0].key == "()" and pairs.children[0].children[0].repeated


def test_queries_in_blocks(spark):
    """Many small blocks of queries give what one block gives."""
    rows = [(k, rng.normal(0, 1, 8).tolist()) for k in range(60)]
    frame = spark.createDataFrame(rows, "id long, vector array<double>")
    x = np.array([r[1] for r in rows], np.float32)
    model = additive_ann.AdditiveQuantiser.fit(x, books=3, words=16, rounds=1)
    index = additive_ann.build_index(frame, model, block=25)
    one, many = (sorted(map(tuple, additive_ann.search(index, frame.where("id < 20"), model, k=5, depth=60, block=b).collect())) for b in (100, 2))
    assert one == many
    want = {i: brute(x.astype(float), np.arange(60), i, 5) for i in range(20)}
    exact = {}
    for q, r, v, _ in sorted(map(tuple, additive_ann.search(index, frame.where("id < 20"), model, k=5, depth=60).collect())):
        exact.setdefault(q, []).append(v)
    assert np.mean([len(set(exact[i]) & set(want[i])) / 5 for i in want]) > 0.95


def test_wrapper_rules_inside_landmarks(spark):
    """On a host of several pages the wrapper chooses the region, and constant texts without telling class names go, also in an article and in a run of equal tags."""
    inside = "<html><body><article class='post-{k}'><p>story {k} with its own words</p><p>more of {k}</p><p>Follow our channel every day</p><div class=x>Printed in Springfield</div></article></body></html>"
    beside = "<html><body><article>About this site</article><div class=story><p>the story {k} is told outside of it</p><p>part two of {k}</p></div></body></html>"
    mixed = "<html><body><main><article class=story><p>tale {k} is longer than what it teases</p><p>end of {k}, with words enough to be most of the page</p></article><article class=teaser><a href=/x>t{k}</a></article></main></body></html>"
    rows = [(100 * h + k, f"http://h{h}/{k}", page.format(k=k)) for h, page in enumerate((inside, beside, mixed)) for k in range(4)]
    rows += [(900 + k, "http://copies/", inside.format(k=0)) for k in range(3)] + [(990, "http://one/", inside.format(k=0))]
    want = {}
    for k in range(4):
        want |= {k: f"story {k} with its own words\n\nmore of {k}", 100 + k: f"the story {k} is told outside of it\n\npart two of {k}", 200 + k: f"tale {k} is longer than what it teases\n\nend of {k}, with words enough to be most of the page"}
    whole = "story 0 with its own words\n\nmore of 0\n\nFollow our channel every day\n\nPrinted in Springfield"
    want |= {900: whole, 901: whole, 902: whole, 990: whole}
    assert {r.page_id: r.text for r in wrapper_extract.extract_pages(pages(spark, rows).repartition(3)).collect()} == want


def test_texts_are_compared_whole_and_places_are_not_cut(spark):
    """A standing lead of 200 characters, and a place of more than 1,900 characters; joined as well as broadcast."""
    lead, names = "standing lead " * 20, [f"{'layer' * 20}-{'abcdefghijklmnopqrstuvwxyz'[n]}" for n in range(26)]
    deep = "".join(f"<div class={n}>" for n in names)
    one = "<html><body><div class=box>" + lead + "<br>" + "own words of page {k} " * 3 + "</div><div class=side><p>a {k}</p></div></body></html>"
    two = "<html><body><div class=top><p>Constant notice of the host</p></div>" + deep + "<p>deep text {k} of the page</p></body></html>"
    rows = [(100 * h + k, f"http://h{h}/{k}", page.format(k=k)) for h, page in enumerate((one, two)) for k in range(4)]
    for most in (200_000, 0):
        got = {r.page_id: r.text for r in wrapper_extract.extract_pages(pages(spark, rows), most_hosts=most).collect()}
        for k in range(4):
            assert got[k] == " ".join((lead + f"own words of page {k} " * 3).split()) and got[100 + k] == f"deep text {k} of the page"


def test_pages_without_landmarks_and_classes(spark):
    """The wrapper alone finds the article between menu, advert and footer: landmarks are made divs, classes and ids go."""
    rows = [(r.page_id, r.url, r.html) for r in table(spark, SF, "pages").collect()]
    bare = [(k, u, re.sub(r"<(/?)(article|main)\b", r"<\1div", re.sub(r"""\s(class|id)=("[^"]*"|'[^']*'|[^\s>]+)""", "", h))) for k, u, h in rows]
    assert not any("class=" in h or "<article" in h for _, _, h in bare)
    got, want = ({r.page_id: r.text for r in wrapper_extract.extract_pages(pages(spark, x)).collect()} for x in (bare, rows))
    hosts = Counter(u.split("/")[2].lower() for _, u, _ in rows)
    several = [k for k, u, _ in rows if hosts[u.split("/")[2].lower()] > 1]
    assert len(several) > len(rows) / 2
    assert {k: got[k] for k in several} == {k: want[k] for k in several}


def test_groups_of_any_length_repeat():
    """Five places three times over, and deep nesting, whose texts stay."""
    item = "<h2>t</h2><p>x</p><ul><li>y</ul><div>z</div><pre>w</pre>"
    w = wrapper_extract.wrapper_of(wrapper_extract.parse(item * 3))
    assert [c.key for c in w.children] == ["()"] and w.children[0].repeated and len(w.children[0].children) == 5
    deep = "<div>" * 3000 + "deep words of the page" + "</div>" * 3000
    assert wrapper_extract.extract(f"<html><body>{deep}</body></html>") == "deep words of the page"


def common(a, b):
    """The longest common subsequence's length, by trying all."""
    if not a or not b:
        return 0
    return common(a[1:], b[1:]) + 1 if a[0] == b[0] else max(common(a[1:], b), common(a, b[1:]))


def test_alignment_against_brute_force():
    """As many places match as can; none is lost, and the order of either side stays."""
    r = np.random.default_rng(7)
    for _ in range(200):
        a, b = (["abc"[k] for k in r.integers(0, 3, int(r.integers(0, 8)))] for _ in range(2))
        out = wrapper_extract.align(*([wrapper_extract.Wrapper(k) for k in side] for side in (a, b)))
        assert sum(w.pages == 2 for w in out) == common(tuple(a), tuple(b)) and sum(w.pages for w in out) == len(a) + len(b)
        for side in (a, b):
            it = iter(w.key for w in out)
            assert all(k in it for k in side)
