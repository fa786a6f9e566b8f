"""The queries are registered, and their SQL agrees on a small table."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"


def test_names():
    names = entry.queries()
    for k in range(1, 11):
        assert sum(n.startswith(f"op{k}_") for n in names) == 1
    assert "pipeline" in names and set(entry.oracle_sql()) <= set(names)


@pytest.mark.parametrize("name", ["op2_arc_to_warc", "op8_url_filter"])
def test_sql(spark, name):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM '{SF}/pages.parquet'")
    want = con.sql(entry.oracle_sql()[name])
    got = entry.queries()[name](spark, SF).select(*want.columns).collect()
    key = lambda r: tuple(str(x) for x in r)
    assert sorted(map(tuple, got), key=key) == sorted(want.fetchall(), key=key)


def test_pipeline(spark):
    from corpus_pipeline import STAGES
    from vertex_engine.llm.common import materialise

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = [docs.count()]
    for name, stage in STAGES[:-1]:
        out = materialise(stage(spark, docs, SF), name)
        assert out.columns == docs.columns
        assert out.select("doc_id").distinct().count() == out.count()
        kept.append(out.count())
        docs = out
    assert kept == sorted(kept, reverse=True) and kept[1] > 0.8 * kept[0]
    packed = STAGES[-1][1](spark, docs, SF)
    assert packed.select("doc_id").distinct().count() == docs.count()
    assert STAGES[0][1](spark, docs.limit(0), SF).count() == 0
    empty = docs.limit(0)
    for _, stage in STAGES[1:]:
        assert stage(spark, empty, SF).count() == 0


def test_rows_that_share_a_key(spark):
    """Where texts share a doc_id, each is a document: a copy goes, an unrelated text and its mixture stay."""
    from corpus_pipeline import mixture, near_duplicates

    words = lambda k, n=60: " ".join(f"w{k}x{i}" for i in range(n))
    rows = [(1, words(1)), (2, words(1)), (2, words(2)), (3, words(3)), (3, words(4)), (3, words(4)), (None, words(5)), (None, words(6)), (None, words(6))]
    docs = spark.createDataFrame([(k, t, "en", "web", len(t)) for k, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    kept = near_duplicates(spark, docs, SF)
    want = sorted([(1, words(1)), (2, words(2)), (3, words(3)), (3, words(4)), (-1, words(5)), (-1, words(6))])
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.text) for r in kept.collect()) == want
    for r in mixture(spark, kept, SF).collect():
        assert len({w.split("x")[0] for w in r.text.split()}) == 1
