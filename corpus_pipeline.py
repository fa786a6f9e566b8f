"""A corpus from raw documents to packed sequences: quality, language, near duplicates, mixture, packing.

Each stage takes (spark, docs, sf_dir), docs with the columns of the table documents, and works on all rows that its
predecessor kept. All stages but the last return these columns again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vertex_engine.llm import language_id, mixing, partition_join, quality_mil, sos_packing
from vertex_engine.llm.common import materialise, small_batches, table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Keys of rows to drop are broadcast up to this number, and joined beyond it.
MOST_BROADCAST = 2_000_000


def _keyed(docs: DataFrame, *by: str) -> tuple[DataFrame, bool]:
    """documents' columns, and a key of their own for rows that differ in doc_id or the columns ``by``: doc_id, or beyond all of them where its other rows have that. Also whether a key repeats."""
    mark = F.xxhash64(*by)
    rows = docs.select(*COLUMNS, F.coalesce(F.col("doc_id").cast("long"), mark % (1 << 61) - (1 << 61)).alias("_key"))
    several = rows.groupBy("_key").agg(F.min(mark).alias("_first"), F.max(mark).alias("_last"), F.count("*").alias("n")).where("n > 1")
    several = materialise(several.select("_key", "_first", "_last"), "repeated-keys")
    n = several.count()
    if not n:
        return rows, False
    several = several.where("_first <> _last").drop("_last")
    other = F.lit(1 << 62) + F.pmod(F.xxhash64("_key", *by), F.lit(1 << 61))
    return rows.join(F.broadcast(several) if n <= MOST_BROADCAST else several, "_key", "left").select(*COLUMNS, F.when(mark != F.col("_first"), other).otherwise(F.col("_key")).alias("_key")), True


def _without(docs: DataFrame, keys: DataFrame, column: str) -> DataFrame:
    """docs but the rows whose column is among keys."""
    keys = materialise(keys.distinct(), "dropped")
    return docs.join(F.broadcast(keys) if keys.count() <= MOST_BROADCAST else keys, column, "left_anti")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps what the classifier doesn't reject; it learns from the labelled documents."""
    small_batches(spark)
    model = quality_mil.train(docs, table(spark, sf_dir, "labels"))
    return quality_mil.score_documents(docs, model, COLUMNS).where("predicted = 1").select(*COLUMNS)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents in a language that the labels of documents know; all, where there are no labels."""
    small_batches(spark)
    model = language_id.train(docs, "text", "lang")
    if not model.languages:
        return docs.select(*COLUMNS)
    rows = docs.select(*COLUMNS, F.xxhash64("doc_id", "text").alias("_row"))
    found = language_id.identify(rows, model, "_row", "text", group="source")
    return _without(rows, found.where(~F.col("accepted")).select("_row"), "_row").select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents keeps the one with the smallest key; of rows that are equal in key and text, one."""
    small_batches(spark)
    rows, _ = _keyed(docs, "text")
    linked = materialise(partition_join.link_documents(rows, "_key", "text"), "linked")
    first = linked.where("_key = component_id").groupBy("_key").agg(F.count("*").alias("n"))
    rest = linked.where("_key <> component_id").select("_key")
    kept = _without(rows, rest, "_key")
    twice = materialise(first.where("n > 1").select("_key"), "repeated")
    if twice.isEmpty():
        return kept.select(*COLUMNS)
    return kept.join(twice, "_key", "left_anti").select(*COLUMNS).unionByName(kept.join(twice, "_key", "left_semi").dropDuplicates(["_key"]).select(*COLUMNS))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document's text becomes the words that the mixture takes of it: first those of a first pass, then those taken twice. Others go. Rows that are equal in all columns become one row, with the words taken of any of them."""
    rows, repeats = _keyed(docs, *COLUMNS[1:])
    m = mixing.mix(rows, key="_key")
    rows = rows.dropDuplicates(["_key"]) if repeats else rows
    pieces = mixing.taken_pieces(m).where("uses > 0").groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("first", "words", "uses"))).alias("pieces"))
    words = F.regexp_extract_all(F.col("text"), F.lit(r"[\x20\x09-\x0D]*[^\x20\x09-\x0D]+"), F.lit(0))

    def taken(times: int):
        some = F.filter("pieces", lambda p: p["uses"] >= times)
        return F.array_join(F.flatten(F.transform(some, lambda p: F.slice(F.col("words"), (p["first"] + 1).cast("int"), p["words"].cast("int")))), "")

    out = rows.join(pieces.withColumnRenamed("doc_id", "_key"), "_key").withColumn("words", words)
    text = F.trim(F.concat_ws("\n", taken(1), *(F.nullif(taken(k), F.lit("")) for k in range(2, int(mixing.MOST_REPEATS) + 1))))
    return out.select("doc_id", text.alias("text"), "lang", "source").withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return sos_packing.pack_documents(docs)


STAGES = [("quality", quality), ("language", language), ("near_duplicates", near_duplicates), ("mixture", mixture), ("packing", packing)]

#: Trained models and packing are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
