"""Mixing sources to target weights.

The words of each source are one stream, cut into blocks of fixed length. Output shards are filled with blocks: the
source of each slot is drawn from the target shares, which makes a shard's counts multinomial; a running total then
settles them on the exact number of slots each source is due. A source's slots, counted through the shards, go through
a pseudorandom permutation of its block indexes - a new one for each pass over the source - and blocks are joined by
source and index. All of it is DataFrame expressions, and equal input gives equal output.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, let, materialise, places_in, table

WEIGHTS, SHARE, MOST_REPEATS = (5, 2, 1), 1.5, 2.0
BLOCK_WORDS, SHARD_BLOCKS, SLOTS_PER_TASK, ROUNDS = 128, 4096, 50_000, 24
#: Sources that are drawn from one array; of more sources, groups of so many are drawn first. Sources up to MOST_SENT are broadcast.
SOURCE_GROUP, MOST_SENT = 1024, 200_000


@dataclass
class Mixture:
    #: source_id, source, source_size, target, blocks, slots
    sources: DataFrame
    #: doc_id, source_id, size, start: where the document's words lie in its source's stream
    documents: DataFrame
    #: source_id, block, shard, pass: one row for each slot
    slots: DataFrame
    block_words: int


def unit(*cols: Column) -> Column:
    """A pseudorandom number from 0 up to 1 for equal values of cols."""
    return F.shiftrightunsigned(F.xxhash64(*cols), 11) / F.lit(float(1 << 53))


def permuted(index: Column, n: Column, *key: Column) -> Column:
    """A pseudorandom permutation of 0..n-1 by swap-or-not rounds: a round pairs x with k - x and swaps both or neither."""

    def turn(x: Column, r: Column) -> Column:
        other = F.pmod(F.pmod(F.xxhash64(F.lit("pair"), r, *key), n) - x, n)
        return let(other, lambda y: F.when(F.xxhash64(F.lit("swap"), r, F.greatest(x, y), *key) % 2 == 0, x).otherwise(y))

    return F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), index.cast("long"), turn)


def source_targets(sizes: DataFrame, weights: tuple[float, ...], share: float, most: float) -> DataFrame:
    """Targets by weight, none above ``most`` times the source's size, the excess reshared among the others.

    With sources in order of cap over weight, the first whose cap suffices for its share of what the earlier ones leave
    fixes the level; it and all later ones get the level times their weight.
    """
    by_name, by_cap = Window.orderBy(F.col("source").asc_nulls_last()), Window.orderBy("ratio", "source_id")
    s = sizes.withColumn("source_id", F.row_number().over(by_name) - 1)
    s = s.withColumn("weight", F.element_at(F.lit([float(w) for w in weights]), (F.col("source_id") % len(weights) + 1).cast("int"))).withColumn("cap", most * F.col("source_size"))
    s = s.withColumn("ratio", F.col("cap") / F.col("weight"))
    whole = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    before = F.coalesce(F.sum("cap").over(by_cap.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    rest = F.sum("weight").over(by_cap.rowsBetween(0, Window.unboundedFollowing))
    s = s.withColumn("level", (share * F.sum("source_size").over(whole) - before) / rest)
    s = s.withColumn("fixed", F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "source_id", "level"))).over(whole)["level"])
    return s.select("source_id", "source", "source_size", F.least("cap", F.coalesce(F.col("fixed") * F.col("weight"), F.col("cap"))).alias("target"))


def mix(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, most: float = MOST_REPEATS, block_words: int = BLOCK_WORDS, seed: int = 7) -> Mixture:
    """Plans a mixture of ``share`` times all words.

    Null and empty texts have no words and are never taken. Null is a source of its own, the last. Repeated rows and
    equal or null keys are documents of their own. Sources' sums, a row each, are ordered in one task; the driver sees
    a few totals, and a row for SOURCE_GROUP sources.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(source).cast("string").alias("source"), F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long").alias("size"))
    rows = materialise(rows, "sizes")
    sizes = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n"))
    blocks = F.ceil(F.col("source_size") / block_words)
    slots = F.when(blocks > 0, F.least(F.floor(F.lit(most) * blocks), F.round(F.col("target") * blocks / F.col("source_size")))).otherwise(0).cast("long")
    sources = source_targets(sizes.select("source", "source_size"), weights, share, most).select("*", blocks.cast("long").alias("blocks"), slots.alias("slots"))
    in_order = Window.orderBy("source_id").rowsBetween(Window.unboundedPreceding, 0)
    sources = materialise(sources.withColumn("group", F.floor(F.col("source_id") / SOURCE_GROUP)).withColumn("upto", F.sum("slots").over(in_order)), "sources")
    groups = sources.groupBy("group").agg(F.min("source_id").alias("first"), F.sort_array(F.collect_list("upto")).alias("uptos"), F.max("upto").alias("last"), F.count("*").alias("members"))
    ends = [(r["last"], r["members"]) for r in groups.select("group", "last", "members").orderBy("group").collect()]
    n_sources, n = sum(m for _, m in ends), ends[-1][0] if ends else 0
    sent = (lambda df: F.broadcast(df)) if n_sources <= MOST_SENT else (lambda df: df)

    # Where each document lies in its source: running sums within parts of a source, and of the parts' totals.
    parts = max(1, rows.count() // 1024)
    placed = rows.join(sent(sources.select("source_id", F.col("source").alias("name"))), F.col("source").eqNullSafe(F.col("name"))).select("doc_id", "source_id", "size", F.pmod(F.xxhash64(F.lit(seed), "doc_id"), F.lit(parts)).alias("part"))
    inside = Window.partitionBy("source_id", "part").orderBy("doc_id", "size")
    totals = placed.groupBy("source_id", "part").agg(F.sum("size").alias("words"))
    totals = totals.select("source_id", "part", (F.sum("words").over(Window.partitionBy("source_id").orderBy("part")) - F.col("words")).alias("base"))
    placed = placed.withColumn("within", F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")).join(totals, ["source_id", "part"])
    documents = placed.select("doc_id", "source_id", "size", (F.col("base") + F.col("within")).alias("start"))

    # Draws: a source for each slot, counted by shard, settled on what each source is due.
    shards = max(1, -(-n // SHARD_BLOCKS))
    # A slot's number is drawn among all slots: a source's numbers end where the sum of slots up to it does.
    drawn = F.floor(unit(F.lit(seed), F.lit("draw"), F.col("id")) * n).cast("long")
    draws = spark.range(n).select(F.floor(F.col("id") / SHARD_BLOCKS).alias("shard"), drawn.alias("number"))
    draws = draws.withColumn("group", places_in(F.lit([e for e, _ in ends] or [0]), len(ends), F.col("number") + 1).cast("long"))
    draws = draws.join(sent(groups.select("group", "first", "uptos")), "group")
    draws = draws.select("shard", (F.col("first") + places_in(F.col("uptos"), min(SOURCE_GROUP, max(1, n_sources)), F.col("number") + 1)).alias("source_id"))
    counts = draws.groupBy("shard", "source_id").agg(F.count("*").alias("drawn"))
    everyone = sources.select((F.col("source_id") % shards).cast("long").alias("shard"), "source_id", F.lit(0).cast("long").alias("drawn"))
    counts = counts.unionByName(everyone).groupBy("shard", "source_id").agg(F.sum("drawn").alias("drawn"))
    through, whole = Window.partitionBy("source_id").orderBy("shard"), Window.partitionBy("source_id")
    counts = counts.join(sent(sources.select("source_id", "blocks", "slots")), "source_id").where("slots > 0")
    share_of = F.when(F.sum("drawn").over(whole) > 0, F.sum("drawn").over(through) / F.nullif(F.sum("drawn").over(whole), F.lit(0))).otherwise(F.when(F.row_number().over(through) >= 1, 1.0))
    counts = counts.withColumn("upto", F.round(share_of * F.col("slots")).cast("long"))
    counts = counts.withColumn("after", F.coalesce(F.lag("upto").over(through), F.lit(0))).where("upto > after")
    # A few rows stand for all slots: dealt out by shard before they unfold.
    counts = counts.repartition(max(1, -(-n // SLOTS_PER_TASK)), "source_id", "shard")
    slots = counts.select("source_id", "shard", "blocks", F.explode(F.sequence(F.col("after"), F.col("upto") - 1)).alias("j"))
    slots = slots.select("source_id", "shard", F.floor(F.col("j") / F.col("blocks")).alias("pass"), permuted(F.col("j") % F.col("blocks"), F.col("blocks"), F.lit(seed), F.col("source_id"), F.floor(F.col("j") / F.col("blocks"))).alias("block"))
    return Mixture(sources, documents, slots, block_words)


def taken_pieces(m: Mixture) -> DataFrame:
    """doc_id, source_id, size, start, first, words, uses: each document's words by block, with how often the mixture takes the block."""
    b = m.block_words
    end = F.col("start") + F.col("size")
    pieces = m.documents.where("size > 0").select("*", F.explode(F.sequence(F.floor(F.col("start") / b), F.floor((end - 1) / b))).alias("block"))
    lo, hi = F.greatest(F.col("start"), F.col("block") * b), F.least(end, (F.col("block") + 1) * b)
    pieces = pieces.select("doc_id", "source_id", "size", "start", "block", (lo - F.col("start")).alias("first"), (hi - lo).alias("words"))
    uses = m.slots.groupBy("source_id", "block").agg(F.count("*").alias("uses"))
    return pieces.join(uses, ["source_id", "block"], "left").select("doc_id", "source_id", "size", "start", "first", "words", F.coalesce("uses", F.lit(0)).alias("uses"))


def taken_by_document(m: Mixture) -> DataFrame:
    """doc_id, size, source_size, target, taken of every document."""
    some = taken_pieces(m).groupBy("source_id", "start", "doc_id", "size").agg(F.sum(F.col("words") * F.col("uses")).alias("taken")).select("doc_id", "source_id", "size", "taken")
    none = m.documents.where("size = 0").select("doc_id", "source_id", "size", F.lit(0).cast("long").alias("taken"))
    return some.unionByName(none).join(m.sources.select("source_id", "source_size", "target"), "source_id").select("doc_id", "size", "source_size", "target", "taken")


def query(spark, sf_dir: str) -> DataFrame:
    return taken_by_document(mix(table(spark, sf_dir, "documents")))
