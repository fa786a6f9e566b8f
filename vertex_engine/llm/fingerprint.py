"""Document fingerprints: bottom-k sketches of shingle hashes.

A text is lower-cased (A-Z), cut into words and hashed as its distinct five-word shingles; a text with fewer words is
one shingle, one without words has none. The sketch is the k smallest hashes in order. Sketches merge (the k smallest
of the union), and two of them estimate resemblance, containment and distinct counts. Everything is a DataFrame
expression; a sketch is an ARRAY<BIGINT>.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, ascii_lower, let, places_in, table

SHINGLE_WORDS, SKETCH_SIZE = 5, 128
#: Rows a range of keys should hold, and most ranges.
RANGE_ROWS, MOST_RANGES = 1024, 1 << 16
_LOWEST = -(1 << 63)


def shingle_hashes(text: Column, words: int = SHINGLE_WORDS) -> Column:
    """A hash for each shingle of a text, repeats included; a null text is empty."""
    each = F.transform(F.regexp_extract_all(ascii_lower(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(0)), lambda w: F.xxhash64(w))

    def shingles(h: Column) -> Column:
        many = F.transform(F.sequence(F.lit(0), F.size(h) - words), lambda i: F.xxhash64(*(F.get(h, i + k) for k in range(words))))
        return F.when(F.size(h) >= words, many).when(F.size(h) > 0, F.array(F.xxhash64(h))).otherwise(F.array().cast("array<bigint>"))

    return let(each, shingles)


def sketch(text: Column, k: int = SKETCH_SIZE, words: int = SHINGLE_WORDS) -> Column:
    return F.slice(F.sort_array(F.array_distinct(shingle_hashes(text, words))), 1, k)


def merge(a: Column, b: Column, k: int = SKETCH_SIZE) -> Column:
    return F.slice(F.sort_array(F.array_union(a, b)), 1, k)


def merge_groups(df: DataFrame, key: str, sketch_col: str, k: int = SKETCH_SIZE) -> DataFrame:
    """One sketch for all rows of each key. Hashes are made distinct first and each task keeps k of a key, so a hot key moves k hashes a task."""
    each = df.select(F.col(key).alias("key"), F.explode(sketch_col).alias("hash")).distinct()
    least = each.withColumn("place", F.row_number().over(Window.partitionBy("key").orderBy("hash"))).where(F.col("place") <= k)
    return least.groupBy("key").agg(F.sort_array(F.collect_list("hash")).alias("sketch")).select(F.col("key").alias(key), "sketch")


def resemblance(a: Column, b: Column, k: int = SKETCH_SIZE) -> Column:
    """Estimated Jaccard similarity: the share of the union's k smallest hashes that both have. Exact for up to k shingles; two empty sets are alike."""
    both = let(merge(a, b, k), lambda u: F.when(F.size(u) == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(F.array_intersect(u, a), b)) / F.size(u)))
    return F.when(a == b, F.lit(1.0)).otherwise(both)


def distinct_count(a: Column, k: int = SKETCH_SIZE) -> Column:
    """Estimated number of distinct shingles: exact below k, else from where in the hash range the k-th hash lies."""
    share = (F.element_at(a, -1).cast("double") + F.lit(float(1 << 63))) / F.lit(float(1 << 64))
    return F.when(F.size(a) < k, F.size(a).cast("double")).otherwise((k - 1) / share)


def containment(a: Column, b: Column, k: int = SKETCH_SIZE) -> Column:
    """Estimated share of a's shingles that b has; 1 if a has none."""
    n, m, j = distinct_count(a, k), distinct_count(b, k), resemblance(a, b, k)
    return F.when(F.size(a) == 0, F.lit(1.0)).otherwise(F.least(F.lit(1.0), j / (1 + j) * (n + m) / n))


def as_text(a: Column) -> Column:
    return F.array_join(F.transform(a, lambda x: F.lpad(F.hex(x), 16, "0")), "")


def ranges_of(rows: DataFrame, rows_per_range: int) -> Column:
    """A range for each of rows (place, tie), growing with place and then tie, so that ranges hold about equally many rows.

    Ranges end at approximate quantiles of place. A place that several of them meet has so many ranges of its own, by
    the tie's share of the range of hashes.
    """
    n = rows.count()
    count = max(1, min(MOST_RANGES, n // rows_per_range))
    if count == 1:
        return F.lit(0)
    ends = rows.agg(F.percentile_approx("place", [k / count for k in range(1, count)], 10 * count)).first()[0]
    several: dict[int, int] = {}
    for x in ends:
        several[x] = several.get(x, 0) + 1
    values, before = sorted(several), [0]
    for x in values:
        before.append(before[-1] + several[x])
    ends, before = F.lit(values), F.lit(before)
    share = (F.col("tie").cast("double") + F.lit(float(1 << 63))) / F.lit(float(1 << 64))

    def placed(at: Column) -> Column:
        first, after = F.get(before, at), F.get(before, at + 1)
        own = F.least(after, first + F.floor(share * (after - first + 1)).cast("int"))
        return F.when(F.get(ends, at) == F.col("place"), own).otherwise(first)

    return let(places_in(ends, len(values), F.col("place")), placed)


def with_next(docs: DataFrame, key: str, text: str, rows_per_range: int = RANGE_ROWS) -> tuple[DataFrame, Window]:
    """Rows (key, text, ranged, extra, order columns) in which the next row of a window is the next document.

    Documents are dealt into ranges of their keys by quantiles, so one shuffle brings neighbours together and no task
    sees all rows, however keys are spread or repeated. The first row of each range also goes, marked extra, to the
    range before it, and the very first to the last range. Equal keys are ordered by their texts; null keys come first.
    Only rows that are equal in key and text stay in one range, whatever their number.
    """
    rows = docs.select(F.col(key).cast("long").alias("key"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    rows = rows.select("*", F.xxhash64("text").alias("tie"), F.coalesce("key", F.lit(_LOWEST)).alias("place"))
    rows = rows.withColumn("own", ranges_of(rows, rows_per_range).cast("long"))
    first = rows.groupBy("own").agg(F.min(F.struct("place", "tie")).alias("first"))
    ordered = Window.orderBy("own")
    first = first.select("first", F.coalesce(F.lag("own").over(ordered), F.max("own").over(ordered.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).alias("before"))
    first = first.select(F.col("first.place").alias("place"), F.col("first.tie").alias("tie"), "before")
    # A row for each range: MOST_RANGES at most.
    placed = rows.join(F.broadcast(first), ["place", "tie"], "left")
    placed = placed.select("key", "text", "place", "tie", F.explode(F.when(F.col("before").isNull(), F.array(F.struct(F.col("own").alias("ranged"), F.lit(False).alias("extra")))).otherwise(F.array(F.struct(F.col("own").alias("ranged"), F.lit(False).alias("extra")), F.struct(F.col("before").alias("ranged"), F.lit(True).alias("extra"))))).alias("x"))
    return placed.select("key", "text", "place", "tie", "x.ranged", "x.extra"), Window.partitionBy("ranged").orderBy("extra", "place", "tie")


def fingerprint_documents(docs: DataFrame, key: str = "doc_id", text: str = "text", k: int = SKETCH_SIZE) -> DataFrame:
    """Each document's fingerprint, that of its edited text, and the likeness to the edited text and to the next document.

    The edited text has its last floor(n/2) code points replaced by as many of the next document's first. Null texts
    are empty; a single document is its own next; repeated rows each give a row.
    """
    rows, window = with_next(docs, key, text)
    half = F.floor(F.length("text") / 2).cast("int")
    kept = F.substring(F.col("text"), F.lit(1), (F.length("text") - half).cast("int"))
    edited = F.concat(kept, F.substring(F.lead("text").over(window), F.lit(1), half))
    rows = rows.withColumn("edited", edited).select("key", "ranged", "extra", "place", "tie", F.length("text").cast("long").alias("n_chars"), F.sha2("edited", 256).alias("edited_sha256"), sketch(F.col("text"), k).alias("own"), F.when(~F.col("extra"), sketch(F.col("edited"), k)).alias("changed"))
    rows = rows.withColumn("next", F.lead("own").over(window)).where(~F.col("extra"))
    return rows.select(F.col("key").alias(key), "n_chars", "edited_sha256", as_text(F.col("own")).alias("fingerprint"), as_text(F.col("changed")).alias("edited_fingerprint"), resemblance(F.col("own"), F.col("changed"), k).alias("near_edited"), resemblance(F.col("own"), F.col("next"), k).alias("near_next"))


def query(spark, sf_dir: str) -> DataFrame:
    return fingerprint_documents(table(spark, sf_dir, "documents"))
