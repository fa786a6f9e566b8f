"""Helpers that the corpus operators share."""

from __future__ import annotations

import ctypes
import os
import tempfile
import uuid
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of characters other than space, tab, line feed, vertical tab, form feed and carriage return.
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


#: Rows of texts, and bytes, that go to a Python worker at once.
BATCH_ROWS, BATCH_BYTES = 2000, 4 << 20


def importable(spark: SparkSession) -> None:
    """Puts this package's folder on the path of Python workers, where the driver found it otherwise than by PYTHONPATH. Clusters without that folder get the package by spark.submit.pyFiles."""
    root, env = str(Path(__file__).resolve().parents[2]), spark.sparkContext.environment
    paths = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if root not in paths and root not in os.environ.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join([root, *paths])


def small_batches(spark: SparkSession) -> None:
    """Keeps batches of texts within a few megabytes on either side of the pipe to Python."""
    importable(spark)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key)) > BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", f"{BATCH_BYTES}b")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    importable(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value), with value computed once however often body uses it."""
    return F.transform(F.array(value), body)[0]


def places_in(values: Column, n: int, x: Column) -> Column:
    """How many of the n sorted elements of an array are smaller than x, by binary search."""

    def halve(at: Column, _: Column) -> Column:
        middle = F.floor((at["lo"] + at["hi"]) / 2).cast("int")
        right = F.get(values, middle) < x
        return F.when(at["lo"] >= at["hi"], at).when(right, F.struct((middle + 1).alias("lo"), at["hi"].alias("hi"))).otherwise(F.struct(at["lo"].alias("lo"), middle.alias("hi")))

    return F.aggregate(F.sequence(F.lit(0), F.lit(max(1, n).bit_length())), F.struct(F.lit(0).alias("lo"), F.lit(n).alias("hi")), halve)["lo"]


def ascii_lower(col: Column) -> Column:
    """Lower-cases A-Z only, so that the length and all other characters stay."""
    return F.translate(col, UPPER, LOWER)


def scratch_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one of our own where that is unset (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        root = f"file://{tempfile.mkdtemp(prefix='corpus-scratch-')}"
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def materialise(df: DataFrame, name: str, **options: str) -> DataFrame:
    """Writes df as a Parquet table in the shared folder and reads it back: lineage ends there, and the files outlive any executor."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_scratch(spark: SparkSession, df: DataFrame) -> None:
    """Deletes what materialise() wrote for df. Only for frames that no later plan reads."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    for f in df.inputFiles()[:1]:
        path = jvm.org.apache.hadoop.fs.Path(f).getParent()
        path.getFileSystem(conf).delete(path, True)


def pieces(data: bytes, most: int = 1 << 18) -> list[bytes]:
    """data in order, in parts of about ``most`` bytes, cut after white space if there is any within another ``most`` bytes."""
    out, at = [], 0
    while len(data) - at > most:
        stop = at + most
        while stop < min(len(data), at + 2 * most) and data[stop] not in b" \t\n\r\x0b\x0c":
            stop += 1
        out.append(data[at:stop])
        at = stop
    out.append(data[at:])
    return out


def in_chunks(texts: list[bytes], most: int = 1 << 18):
    """Lists of (row, part) of about ``most`` bytes together. A row's parts stay in order; a long text spans chunks."""
    held, size = [], 0
    for row, text in enumerate(texts):
        for part in pieces(text, most):
            held.append((row, part))
            size += len(part)
            if size >= most:
                yield held
                held, size = [], 0
    if held:
        yield held


def tidy() -> None:
    """Gives back to the system what a task's arrays and batches took, as Python workers live on for other tasks."""
    import pyarrow

    pyarrow.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not on this system
        pass
