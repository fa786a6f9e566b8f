"""Edge lists from files and SQL."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "src long, dst long"


def edge_list(spark: SparkSession, path: str, fmt: str = "text", comment: str = "#") -> DataFrame:
    """src, dst from text (two ids a line, apart by white space), csv, json, orc or parquet. Comments and blank lines of text are dropped; lines that are no edge raise."""
    if fmt == "text":
        lines = spark.read.text(path).select(F.trim(F.regexp_replace("value", r"\s+", " ")).alias("line")).where(~F.col("line").startswith(comment) & (F.col("line") != ""))
        parts = F.split("line", " ")
        return lines.select(parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst"))
    reader = spark.read.schema(SCHEMA)
    if fmt == "csv":
        return reader.option("comment", comment).option("mode", "FAILFAST").csv(path)
    return reader.format(fmt).load(path)


def edges_from_sql(spark: SparkSession, text: str) -> DataFrame:
    """A query's first two columns as src and dst."""
    rows = spark.sql(text)
    return rows.select(F.col(rows.columns[0]).cast("long").alias("src"), F.col(rows.columns[1]).cast("long").alias("dst"))


class _Piece(InputPartition):
    def __init__(self, lo: int, hi: int):
        super().__init__((lo, hi))
        self.lo, self.hi = lo, hi


class _LatticeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.width, self.n, self.parts = int(options["width"]), int(options["n"]), int(options.get("parts", "4"))

    def partitions(self) -> list[_Piece]:
        ends = [self.n * k // self.parts for k in range(self.parts + 1)]
        return [_Piece(a, b) for a, b in zip(ends[:-1], ends[1:], strict=True)]

    def read(self, piece: _Piece) -> Iterator[tuple[int, int]]:
        for i in range(piece.lo, piece.hi):
            if i % self.width < self.width - 1 and i + 1 < self.n:
                yield i, i + 1
                yield i + 1, i
            if i + self.width < self.n:
                yield i, i + self.width
                yield i + self.width, i


class LatticeSource(DataSource):
    """spark.dataSource.register(LatticeSource); spark.read.format("lattice").options(n=..., width=...).load()"""

    @classmethod
    def name(cls) -> str:
        return "lattice"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _LatticeReader(self.options)
