"""Where a program needs Python: scalar and aggregate functions, a table function, SQL functions."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def python_compute(function: Callable[[pd.Series, pd.Series], pd.Series], returns: str):
    """A vectorised compute body of (state, inbox), as a column function."""

    def wrapped(a: pd.Series, b: pd.Series) -> pd.Series:
        return function(a, b)

    return F.pandas_udf(wrapped, returns)


def python_combine(function: Callable[[pd.Series], float], returns: str):
    """A combiner of one's own, for VertexProgram.combine. It sees all of a mailbox's messages together: nothing is merged before the exchange."""

    def wrapped(messages: pd.Series) -> float:
        return function(messages)

    return F.pandas_udf(wrapped, returns, F.PandasUDFType.GROUPED_AGG)


@F.udtf(returnType="src bigint, dst bigint")
class ExpandNeighbours:
    """SQL table function: the next k ids after an id, around a ring of n."""

    def eval(self, id: int, k: int, n: int):
        for step in range(1, k + 1):
            yield id, (id + step) % n


def register(spark: SparkSession) -> None:
    """Functions for SQL: expand_neighbours(id, k, n) and rank_share(sum, n)."""
    spark.udtf.register("expand_neighbours", ExpandNeighbours)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rank_share(total DOUBLE, n BIGINT) RETURNS DOUBLE RETURN 0.15 / n + 0.85 * coalesce(total, 0)")
