"""The nearest vectors by cosine, exactly, by products of blocks of vectors."""

from __future__ import annotations

import sys

import numpy as np
import pyarrow as pa
from pyspark.cloudpickle import register_pickle_by_value
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

# What tasks run travels with the plan, so that workers need not find the package.
register_pickle_by_value(sys.modules[__name__])

#: Vectors of a block of candidates, queries that meet one at a time, and by how much a product's order of sums may move a cosine.
ROWS, AT_ONCE, SLACK = 8192, 256, 1e-8


def _vectors(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """A matrix with a row for each vector, and which of them are none."""
    whole = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], column.type)
    none = whole.is_null().to_numpy(zero_copy_only=False)
    flat = whole.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    x = np.zeros((len(whole), len(flat) // max(1, int((~none).sum()))))
    x[~none] = flat.reshape(-1, x.shape[1]) if len(flat) else 0
    return x, none


def _cosines(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Of the rows of a and b, pair by pair, each summed from the first component to the last."""
    ab, aa, bb = (np.zeros(len(a)) for _ in range(3))
    for k in range(a.shape[1]):
        ab += a[:, k] * b[:, k]
        aa += a[:, k] * a[:, k]
        bb += b[:, k] * b[:, k]
    return np.round(ab / np.sqrt(aa * bb), 9)


def _best(near: int, asked: pa.Table, others: pa.Table) -> pa.Table:
    """src, dst, cos: of each query the nearest among these candidates."""
    src, dst = asked["src"].to_numpy(), others["dst"].to_numpy()
    (q, no_q), (c, no_c) = _vectors(asked["x"]), _vectors(others["x"])
    found = [(np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))]
    if not len(dst):
        q = q[:0]
    elif q.shape[1] != c.shape[1]:  # one side has no vector at all
        q, c = (x if x.shape[1] else np.zeros((len(x), max(q.shape[1], c.shape[1]))) for x in (q, c))
    with np.errstate(all="ignore"):
        qq, cc = (q * q).sum(axis=1), (c * c).sum(axis=1)
        for low in range(0, len(q), AT_ONCE):
            at = slice(low, low + AT_ONCE)
            s = (q[at] @ c.T) / np.sqrt(qq[at, None] * cc)
            s[np.isnan(s)] = np.inf  # sorts before all numbers, a missing score after them
            s[no_q[at]], s[:, no_c] = -np.inf, -np.inf
            s[src[at, None] == dst] = -np.inf
            k = max(0, len(dst) - near)
            i, j = np.nonzero(s >= np.partition(s, k, axis=1)[:, k, None] - SLACK)
            i += low
            i, j = (x[src[i] != dst[j]] for x in (i, j))
            cos = np.concatenate([np.empty(0), *(_cosines(q[i[k : k + 65536]], c[j[k : k + 65536]]) for k in range(0, len(i), 65536))])
            key = np.where(no_q[i] | no_c[j], np.inf, np.where(np.isnan(cos), -np.inf, -cos))
            order = np.lexsort((dst[j], key, i))
            i, j, cos = i[order], j[order], np.where(no_q[i] | no_c[j], np.nan, -key)[order]
            first = np.searchsorted(i, i)
            some = np.arange(len(i)) - first < near
            found.append((src[i[some]], dst[j[some]], cos[some]))
    s, d, cos = (np.concatenate(x) for x in zip(*found, strict=True))
    return pa.table({"src": s, "dst": d, "cos": pa.array(cos, mask=np.isnan(cos))})


def nearest(vectors: DataFrame, near: int, asked: DataFrame | None = None, block: int = ROWS, rows: int = ROWS) -> DataFrame:
    """src, dst: of each vector asked (all, if none are named) the ``near`` with the largest cosine but itself, ties to smaller ids.

    vectors and asked have vec_id and embedding. A block of queries meets each block of candidates in a task of its own,
    by one product of matrices that leaves only what may be among the nearest there; of these the cosine is summed anew
    in the order of components, rounded to 9 digits, and the nearest of all blocks are taken. A missing vector's score
    comes after, one of a vector without length before all others.
    """
    queries = vectors if asked is None else asked
    tasks = [max(1, -(-df.count() // size)) for df, size in ((queries, block), (vectors, rows))]
    dealt = lambda n: F.pmod(F.xxhash64("vec_id"), F.lit(n))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    q = queries.select(F.col("vec_id").cast("long").alias("src"), F.col("embedding").alias("x"), dealt(tasks[0]).alias("a"), every(tasks[1]).alias("b"))
    c = vectors.select(F.col("vec_id").cast("long").alias("dst"), F.col("embedding").alias("x"), every(tasks[0]).alias("a"), dealt(tasks[1]).alias("b"))
    best = q.groupBy("a", "b").cogroup(c.groupBy("a", "b")).applyInArrow(lambda a, b: _best(near, a, b), "src long, dst long, cos double")
    k = F.row_number().over(Window.partitionBy("src").orderBy(F.desc_nulls_last("cos"), "dst"))
    return best.withColumn("k", k).where(F.col("k") <= near).select("src", "dst")
