"""Approximate nearest neighbours by additive quantisation.

A vector is approximated by the sum of one codeword from each of several full-dimensional codebooks. Codebooks are
fitted to residuals, one after the other, on a bounded sample and then refined together; encoding is a beam search
over partial sums, so a later codeword may mend an earlier choice. A row's index entry is its codes, the norm of its
approximation and its vector. A query scores entries from a table of its inner products with all codewords; stored norms
turn these into distances where those are asked for. The best scores of each block are reranked on the original
vectors in double precision, and blocks' answers are merged by query.

Queries go in blocks of fixed size to all rows; a task keeps, for each query, the best ``depth`` of a block. Equal
vectors get equal codes, and ties in either score go to the smaller id, so copies beyond the depth are never wanted.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, table

BOOKS, WORDS, BEAM, SAMPLE, ROUNDS = 12, 256, 6, 8192, 3
#: Rows of an index block, queries searched at once, passes over the index in one plan, entries of a block that are reranked, neighbours.
BLOCK, QUERIES, PASSES, DEPTH, NEAREST = 8192, 4096, 8, 256, 20


@dataclass
class AdditiveQuantiser:
    #: (books, words, dimensions)
    books: np.ndarray
    #: What vectors are divided by before they are encoded, for components beyond single precision.
    scale: float = 1.0

    def encode(self, x: np.ndarray, beam: int = BEAM) -> np.ndarray:
        """Codes by beam search: of each row the ``beam`` best partial sums go on to the next book."""
        out = np.zeros((len(x), len(self.books)), np.uint8)
        for lo in range(0, len(x), 512):
            part = x[lo : lo + 512]
            n = len(part)
            residual, codes = part[:, None, :], np.zeros((n, 1, 0), np.uint8)
            for m, book in enumerate(self.books):
                cost = (residual**2).sum(-1)[:, :, None] - 2 * residual @ book.T + (book**2).sum(1)
                flat = cost.reshape(n, -1)
                k = min(beam, flat.shape[1])
                best = np.argpartition(flat, k - 1, axis=1)[:, :k] if k < flat.shape[1] else np.broadcast_to(np.arange(k), (n, k))
                from_, word = best // len(book), best % len(book)
                residual = np.take_along_axis(residual, from_[:, :, None], 1) - book[word]
                codes = np.concatenate([np.take_along_axis(codes, from_[:, :, None], 1), word[:, :, None].astype(np.uint8)], axis=2)
            out[lo : lo + 512] = codes[np.arange(n), (residual**2).sum(-1).argmin(1)]
        return out

    def decode(self, codes: np.ndarray) -> np.ndarray:
        return sum(book[codes[:, m]] for m, book in enumerate(self.books))

    def tables(self, queries: np.ndarray) -> np.ndarray:
        """(books, words, queries): inner products of the queries with the codewords."""
        return self.books @ queries.T

    @staticmethod
    def fit(x: np.ndarray, books: int = BOOKS, words: int = WORDS, rounds: int = ROUNDS, seed: int = 1) -> AdditiveQuantiser:
        """Residual k-means book by book, then rounds of encoding and a least-squares fit of all books together."""
        r = np.random.default_rng(seed)
        dims = x.shape[1] if x.ndim == 2 else 1
        if not len(x):
            return AdditiveQuantiser(np.zeros((books, words, dims), np.float32))
        found, residual = [], x.copy()
        for _ in range(books):
            c = residual[r.choice(len(x), words, replace=len(x) < words)].copy()
            for _ in range(8):
                near = ((c**2).sum(1) - 2 * residual @ c.T).argmin(1)
                count = np.bincount(near, minlength=words)
                c = np.where(count[:, None] > 0, np.stack([np.bincount(near, residual[:, d], words) for d in range(dims)], 1) / np.maximum(1, count)[:, None], residual[r.integers(0, len(x), words)] * 0.5)
            near = ((c**2).sum(1) - 2 * residual @ c.T).argmin(1)
            residual = residual - c[near]
            found.append(c)
        q = AdditiveQuantiser(np.array(found, np.float32))
        for _ in range(rounds):
            codes = q.encode(x, 4)
            # Least squares over all codewords, held near what they are where the sample says little.
            at = codes.astype(np.int64) + np.arange(books) * words
            gram = np.zeros((books * words, books * words), np.float32)
            for i in range(books):
                for j in range(books):
                    np.add.at(gram, (at[:, i], at[:, j]), 1)
            gram[np.diag_indices(books * words)] += 1.0
            error, right = x - q.decode(codes), np.zeros((books * words, dims))
            for i in range(books):
                right[i * words : (i + 1) * words] = np.stack([np.bincount(codes[:, i], error[:, d], words) for d in range(dims)], 1)
            q = AdditiveQuantiser((q.books + np.linalg.solve(gram, right.astype(np.float32)).reshape(q.books.shape)).astype(np.float32))
        return q


def usable(vector: Column) -> Column:
    """Whether a vector isn't null, has components, none of them null or not finite, and isn't zero."""
    bad = F.exists(vector, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    return vector.isNotNull() & ~F.coalesce(bad, F.lit(True)) & F.exists(vector, lambda v: v != 0)


_INDEX = "ids binary, codes binary, norms binary, vectors binary"


def build_index(vectors: DataFrame, model: AdditiveQuantiser, block: int = BLOCK) -> DataFrame:
    """Blocks of rows (id, vector): ids, codes, norms of the approximations, and the vectors."""
    shared = vectors.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model = shared.value
        for b in batches:
            for lo in range(0, len(b), block):
                part = b.iloc[lo : lo + block]
                x = (np.stack(part["vector"]) / model.scale).astype(np.float32)
                codes = model.encode(x)
                norms = (model.decode(codes) ** 2).sum(1).astype(np.float32)
                yield pd.DataFrame({"ids": [part["id"].to_numpy(np.int64).tobytes()], "codes": [codes.tobytes()], "norms": [norms.tobytes()], "vectors": [np.stack(part["vector"]).astype(np.float64).tobytes()]})

    return vectors.mapInPandas(run, _INDEX)


def _search_block(model: AdditiveQuantiser, q_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, codes: np.ndarray, norms: np.ndarray, x: np.ndarray, k: int, depth: int, metric: str) -> pd.DataFrame:
    order = np.argsort(ids, kind="stable")  # so that ties go to the smaller id
    ids, codes, norms, x = ids[order], codes[order], norms[order], x[order]
    distinct, code_of = np.unique(codes, axis=0, return_inverse=True)
    norm_of = np.zeros(len(distinct), np.float32)
    norm_of[code_of] = norms
    out = []
    for lo in range(0, len(q), 128):
        part = q[lo : lo + 128]
        # A query's own scale changes no order among its inner products; distances need the rows' scale.
        by = model.scale if metric == "l2" else np.maximum(np.abs(part).max(axis=1, keepdims=True), 1e-300)
        lut = model.tables((part / by).astype(np.float32))
        rough = np.zeros((len(distinct), len(part)), np.float32)
        for m in range(len(lut)):
            rough += lut[m][distinct[:, m]]
        if metric == "l2":
            rough = 2 * rough - norm_of[:, None]
        rough = np.ascontiguousarray(rough.T)[:, code_of]
        n = min(depth + 1, len(ids))
        for i in range(len(part)):
            row = rough[i]
            edge = np.partition(row, len(row) - n)[len(row) - n]
            # Rows above the edge, then those on it with the smallest ids.
            above, on = np.nonzero(row > edge)[0], np.nonzero(row == edge)[0]
            near = np.concatenate([above, on[: n - len(above)]])
            near = near[ids[near] != q_ids[lo + i]]
            with np.errstate(over="ignore", invalid="ignore"):
                score = (x[near] * part[i]).sum(1) if metric == "ip" else -((x[near] - part[i]) ** 2).sum(1)
            best = np.lexsort((ids[near], -np.where(np.isnan(score), -np.inf, score)))[:k]
            out.append((np.full(len(best), q_ids[lo + i]), ids[near][best], score[best]))
    return pd.DataFrame({"query_id": np.concatenate([o[0] for o in out]), "vec_id": np.concatenate([o[1] for o in out]), "score": np.concatenate([o[2] for o in out])})


def search(index: DataFrame, queries: DataFrame, model: AdditiveQuantiser, k: int = NEAREST, depth: int = DEPTH, metric: str = "ip", block: int = QUERIES) -> DataFrame:
    """The k nearest rows of each query (id, vector), but those with its own id: query_id, rank, vec_id, score.

    Each block of up to ``block`` queries, of bounded size, is broadcast to one pass over the index.
    """
    shared = index.sparkSession.sparkContext.broadcast(model)

    def pack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for lo in range(0, len(b), block):
                part = b.iloc[lo : lo + block]
                yield pd.DataFrame({"q_ids": [part["id"].to_numpy(np.int64).tobytes()], "q": [np.stack(part["vector"]).astype(np.float64).tobytes()]})

    packed = materialise(queries.mapInPandas(pack, "q_ids binary, q binary"), "query-blocks")
    found, done = None, []
    for n, (q_ids, q) in enumerate(_query_batches(packed, block)):
        if n and n % PASSES == 0:  # a pass's answers become a table, cut to the nearest, so that the plan doesn't grow with the queries
            done = [*done, materialise(_nearest(found, k), "found")]
            found = None
        sent = index.sparkSession.sparkContext.broadcast((q_ids, q))

        def run(batches: Iterator[pd.DataFrame], sent=sent) -> Iterator[pd.DataFrame]:
            model, (q_ids, q) = shared.value, sent.value
            for b in batches:
                for ids, codes, norms, x in b.itertuples(index=False):
                    ids = np.frombuffer(ids, np.int64)
                    yield _search_block(model, q_ids, q, ids, np.frombuffer(codes, np.uint8).reshape(len(ids), -1), np.frombuffer(norms, np.float32), np.frombuffer(x, np.float64).reshape(len(ids), -1), k, depth, metric)

        part = index.mapInPandas(run, "query_id long, vec_id long, score double")
        found = part if found is None else found.unionByName(part)
    if found is None:
        found = index.sparkSession.createDataFrame([], "query_id long, vec_id long, score double")
    return reduce(DataFrame.unionByName, done, _nearest(found, k))


def _nearest(found: DataFrame, k: int) -> DataFrame:
    """The k best rows of each query, ranked. A query's answers all come from one pass."""
    number = F.when(~F.isnan("score"), F.col("score"))
    nearest = Window.partitionBy("query_id").orderBy(F.desc_nulls_last(number), "vec_id")
    ranked = found.withColumn("rank", F.row_number().over(nearest)).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def _query_batches(packed: DataFrame, block: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Query blocks from one partition after the other, joined up to ``block`` queries: the driver holds one such block at a time."""
    held, n = [], 0
    for r in packed.toLocalIterator():
        ids = np.frombuffer(r.q_ids, np.int64)
        held.append((ids, np.frombuffer(r.q, np.float64).reshape(len(ids), -1)))
        n += len(ids)
        if n >= block:
            yield np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])
            held, n = [], 0
    if held:
        yield np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])


def nearest_neighbours(df: DataFrame, key: str = "vec_id", vector: str = "embedding", every: int = 20, k: int = NEAREST, depth: int = DEPTH, sample: int = SAMPLE, metric: str = "ip") -> DataFrame:
    """Searches rows whose key is divisible by ``every`` among all others.

    The quantiser is fitted on up to ``sample`` rows, those with the smallest hashes of their keys; every usable row is
    indexed. Null keys take no part, nor do null or zero vectors, or such with null or non-finite components. The length
    that most of the other vectors have (of equal ones the greatest) is the one that counts: vectors of another length
    take no part. A key that repeats is several candidates with one id; queries of one id share an answer of k rows.
    Where there are fewer candidates than k, all are returned. Inner products beyond double precision are infinite, and
    those that are no number come last.
    """
    rows = df.select(F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("vector")).where(F.col("id").isNotNull() & usable(F.col("vector")))
    largest = F.max(F.array_max(F.transform("vector", lambda v: F.abs(v))))
    shape = rows.groupBy(F.size("vector").alias("length")).agg(F.count("*").alias("n"), largest.alias("largest")).orderBy(F.desc("n"), F.desc("length")).first()
    rows = rows.where(F.size("vector") == (shape.length if shape else 0))
    scale = shape.largest if shape and not 1e-9 < shape.largest < 1e9 else 1.0
    some = rows.orderBy(F.xxhash64("id"), "id").limit(sample).toPandas()
    model = AdditiveQuantiser.fit((np.stack(some["vector"]) / scale).astype(np.float32) if len(some) else np.zeros((0, 1), np.float32))
    model.scale = scale
    index = materialise(build_index(rows, model), "index")
    return search(index, rows.where(F.col("id") % every == 0), model, k, depth, metric)


def query(spark, sf_dir: str) -> DataFrame:
    return nearest_neighbours(table(spark, sf_dir, "embeddings"))
