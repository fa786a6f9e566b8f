"""Sum-of-squares packing of token sequences.

Windows of ``capacity`` tokens are filled online. Whole windows are cut off a long document; what is left of it goes
to the fill level that makes the sum of squares of the numbers of partly filled windows, level by level, smallest. An
array holds these numbers; a placement costs one vector operation over it. When a partition ends, its open windows
are drained: the fullest takes tokens from the emptiest until it is full, so a partition leaves one padded window.

Rows are packed where they are read, without a shuffle; a lost task packs the same rows again with the same ids. A
task holds one batch of texts and the open windows, of which there are few.
"""

from __future__ import annotations

import base64
import json
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small_batches, table, tidy

CAPACITY, END_ID = 2048, 1


@lru_cache(maxsize=4)
def encoder(json_path: str, rank_path: str):
    """A function from a text to its ids, those that the JSON file's tokenizer gives. The rank file has the same vocabulary,
    and its library is five times as fast; a text that it can't handle, or that holds an added token, goes to the other."""
    from vertex_engine import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    with open(rank_path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    fast = tiktoken.Encoding("byte-bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    with open(json_path, encoding="utf-8") as f:
        added = [t["content"] for t in json.load(f).get("added_tokens", [])]
    slow = lru_cache(maxsize=1)(lambda: Tokenizer.from_file(json_path))  # few texts need it

    def encode(text: str) -> np.ndarray:
        if not any(t in text for t in added):
            try:
                return np.asarray(fast.encode_ordinary(text), np.uint32)
            except BaseException as e:  # the library panics where its regex engine runs out of stack
                if type(e).__name__ not in ("PanicException", "ValueError", "RuntimeError"):
                    raise
        return np.asarray(slow().encode(text, add_special_tokens=False).ids, np.uint32)

    return encode


class SumOfSquares:
    """Open windows by fill level. A piece is (document row, start, ids)."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.open: list[list[list]] = [[] for _ in range(capacity)]
        #: Windows at each level. One more at a level adds 2 * count + 1 to the sum of squares; a full window adds nothing, which -0.5 makes come out.
        self.count = np.zeros(capacity + 1)
        self.count[capacity] = -0.5

    def place(self, piece: tuple) -> list | None:
        """Puts a piece of less than capacity tokens somewhere; returns the window if that fills it."""
        n, c = len(piece[2]), self.count
        best, level = 2 * c[n] + 1, 0
        if len(levels := np.nonzero(c[1 : self.capacity - n + 1] > 0)[0] + 1):
            change = (2 * c[levels + n] + 1) - (2 * c[levels] - 1)
            k = len(levels) - 1 - int(np.argmin(change[::-1]))  # of equal ones the fullest
            if change[k] <= best:
                level = int(levels[k])
        window = []
        if level:
            window = self.open[level].pop()
            c[level] -= 1
        window.append(piece)
        if level + n == self.capacity:
            return window
        self.open[level + n].append(window)
        c[level + n] += 1
        return None

    def drain(self) -> Iterator[list]:
        """All open windows, joined so that at most one is not full."""
        rest = [w for level in self.open for w in level]
        size = lambda w: sum(len(p[2]) for p in w)
        lo, hi = 0, len(rest) - 1
        while lo <= hi:
            window, gap = rest[hi], self.capacity - size(rest[hi])
            while gap and lo < hi:
                doc, start, ids = rest[lo].pop()
                if len(ids) > gap:
                    rest[lo].append((doc, start, ids[: len(ids) - gap]))
                    start, ids = start + len(ids) - gap, ids[len(ids) - gap :]
                window.append((doc, start, ids))
                gap -= len(ids)
                lo += not rest[lo]
            yield window
            hi -= 1


def pack_rows(rows: Iterator[tuple], capacity: int) -> Iterator[list]:
    """Windows from rows (document, ids)."""
    levels = SumOfSquares(capacity)
    for doc, ids in rows:
        whole = len(ids) // capacity * capacity
        for at in range(0, whole, capacity):
            yield [(doc, at, ids[at : at + capacity])]
        if whole < len(ids) and (full := levels.place((doc, whole, ids[whole:]))):
            yield full
    yield from levels.drain()


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def pack_documents(docs: DataFrame, key: str = "doc_id", text: str = "text", capacity: int = CAPACITY, end_id: int = END_ID, json_path: str | None = None, rank_path: str | None = None, with_ids: bool = False) -> DataFrame:
    """A row for each piece; with_ids adds its token ids.

    A null or empty text is its end id alone. Rows that repeat, and null keys, are documents of their own. A sequence
    is padded to the capacity by its reader, unless its length is a power of two.
    """
    rows = docs.select(F.col(key).cast("long").alias("key"), F.coalesce(F.col(text), F.lit("")).alias("text"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from vertex_engine import _tokenizer_assets

        encode = encoder(json_path or _tokenizer_assets.path("byte_bpe_50k.json"), rank_path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
        first = TaskContext.get().partitionId() << 40

        def tokens() -> Iterator[tuple]:
            for b in batches:
                for k, t in zip(b["key"], b["text"], strict=True):
                    ids = np.append(encode(t), np.uint32(end_id))
                    yield (None if pd.isna(k) else int(k), len(ids)), ids

        held = []

        def frame() -> pd.DataFrame:
            out = pd.DataFrame(held, columns=columns)
            out["doc_id"] = out["doc_id"].astype("Int64")
            held.clear()
            return out

        columns = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"] + ["ids"] * with_ids
        for n, window in enumerate(pack_rows(tokens(), capacity)):
            offset = 0
            for (doc, total), start, ids in window:
                held.append((doc, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), total, first + n, offset) + ((ids.astype(np.int32),) if with_ids else ()))
                offset += len(ids)
            if len(held) >= 5000:
                yield frame()
        if held:
            yield frame()
        tidy()

    return rows.mapInPandas(run, SCHEMA + ", ids array<int>" * with_ids)


def query(spark, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return pack_documents(table(spark, sf_dir, "documents"))
