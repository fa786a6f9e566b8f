"""URL rules looked up in a sorted array of 64-bit digests.

A rule is a host and a path prefix. It fits its host and every subdomain when the path of the URL starts with the
rule's path; of the rules that fit, the one with the longest host and path wins (then the longer host, then block).
The rules' strings are hashed with xxh64, sorted by hash and laid out in one file that each Python worker maps into
memory. A batch of URLs is answered by two vectorised binary searches - host suffixes, then host and path prefixes of
the lengths that the matched host's rules have - and each hit is confirmed against the stored string.

The index is broadcast only up to ``max_index_bytes``; more rules are dealt into blocks by hash, and the URLs pass
each block in turn, carrying the best rule so far. No URL is ever shuffled, so hot hosts cost nothing extra.
"""

from __future__ import annotations

import os
import tempfile
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ascii_lower


@dataclass(frozen=True)
class UrlRule:
    host: str
    path: str
    verdict: str

    @staticmethod
    def parse(text: str, verdict: str) -> UrlRule:
        """``example.org/en/`` has the host ``example.org`` and the path ``/en/``; without a slash the path is empty."""
        host, slash, rest = text.partition("/")
        return UrlRule(host.lower(), slash + rest, verdict)

    @property
    def text(self) -> str:
        return self.host + self.path


class DigestArray:
    """Strings, found by binary search over their sorted xxh64 digests. One buffer: a count, digests, payloads, string offsets, strings."""

    def __init__(self, buffer: np.ndarray):
        n = int(buffer[:8].view(np.int64)[0])
        self.keys = buffer[8 : 8 + 8 * n].view(np.uint64)
        self.payload = buffer[8 + 8 * n : 8 + 16 * n].view(np.int64)
        self.ends = buffer[8 + 16 * n : 16 + 24 * n].view(np.int64)
        self.strings = buffer[16 + 24 * n :]

    @staticmethod
    def pack(strings: list[bytes], payload: list[int], digest=xxhash.xxh64_intdigest) -> bytes:
        keys = np.fromiter((digest(s) for s in strings), np.uint64, len(strings))
        order = np.argsort(keys, kind="stable")
        ends = np.concatenate([[0], np.cumsum([len(strings[i]) for i in order], dtype=np.int64)]).astype(np.int64)
        return b"".join([np.int64(len(strings)).tobytes(), keys[order].tobytes(), np.asarray(payload, np.int64)[order].tobytes(), ends.tobytes(), *(strings[i] for i in order)])

    @staticmethod
    def mapped(packed: bytes) -> DigestArray:
        """Maps a private file that has no name any more, so that nothing stays behind when the worker ends."""
        with tempfile.NamedTemporaryFile(delete=False) as f:
            f.write(packed)
        try:
            return DigestArray(np.memmap(f.name, np.uint8, "r"))
        finally:
            os.unlink(f.name)

    def find(self, strings: list[bytes], digest=xxhash.xxh64_intdigest) -> np.ndarray:
        """The payload of each string, -1 where it is absent. Strings that share a digest lie side by side and are compared in turn."""
        asked = np.fromiter((digest(s) for s in strings), np.uint64, len(strings))
        length = np.fromiter(map(len, strings), np.int64, len(strings))
        start, text = np.cumsum(length) - length, np.frombuffer(b"".join(strings), np.uint8)
        at = np.searchsorted(self.keys, asked)
        found = np.full(len(strings), -1, np.int64)

        def still(rows: np.ndarray) -> np.ndarray:
            rows = rows[at[rows] < len(self.keys)]
            return rows[self.keys[at[rows]] == asked[rows]]

        rows = still(np.arange(len(strings)))
        while len(rows):
            j, n = at[rows], length[rows]
            n = np.where(self.ends[j + 1] - self.ends[j] == n, n, 0)
            of, place = np.repeat(np.arange(len(rows)), n), np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
            differ = np.bincount(of, self.strings[self.ends[j][of] + place] != text[start[rows][of] + place], len(rows))
            same = (differ == 0) & (n == length[rows])
            found[rows[same]] = self.payload[j[same]]
            rows = rows[~same]
            at[rows] += 1
            rows = still(rows)
        return found


def suffixes(host: str) -> list[str]:
    """The host and its parent domains, longest first."""
    out = [host]
    while (dot := host.find(".")) >= 0:
        host = host[dot + 1 :]
        out.append(host)
    return out


def _blocks(rules: list[UrlRule], most: int) -> list[list[UrlRule]]:
    """Rules of one host stay together; each block's strings and numbers stay under ``most`` bytes."""
    weight = lambda r: 2 * len(r.text.encode()) + 100
    n = max(1, -(-sum(map(weight, rules)) // most))
    dealt: list[list[UrlRule]] = [[] for _ in range(n)]
    for r in rules:
        dealt[xxhash.xxh64_intdigest(r.host.encode()) % n].append(r)
    return [b for b in dealt if b]


def _lookup(rules: list[UrlRule]):
    """A function from (hosts, paths) to the best fitting rule of these, or None, for each URL."""
    by_host: dict[str, set[int]] = {}
    for r in rules:
        by_host.setdefault(r.host, set()).add(len(r.path))
    hosts = sorted(by_host)
    lengths = [sorted(by_host[h]) for h in hosts]
    host_index = DigestArray.pack([h.encode() for h in hosts], list(range(len(hosts))))
    rule_index = DigestArray.pack([f"{r.host}\0{r.path}".encode() for r in rules], list(range(len(rules))))
    texts = [(r.host, r.path, r.verdict) for r in rules]

    def open_index():
        of_host, of_rule = DigestArray.mapped(host_index), DigestArray.mapped(rule_index)

        def best(urls: list[tuple[str, str]]) -> list[tuple[str, str, str] | None]:
            names = list({s for host in {h for h, _ in urls} for s in suffixes(host)})
            known = {s: k for s, k in zip(names, of_host.find([s.encode() for s in names]).tolist(), strict=True) if k >= 0}
            asked, owner = [], []
            for i, (host, path) in enumerate(urls):
                for s in suffixes(host):
                    for n in lengths[known[s]] if s in known else ():
                        if n <= len(path):
                            asked.append(f"{s}\0{path[:n]}".encode())
                            owner.append(i)
            out: list[tuple[str, str, str] | None] = [None] * len(urls)
            for i, k in zip(owner, of_rule.find(asked).tolist(), strict=True):
                if k >= 0:
                    out[i] = better(out[i], texts[k])
            return out

        return best

    return open_index


def better(a: tuple[str, str, str] | None, b: tuple[str, str, str] | None) -> tuple[str, str, str] | None:
    """Of two rules (host, path, verdict) that fit, the one that decides."""
    rank = lambda r: (len(r[0]) + len(r[1]), len(r[0]), r[2] == "block")
    return b if a is None or b is not None and rank(b) > rank(a) else a


def judge_urls(df: DataFrame, rules: Iterable[UrlRule], key: str, url: str = "url", default: str = "allow", max_index_bytes: int = 32 << 20) -> DataFrame:
    """key, host, path, rule and verdict of each row.

    Host and path of a null URL, or one without ``://``, are empty and no rule fits. Equal rules with both verdicts
    block. Rows with equal or null keys are judged one by one; other columns of df are not read. A key that has the
    name of a result column comes back as key_<name>.
    """
    best: dict[str, UrlRule] = {}
    for r in rules:
        if r.host + "\0" + r.path not in best or r.verdict == "block":
            best[r.host + "\0" + r.path] = r
    text = F.coalesce(F.col(url), F.lit(""))
    out = df.select(F.col(key).alias("url_key"), ascii_lower(F.regexp_extract(text, r"://([^/?#]*)([^?#]*)", 1)).alias("host"), F.regexp_extract(text, r"://([^/?#]*)([^?#]*)", 2).alias("path"))
    out = out.select("*", F.lit(None).cast("string").alias("rule"), F.lit(default).alias("verdict"), F.lit(0).alias("rule_host_len"))
    schema = T.StructType([T.StructField(f.name, f.dataType) for f in out.schema])
    for block in _blocks(list(best.values()), max_index_bytes):
        opener = df.sparkSession.sparkContext.broadcast(_Index(block))

        def run(batches: Iterator[pd.DataFrame], opener=opener) -> Iterator[pd.DataFrame]:
            lookup = opener.value.open()
            for b in batches:
                rules, verdicts, lens = b["rule"].tolist(), b["verdict"].tolist(), b["rule_host_len"].tolist()
                for i, new in enumerate(lookup(list(zip(b["host"], b["path"], strict=True)))):
                    old = (rules[i][: lens[i]], rules[i][lens[i] :], verdicts[i]) if rules[i] is not None else None
                    if new is not None and better(old, new) is new:
                        rules[i], verdicts[i], lens[i] = new[0] + new[1], new[2], len(new[0])
                yield b.assign(rule=pd.Series(rules, b.index, dtype=object), verdict=verdicts, rule_host_len=np.asarray(lens, np.int32))

        out = out.mapInPandas(run, schema)
    return out.select(F.col("url_key").alias(f"key_{key}" if key in ("host", "path", "rule", "verdict") else key), "host", "path", "rule", "verdict")


class _Index:
    """What is broadcast: the rules of one block. Each worker builds and maps its arrays once for all its tasks."""

    _open: dict[int, object] = {}

    def __init__(self, rules: list[UrlRule]):
        self.rules = [(r.host, r.path, r.verdict) for r in rules]
        self.id = hash(tuple(self.rules))

    def open(self):
        if self.id not in _Index._open:
            _Index._open[self.id] = _lookup([UrlRule(*r) for r in self.rules])()
        return _Index._open[self.id]


#: The rules of the query.
RULES = [UrlRule.parse("org/", "allow"), UrlRule.parse("example.org/es/", "block"), UrlRule.parse("example.org/en/1", "block"), UrlRule.parse("com/fr/", "allow"), UrlRule.parse("com/de/", "block")]

ORACLE = r"""
WITH u AS (
  SELECT page_id, translate(regexp_extract(coalesce(url, ''), '://([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(coalesce(url, ''), '://([^/?#]*)([^?#]*)', 2) AS path FROM pages),
r AS (SELECT * FROM (VALUES ('org', '/', 'allow'), ('example.org', '/es/', 'block'), ('example.org', '/en/1', 'block'), ('com', '/fr/', 'allow'), ('com', '/de/', 'block')) AS t(rh, rp, rv)),
m AS (
  SELECT u.page_id, arg_max(rh || rp, length(rh) + length(rp)) AS rule, arg_max(rv, length(rh) + length(rp)) AS rv
  FROM u JOIN r ON (u.host = rh OR ends_with(u.host, '.' || rh)) AND starts_with(u.path, rp) GROUP BY u.page_id)
SELECT u.page_id, u.host, u.path, m.rule, coalesce(m.rv, 'allow') AS verdict FROM u LEFT JOIN m ON u.page_id = m.page_id
"""


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return judge_urls(table(spark, sf_dir, "pages"), RULES, "page_id")
