"""Exact Jaccard self-join of documents as sets of word shingles, by partitioning the universe of shingles.

Two sets of sizes n and m with Jaccard similarity of at least p/q differ in at most H = (n + m)(q - p) / (q + p)
shingles. Shingles are hashed into segments, as many as the size band of a set needs, so a linked pair has a segment
without a difference, or with one, for any allocation of tolerances 0 or 1 to segments that sums up beyond H. A set
indexes the subset that each segment holds of it, and for some segments also what is left of the subset after one
deletion. It probes, in its own band and those of smaller sets it may link with, the segments that an allocation picks
by cost: large subsets first, as few sets share them, one-deletion neighbourhoods where subsets are too few, never an
empty subset unless a set has nothing else. Equal signatures of a probing and an indexing set make a candidate;
candidates are verified on whole sets.

What reaches the driver is a few counts. Equal sets meet under one id at once. Signatures travel packed, in blocks by
bucket of the hash. Groups of near copies are not expanded into pairs: a round verifies, for each set, the smallest id
it shares most signatures with, and joins components; when rounds bring nothing new, the pairs that still lie across
components are verified in full. A pair is left out only when its two sets are already connected.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache, reduce
from typing import NamedTuple

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise, small_batches, table, tidy

SHINGLE_WORDS, P, Q = 5, 75, 100
#: Rows of signatures a bucket should hold, signatures a document has, roughly; sets up to SMALL index every deletion,
#: others those of DELETIONS segments; rounds of stars before the rest is paired; cells of a profile, and how many make a coarse one; rows of signatures that
#: are paired in one place; hashes or pairs that are held at once; empty subsets that one pass looks for.
BUCKET_ROWS, ROWS_PER_DOC, SMALL, DELETIONS, STAR_ROUNDS, CELLS, COARSE, SHARE_ROWS, AT_ONCE, WANTED = 200_000, 400, 256, 8, 1, 1024, 8, 6_000, 500_000, 100_000
#: Rows of up to three numbers that are broadcast; more are joined.
MOST_SENT = 2_000_000
INDEX, INDEX_CUT, PROBE, PROBE_WIDE, PROBE_CUT = 1, 2, 4, 8, 16
NO_KEY = -(1 << 63)
U = np.uint64


# --- sets


#: A random number for each byte at each of the first 64 places of a word; the sum over a word is its hash.
_BYTES = np.random.default_rng(20).integers(0, 1 << 64, 64 << 8, U)
_IN_WORD = np.array([c not in b" \t\n\r\x0b\x0c" for c in range(256)], np.int8)


def word_hashes(text: bytes) -> np.ndarray:
    """A 64-bit hash for each word of a text."""
    b = np.frombuffer(text, np.uint8)
    inside = np.zeros(len(b) + 2, np.int8)
    inside[1:-1] = _IN_WORD[b]
    edges = np.flatnonzero(inside[1:] != inside[:-1])
    starts, ends = edges[::2], edges[1::2]
    if not len(starts):
        return np.zeros(0, U)
    length = ends - starts
    upto = length.cumsum()
    first = upto - length
    place = np.arange(upto[-1]) - first.repeat(length)
    h = np.add.reduceat(_BYTES[(np.minimum(place, 63) << 8) | b[inside[1:-1].view(bool)]], first)
    for i in np.flatnonzero(length > 64):
        h[i] = xxhash.xxh3_64_intdigest(text[starts[i] : ends[i]])
    return h


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def shingle_set(text: str | None, words: int = SHINGLE_WORDS) -> np.ndarray:
    """The sorted 64-bit hashes of a text's distinct shingles. Bytes' lower() knows A-Z only."""
    h = word_hashes((text or "").encode("utf-8", "surrogatepass").lower())
    n = max(1, len(h) - words + 1) if len(h) else 0
    x = h[:n].copy()
    for k in range(1, min(words, len(h))):
        x *= U(0x9E3779B97F4A7C15)
        x += h[k : n + k]
    x = mix(x + U(len(h) if len(h) < words else words))
    x.sort()
    return x[np.concatenate([[True], x[1:] != x[:-1]])] if n else x


def alike(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sets link: Q * intersection >= P * union."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return len(a) > 0 and len(b) > 0 and Q * both >= P * (len(a) + len(b) - both)


# --- segments and allocation


class Band(NamedTuple):
    number: int
    low: int
    high: int
    segments: int
    cut: int


def most_different(n: int, m: int) -> int:
    """How many shingles two linked sets of these sizes may differ in."""
    return (n + m) * (Q - P) // (Q + P)


@lru_cache(maxsize=None)
def bands_upto(n: int) -> tuple[Band, ...]:
    """Size bands whose ends are in the ratio of the threshold, each with its number of segments."""
    out: list[Band] = []
    low = 1
    while low <= n:
        high = max(low, low * Q // P)
        small = high <= SMALL
        segments = 1
        while not _enough(segments, low, high, segments if small else DELETIONS):
            segments += 1 + segments // 200
        out.append(Band(len(out), low, high, segments, segments if small else DELETIONS))
        low = high + 1
    return tuple(out)


def _enough(segments: int, low: int, high: int, cut: int) -> bool:
    """Whether sets of a band, and larger ones that probe it, will find enough subsets that aren't empty (by four standard deviations)."""
    for n in (low, high, high * Q // P):
        empty = np.exp(-n / segments)
        filled = min(n, segments * (1 - empty) - 4 * np.sqrt(segments * empty * (1 - empty)))
        if filled + min(cut, segments) / 2 < most_different(n, min(n, high)) + 1:
            return False
    return True


def band_of(n: int) -> Band:
    return next(b for b in reversed(bands_upto(1 << (n - 1).bit_length())) if b.low <= n)


@lru_cache(maxsize=1 << 16)
def reached(n: int) -> tuple[Band, ...]:
    """The bands with sets of up to n shingles that a set of n may link with, without being equal."""
    return tuple(b for b in bands_upto(1 << (n - 1).bit_length()) if b.low <= n and b.high * Q >= n * P and most_different(n, min(n, b.high)) >= 1)


def allocate(ids: np.ndarray, sizes: np.ndarray, starts: np.ndarray, units: int, cut: int, cost: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Which filled segments get tolerance 0 at least, and which of these 1, for ``units`` in all at the least cost.

    A subset is found by as many sets as have its rarest shingle, at most; without counts, small subsets cost more. A
    second unit of a segment costs that of the subsets with one deletion, of at least two shingles, where its number
    allows one-deletion neighbourhoods. Units are taken in order of cost; a segment's second never costs less than its first.
    """
    n = len(ids)
    first = np.minimum.reduceat(cost, starts) if cost is not None else 1.0 / sizes
    able = np.flatnonzero((ids < cut) & (sizes > 1)) if n < units or cost is not None else np.zeros(0, np.int64)
    if not len(able):
        plain = np.zeros(n, bool)
        plain[np.argsort(first)[:units]] = True
        return plain, np.zeros(n, bool)
    if cost is None:
        second = first[able] + sizes[able]
    else:
        # One deletion leaves the rarest shingle but once, when it is the next rarest that counts.
        rest = cost.copy()
        rarest = np.lexsort((cost, np.repeat(np.arange(n), sizes)))[starts]
        rest[rarest] = np.iinfo(cost.dtype).max
        second = np.maximum(first[able], (sizes[able] - 1) * first[able] + np.minimum.reduceat(rest, starts)[able])
    taken = np.argsort(np.concatenate([first, second]), kind="stable")[:units]
    plain, wide = np.zeros(n, bool), np.zeros(n, bool)
    plain[taken[taken < n]] = True
    wide[able[taken[taken >= n] - n]] = True
    return plain, wide & plain


def signatures(s: np.ndarray, wanted_empty: frozenset[tuple[int, int]] = frozenset(), cost: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, list[tuple[int, int]]]:
    """Signatures of a set, their roles, and the empty subsets it must probe (band and segment; nearly never any)."""
    n, sigs, roles, need = len(s), [], [], []
    if not n:
        return np.zeros(0, U), np.zeros(0, np.uint8), need
    own = band_of(n)
    bands = reached(n)
    for b in bands if own in bands else (*bands, own):
        seg = ((s >> U(32)) * U(b.segments) >> U(32)).astype(np.int64)  # in order, as hashes are
        starts = np.concatenate([[0], np.flatnonzero(seg[1:] != seg[:-1]) + 1])
        ids = seg[starts]
        sizes = np.concatenate([starts[1:], [n]]) - starts
        sums = np.add.reduceat(s, starts)
        salt = mix(U(b.number << 40) + ids.astype(U) + U(1))
        role = np.full(len(ids), INDEX if b is own else 0, np.uint8)
        wide = np.zeros(len(ids), bool)
        if b in bands:
            units = most_different(n, min(n, b.high)) + 1
            plain, wide = allocate(ids, sizes, starts, units, b.cut, cost)
            role[plain] |= PROBE
            role[wide] |= PROBE_WIDE
            if (short := units - int(plain.sum()) - int(wide.sum())) > 0:
                empty = np.setdiff1d(np.arange(b.segments), ids)[:short]
                need += [(b.number, int(i)) for i in empty]
                sigs.append(mix(mix(U(b.number << 40) + empty.astype(U) + U(1))))
                roles.append(np.full(len(empty), PROBE, np.uint8))
        keep = np.flatnonzero(role)
        sigs.append(mix(sums[keep] ^ salt[keep]))
        roles.append(role[keep])
        cut = wide.copy()
        if b is own:
            cut |= (ids < b.cut) & (sizes > 1)
        if cut.any():
            rows = np.repeat(cut, sizes)
            at = np.repeat(np.arange(len(ids)), sizes)[rows]
            sigs.append(mix((sums[at] - s[rows]) ^ salt[at]))
            roles.append(np.where(wide[at], PROBE_CUT, 0).astype(np.uint8) | np.where((b is own) & (ids[at] < b.cut), INDEX_CUT, 0).astype(np.uint8))
        if b is own and wanted_empty:
            empty = np.array([i for k, i in wanted_empty if k == b.number and i not in set(ids.tolist())], np.int64)
            sigs.append(mix(mix(U(b.number << 40) + empty.astype(U) + U(1))))
            roles.append(np.full(len(empty), INDEX, np.uint8))
    return np.concatenate(sigs), np.concatenate(roles), need


def empty_signatures(s: np.ndarray, wanted: dict[int, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """What signatures() gives of a set for the wanted empty subsets (segments by band), without the rest: those the set indexes, and those it must probe."""
    sigs, roles = [np.zeros(0, U)], [np.zeros(0, np.uint8)]
    own, bands = band_of(len(s)), reached(len(s))
    for b in bands if own in bands else (*bands, own):
        if b.number not in wanted:
            continue
        sizes = np.bincount(((s >> U(32)) * U(b.segments) >> U(32)).astype(np.int64), minlength=b.segments)
        empty, asked = np.flatnonzero(sizes == 0), wanted[b.number]
        # Each filled segment gives a unit, and a second one where it holds two shingles and allows deletions.
        short = most_different(len(s), min(len(s), b.high)) + 1 - (b.segments - len(empty)) - int((sizes[: b.cut] > 1).sum()) if b in bands else 0
        for some, role in ((empty if b is own else empty[:0], INDEX), (empty[: max(0, short)], PROBE)):
            some = np.intersect1d(some, asked)
            sigs.append(mix(mix(U(b.number << 40) + some.astype(U) + U(1))))
            roles.append(np.full(len(some), role, np.uint8))
    return np.concatenate(sigs), np.concatenate(roles)


# --- how many sets have a shingle, roughly


class Counts:
    """Two arrays of counts by ranges of the hash's bits: a shingle is in as many texts as the smaller says, less what others add on average."""

    BITS, SLICES = 19, 16

    def __init__(self, arrays: np.ndarray):
        self.arrays, self.others = arrays, int(arrays[0].mean()) if arrays.size else 0

    @classmethod
    def cells(cls, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return (s >> U(64 - cls.BITS)).astype(np.int64), (s & U((1 << cls.BITS) - 1)).astype(np.int64)

    def of(self, s: np.ndarray) -> np.ndarray:
        high, low = self.cells(s)
        return np.maximum(np.minimum(self.arrays[0][high], self.arrays[1][low]) - self.others, 1)

    @classmethod
    def gather(cls, rows: DataFrame) -> Counts:
        """Over all texts. A task adds up its own arrays; their slices meet at the reducers, and the driver gets one sum, of fixed size."""

        def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            mine = np.zeros((2, 1 << cls.BITS), np.int32)
            held, n = [], 0

            def settle() -> None:
                for k, cell in enumerate(cls.cells(np.concatenate(held))):
                    mine[k] += np.bincount(cell, minlength=1 << cls.BITS).astype(np.int32)
                held.clear()

            for b in batches:
                for t in b["text"]:
                    held.append(shingle_set(t))
                    n += len(held[-1])
                    if n >= AT_ONCE // 4:
                        settle()
                        n = 0
            if held:
                settle()
            tidy()
            if mine.any():
                yield pd.DataFrame({"slice": range(cls.SLICES), "counts": [x.tobytes() for x in mine.reshape(cls.SLICES, -1)]})

        def add(pdf: pd.DataFrame) -> pd.DataFrame:
            total = sum(np.frombuffer(x, np.int32).astype(np.int64) for x in pdf["counts"])
            tidy()
            return pd.DataFrame({"slice": [pdf["slice"].iloc[0]], "counts": [np.minimum(total, 1 << 30).astype(np.int32).tobytes()]})

        found = rows.select("text").mapInPandas(count, "slice int, counts binary").groupBy("slice").applyInPandas(add, "slice int, counts binary").collect()
        if not found:
            return cls(np.ones((2, 1 << cls.BITS), np.int32))
        return cls(np.concatenate([np.frombuffer(r.counts, np.int32) for r in sorted(found, key=lambda r: r.slice)]).reshape(2, -1))


# --- blocks of signatures by bucket

_BLOCK = "bucket int, kind int, n int, sigs binary, ids binary, roles binary"
#: Kinds of rows: signatures; documents with their set's id and size; empty subsets that probes need.
SIGNATURES, MEMBERS, NEEDED = 0, 1, 2


def _emit(batches: Iterator[pd.DataFrame], buckets: int, counts: Counts | None, wanted: dict[int, np.ndarray] | None = None) -> Iterator[pd.DataFrame]:
    """Blocks from rows (key, mark, text). Sets already seen by this task only add a member. With wanted, only the signatures of those empty subsets."""
    seen: set[int] = set()
    sig, role, owner, members, needed = [], [], [], [], []

    def flush() -> pd.DataFrame:
        rows = []
        if members:
            m = np.array(members, np.int64)
            rows.append((int(m[0, 1]) % buckets, MEMBERS, len(m), m[:, 0].tobytes(), m[:, 1].tobytes(), m[:, 2:].tobytes()))
        if needed:
            m = np.array(sorted(set(needed)), np.int64)
            rows.append((int(m[0, 1]) % buckets, NEEDED, len(m), m[:, 0].tobytes(), m[:, 1].tobytes(), b""))
        if sig:
            s, r = np.concatenate(sig), np.concatenate(role)
            o = np.repeat(np.array([x for x, _ in owner], np.int64), [n for _, n in owner])
            bucket = ((s >> U(32)) * U(buckets) >> U(32)).astype(np.int64)
            order = np.argsort(bucket.astype(np.uint16) if buckets < 1 << 16 else bucket, kind="stable")
            s, r, o, bucket = s[order], r[order], o[order], bucket[order]
            starts = np.nonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]]))[0].tolist()
            tails = s.view(np.uint8).reshape(-1, 8)[:, :5]  # the low 40 bits; a bucket implies the rest nearly always, and verification is exact
            for lo, hi in zip(starts, [*starts[1:], len(s)], strict=True):
                rows.append((int(bucket[lo]), SIGNATURES, hi - lo, tails[lo:hi].tobytes(), o[lo:hi].tobytes(), r[lo:hi].tobytes()))
        for x in (sig, role, owner, members, needed):
            x.clear()
        return pd.DataFrame(rows, columns=["bucket", "kind", "n", "sigs", "ids", "roles"])

    total = 0
    for b in batches:
        for key, mark, text in zip(b["key"].tolist(), b["mark"].tolist(), b["text"], strict=True):
            s = shingle_set(text)
            name = xxhash.xxh3_64_intdigest(s.tobytes()) >> 1
            if wanted is None:
                members.append((key, name, len(s), mark))
            if name in seen or not len(s):
                continue
            seen.add(name)
            x, r, need = signatures(s, cost=counts.of(s)) if wanted is None else (*empty_signatures(s, wanted), [])
            if len(x):
                sig.append(x)
                role.append(r)
                owner.append((name, len(x)))
            needed += need
            total += len(x) + 1
            if total >= AT_ONCE // 2 or len(members) >= 20_000:
                yield flush()
                total = 0
    yield flush()
    tidy()


def _groups(pdf: pd.DataFrame) -> pd.DataFrame:
    """Of one bucket: what signature groups with a probing and another indexing set hold, and the members as rows."""
    out = {k: [np.zeros(0, np.int64)] for k in ("kind", "sig", "id", "size", "mark", "role")}

    def add(kind: int, sig, ids, size=0, mark=0, role=0) -> None:
        for k, x in (("kind", kind), ("sig", sig), ("id", ids), ("size", size), ("mark", mark), ("role", role)):
            out[k].append(np.broadcast_to(np.asarray(x, np.int64), len(ids)))

    blocks = pdf[pdf["kind"] == SIGNATURES]
    for kind in (MEMBERS, NEEDED):
        for a, b, c in pdf.loc[pdf["kind"] == kind, ["sigs", "ids", "roles"]].itertuples(index=False):
            a, b, c = np.frombuffer(a, np.int64), np.frombuffer(b, np.int64), np.frombuffer(c, np.int64).reshape(-1, 2)
            add(kind, a, b, *((c[:, 0], c[:, 1]) if kind == MEMBERS else ()))
    if len(blocks):
        n = int(blocks["n"].sum())
        wide = np.zeros((n, 8), np.uint8)
        wide[:, :5] = np.frombuffer(b"".join(blocks["sigs"]), np.uint8).reshape(-1, 5)
        sig = wide.view(np.int64)[:, 0]
        ids, role = np.frombuffer(b"".join(blocks["ids"]), np.int64), np.frombuffer(b"".join(blocks["roles"]), np.uint8)
        # Most signatures occur once: only the others are sorted by set as well.
        order = np.argsort(sig)
        same = sig[order][1:] == sig[order][:-1]
        order = order[np.concatenate([[False], same]) | np.concatenate([same, [False]])]
        sig, ids, role = sig[order], ids[order], role[order]
        order = np.lexsort((ids, sig))
        sig, ids, role = sig[order], ids[order], role[order]
        if len(sig):
            # One row for each signature and set, with the roles of all its copies.
            first = np.nonzero(np.concatenate([[True], (sig[1:] != sig[:-1]) | (ids[1:] != ids[:-1])]))[0]
            sig, ids, role = sig[first], ids[first], np.bitwise_or.reduceat(role, first)
            first = np.nonzero(np.concatenate([[True], sig[1:] != sig[:-1]]))[0]
            several = np.diff(np.append(first, len(sig)))
            any_probe = np.bitwise_or.reduceat(role, first)
            good = np.repeat((several > 1) & ((any_probe & (PROBE | PROBE_WIDE | PROBE_CUT)) > 0) & ((any_probe & (INDEX | INDEX_CUT)) > 0), several)
            sig, ids, role = sig[good], ids[good], role[good]
            add(SIGNATURES, sig + (int(blocks["bucket"].iloc[0]) << 40), ids, role=role)
    found = pd.DataFrame({k: np.concatenate(v) for k, v in out.items()})
    tidy()
    return found


# --- verification and components


def _verify(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    @lru_cache(maxsize=64)
    def of(text: str) -> np.ndarray:
        return shingle_set(text)

    for b in batches:
        keep = [alike(of(x), of(y)) for x, y in zip(b["text_a"], b["text_b"], strict=True)]
        yield b.loc[keep, ["a", "b"]]
    tidy()


def _profile(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """A set's size, and how many of its hashes lie in each of CELLS ranges, up to 255."""
    for b in batches:
        rows = []
        for i, t in zip(b["id"], b["text"], strict=True):
            s = shingle_set(t)
            rows.append((i, len(s), np.minimum(np.bincount((s >> U(54)).astype(np.int64), minlength=CELLS), 255).astype(np.uint8).tobytes()))
        yield pd.DataFrame(rows, columns=["id", "size", "cells"])
    tidy()


def near(n: np.ndarray, m: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Of pairs of sets of sizes n and m with profiles x and y, or sums over cells of these, those that may link: two sets differ in at least as many shingles as their profiles do."""
    apart = np.abs(x.astype(np.int16) - y).sum(axis=1, dtype=np.int32)
    return (apart <= (n + m) * (Q - P) // (Q + P)) & (np.minimum(n, m) * Q >= np.maximum(n, m) * P)


def _cells(found) -> np.ndarray:
    return np.frombuffer(b"".join(found), np.uint8).reshape(-1, CELLS)


def _possible(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for b in batches:
        yield b.loc[near(b["size_a"].to_numpy(), b["size_b"].to_numpy(), _cells(b["cells_a"]), _cells(b["cells_b"])), ["a", "b", "n"]]
    tidy()


def possible(pairs: DataFrame, profiles: DataFrame) -> DataFrame:
    """Of candidates (a, b, n) those that may link."""
    of = lambda k: profiles.select(F.col("id").alias(k), F.col("size").alias(f"size_{k}"), F.col("cells").alias(f"cells_{k}"))
    return pairs.join(of("a"), "a").join(of("b"), "b").mapInPandas(_possible, "a long, b long, n long")


def _pair_share(rows: pd.DataFrame, profiles: pd.DataFrame) -> pd.DataFrame:
    """Of a share's signature groups the candidates across components that may link, each once.

    Every probe of a group meets every index entry of it; in a cell of a group that is dealt out, those of the other side.
    """
    profiles = profiles.sort_values("id")
    names = profiles["id"].to_numpy(np.int64)
    size, cells = profiles["size"].to_numpy(np.int64), _cells(profiles["cells"])
    coarse = cells.reshape(-1, CELLS // COARSE, COARSE).sum(axis=2, dtype=np.int16)
    rows = rows.sort_values("cell")
    cell, at, label, role, side = rows["cell"].to_numpy(), np.searchsorted(names, rows["id"].to_numpy(np.int64)), rows["label"].to_numpy(), rows["role"].to_numpy(), rows["side"].to_numpy()
    probes, entries = np.flatnonzero(role & (PROBE | PROBE_WIDE | PROBE_CUT)), np.flatnonzero(role & (INDEX | INDEX_CUT))
    first, last = (np.searchsorted(cell[entries], cell[probes], how) for how in ("left", "right"))
    upto = np.concatenate([[0], np.cumsum(last - first)])
    found, lo = [np.zeros(0, np.int64)], 0
    while lo < len(probes):
        hi = max(lo + 1, int(np.searchsorted(upto, upto[lo] + AT_ONCE, "right")) - 1)
        n = last[lo:hi] - first[lo:hi]
        x = np.repeat(probes[lo:hi], n)
        y = entries[np.repeat(first[lo:hi] - upto[lo:hi], n) + np.arange(upto[lo], upto[hi])]
        meet = ((role[y] & INDEX) > 0) | ((role[x] & PROBE_WIDE) > 0) & ((role[y] & INDEX_CUT) > 0)
        meet &= (label[x] != label[y]) & ((side[x] < 0) | (side[x] != side[y]))
        x, y = at[x[meet]], at[y[meet]]
        pairs = np.unique(np.minimum(x, y) * len(names) + np.maximum(x, y))
        for k in range(0, len(pairs), 4_000):
            part = pairs[k : k + 4_000]
            for view in (coarse, cells):
                a, b = np.divmod(part, len(names))
                part = part[near(size[a], size[b], view[a], view[b])]
            found.append(part)
        lo = hi
    a, b = np.divmod(np.unique(np.concatenate(found)), max(1, len(names)))
    out = pd.DataFrame({"a": names[a], "b": names[b]})
    tidy()
    return out


def across(groups: DataFrame, profiles: DataFrame) -> DataFrame:
    """Candidates (a, b) across components that may link, of groups (sig, id, role, label).

    Groups are dealt into shares of about SHARE_ROWS rows, each paired in one place; a pair that several shares find is
    kept once. Signatures whose groups hold the same smallest label are a family, and a family that fits a share is in
    one, so that its pairs are looked at once; a larger one is dealt by signature. A single group that exceeds a share
    is dealt by halves of shares: its rows go to the cells of their part with every part, and pairs to the cell of
    both their parts.
    """
    several = groups.groupBy("sig").agg(F.min("label").alias("family"), F.max("label").alias("other"), F.count("*").alias("n")).where("family <> other").select("sig", "family", "n")
    several = materialise(several.withColumn("parts", F.when(F.col("n") > SHARE_ROWS, F.ceil(2 * F.col("n") / SHARE_ROWS)).otherwise(1).cast("int")), "several")
    total = several.agg(F.sum(F.col("n") * F.col("parts"))).first()[0] or 0
    families = materialise(several.groupBy("family").agg(F.ceil(F.sum("n") / SHARE_ROWS).alias("shares")).where("shares > 1"), "large-families")
    few = families.count() <= MOST_SENT
    several = several.join(F.broadcast(families) if few else families, "family", "left")
    shares = total // SHARE_ROWS + 1
    g = groups.join(several, "sig").withColumn("own", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int"))
    g = g.select("*", F.explode(F.when(F.col("parts") > 1, F.sequence(F.lit(0), F.col("parts") - 1)).otherwise(F.array(F.lit(0)))).alias("with"))
    lower, upper = F.least("own", "with"), F.greatest("own", "with")
    large = F.col("parts") > 1
    cell = F.when(large, F.xxhash64("sig", lower, upper)).otherwise(F.col("sig"))
    share = F.pmod(F.when(large, F.xxhash64("sig", lower, upper)).when(F.col("shares") > 1, F.xxhash64("family", F.pmod(F.xxhash64("sig"), F.col("shares")))).otherwise(F.xxhash64("family")), F.lit(shares))
    # Within a cell of one part with itself all pairs count, as in a group that isn't dealt out.
    g = g.select(share.alias("share"), cell.alias("cell"), "id", "label", "role", F.when(large & (lower < upper), F.col("own")).otherwise(-1).alias("side"))
    of = g.select(F.col("share").alias("s"), F.col("id").alias("set")).distinct().join(profiles.withColumnRenamed("id", "set"), "set").select("s", F.col("set").alias("id"), "size", "cells")
    return g.groupBy("share").cogroup(of.groupBy("s")).applyInPandas(_pair_share, "a long, b long").distinct()


def verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """Of pairs (a, b) of sets those that link."""
    both = pairs.join(texts.select(F.col("id").alias("b"), F.col("text").alias("text_b")), "b").join(texts.select(F.col("id").alias("a"), F.col("text").alias("text_a")), "a")
    return materialise(both.select("a", "b", "text_a", "text_b").mapInPandas(_verify, "a long, b long"), "links")


def merge_components(labels: DataFrame, links: DataFrame) -> tuple[DataFrame, bool]:
    """labels (id, label, weight), with labels that links (a, b) join replaced by the smallest of them, and whether any was.

    Labels are the nodes of a graph that shrinks: each takes the smallest label next to it, chains are followed to
    their ends, and links within a label go.
    """
    if links.isEmpty():
        return labels, False
    a, b = labels.select(F.col("id").alias("a"), F.col("label").alias("x")), labels.select(F.col("id").alias("b"), F.col("label").alias("y"))
    edges = materialise(links.join(a, "a").join(b, "b").where("x <> y").select("x", "y").distinct(), "edges")
    changed = False
    while not edges.isEmpty():
        changed = True
        both = edges.unionByName(edges.select(F.col("y").alias("x"), F.col("x").alias("y")))
        parent = materialise(both.groupBy("x").agg(F.least(F.min("y"), F.col("x")).alias("p")), "parents")
        while not parent.join(parent.where("x <> p").select(F.col("x").alias("p")), "p", "left_semi").isEmpty():
            parent = materialise(parent.join(parent.select(F.col("x").alias("p"), F.col("p").alias("pp")), "p").select("x", F.col("pp").alias("p")), "parents")
        labels = materialise(labels.join(parent.withColumnRenamed("x", "label"), "label", "left").select("id", F.coalesce("p", "label").alias("label"), "weight"), "labels")
        px, py = parent.select("x", F.col("p").alias("px")), parent.select(F.col("x").alias("y"), F.col("p").alias("py"))
        edges = materialise(edges.join(px, "x").join(py, "y").where("px <> py").select(F.col("px").alias("x"), F.col("py").alias("y")).distinct(), "edges")
    return labels, changed


def link_documents(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_shingles and component_id of every document: the smallest key that links reach, its own included.

    Null and empty texts, and texts of white space, have no shingles and link with nothing. Equal sets link. Rows that
    repeat a key count as documents with that key. A null key is reached by links but is never the smallest; where no
    document of a component has a key, component_id is null.
    """
    rows = docs.select(F.coalesce(F.col(key).cast("long"), F.lit(NO_KEY)).alias("key"), F.xxhash64(F.col(text)).alias("mark"), F.col(text).alias("text"))
    buckets = max(128, rows.select("key").count() * ROWS_PER_DOC // BUCKET_ROWS)

    counts = docs.sparkSession.sparkContext.broadcast(Counts.gather(rows))

    def grouped(blocks: DataFrame) -> DataFrame:
        return materialise(blocks.groupBy("bucket").applyInPandas(_groups, "kind long, sig long, id long, size long, mark long, role long"), "candidates")

    all_found = grouped(rows.mapInPandas(lambda it: _emit(it, buckets, counts.value), _BLOCK))
    members = all_found.where(F.col("kind") == MEMBERS).select(F.col("sig").alias("key"), "id", "size", "mark")
    groups = all_found.where(F.col("kind") == SIGNATURES).select("sig", "id", "role")
    first = members.where("size > 0").groupBy("id").agg(F.min(F.struct("key", "mark")).alias("first"), F.first("size").alias("size"))

    def with_empty(needed: list) -> DataFrame:
        """Groups of needed empty subsets (band, segment): they are indexed by sets of that band, and probed by these and sets of the next sizes."""
        wanted = {k: np.array([r.id for r in needed if r.sig == k], np.int64) for k in {r.sig for r in needed}}
        sizes = [(b.low, b.high * Q // P) for b in bands_upto(1 << 40) if b.number in wanted]
        sets = first.where(reduce(Column.__or__, [F.col("size").between(*x) for x in sizes])).select("first.key", "first.mark")
        some = rows.join(F.broadcast(sets), ["key", "mark"]) if sets.count() <= MOST_SENT else rows
        return grouped(some.mapInPandas(lambda it: _emit(it, buckets, None, wanted), _BLOCK)).where(F.col("kind") == SIGNATURES).select("sig", "id", "role")

    # Empty subsets that probes need are nearly never any; a pass over the texts of the sizes that meet there looks for as
    # many as a driver can hold. Their groups are new, as no set indexed them before.
    needed = all_found.where(F.col("kind") == NEEDED).select("sig", "id").distinct()
    passes = -(-needed.count() // WANTED)
    if passes:
        needed = materialise(needed, "needed")
        groups = reduce(DataFrame.unionByName, [with_empty(needed.where(F.pmod(F.xxhash64("sig", "id"), F.lit(passes)) == k).collect()) for k in range(passes)], groups)

    # A text and a profile for each set that has a candidate.
    asked = materialise(groups.select("id").distinct().join(first, "id").select("id", "first.key", "first.mark"), "asked")
    n = asked.count()
    texts = materialise(rows.join(F.broadcast(asked) if n <= MOST_SENT else asked, ["key", "mark"]).select("id", "text"), "texts")
    if texts.select("id").count() > n:  # rows that repeat
        texts = texts.groupBy("id").agg(F.first("text").alias("text"))
    profiles = materialise(texts.mapInPandas(_profile, "id long, size long, cells binary"), "profiles")
    weight = groups.groupBy("id").agg(F.count("*").alias("weight"))
    labels = materialise(asked.join(weight, "id").select("id", F.col("id").alias("label"), "weight"), "labels")

    # Stars first, so that near copies fall together without being paired: around the sets with the most candidates.
    # Signatures whose sets have one label are done with.
    tested = None
    for _ in range(STAR_ROUNDS):
        g = groups.join(labels, "id")
        pivot = g.groupBy("sig").agg(F.max(F.when(F.col("role").bitwiseAND(F.lit(INDEX)) > 0, F.struct("weight", "id", "label"))).alias("p"), F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo <> hi")
        g = materialise(g.join(pivot.select("sig", F.col("p.id").alias("a"), F.col("p.label").alias("other")), "sig"), "groups")
        stars = g.where("label <> other").groupBy("a", F.col("id").alias("b")).agg(F.count("*").alias("n"))
        if tested is not None:
            stars = stars.join(tested, ["a", "b"], "left_anti")
        best = stars.groupBy("b").agg(F.max(F.struct("n", F.negate("a").alias("m"))).alias("best")).select(F.negate("best.m").alias("a"), "b", F.col("best.n").alias("n"))
        best = materialise(best, "stars")
        tested = best.select("a", "b") if tested is None else tested.unionByName(best.select("a", "b"))
        groups = g.select("sig", "id", "role")
        labels, changed = merge_components(labels, verified(possible(best, profiles), texts))
        if not changed:
            break

    # What still lies across components, in full.
    labels, _ = merge_components(labels, verified(across(groups.join(labels, "id").select("sig", "id", "role", "label"), profiles), texts))

    known = members.where("size > 0").join(labels, "id", "left").withColumn("label", F.coalesce("label", "id"))
    named = F.when(F.col("key") != NO_KEY, F.col("key"))
    least = known.groupBy("label").agg(F.min(named).alias("component_id"))
    some = known.join(least, "label").select("key", "size", "component_id")
    none = members.where("size = 0").select("key", "size", named.alias("component_id"))
    return some.unionByName(none).select(named.alias(key), F.col("size").alias("n_shingles"), "component_id")


#: All pairs that share a shingle, counted; components by falling labels.
ORACLE = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
        ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) END AS s FROM w),
t AS (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM s),
p AS (SELECT a.doc_id AS a, b.doc_id AS b FROM t a JOIN t b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 75 * (a.n + b.n - count(*))),
e AS (SELECT a AS src, b AS dst FROM p UNION ALL SELECT b, a FROM p),
l(id, label) USING KEY (id) AS (
  SELECT doc_id, doc_id FROM documents UNION
  SELECT e.dst, min(l.label) FROM l JOIN e ON l.id = e.src JOIN recurring.l r ON r.id = e.dst WHERE l.label < r.label GROUP BY e.dst)
SELECT s.doc_id, len(s.s) AS n_shingles, l.label AS component_id FROM s JOIN l ON l.id = s.doc_id
"""


def query(spark, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return link_documents(table(spark, sf_dir, "documents"))
