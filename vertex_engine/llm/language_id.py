"""Language identification by Bayesian fusion of evidence.

The text's likelihood under each language comes from byte trigrams counted in labelled documents; one more class,
``und``, has all trigrams alike. It is fused with what the markup declares, with the suffix of the address, and with a
prior for the host. What these three are worth is learned from the corpus itself by grouped sums of the texts'
posteriors: how often pages in a language declare which language, under which suffixes they stand, and which languages
a host has, smoothed towards its domain and that towards the whole. A row's own part is taken out of the host's and
the domain's sums, so that it isn't counted twice.

Texts are read once: what follows works on one small row each. The join with a host's sums has a written table on
either side, so a hot host's rows can be split among tasks.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from html import unescape

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, in_chunks, materialise, small_batches, table, tidy

UND = "und"
#: Trigrams are hashed to so many cells; about so many labelled documents are counted, in equal parts by language, though not fewer of one than LEAST_DOCS.
CELL_BITS, TRAIN_DOCS, LEAST_DOCS = 16, 4000, 100
#: Languages with 2 ** CELL_BITS cells each; twice as many have half as many cells each.
WIDE_LANGUAGES, LEAST_BITS = 200, 8
#: What a trigram's evidence counts (they overlap), most nats a text gives, smoothing of counts, prior of und, strength of priors.
WEIGHT, MOST_NATS, CELL_PRIOR, UND_PRIOR, STRENGTH, TABLE_PRIOR = 0.33, 40.0, 0.02, 1e-3, 8.0, 1.0
_FOLD = np.array([c + 32 if 65 <= c <= 90 else c if c >= 128 or 97 <= c <= 122 else 32 for c in range(256)], np.uint32)
_NOT_TEXT = re.compile(r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->|<[^>]*>")


def cells(parts: list[bytes], bits: int = CELL_BITS) -> tuple[np.ndarray, np.ndarray]:
    """The cells, 2 ** bits in all, of the trigrams of parts, and how many each part has. Letters only, case folded; other characters are one space."""
    # A part with a blank on either side is what its trigrams come from, whatever its neighbours are.
    b = _FOLD[np.frombuffer(b"\n" + b"\n\n".join(parts) + b"\n\n\n", np.uint8)]
    blank = b == 32
    keep = ~(blank[:-2] & blank[1:-1]) & ~(blank[1:-1] & blank[2:])
    cell = ((b[:-2] * np.uint32(65599) + b[1:-1]) * np.uint32(65599) + b[2:]) * np.uint32(2654435761) >> np.uint32(32 - bits)
    ends = np.cumsum([len(p) + 2 for p in parts])
    upto = np.concatenate([[0], np.cumsum(keep)])
    return cell[keep], np.diff(np.concatenate([[0], upto[np.minimum(ends, len(keep))]]))


@dataclass
class TextModel:
    languages: list[str]
    #: (languages + und, cells) of log probabilities
    table: np.ndarray

    def nats(self, texts: list[bytes]) -> np.ndarray:
        """Log likelihoods (texts, languages + und) above that of und, and weighted; 0 for texts without letters."""
        out = np.zeros((len(texts), len(self.table)))
        for chunk in in_chunks(texts):
            cell, n = cells([p for _, p in chunk], self.table.shape[1].bit_length() - 1)
            rows = np.repeat([r for r, _ in chunk], n)
            for k, row in enumerate(self.table):
                out[:, k] += np.bincount(rows, row[cell], len(texts))
        return (out - out[:, -1:]) * WEIGHT


def train(labelled: DataFrame, text: str, lang: str, most: int = TRAIN_DOCS) -> TextModel:
    """Counts trigrams of labelled rows, of every language up to its part of ``most`` rows: those with the smallest hashes of all their columns, so copies under other keys are drawn apart. Rows that are equal in all count once. Null labels and texts teach nothing."""
    whole = [c for c, kind in labelled.dtypes if "map<" not in kind and kind != "variant"]
    rows = labelled.select(F.col(text).alias("text"), F.col(lang).cast("string").alias("lang"), F.shiftrightunsigned(F.xxhash64(*whole), 1).alias("h")).where("text IS NOT NULL AND lang IS NOT NULL")
    found = rows.groupBy("lang").agg(F.approx_count_distinct("h").alias("n"), F.min("h").alias("least")).collect()  # languages: few rows
    bits = max(LEAST_BITS, CELL_BITS - max(0, (len(found) - 1) // WIDE_LANGUAGES).bit_length())
    size = 1 << bits
    part = max(LEAST_DOCS, most // max(1, len(found)))
    # A language of few rows has all of them counted, any other at least one.
    upto = [(r.lang, (1 << 63) - 1 if r.n <= part else max(r.least, int(2.0**63 * (part / r.n)))) for r in found]
    sample = rows.join(F.broadcast(labelled.sparkSession.createDataFrame(upto, "lang string, upto long")), "lang").where("h <= upto").groupBy("lang", "h").agg(F.first("text").alias("text"))

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sums: dict[str, np.ndarray] = {}
        for b in batches:
            for lang, part in b.groupby("lang"):
                total = sums.setdefault(lang, np.zeros(size, np.int64))
                for chunk in in_chunks([t.lower().encode("utf-8", "surrogatepass") for t in part["text"]]):
                    total += np.bincount(cells([p for _, p in chunk], bits)[0], minlength=size)
        # What a task has seen of a language, as pairs of cell and count.
        yield pd.DataFrame([(k, np.stack([np.nonzero(v)[0], v[v > 0]]).astype(np.int64).tobytes()) for k, v in sums.items()], columns=["lang", "counts"])
        tidy()

    def add(pdf: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros(size, np.int64)
        for x in pdf["counts"]:
            at, by = np.frombuffer(x, np.int64).reshape(2, -1)
            total[at] += by
        return pd.DataFrame({"lang": [pdf["lang"].iloc[0]], "counts": [total.tobytes()]})

    # A language's sample is bounded, and so are its tasks' sums and the table that the driver gets.
    merged = {r.lang: np.frombuffer(r.counts, np.int64) for r in sample.mapInPandas(count, "lang string, counts binary").groupBy("lang").applyInPandas(add, "lang string, counts binary").collect()}
    languages = sorted(merged)
    known = [np.log((merged[k] + CELL_PRIOR) / (merged[k].sum() + CELL_PRIOR * size)) for k in languages]
    return TextModel(languages, np.array([*known, np.full(size, -np.log(size))]))


def posterior(logs: np.ndarray) -> np.ndarray:
    p = np.exp(logs - logs.max(axis=1, keepdims=True))
    return p / p.sum(axis=1, keepdims=True)


def _first(n: int) -> np.ndarray:
    return np.log(np.append(np.full(n, (1 - UND_PRIOR) / max(1, n)), UND_PRIOR))


def host_of(url: Column) -> Column:
    return ascii_lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"://([^/?#]*)", 1))


def identify(df: DataFrame, model: TextModel, key: str, text: str, url: str | None = None, group: str | None = None, markup: bool = False, at_least: float = 0.5) -> DataFrame:
    """key, lang, posterior, text_lang, declared, host, accepted of every row.

    With markup, text is HTML: tags, scripts and styles are no text, and the html tag's lang is what is declared. The
    host comes from url, or is group (as a source's name). Null texts are empty; a text without letters has only its
    priors; where no language reaches ``at_least``, or und wins, a row isn't accepted. Repeated rows and keys each
    give a row.
    """
    names = [*model.languages, UND]
    n = len(names)
    host = host_of(F.col(url)) if url else F.coalesce(F.col(group).cast("string"), F.lit("")) if group else F.lit("")
    rows = df.select(F.col(key).alias("key"), F.coalesce(F.col(text), F.lit("")).alias("text"), host.alias("host"))
    shared = df.sparkSession.sparkContext.broadcast(model)

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model = shared.value
        for b in batches:
            texts, declared = b["text"].tolist(), [""] * len(b)
            if markup:
                declared = [(m[1].lower() if (m := re.search(r"(?i)<html\b[^>]*?\slang\s*=\s*[\"']?([a-z]{2,3})\b", t)) else "") for t in texts]
                texts = [unescape(_NOT_TEXT.sub(" ", t)) for t in texts]
            nats = model.nats([t.lower().encode("utf-8", "surrogatepass") for t in texts])
            best = np.maximum(np.abs(nats).max(axis=1, keepdims=True), MOST_NATS)
            nats = nats * (MOST_NATS / best)
            post = posterior(nats + _first(n - 1))
            yield pd.DataFrame({"key": b["key"], "host": b["host"], "declared": [d if d in names else "" for d in declared], "nats": list(nats), "own": list(post)})
        tidy()

    key_type = df.schema[key].dataType.simpleString()
    rows = materialise(rows.mapInPandas(read, f"key {key_type}, host string, declared string, nats array<double>, own array<double>"), "text-evidence")
    rows = rows.withColumn("domain", F.regexp_extract("host", r"([^.]*\.)?[^.]*$", 0))
    sums = lambda frame, by: frame.groupBy(by).agg(*(F.sum(F.col("own")[k]).alias(f"s{k}") for k in range(n))).select(by, F.array(*(f"s{k}" for k in range(n))).alias(f"by_{by}"))
    by_host = materialise(sums(rows, "host").withColumnRenamed("by_host", "own").withColumn("domain", F.regexp_extract("host", r"([^.]*\.)?[^.]*$", 0)), "hosts")
    by_domain = materialise(sums(by_host, "domain"), "domains")
    whole = by_domain.agg(*(F.sum(F.col("by_domain")[k]) for k in range(n))).first()
    whole = np.array([x or 0.0 for x in whole])
    # What is declared is a language of the model: few rows. Suffixes are any number of rows, so their sums are joined.
    declared = {r.declared: np.array(r.by_declared) for r in sums(rows.where("declared <> ''"), "declared").collect()}
    of_declared = _given(declared, whole)
    by_host = by_host.withColumn("suffix", F.regexp_extract("host", r"\.([^.:]*)(?::\d*)?$", 1))
    by_suffix = materialise(sums(by_host.where("suffix <> ''"), "suffix"), "suffixes")
    of_all = np.array([x or 0.0 for x in by_suffix.agg(*(F.sum(F.col("by_suffix")[k]) for k in range(n))).first()])
    hosts = materialise(by_host.join(by_suffix, "suffix", "left").select("host", F.col("own").alias("by_host"), "by_suffix"), "hosts-with-suffixes")

    def fuse(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        nothing = np.zeros(n)
        base = (whole + STRENGTH * np.exp(_first(n - 1))) / (whole.sum() + STRENGTH)
        for b in batches:
            if not len(b):
                continue
            own, nats = np.stack(b["own"]), np.stack(b["nats"])
            prior = np.broadcast_to(base, own.shape)
            for col in ("by_domain", "by_host"):
                others = np.maximum(np.stack(b[col]) - own, 0)
                prior = (others + STRENGTH * prior) / (others.sum(axis=1, keepdims=True) + STRENGTH)
            of_suffix = [nothing if v is None else _share(np.asarray(v), of_all) for v in b["by_suffix"]]
            logs = nats + np.log(np.maximum(prior, 1e-12)) + np.stack([of_declared.get(d, nothing) + v for d, v in zip(b["declared"], of_suffix, strict=True)])
            post = posterior(logs)
            top = post.argmax(axis=1)
            lang, p = [names[k] for k in top], post[np.arange(len(post)), top]
            yield pd.DataFrame({"key": b["key"], "lang": lang, "posterior": p, "text_lang": [names[k] for k in own.argmax(axis=1)], "declared": b["declared"].where(b["declared"] != "", None), "host": b["host"], "accepted": (p >= at_least) & (top < n - 1)})

    joined = rows.join(hosts, "host").join(by_domain, "domain").select("key", "host", "declared", "nats", "own", "by_host", "by_domain", "by_suffix")
    out = joined.mapInPandas(fuse, f"key {key_type}, lang string, posterior double, text_lang string, declared string, host string, accepted boolean")
    return out.withColumnRenamed("key", key)


def _given(sums: dict[str, np.ndarray], whole: np.ndarray) -> dict[str, np.ndarray]:
    """Logs of how likely each value is in each language, smoothed by how likely it is in all."""
    total = sum(sums.values(), np.zeros(len(whole)))
    return {k: _share(v, total) for k, v in sums.items()}


def _share(v: np.ndarray, total: np.ndarray) -> np.ndarray:
    return np.log((v + TABLE_PRIOR * v.sum() / max(total.sum(), 1e-9)) / (total + TABLE_PRIOR))


def query(spark, sf_dir: str) -> DataFrame:
    """All documents (by source, without markup) and all pages (by host and markup), with a model of documents' labels."""
    small_batches(spark)
    docs, pages = table(spark, sf_dir, "documents"), table(spark, sf_dir, "pages")
    model = train(docs, "text", "lang")
    one = identify(docs, model, "doc_id", "text", group="source").withColumn("page_id", F.lit(None).cast("long"))
    two = identify(pages, model, "page_id", "html", url="url", markup=True).withColumn("doc_id", F.lit(None).cast("long"))
    return one.unionByName(two).select("doc_id", "page_id", "lang", "posterior", "text_lang", "declared", "host", "accepted")
