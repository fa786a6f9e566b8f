"""Document quality by attention-based multiple-instance learning.

A document is a bag of passages of 48 words. Each passage is encoded from what its bytes and words are like - shares
of character classes, word lengths, repeats, capitals, and a hashed bag of its words - through one learned layer. Gated
attention weighs the passages; the weighted mean goes through a logistic unit. Only documents' labels are learned from.
Training runs on the driver over a bounded sample of labelled documents, encoded on the executors; scoring reads every
text once, whole, and needs no shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import in_chunks, materialise, small_batches, table, tidy

#: Words of a passage, hashed features, units of the encoder and the attention; documents trained on, passes, step.
PASSAGE, HASHED, ENCODED, ATTENTION = 48, 32, 16, 12
TRAIN_DOCS, PASSES, BATCH, STEP, DECAY = 6000, 14, 128, 0.01, 1e-4
#: Most passages of a document that is learned from, and of all of them: 100 bytes each on the driver.
DOC_PASSAGES, TRAIN_PASSAGES = 4096, 400_000
THRESHOLD = 0.3

_SPACE, _LOWER, _UPPER, _DIGIT, _STOP, _MARK, _BAR, _HIGH, _CONTROL = range(9)
_CLASS = np.full(256, _MARK, np.uint8)
_CLASS[:32] = _CONTROL
_CLASS[[32, 9, 10, 11, 12, 13]] = _SPACE
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58], _CLASS[128:] = _LOWER, _UPPER, _DIGIT, _HIGH
_CLASS[[ord(c) for c in ".,;:?'\"-()"]] = _STOP
_CLASS[ord("|")] = _BAR
_BYTE_HASH = np.random.default_rng(11).integers(1, 1 << 63, (16, 256)).astype(np.uint64)
FEATURES = 9 + 7 + HASHED


def passages(parts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Features of the passages of parts, and the part of each. A part without words is one passage of zeros."""
    b = np.frombuffer(b"\n".join(parts) + b"\n", np.uint8)
    kind = _CLASS[b]
    word = np.concatenate([[False], kind != _SPACE])
    starts, ends = np.nonzero(~word[:-1] & word[1:])[0], np.nonzero(word[1:] & ~np.append(word[2:], False))[0] + 1
    limits = np.cumsum([len(p) + 1 for p in parts])
    of_word = np.searchsorted(limits, starts, "right")
    n_words = np.bincount(of_word, minlength=len(parts))
    within = np.arange(len(starts)) - np.repeat(np.concatenate([[0], np.cumsum(n_words)[:-1]]), n_words)
    n_pass = np.maximum(1, -(-n_words // PASSAGE))
    first = np.concatenate([[0], np.cumsum(n_pass)[:-1]])
    of = first[of_word] + within // PASSAGE
    total = int(n_pass.sum())
    x = np.zeros((total, FEATURES), np.float32)
    if len(starts):
        length = ends - starts
        # Bytes of words, and the white space up to the next word of the same passage.
        byte_of = np.repeat(of, length)
        at = np.arange(int(length.sum())) - np.repeat(np.cumsum(length) - length, length)
        where = np.repeat(starts, length) + at
        classes = np.bincount(byte_of * 9 + kind[where], minlength=total * 9).reshape(total, 9)
        ended = b == 10
        ended[limits - 1] = False  # what joins the parts is no line's end
        ended = np.nonzero(ended)[0]
        # A line's end counts for the next word of its part, or the last.
        part, next_word = np.searchsorted(limits, ended, "right"), np.minimum(np.searchsorted(starts, ended), len(starts) - 1)
        next_word = np.where(of_word[next_word] == part, next_word, np.maximum(next_word - (of_word[next_word] > part), 0))
        lines = np.bincount(next_word[of_word[next_word] == part], minlength=len(starts))
        size = np.maximum(1, classes.sum(axis=1, keepdims=True))
        x[:, :9] = classes / size * 4
        words = np.maximum(1, np.bincount(of, minlength=total))
        per_word = lambda v: np.bincount(of, v, total) / words
        h = np.add.reduceat(_BYTE_HASH[at & 15, b[where]], np.cumsum(length) - length)
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        cell = ((h >> np.uint64(40)) % np.uint64(HASHED)).astype(np.int64)
        bag = np.bincount(of * HASHED + cell, minlength=total * HASHED).reshape(total, HASHED)
        again = np.append(False, (h[1:] == h[:-1]) & (of[1:] == of[:-1]))
        upper = kind[starts] == _UPPER
        last = kind[ends - 1]
        x[:, 9] = per_word(np.minimum(length, 40)) / 8
        x[:, 10] = np.sqrt(np.maximum(0, per_word(np.minimum(length, 40) ** 2) - per_word(np.minimum(length, 40)) ** 2)) / 8
        x[:, 11] = per_word(again) * 4
        x[:, 12] = per_word(upper) * 2
        x[:, 13] = per_word((last == _MARK) | (last == _BAR)) * 2
        x[:, 14] = bag.max(axis=1) / words * 4
        x[:, 15] = np.minimum(4, per_word(lines) * 8)
        x[:, 16:] = bag / words[:, None] * 4
    return x, np.repeat(np.arange(len(parts)), n_pass)


def encode_texts(texts: list[bytes]) -> Iterator[tuple[list[tuple[int, bytes]], np.ndarray, np.ndarray]]:
    """Chunks of texts with the passages' features and rows."""
    for chunk in in_chunks(texts):
        x, part = passages([p for _, p in chunk])
        yield chunk, x, np.array([r for r, _ in chunk])[part]


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


@dataclass
class AttentionModel:
    """W, b: the encoder; V, U, w: the gated attention; c: the logistic unit with its bias last; mean, scale: of features."""

    p: dict[str, np.ndarray]

    @staticmethod
    def start(mean: np.ndarray, scale: np.ndarray, seed: int = 3) -> AttentionModel:
        r = np.random.default_rng(seed)
        draw = lambda *s: r.normal(0, 1 / np.sqrt(s[0]), s)
        return AttentionModel({"mean": mean, "scale": scale, "W": draw(FEATURES, ENCODED), "b": np.zeros(ENCODED), "V": draw(ENCODED, ATTENTION), "U": draw(ENCODED, ATTENTION), "w": draw(ATTENTION), "c": np.zeros(ENCODED + 1)})

    def passages(self, x: np.ndarray) -> tuple[np.ndarray, ...]:
        p = self.p
        h = np.tanh(((x - p["mean"]) / p["scale"]) @ p["W"] + p["b"])
        t, g = np.tanh(h @ p["V"]), _sigmoid(h @ p["U"])
        return h, t, g, (t * g) @ p["w"]

    def fold(self, x: np.ndarray, rows: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """By row the sum of exp(attention) and of exp(attention) * encoding; both add up over parts of a document. Attention lies within the sum of |w|, so exp is safe."""
        h, _, _, a = self.passages(x)
        e = np.exp(a)
        return np.bincount(rows, e, n), np.stack([np.bincount(rows, e * h[:, k], n) for k in range(h.shape[1])], axis=1)

    def score(self, weight: np.ndarray, encoded: np.ndarray) -> np.ndarray:
        return _sigmoid((encoded / weight[:, None]) @ self.p["c"][:-1] + self.p["c"][-1])

    def gradients(self, x: np.ndarray, rows: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        p, n = self.p, len(y)
        z = (x - p["mean"]) / p["scale"]
        h, t, g, a = self.passages(x)
        e = np.exp(a)
        share = e / np.bincount(rows, e, n)[rows]
        pooled = np.stack([np.bincount(rows, share * h[:, k], n) for k in range(h.shape[1])], axis=1)
        error = (_sigmoid(pooled @ p["c"][:-1] + p["c"][-1]) - y) / n
        to_pooled = error[:, None] * p["c"][:-1]
        # Through the weighted mean: to the encodings directly, and to the attention by how far each lies from the mean.
        to_a = share * ((h - pooled[rows]) * to_pooled[rows]).sum(axis=1)
        to_t, to_g = to_a[:, None] * p["w"] * g * (1 - t * t), to_a[:, None] * p["w"] * t * g * (1 - g)
        to_h = (share[:, None] * to_pooled[rows] + to_t @ p["V"].T + to_g @ p["U"].T) * (1 - h * h)
        return {"W": z.T @ to_h, "b": to_h.sum(axis=0), "V": h.T @ to_t, "U": h.T @ to_g, "w": (t * g).T @ to_a, "c": np.append(pooled.T @ error, error.sum())}


def fit(bags: list[np.ndarray], labels: np.ndarray, seed: int = 5) -> AttentionModel:
    """Adam over batches of bags."""
    if not bags:
        return AttentionModel.start(np.zeros(FEATURES), np.ones(FEATURES))
    every = np.concatenate(bags)
    model = AttentionModel.start(every.mean(axis=0), every.std(axis=0) + 0.05)
    r, one, two, n = np.random.default_rng(seed), {}, {}, 0
    for turn in range(PASSES):
        order = r.permutation(len(bags))
        for lo in range(0, len(order), BATCH):
            part = order[lo : lo + BATCH]
            n += 1
            x, rows = np.concatenate([bags[i] for i in part]), np.repeat(np.arange(len(part)), [len(bags[i]) for i in part])
            for k, d in model.gradients(x, rows, labels[part]).items():
                d = d + DECAY * model.p[k]
                one[k] = 0.9 * one.get(k, 0) + 0.1 * d
                two[k] = 0.99 * two.get(k, 0) + 0.01 * d * d
                model.p[k] = model.p[k] - STEP * (1 - turn / PASSES) * (one[k] / (1 - 0.9**n)) / (np.sqrt(two[k] / (1 - 0.99**n)) + 1e-8)
    return model


def held_out(key: Column) -> Column:
    """Whether a document is kept from training: crc32 of its key as text is a multiple of 5. Null keys are."""
    return F.coalesce(F.crc32(key.cast("string").cast("binary")) % 5 == 0, F.lit(True))


def train(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", most: int = TRAIN_DOCS) -> AttentionModel:
    """A model from up to ``most`` labelled documents that aren't held out, those with the smallest hashes of their keys.

    A document with several labels has their mean, rounded. Labels without document and null labels teach nothing, nor
    do documents of more than DOC_PASSAGES passages; once TRAIN_PASSAGES are taken, no further document is.
    """
    wanted = labels.select(F.col(key).alias("key"), F.col(label).cast("double").alias("y")).where(F.col("y").isNotNull() & ~held_out(F.col("key")))
    wanted = wanted.groupBy("key").agg(F.round(F.avg("y")).alias("y")).orderBy(F.xxhash64("key"), "key").limit(most)
    sample = docs.select(F.col(key).alias("key"), F.coalesce(F.col(text), F.lit("")).alias("text")).join(F.broadcast(wanted), "key")

    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            bags: list[list[np.ndarray]] = [[] for _ in range(len(b))]
            for _, x, rows in encode_texts([t.encode("utf-8", "surrogatepass") for t in b["text"]]):
                for r in np.unique(rows):
                    bags[r].append(x[rows == r])
            out = pd.DataFrame({"key": b["key"], "y": b["y"], "n": [sum(map(len, x)) for x in bags], "bag": [np.concatenate(x).astype(np.float16).tobytes() for x in bags]})
            yield out[out["n"] <= DOC_PASSAGES]
        tidy()

    # Rows of up to ``most`` documents, and of what repeats their keys.
    encoded = materialise(sample.mapInPandas(encode, "key long, y double, n long, bag binary"), "bags")
    so_far = F.sum("n").over(Window.orderBy(F.xxhash64("key"), "key", "bag").rowsBetween(Window.unboundedPreceding, 0))
    found = encoded.withColumn("so_far", so_far).where(F.col("so_far") <= TRAIN_PASSAGES).toPandas().sort_values(["key", "y", "bag"])
    return fit([np.frombuffer(x, np.float16).reshape(-1, FEATURES).astype(np.float32) for x in found["bag"]], found["y"].to_numpy(float))


def score_documents(docs: DataFrame, model: AttentionModel, keep: list[str], text: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The columns ``keep`` with score and predicted. Null and empty texts, and such without words, are one passage of zeros and scored like any other. Columns of ``keep`` that are called score or predicted come back as kept_score and kept_predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    names = [f"kept_{c}" if c in ("score", "predicted") else c for c in keep]
    inner = [f"k{i}" for i in range(len(keep))]
    column = inner[keep.index(text)] if text in keep else "scored_text"
    rows = docs.select(*(F.col(c).alias(k) for c, k in zip(keep, inner, strict=True)), *([] if text in keep else [F.col(text).alias(column)]))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model = shared.value
        for b in batches:
            texts = [(t or "").encode("utf-8", "surrogatepass") for t in b[column]]
            weight, encoded = np.zeros(len(texts)), np.zeros((len(texts), ENCODED))
            for _, x, row in encode_texts(texts):
                lo, n = int(row[0]), int(row[-1]) - int(row[0]) + 1
                e, h = model.fold(x, row - lo, n)
                weight[lo : lo + n] += e
                encoded[lo : lo + n] += h
            score = model.score(weight, encoded)
            yield b[inner].assign(score=score, predicted=(score >= threshold).astype(np.int32))
        tidy()

    types = ", ".join(f"{k} {docs.schema[c].dataType.simpleString()}" for c, k in zip(keep, inner, strict=True))
    return rows.mapInPandas(run, f"{types}, score double, predicted int").toDF(*names, "score", "predicted")


def query(spark, sf_dir: str) -> DataFrame:
    small_batches(spark)
    docs = table(spark, sf_dir, "documents")
    model = train(docs, table(spark, sf_dir, "labels"))
    return score_documents(docs, model, ["doc_id"]).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
