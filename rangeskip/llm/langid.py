"""Language identification with averaged subword embeddings and a linear softmax.

Texts are lower-cased, everything but letters becomes a blank, and the byte 1- to 4-grams of the padded words are hashed into
buckets.  A text is the average of its n-grams' embeddings; a linear layer and a softmax follow.  Embeddings and layer
are trained in numpy by mini-batch stochastic gradient descent on a bounded sample of labelled texts, temperature and rejection
threshold on a part of that sample kept apart.

A text that is null or has no letter is ``und`` with score 0 and is not accepted.  A null language is not learned from.  Without
any labelled text nothing can be learned, and every text is ``und``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, give_back, text_chunks, tidy

BUCKETS = 4096
ORDERS = (1, 2, 3, 4)
UND = "und"


def _letters_table() -> bytes:
    return bytes(b if b >= 0x80 or 97 <= b <= 122 else 32 for b in range(256))


_LETTERS = _letters_table()


def cleaned(text: str) -> bytes:
    """Lower-case words of letters, padded by blanks.  Non-ASCII characters count as letters here."""
    return b" " + b" ".join(text.lower().encode("utf-8", "replace").translate(_LETTERS).split()) + b" "


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


def ngram_shares(texts: list[bytes]) -> np.ndarray:
    """One row per text: the share of each bucket among its n-grams."""
    lengths = np.array([len(t) for t in texts])
    joined = np.frombuffer(b"".join(texts) + bytes(max(ORDERS)), dtype=np.uint8).astype(np.uint32)
    row = np.repeat(np.arange(len(texts)), lengths)
    left = np.repeat(np.cumsum(lengths), lengths) - np.arange(len(row))
    out = np.zeros(len(texts) * BUCKETS, np.float32)
    rolled = np.zeros(len(row), np.uint32)
    with np.errstate(over="ignore"):
        for n in ORDERS:
            rolled = rolled * np.uint32(0x01000193) ^ joined[n - 1 : n - 1 + len(row)]
            whole = left >= n
            slot = (((rolled * np.uint32(0x9E3779B1)) >> np.uint32(16)) + np.uint32(n * 977)) % np.uint32(BUCKETS)
            out += np.bincount((row * BUCKETS + slot)[whole], minlength=len(out)).astype(np.float32)
    out = out.reshape(len(texts), BUCKETS)
    return out / np.maximum(1, out.sum(axis=1, keepdims=True))


@dataclass(frozen=True)
class Model:
    langs: tuple[str, ...]
    embed: np.ndarray
    layer: np.ndarray
    bias: np.ndarray
    temperature: float
    threshold: float

    def probabilities(self, shares: np.ndarray) -> np.ndarray:
        z = (shares @ self.embed @ self.layer + self.bias) / self.temperature
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)


def fit(shares: np.ndarray, labels: np.ndarray, langs: tuple[str, ...], dim: int = 16, epochs: int = 30, rate: float = 0.5, seed: int = 5, keep: float = 0.999) -> Model:
    """Stochastic gradient descent on four fifths of the rows; temperature and threshold on the rest.

    The threshold is the score that ``keep`` of the rightly labelled rows of the rest reach, but half of an even guess at least
    and 0.6 at most, so rejection stays rare.
    """
    rng = np.random.default_rng(seed)
    shuffled = rng.permutation(len(labels))
    apart, learn = shuffled[: len(labels) // 5], shuffled[len(labels) // 5 :]
    embed, layer, bias = rng.normal(0, 0.1, (BUCKETS, dim)).astype(np.float32), rng.normal(0, 0.1, (dim, len(langs))).astype(np.float32), np.zeros(len(langs), np.float32)
    # Buckets are weighted by how much they vary; rare ones would else learn too slowly.
    weight = (1 / np.sqrt(shares.mean(axis=0) + 1e-4)).astype(np.float32)
    for epoch in range(epochs):
        step = rate * (1 - epoch / epochs)
        for rows in np.array_split(rng.permutation(learn), max(1, len(learn) // 32)):
            x = shares[rows] * weight
            hidden = x @ embed
            z = hidden @ layer + bias
            p = np.exp(z - z.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            p[np.arange(len(rows)), labels[rows]] -= 1
            p /= len(rows)
            back = p @ layer.T
            layer -= step * (hidden.T @ p)
            bias -= step * p.sum(axis=0)
            embed -= step * (x.T @ back)
    plain = Model(langs, embed * weight[:, None], layer, bias, 1.0, 0.0)
    if not len(apart):
        return plain
    rated = []
    for t in np.geomspace(0.25, 8, 26):
        p = Model(langs, plain.embed, layer, bias, t, 0.0).probabilities(shares[apart])
        rated.append((-np.log(p[np.arange(len(apart)), labels[apart]] + 1e-9).mean(), t))
    best = Model(langs, plain.embed, layer, bias, min(rated)[1], 0.0)
    p = best.probabilities(shares[apart])
    right = p.max(axis=1)[p.argmax(axis=1) == labels[apart]]
    threshold = np.quantile(right, 1 - keep) if len(right) else 0.0
    return Model(langs, best.embed, layer, bias, best.temperature, float(np.clip(threshold, 0.5 / len(langs), 0.6)))


def train(docs: DataFrame, sample: int = 3000) -> Model | None:
    """A model from at most about ``sample`` rows of ``docs`` with text and lang; n-gram shares are computed on the executors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_chunks(batch):
                part = batch.slice(a, b - a)
                shares = ngram_shares([cleaned(t) for t in part.column("text").to_pylist()]).astype(np.float16)
                yield pa.RecordBatch.from_arrays([part.column("key"), part.column("lang"), pa.array([x.tobytes() for x in shares], pa.binary())], ["key", "lang", "shares"])

    known = docs.select("doc_id", F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang")).where("text is not null and lang is not null")
    rows = bounded_sample(known, sample, "doc_id", "text").select(F.xxhash64("doc_id", "text").alias("key"), "lang", "text")
    got = rows.mapInArrow(tidy(run), "key long, lang string, shares binary").toArrow()
    if not got.num_rows:
        return None
    # Rows go by a hash of their content, so the model does not depend on how the table is split.
    order = np.argsort(got.column("key").to_numpy(), kind="stable")
    place = np.empty(len(order), np.int64)
    place[order] = np.arange(len(order))
    names = np.array(got.column("lang").to_pylist(), dtype=object)[order]
    shares = np.empty((got.num_rows, BUCKETS), np.float32)
    for at, value in zip(place, (v for chunk in got.column("shares").chunks for v in chunk), strict=True):
        shares[at] = np.frombuffer(value.as_buffer(), np.float16)
    del got
    langs = tuple(sorted(set(names)))
    return fit(shares, np.array([langs.index(n) for n in names]), langs)


def identify(docs: DataFrame, model: Model | None) -> DataFrame:
    """The rows of ``docs`` with lang_pred, score (0 to 1) and accepted; columns of these names are replaced.

    The whole text is read, nothing else.
    """
    keep = [c for c in docs.columns if c not in ("lang_pred", "score", "accepted")]
    found = with_prediction(docs, model, "__found")
    return found.select(*keep, "__found.lang_pred", "__found.score", "__found.accepted")


def with_prediction(docs: DataFrame, model: Model | None, name: str) -> DataFrame:
    """All columns of ``docs`` and a struct ``name`` of lang_pred, score and accepted."""

    @F.arrow_udf("lang_pred string, score double, accepted boolean")
    def predict(texts: pa.Array) -> pa.Array:
        names, scores, good = [], [], []
        for a, b in text_chunks(pa.RecordBatch.from_arrays([texts], ["text"]), 1 << 19):
            part = [t if t and has_letter(t) else None for t in texts.slice(a, b - a).to_pylist()]
            if model is None or not any(part):
                names += [UND] * len(part)
                scores += [0.0] * len(part)
                good += [False] * len(part)
                continue
            for at in range(0, len(part), 64):
                few = part[at : at + 64]
                p = model.probabilities(ngram_shares([cleaned(t or "") for t in few]))
                best = p.max(axis=1)
                names += [model.langs[k] if t else UND for k, t in zip(p.argmax(axis=1), few, strict=True)]
                scores += [float(s) if t else 0.0 for s, t in zip(best, few, strict=True)]
                good += [bool(t) and bool(s >= model.threshold) for s, t in zip(best, few, strict=True)]
        give_back()
        return pa.StructArray.from_arrays([pa.array(names, pa.string()), pa.array(scores, pa.float64()), pa.array(good, pa.bool_())], ["lang_pred", "score", "accepted"])

    return docs.withColumn(name, predict(F.col("text").cast("string")))
