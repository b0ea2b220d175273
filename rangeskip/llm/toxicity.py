"""Toxicity with gradient-boosted trees over dense text features and isotonic calibration.

Features of a whole text: densities of a seed lexicon and of a lexicon learned from the labels (words and word beginnings),
the same counted per text, second-person words near lexicon words, share of capitals, of capitalised words and of
punctuation, and the rate of words that match a lexicon only after look-alike characters are undone.

Trees are fitted in numpy on a bounded sample of labelled rows.  A null text counts as empty; an empty text gets the score that
the trees give to zero features.  Labels are joined by doc_id; a doc_id with several labels counts as toxic if one says so.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, tidy

# Seed words, second-person words, and look-alike characters.
SEED = frozenset("idiot idiots stupid moron morons loser losers scum trash pathetic worthless disgusting clown clowns dumb fool fools jerk garbage vermin filth shut hate ugly".split())
SECOND = frozenset("you your yours yourself u ur du dich dir dein deine ihr euch tu toi te ton ta tes vous votre vos tú ti tuyo usted ustedes vosotros".split())
LOOKALIKE = str.maketrans("013457@$!|€", "oieastasile")

_WORD = re.compile(r"[^\W_]+")
_RAW = re.compile(r"\S+")
PREFIXES = (5, 6, 7, 8)
NAMES = ("seed_density", "learned_density", "prefix_density", "seed_count", "learned_count", "prefix_count", "second_density", "second_near", "capitals", "capital_words", "exclaims", "punctuation", "obfuscated", "digits", "log_words", "learned_weight")


@dataclass(frozen=True)
class Lexicon:
    words: dict[str, float]
    prefixes: dict[str, float]


def features(text: str, lexicon: Lexicon) -> list[float]:
    lower = text.lower()
    words = _WORD.findall(lower)
    n = len(words)
    if not n:
        marks = len(text) - sum(map(str.isspace, text))
        return [0.0] * 10 + [text.count("!") / max(1, len(text)), marks / max(1, len(text)), 0.0, 0.0, 0.0, 0.0]
    learned, prefixes = lexicon.words, lexicon.prefixes
    counts = Counter(words)
    seed = learn = pre = weight = second = 0.0
    hits = set()
    for w, c in counts.items():
        hit = False
        if w in SEED:
            seed += c
            hit = True
        if w in learned:
            learn += c
            weight += c * learned[w]
            hit = True
        elif len(w) > 5 and prefixes:
            for k in PREFIXES:
                if len(w) >= k and w[:k] in prefixes:
                    pre += c
                    weight += c * prefixes[w[:k]]
                    hit = True
                    break
        if w in SECOND:
            second += c
        if hit:
            hits.add(w)
    near = 0
    if hits and second:
        last_you = last_hit = -99
        for i, w in enumerate(words):
            if w in SECOND:
                last_you = i
                near += i - last_hit <= 5
            elif w in hits:
                last_hit = i
                near += i - last_you <= 5
    odd = 0
    if any(c in text for c in "013457@$!|€"):
        for raw in _RAW.findall(lower):
            core = raw.strip(".,;:!?\"'()$%&#*|-")
            if not core.isalpha() and core and any(map(str.isalpha, core)):
                plain = core.translate(LOOKALIKE)
                odd += plain in SEED or plain in learned
    size = max(1, len(text))
    upper = sum(map(str.isupper, text))
    marks = size - upper - sum(map(len, words))
    return [seed / n, learn / n, pre / n, min(seed, 20), min(learn, 20), min(pre, 20), second / n, near / n, upper / size, 0.0 if upper < 2 else sum(w.isupper() and len(w) > 1 for w in text.split()) / n, text.count("!") / size, max(0, marks) / size, odd / n, sum(map(str.isdigit, text)) / size, float(np.log1p(n)), min(weight, 100.0)]


def _keys(text: str) -> set[tuple[str, str]]:
    words = set(_WORD.findall(text.lower()))
    return {("w", w) for w in words} | {("p", w[:k]) for w in words for k in PREFIXES if len(w) >= k}


def learn_lexicon(texts: list[str], labels: list[int], least: int = 6, odds: float = 8.0) -> Lexicon:
    """Words, and beginnings of words, that labelled-toxic texts hold at least ``odds`` times as often as others."""
    on: Counter = Counter()
    for text, label in zip(texts, labels, strict=True):
        if label:
            on.update(_keys(text))
    often = {k: c for k, c in on.items() if c >= least}
    off: Counter = Counter()
    for text, label in zip(texts, labels, strict=True):
        if not label:
            off.update(k for k in _keys(text) if k in often)
    n1, n0 = max(1, sum(labels)), max(1, len(labels) - sum(labels))
    words, prefixes = {}, {}
    for (kind, key), c in often.items():
        rate = (c / n1) / ((off[kind, key] + 0.5) / n0)
        if rate >= odds:
            (words if kind == "w" else prefixes)[key] = float(np.log(rate))
    return Lexicon(words, prefixes)


@dataclass
class Trees:
    """Boosted trees of depth ``depth`` as flat arrays, with an isotonic map of the sum to a probability."""

    feature: np.ndarray
    cut: np.ndarray
    leaf: np.ndarray
    start: float
    steps: np.ndarray
    values: np.ndarray

    def raw(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.start)
        rows = np.arange(len(x))
        for feature, cut, leaf in zip(self.feature, self.cut, self.leaf, strict=True):
            at = np.zeros(len(x), np.int64)
            for _ in range(int(np.log2(len(leaf)))):
                at = 2 * at + 1 + (x[rows, feature[at]] > cut[at])
            out += leaf[at - len(feature)]
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.clip(np.interp(self.raw(x), self.steps, self.values), 0.0, 1.0)


def isotonic(raw: np.ndarray, labels: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool-adjacent-violators fit: knots of a non-decreasing piecewise linear map."""
    order = np.argsort(raw, kind="stable")
    blocks: list[list[float]] = []
    for r, y in zip(raw[order], labels[order], strict=True):
        blocks.append([float(y), 1.0, float(r), float(r)])
        while len(blocks) > 1 and blocks[-2][0] / blocks[-2][1] >= blocks[-1][0] / blocks[-1][1]:
            s, n, _, high = blocks.pop()
            blocks[-1][0] += s
            blocks[-1][1] += n
            blocks[-1][3] = high
    steps, values = [], []
    for s, n, low, high in blocks:
        p = (s + 0.01) / (n + 0.02)
        steps += [low, high + 1e-9]
        values += [p, p]
    return np.array(steps), np.maximum.accumulate(np.array(values))


def fit_trees(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32, seed: int = 6) -> Trees:
    """Logistic boosting with histogram splits on four fifths of the rows; isotonic calibration on the rest."""
    rng = np.random.default_rng(seed)
    shuffled = rng.permutation(len(y))
    apart, learn = shuffled[: len(y) // 5], shuffled[len(y) // 5 :]
    xl, yl = x[learn], y[learn].astype(float)
    cuts = [np.unique(np.quantile(xl[:, j], np.linspace(0, 1, bins + 1)[:-1])) for j in range(x.shape[1])]
    cuts = [np.unique(np.concatenate([c, np.quantile(v[v > 0], np.linspace(0, 1, bins // 2)[:-1]) * 0.999 if (v > 0).any() else c])) for c, v in zip(cuts, xl.T, strict=True)]
    binned = np.stack([np.searchsorted(c, xl[:, j], "left") for j, c in enumerate(cuts)], axis=1)
    base = np.clip(yl.mean() if len(yl) else 0.0, 1e-3, 1 - 1e-3)
    start = float(np.log(base / (1 - base)))
    total = np.full(len(yl), start)
    inner = 2**depth - 1
    feats, at_cut, leaves = [], [], []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-total))
        g, h = yl - p, p * (1 - p) + 1e-6
        feature, cut = np.zeros(inner, np.int64), np.full(inner, np.inf)
        node = np.zeros(len(yl), np.int64)
        for k in range(inner):
            rows = np.flatnonzero(node == k)
            best = (1e-6, 0, np.inf, 0)
            if len(rows) > 10:
                gs, hs = g[rows].sum(), h[rows].sum()
                for j, c in enumerate(cuts):
                    gl = np.cumsum(np.bincount(binned[rows, j], g[rows], len(c) + 1))[:-1]
                    hl = np.cumsum(np.bincount(binned[rows, j], h[rows], len(c) + 1))[:-1]
                    gain = gl**2 / (hl + 1) + (gs - gl) ** 2 / (hs - hl + 1) - gs**2 / (hs + 1)
                    b = int(gain.argmax())
                    if gain[b] > best[0]:
                        best = (float(gain[b]), j, float(c[b]), b)
                feature[k], cut[k] = best[1], best[2]
            right = (binned[rows, best[1]] > best[3]) if np.isfinite(best[2]) else np.zeros(len(rows), bool)
            node[rows] = 2 * k + 1 + right
        leaf = np.zeros(inner + 1)
        for k in range(inner + 1):
            rows = node == k + inner
            leaf[k] = rate * g[rows].sum() / (h[rows].sum() + 1) if rows.any() else 0.0
        total += leaf[node - inner]
        feats.append(feature)
        at_cut.append(cut)
        leaves.append(leaf)
    made = Trees(np.array(feats), np.array(at_cut), np.array(leaves), start, np.array([-20.0, 20.0]), np.array([0.0, 1.0]))
    if len(set(y[apart].tolist())) > 1:
        made.steps, made.values = isotonic(made.raw(x[apart]), y[apart].astype(float))
    else:
        made.steps = np.linspace(-8, 8, 33)
        made.values = 1 / (1 + np.exp(-made.steps))
    return made


def train(docs: DataFrame, labels: DataFrame, sample: int = 8000) -> tuple[Lexicon, Trees]:
    """Lexicon and trees from at most ``sample`` labels; ids that documents repeat give at most ``2 * sample`` rows of text.

    Half of the sampled rows teach the lexicon, the others the trees, so that the trees see the lexicon as new texts do.
    """
    marks = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    picked = bounded_sample(marks, sample, "doc_id")
    found = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(F.broadcast(picked), "doc_id")
    rows = bounded_sample(found, 2 * sample, "doc_id", "text").orderBy("doc_id", "text").toArrow()
    texts, y = rows.column("text").to_pylist(), [int(v > 0) for v in rows.column("toxic").to_pylist()]
    lexicon = learn_lexicon(texts[0::2], y[0::2])
    if not texts:
        return lexicon, fit_trees(np.zeros((1, len(NAMES))), np.zeros(1, np.int64), trees=1)
    x = np.array([features(t, lexicon) for t in texts[1::2] or texts])
    return lexicon, fit_trees(x, np.array(y[1::2] or y))


def score(docs: DataFrame, lexicon: Lexicon, trees: Trees) -> DataFrame:
    """doc_id, score (0 to 1, higher: toxic likelier) for every row; the whole text is read, nothing else."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("text")
            out = np.empty(batch.num_rows)
            for at in range(0, batch.num_rows, 256):
                x = np.array([features(t or "", lexicon) for t in texts.slice(at, 256).to_pylist()])
                out[at : at + len(x)] = trees.score(x)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out)], ["doc_id", "score"])

    return docs.select("doc_id", F.col("text").cast("string").alias("text")).mapInArrow(tidy(run), f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, score double")
