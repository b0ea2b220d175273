"""Personal data: fixed formats, and identifiers found by bootstrapped contextual patterns.

The base finds e-mail addresses, IP addresses, payment cards and phone numbers by format.  They are the seeds: the words just
before a seed induce lexical patterns (the last word, and the last two), and Spark scores patterns and instances on
their bipartite graph in turns.  A pattern's score is its share of good instances, weighed down by the places in the whole corpus where
its words stand before anything else; an instance's score is the mean of its patterns'.  Patterns with a high score and
enough different seeds then mark unseen identifiers: tokens with digits that no format covers.

A null text is empty and has no spans.  Offsets are code points, ends exclusive.  Rows are judged each by its own text, repeated ids
included.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, give_back, texts_of, tidy

# The kinds in their order, and the formats that define them.
KINDS = ("email", "ip", "card", "phone")
FOUND = "identifier"
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_CANDIDATE = re.compile(r"(?<![A-Za-z0-9])[A-Za-z0-9](?:[A-Za-z0-9]|[._/-](?=[A-Za-z0-9])){4,}(?![A-Za-z0-9])")
_TOKEN = re.compile(r"\S+")
_TRIM = ".,;:!?\"'()[]{}<>#$%&*|"

Span = tuple[int, int, str]


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches, found from each at-sign outwards, so that long words cost no more than their length."""
    end = 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            end = m.end()
            yield start, end
        at = text.find("@", max(at + 1, end))


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def base_spans(text: str) -> list[Span]:
    """Matches of the fixed formats, by start, then by kind in its order."""
    out: list[tuple[int, int, int]] = []
    if "@" in text:
        out += [(s, 0, e) for s, e in emails(text)]
    if _DIGIT.search(text):
        for m in _IP.finditer(text) if text.count(".") > 2 else ():
            parts = (p.lstrip("0") for p in m.group().split("."))
            if all(len(p) <= 3 and int(p or 0) <= 255 for p in parts):
                out.append((m.start(), 1, m.end()))
        for m in _CARD.finditer(text):
            if m.end() - m.start() >= 12:
                digits = m.group().replace(" ", "").replace("-", "")
                if 12 <= len(digits) <= 19 and luhn(digits):
                    out.append((m.start(), 2, m.end()))
        for m in _PHONE.finditer(text) if "+" in text else ():
            if 9 <= sum(map(str.isdigit, m.group())) <= 15:
                out.append((m.start(), 3, m.end()))
    return [(s, e, KINDS[k]) for s, k, e in sorted(out)]


def _word(raw: str, whole: int = 64) -> str:
    """A word as patterns hold it; one longer than ``whole`` stands by a digest of all of it."""
    word = _DIGIT.sub("0", raw.strip(_TRIM).lower())
    return word if len(word) <= whole else hashlib.blake2b(word.encode("utf-8", "replace"), digest_size=16).hexdigest()


class Places:
    """The words before places of one text.  Words are cut once a text, so many places in one long word cost no more than its length."""

    def __init__(self, text: str):
        self.text = text
        self.spans = [m.span() for m in _TOKEN.finditer(text)]
        self.starts = [s for s, _ in self.spans]
        self.known: dict[int, str] = {}

    def word(self, i: int) -> str:
        if i not in self.known:
            self.known[i] = _word(self.text[slice(*self.spans[i])])
        return self.known[i]

    def glued(self, start: int, at: int) -> str:
        """The letters and digits nearest before a place in its own word, such as ``id`` in ``id=``."""
        end = at
        while end > start and not self.text[end - 1].isalnum():
            end -= 1
        begin = end
        while begin > start and self.text[begin - 1].isalnum():
            begin -= 1
        return _word(self.text[begin:end])

    def before(self, at: int) -> tuple[str, str]:
        """The last two words before a place among the four nearest; empty where there are none."""
        own = bisect_right(self.starts, at) - 1
        cue = self.glued(self.starts[own], at) if own >= 0 and self.starts[own] < at else ""
        words = [cue] if cue else []
        for i in range(own - 1, max(-1, own - 5), -1):
            if len(words) == 2:
                break
            if w := self.word(i):
                words.append(w)
        return (words[1] if len(words) > 1 else "", words[0] if words else "")

    def patterns(self, at: int) -> list[str]:
        """Keys of the patterns of a place: its last word, and its last two words."""
        a, b = self.before(at)
        return [p for p in (b, f"{a} {b}" if a else "") if b and p]


def candidates(text: str, taken: list[Span]) -> Iterator[tuple[int, int]]:
    """Tokens with at least three digits that no span in ``taken`` touches."""
    if not _DIGIT.search(text):
        return
    at = 0
    for m in _CANDIDATE.finditer(text):
        s, e = m.span()
        while at < len(taken) and taken[at][1] <= s:
            at += 1
        if sum(map(str.isdigit, m.group())) >= 3 and not (at < len(taken) and taken[at][0] < e):
            yield s, e


def mentions(docs: DataFrame) -> DataFrame:
    """(pattern, instance, seed): every pattern of every seed and candidate of the corpus; instances by digest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple[str, str, bool]] = []
            for text in texts_of(batch):
                if text and ("@" in text or _DIGIT.search(text)):
                    base = base_spans(text)
                    places = [(s, e, True) for s, e, _ in base] + [(s, e, False) for s, e in candidates(text, base)]
                    words = Places(text)
                    for s, e, seed in places:
                        digest = hashlib.blake2b(text[s:e].encode("utf-8", "replace"), digest_size=12).hexdigest()
                        out += [(p, digest, seed) for p in words.patterns(s)]
            columns = zip(*out, strict=True) if out else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, (pa.string(), pa.string(), pa.bool_()), strict=True)], ["pattern", "instance", "seed"])

    return docs.select(F.col("text").cast("string").alias("text")).mapInArrow(tidy(run), "pattern string, instance string, seed boolean")


def places(docs: DataFrame, patterns: frozenset[str]) -> DataFrame:
    """(pattern, places): how often the words of each pattern stand anywhere in the corpus."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = {p.rsplit(" ", 1)[-1] for p in patterns}
        paired = {p.rsplit(" ", 1)[-1] for p in patterns if " " in p}
        total: Counter = Counter()
        seen: dict[str, str] = {}  # raw word -> its pattern word, or nothing if no pattern ends with it

        def cue(raw: str) -> str:
            if len(seen) > 150_000:
                seen.clear()
            return seen.setdefault(raw, b if (b := _word(raw)) in last else "")

        for batch in batches:
            for text in texts_of(batch):
                raw = text.split() if text else []
                for i in [i for i, w in enumerate(raw) if (seen[w] if w in seen else cue(w))]:
                    b = seen[raw[i]] if raw[i] in seen else cue(raw[i])
                    if b in patterns:
                        total[b] += 1
                    if b in paired:
                        a = next((x for x in map(_word, reversed(raw[max(0, i - 3) : i])) if x), "")
                        if (pair := f"{a} {b}") in patterns:
                            total[pair] += 1
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.string()), pa.array(list(total.values()), pa.int64())], ["pattern", "places"])

    return docs.select(F.col("text").cast("string").alias("text")).mapInArrow(tidy(run), "pattern string, places long").groupBy("pattern").agg(F.sum("places").alias("places"))


def learn_patterns(spark: SparkSession, docs: DataFrame, seeds: int = 3, confidence: float = 0.7, turns: int = 3, at_once: int = 100_000) -> list[str]:
    """Patterns with at least ``seeds`` different seeds and a final score of at least ``confidence``.

    The corpus is scanned for the places of about ``at_once`` patterns at a time, and the driver holds no more of them.
    """
    scratch = Scratch(spark, "pii")
    edges = scratch.put(mentions(docs).groupBy("pattern", "instance").agg(F.max("seed").alias("seed"), F.count(F.lit(1)).alias("times")), "edges")
    fit = scratch.put(edges.groupBy("pattern").agg(F.count_if("seed").alias("seeds"), F.sum("times").alias("times")).where(F.col("seeds") >= seeds), "patterns")
    n = fit.count()
    if not n:
        return []
    shares = -(-n // at_once)
    counted = None
    for share in range(shares):
        names = frozenset(r["pattern"] for r in fit.where(F.pmod(F.xxhash64("pattern"), F.lit(shares)) == share).select("pattern").toLocalIterator())
        part = scratch.put(places(docs, names), f"places{share}")
        counted = part if counted is None else counted.union(part)
    # Places before anything that is no candidate count as bad ones.
    known = scratch.put(fit.join(counted, "pattern", "left").withColumn("all", F.greatest("times", F.coalesce("places", "times"))), "known")
    live = scratch.put(edges.join(known.select("pattern", "all"), "pattern"), "live")
    instances = live.groupBy("instance").agg(F.max("seed").cast("double").alias("good"))
    for turn in range(turns):
        score = live.join(instances, "instance").groupBy("pattern").agg((F.sum(F.col("times") * F.col("good")) / F.max("all")).alias("score"))
        score = scratch.put(score, f"score{turn}")
        instances = live.join(score, "pattern").groupBy("instance").agg(F.when(F.max("seed"), 1.0).otherwise(F.avg("score")).alias("good"))
    return sorted(r["pattern"] for r in score.where(F.col("score") >= confidence).select("pattern").toLocalIterator())


def all_spans(text: str, patterns: frozenset[str]) -> tuple[list[Span], list[Span]]:
    """The base spans, and these with the identifiers that ``patterns`` find."""
    base = base_spans(text)
    if not patterns:
        return base, base
    words = Places(text)
    new = [(s, e, FOUND) for s, e in candidates(text, base) if any(p in patterns for p in words.patterns(s))]
    order = {k: i for i, k in enumerate((*KINDS, FOUND))}
    return base, sorted(base + new, key=lambda x: (x[0], order[x[2]], x[1]))


def joined(spans: list[Span]) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, e, k in spans)


def find(docs: DataFrame, patterns: list[str]) -> DataFrame:
    """doc_id and spans, an array of (start, end, kind, base), for every row."""
    known = frozenset(patterns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string()), ("base", pa.bool_())]))
        for batch in batches:
            out = [[{"start": s, "end": e, "kind": k, "base": k != FOUND} for s, e, k in all_spans(t or "", known)[1]] for t in texts_of(batch)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out, kind)], ["doc_id", "spans"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(tidy(run), "doc_id long, spans array<struct<start:bigint,end:bigint,kind:string,base:boolean>>")


def digest(found: DataFrame) -> DataFrame:
    """Counts by kind, a digest of the base spans and all spans as text, from what ``find`` returns."""
    text = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")

    def of(kind: str):
        return F.filter("spans", lambda s: s["kind"] == kind)

    counts = [F.size(of(k)).cast("long").alias(f"n_{k}") for k in KINDS]
    return found.select("doc_id", *counts, F.sha2(text(F.filter("spans", lambda s: s["base"])).cast("binary"), 256).alias("base_sha256"), text(F.col("spans")).alias("spans"))


def _redact(text: str, known: frozenset[str]) -> str:
    pieces, at = [], 0
    for s, e, k in all_spans(text, known)[1]:
        if s >= at:
            pieces += [text[at:s], f"<{k}>"]
        at = max(at, e)
    return "".join([*pieces, text[at:]]) if pieces else text


def redacted(docs: DataFrame, patterns: list[str]) -> DataFrame:
    """``docs`` with every span of its text replaced by its kind in angle brackets; where spans overlap, by the first one's."""
    known = frozenset(patterns)

    @F.arrow_udf("string")
    def clean(column: pa.Array) -> pa.Array:
        out = []
        for at in range(0, len(column), 256):
            out.append(pa.array([_redact(t, known) if t else t for t in column.slice(at, 256).to_pylist()], pa.string()))
        give_back()
        return pa.concat_arrays(out) if out else pa.array([], pa.string())

    return docs.withColumn("text", clean(F.col("text").cast("string")))
