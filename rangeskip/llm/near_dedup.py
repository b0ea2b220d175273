"""Near-duplicate detection with bottom-k sketches of one hash function.

Each document keeps the k smallest hashes of its word shingles.  Inverted lists of retained values generate candidate
pairs, the sketch of the union estimates their similarity, and the exact Jaccard similarity of the full shingle sets
confirms each link.  Connected components of the confirmed links are the groups.

How it stays linear on hot values, exactly:

* documents with equal shingle sets form one class; only a representative goes on;
* of the 32 lowest retained values of a representative only the rarest are posted.  ``least_shared`` tells for a set of n
  shingles how many of them any similar set shares at least: for small sets by counting, for larger ones with a probability of
  error of at most 2e-8 at the very threshold (at 80 hundredths 20 of 25, and 11 of 32 for the largest).  The first
  shared value, rarest first, is then posted by both.  Passages that many documents share thus leave the lists, unless they
  make up most of a text;
* each list links its members to a few leaders first.  Most near copies then fall into one component, and only pairs of
  different components that a list still holds together are compared: small lists by a join, long ones in blocks of a
  fixed size, where the full sets are compared and only links that connect something leave the task;
* lists and documents with more than a thousandth of all rows, of which there are fewer than a few thousand, are joined by a broadcast or
  dealt over several tasks with copies of the other side;
* documents that share a list by chance are told apart by marks of 16 bytes before any sketch or text is shuffled for them: one bit each of
  128 minima under independent orders, which agree with probability (1 + similarity) / 2.  A pair is passed over only if fewer agree
  than a similar pair has with probability 1 - 2e-8; members of a list without such a partner in it leave the list;
* sketches and texts are shuffled only for documents that a bitmap of the wanted keys lets pass; it has a fixed greatest size and
  passes more than it must beyond that, never less.

A null text, or one without words, has an empty set and links with nothing.  Rows without an id take part, but a group is named by its
smallest id, so one without any id has a null ``component_id``.  Rows that repeat an id are judged each by its own text.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache
from math import lgamma

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, WordHasher, among, by_key, mix64, text_chunks, tidy

K = 64  # retained values of a sketch
POSTED_FROM = 32  # lowest values that can be posted
SURE = 2e-8  # probability that a link at the very threshold is not seen by its posted values
TABLE = 512  # set sizes that have an own bound of shared values
DEVIATIONS = 6  # that an estimate may lie below the threshold
LONG_LIST = 64
BLOCK = 1024
MARK = 128  # bits of a mark, in two words
MARK_BLOCK = 4096
COUNTERS = 1 << 20
_TOP = np.uint64(2**64 - 1)


class Shingler:
    """Distinct hashed shingles of ``width`` words, one sorted array per text."""

    def __init__(self, width: int = 4):
        self.width, self.words = width, WordHasher()
        self.weight = mix64(np.arange(1, width + 2, dtype=np.uint64)) | np.uint64(1)

    def __call__(self, texts: list[bytes]) -> list[np.ndarray]:
        hashes, begin = self.words([t.lower() for t in texts])
        k, out = self.width, []
        with np.errstate(over="ignore"):
            if len(hashes) >= k:
                n = len(hashes) - k + 1
                sums = np.full(n, self.weight[k])
                for j in range(k):
                    sums = sums + hashes[j : n + j] * self.weight[j]
                rolled = mix64(sums)
            for a, b in zip(begin[:-1], begin[1:], strict=True):
                if b - a >= k:
                    out.append(np.unique(rolled[a : b - k + 1]))
                elif b > a:
                    out.append(mix64(np.array([(hashes[a:b] * self.weight[: b - a]).sum(dtype=np.uint64) + np.uint64(b - a)], np.uint64)))
                else:
                    out.append(hashes[:0])
        return out


def _encoded(texts: pa.Array) -> list[bytes]:
    return [t or b"" for t in texts.cast(pa.binary()).to_pylist()]


@cache
def least_shared(percent: int) -> tuple[int, ...]:
    """By set size, up to TABLE and more: how many of its lowest POSTED_FROM values a set shares at least with the lowest of any set that is
    similar at ``percent`` hundredths.

    Of the lowest values of the union of u shingles at least the share ``percent`` are common ones, drawn without replacement: a
    hypergeometric number.  The bound is its quantile at SURE, the least over all sizes that the union can have.
    """

    def log_choose(n: int, k: int) -> float:
        return lgamma(n + 1) - lgamma(k + 1) - lgamma(n - k + 1)

    def bound(u: int) -> int:
        common, drawn = -(-percent * u // 100), min(POSTED_FROM, u)
        below, t = 0.0, max(0, drawn - (u - common))
        while t < drawn:
            below += np.exp(log_choose(common, t) + log_choose(u - common, drawn - t) - log_choose(u, drawn)) if drawn - t <= u - common else 0.0
            if below > SURE:
                break
            t += 1
        return t

    most = TABLE * 100 // percent + 1
    by_union = [0, *(bound(u) for u in range(1, most + 1)), bound(1_000_000)]
    out = [0, *(min(by_union[n : n * 100 // percent + 1]) for n in range(1, TABLE)), by_union[-1]]
    if min(out[1:]) < 1:
        raise ValueError(f"{percent} hundredths are too few for sketches of {POSTED_FROM} posted values")
    return tuple(out)


@cache
def most_unlike(percent: int) -> int:
    """How many bits of two marks may differ where the sets are similar at ``percent`` hundredths: more do with a probability of at most SURE."""
    p = (1 + percent / 100) / 2
    above, d = 0.0, MARK + 1
    while d > 0:
        k = d - 1
        log = lgamma(MARK + 1) - lgamma(k + 1) - lgamma(MARK - k + 1) + (MARK - k) * np.log(p)
        above += np.exp(log + k * np.log1p(-p)) if p < 1 else float(k == 0)
        if above > SURE:
            break
        d -= 1
    return d - 1


def _multipliers() -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix64(np.arange(1, MARK + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def marks(sets: list[np.ndarray]) -> np.ndarray:
    """Two words a set: one bit each of its least shingle under MARK orders; 0 for empty sets."""
    out = np.zeros((len(sets), MARK // 64), np.uint64)
    real = np.array([i for i, s in enumerate(sets) if len(s)], np.int64)
    if not len(real):
        return out
    flat = np.concatenate([sets[i] for i in real])
    starts = np.cumsum([0, *(len(sets[i]) for i in real[:-1])])
    with np.errstate(over="ignore"):
        for i, by in enumerate(_multipliers()):
            # Low bits of a product are not those that make it the least.
            bit = (np.minimum.reduceat(flat * by, starts) >> np.uint64(8 + i % 24)) & np.uint64(1)
            out[real, i // 64] |= bit << np.uint64(i % 64)
    return out


def sketches(docs: DataFrame, width: int = 4) -> DataFrame:
    """doc_id, doc, n_shingles, two digests of the set, its sketch as little-endian unsigned 64-bit values, and both words of its mark."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(width)
        for batch in batches:
            for a, b in text_chunks(batch):
                part = batch.slice(a, b - a)
                sets = shingler(_encoded(part.column("text")))
                with np.errstate(over="ignore"):
                    h1 = np.array([s.sum(dtype=np.uint64) for s in sets], np.uint64).view(np.int64)
                    h2 = np.array([mix64(s ^ _TOP).sum(dtype=np.uint64) for s in sets], np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("doc"), pa.array([len(s) for s in sets], pa.int64()), pa.array(h1), pa.array(h2), pa.array([s[:K].tobytes() for s in sets], pa.binary()), *(pa.array(m) for m in marks(sets).view(np.int64).T.copy())], ["doc_id", "doc", "n_shingles", "h1", "h2", "sketch", "m0", "m1"])

    return docs.select("doc_id", "doc", "text").mapInArrow(tidy(run), "doc_id long, doc long, n_shingles long, h1 long, h2 long, sketch binary, m0 long, m1 long")


def _matrix(column: pd.Series) -> np.ndarray:
    """Sketches as rows of K values, filled up with the largest value."""
    out = np.full((len(column), K), _TOP)
    for i, x in enumerate(column):
        got = np.frombuffer(x, np.uint64)
        out[i, : len(got)] = got
    return out


def estimates(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Share of the union's sketch that both sets hold; exact for sets of K shingles at most in their union."""
    both = np.sort(np.concatenate([a, b], axis=1), axis=1)
    twin = np.zeros(both.shape, bool)
    twin[:, 1:] = both[:, 1:] == both[:, :-1]
    real = both != _TOP
    rank = np.cumsum(~twin & real, axis=1)
    shared = (twin & real & (rank <= K)).sum(axis=1)
    return shared / np.maximum(1, np.minimum(K, rank[:, -1]))


def _frequent(counts: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Slots whose count stands out, ascending, and their counts; others count as equally rare.

    Slots stand out at four times the mean and more, so there are at most a quarter of COUNTERS, and mostly few.
    """
    mean = (counts.agg(F.sum("c").alias("c")).collect()[0]["c"] or 0) / COUNTERS
    got = counts.where(F.col("c") > 4 * mean + 8).toArrow()
    slots, often = got.column("slot").to_numpy(), got.column("c").to_numpy()
    order = np.argsort(slots)
    return slots[order], often[order]


def _posted(classes: DataFrame, slots: np.ndarray, counts: np.ndarray, percent: int) -> DataFrame:
    """(v, doc, n) of the values that a representative posts: the rarest, ties by value."""
    least = least_shared(percent)

    def how_often(values: np.ndarray) -> np.ndarray:
        if not len(slots):
            return np.zeros(len(values), np.int64)
        slot = (values & np.uint64(COUNTERS - 1)).astype(np.int64)
        at = np.minimum(np.searchsorted(slots, slot), len(slots) - 1)
        return np.where(slots[at] == slot, counts[at], 0)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs, sizes = batch.column("doc").to_numpy(), batch.column("n").to_numpy()
            values, counts = [], []
            for x, n in zip(batch.column("sketch").to_pylist(), sizes.tolist(), strict=True):
                own = np.frombuffer(x, np.uint64)[:POSTED_FROM]
                keep = len(own) - least[min(n, TABLE)] + 1
                values.append(own[np.lexsort((own, how_often(own)))[:keep]])
                counts.append(keep)
            if docs.size:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(values).view(np.int64)), pa.array(np.repeat(docs, counts)), pa.array(np.repeat(sizes, counts))], ["v", "doc", "n"])

    return classes.select("doc", "n", "sketch").mapInArrow(tidy(run), "v long, doc long, n long")


def _with_both(pairs: DataFrame, held: DataFrame, x: str, scratch: Scratch, repeats: bool = False, spread: int = 64) -> DataFrame:
    """The pairs (a, b) with the column ``x`` of both documents, as xa and xb; ``repeats`` tells that ``held`` can repeat a document.

    Only documents of some pair are shuffled, once for both sides.  A document in more than a thousandth of the pairs is copied ``spread``
    times, and its pairs are dealt over the copies.
    """
    ends = pairs.select(F.col("a").alias("doc"), "a", "b").union(pairs.select(F.col("b").alias("doc"), "a", "b"))
    often = scratch.put(ends.groupBy("doc").agg(F.count(F.lit(1)).alias("pairs")), "ends")
    total = often.agg(F.sum("pairs")).collect()[0][0] or 0
    heavy = [r["doc"] for r in often.where(F.col("pairs") > max(total // 1000, 4 * spread)).select("doc").collect()]

    wanted, dealt, keys = among(held.select("doc", x), "doc", often.select("doc")), pairs, ["doc"]
    if heavy:
        every = F.when(F.col("doc").isin(heavy), F.sequence(F.lit(0), F.lit(spread - 1))).otherwise(F.array(F.lit(0)))
        wanted, keys = wanted.withColumn("copy", F.explode(every)), ["doc", "copy"]
        for side, other in (("a", "b"), ("b", "a")):
            dealt = dealt.withColumn(f"copy_{side}", F.when(F.col(side).isin(heavy), F.pmod(F.xxhash64(other), F.lit(spread)).cast("int")).otherwise(0))
    wanted = wanted.dropDuplicates(keys) if repeats else wanted.repartition(*keys)
    for side in ("a", "b"):
        names = {"doc": side, "copy": f"copy_{side}", x: f"x{side}"}
        dealt = dealt.join(wanted.withColumnsRenamed(names).hint("merge"), [names[k] for k in keys])
    return dealt.select("a", "b", "xa", "xb")


def _unlike(x: str, y: str) -> Column:
    """How many bits of two marks differ; ``x`` and ``y`` are what precedes the numbers of their words."""
    return sum((F.bit_count(F.col(f"{x}{i}").bitwiseXOR(F.col(f"{y}{i}"))) for i in range(1, MARK // 64)), F.bit_count(F.col(f"{x}0").bitwiseXOR(F.col(f"{y}0"))))


def _similar_marks(pairs: DataFrame, classes: DataFrame, scratch: Scratch, percent: int) -> DataFrame:
    """The pairs (a, b) whose marks let them be similar."""
    marked = classes.select("doc", F.struct("m0", "m1").alias("mark"))
    return _with_both(pairs, marked, "mark", scratch).where(_unlike("xa.m", "xb.m") <= most_unlike(percent)).select("a", "b")


def _with_partners(lists: DataFrame, percent: int) -> DataFrame:
    """The rows of lists (v, doc, n, component, m0, m1, size) that have a partner of another component in their list, alike in size and mark.

    A list is dealt over blocks by a hash, and every two blocks meet once; rows come out once however often they meet one.
    """
    schema = "v long, doc long, n long, component long, m0 long, m1 long, size long"
    names = [x.split()[0] for x in schema.split(", ")]
    own = lists.select(*names).withColumn("blocks", F.ceil(F.col("size") / F.lit(MARK_BLOCK)).cast("long")).withColumn("mine", F.pmod(F.xxhash64("doc"), F.col("blocks")))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("with")
    dealt = own.select(*names, "mine", other).select(*names, "mine", F.least("mine", "with").alias("i"), F.greatest("mine", "with").alias("j"))
    most = most_unlike(percent)

    def partnered(x: pa.RecordBatch) -> np.ndarray:
        """Which rows of one list and two blocks have a partner."""
        n, comp, mine = (x.column(c).to_numpy() for c in ("n", "component", "mine"))
        m0, m1 = (x.column(c).to_numpy() for c in ("m0", "m1"))
        i, j = x.column("i")[0].as_py(), x.column("j")[0].as_py()
        left, right = np.flatnonzero(mine == i), np.flatnonzero(mine == j)
        keep = np.zeros(len(n), bool)
        for at in range(0, len(left), 256):
            rows = left[at : at + 256, None]
            near = np.bitwise_count(m0[rows] ^ m0[right]).astype(np.uint16) + np.bitwise_count(m1[rows] ^ m1[right]) <= most
            near &= (comp[rows] != comp[right]) & (100 * np.minimum(n[rows], n[right]) >= percent * np.maximum(n[rows], n[right]))
            keep[rows[near.any(axis=1), 0]] = True
            keep[right[near.any(axis=0)]] = True
        return keep

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def judged(x: pa.RecordBatch, cuts: list[int]) -> pa.RecordBatch:
            keep = np.concatenate([partnered(x.slice(a, b - a)) for a, b in zip(cuts[:-1], cuts[1:], strict=True)])
            return x.select(names).slice(0, cuts[-1]).filter(pa.array(keep))

        left = None
        for batch in batches:
            x = batch if left is None else pa.concat_batches([left, batch])
            if not x.num_rows:
                continue
            key = np.stack([x.column(c).to_numpy() for c in ("v", "i", "j")])
            cuts = [0, *(np.flatnonzero((key[:, 1:] != key[:, :-1]).any(axis=0)) + 1).tolist()]
            if len(cuts) > 1:
                yield judged(x, cuts)
            left = x.slice(cuts[-1])
        if left is not None:
            yield judged(left, [0, left.num_rows])

    return dealt.repartition("v", "i", "j").sortWithinPartitions("v", "i", "j").mapInArrow(tidy(run), schema).dropDuplicates(["v", "doc"])


def _similar_sketches(pairs: DataFrame, classes: DataFrame, scratch: Scratch, percent: int) -> DataFrame:
    """The pairs (a, b) whose union sketch lets them be similar."""
    p = percent / 100
    low = p - DEVIATIONS * np.sqrt(p * (1 - p) / K)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for x in batches:
            keep = estimates(_matrix(x["xa"]), _matrix(x["xb"])) >= low if len(x) else np.zeros(0, bool)
            yield x.loc[keep, ["a", "b"]]

    return _with_both(pairs, classes, "sketch", scratch).mapInPandas(run, "a long, b long")


def _confirmed(pairs: DataFrame, base: DataFrame, scratch: Scratch, width: int, percent: int) -> DataFrame:
    """The pairs whose full shingle sets have a Jaccard similarity of at least ``percent`` hundredths."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(width)
        for batch in batches:
            keep = np.zeros(batch.num_rows, bool)
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                left, right = shingler(_encoded(part.column("xa"))), shingler(_encoded(part.column("xb")))
                for i, (x, y) in enumerate(zip(left, right, strict=True)):
                    common = len(np.intersect1d(x, y, assume_unique=True))
                    keep[at + i] = 100 * common >= percent * (len(x) + len(y) - common) > 0
            yield batch.select(["a", "b"]).filter(pa.array(keep))

    return _with_both(pairs, base, "text", scratch, repeats=True).mapInArrow(tidy(run), "a long, b long")


def components(links: DataFrame, scratch: Scratch, name: str, one_task: int = 1_000_000, most: int = 200) -> DataFrame:
    """(doc, component): the smallest document that links reach, for every document with a link.

    Large-star and small-star rounds on the edge table until nothing changes; a hub's neighbours are never gathered in one row, nor in one
    task where there are more than ``one_task`` links, and only two numbers a round reach the driver.  The number of rounds grows with the
    logarithm of the documents; ``most`` is far beyond that, and reaching it is an error.
    """

    def with_least(edges: DataFrame, total: int, own: bool) -> DataFrame:
        """Edges with the least neighbour m of u, u itself included if ``own``."""
        least = edges.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("size"))
        least = least.withColumn("m", F.least("u", "m")) if own else least
        return edges.join(least, "u") if total <= one_task else by_key(edges, least, "u", 2 * total)

    edges = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    before, last, total = None, None, links.count()
    for turn in range(most):
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = with_least(both, total, True).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small = with_least(large, total, False).select(F.explode(F.array(F.struct(F.col("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u <> v").distinct()
        edges = scratch.put(small, f"{name}-{turn}")
        if last:
            scratch.drop(last)
        last = f"{name}-{turn}"
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).collect()[0]
        if now == before:
            break
        before, total = now, now[0]
    else:
        raise RuntimeError(f"components did not settle in {most} rounds")
    return edges.select(F.col("u").alias("doc"), F.col("v").alias("component")).union(edges.select(F.col("v").alias("doc"), F.col("v").alias("component")).distinct())


def _with_component(df: DataFrame, comps: DataFrame) -> DataFrame:
    return df.join(comps.withColumnRenamed("component", "found"), "doc", "left").withColumn("component", F.coalesce("found", "doc")).drop("found")


def _shared_counts(left: list[np.ndarray], right: list[np.ndarray], columns: int = 4096) -> np.ndarray:
    """Sizes of all intersections of two lists of sets, by products of 0/1 matrices over the values that both sides hold."""
    a, b = np.concatenate(left), np.concatenate(right)
    common = np.intersect1d(a, b)
    out = np.zeros((len(left), len(right)), np.float32)

    def cells(flat: np.ndarray, sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        rows = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        at = np.searchsorted(common, flat)
        real = common[np.minimum(at, len(common) - 1)] == flat if len(common) else np.zeros(len(flat), bool)
        order = np.argsort(at[real], kind="stable")
        return rows[real][order], at[real][order]

    (ra, ca), (rb, cb) = cells(a, left), cells(b, right)
    for low in range(0, len(common), columns):
        width = min(columns, len(common) - low)
        sides = []
        for rows, cols, n in ((ra, ca, len(left)), (rb, cb, len(right))):
            x, y = np.searchsorted(cols, [low, low + width])
            dense = np.zeros((n, width), np.float32)
            dense[rows[x:y], cols[x:y] - low] = 1
            sides.append(dense)
        out += sides[0] @ sides[1].T
    return out


def _groups(long_lists: DataFrame, scratch: Scratch) -> DataFrame:
    """(home, doc, component, resident): every two documents that share a long list meet in some home, one of them at least as its resident.

    A document lives in its longest list, and visits the longer homes of documents that it shares a list with.  Near copies share
    most of their lists, so nearly all of them live in one, and each is copied little more than once however many lists it is in.
    """
    rank = F.struct("size", "v")
    at_home = scratch.put(long_lists.groupBy("doc").agg(F.max(rank).alias("home"), F.first("component").alias("component")), "homes")
    rows = long_lists.select("v", "doc").join(at_home.select("doc", "home"), "doc")
    others = rows.select("v", F.col("home").alias("longer")).distinct()
    guests = rows.join(others, "v").where("longer > home").select(F.col("longer").alias("home"), "doc").distinct().join(at_home.select("doc", "component"), "doc")
    every = at_home.withColumn("resident", F.lit(True)).unionByName(guests.withColumn("resident", F.lit(False)))
    return scratch.put(every.select(F.col("home.v").alias("v"), "doc", "component", "resident"), "groups")


def _links_in_blocks(long_lists: DataFrame, base: DataFrame, scratch: Scratch, width: int, percent: int) -> DataFrame:
    """Links between different components in long lists, by blocks of a fixed size.

    A home's members are dealt over blocks by a hash; every two blocks meet in one task group, so each member is copied once for
    each block of its home.  The full sets of all pairs are compared there, and no more links than connect the group come out.
    """

    def to_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(width)
        for batch in batches:
            for a, b in text_chunks(batch):
                part = batch.slice(a, b - a)
                yield pa.RecordBatch.from_arrays([part.column("doc"), pa.array([s.tobytes() for s in shingler(_encoded(part.column("text")))], pa.binary())], ["doc", "shingles"])

    groups = _groups(long_lists, scratch)
    mixed = groups.groupBy("v").agg(F.count(F.lit(1)).alias("size"), F.min("component").alias("c0"), F.max("component").alias("c1")).where("c0 <> c1").select("v", "size")
    mixed = scratch.put(mixed, "mixed-homes")
    members = scratch.put(by_key(groups, mixed, "v", groups.count()), "members")
    docs = members.select("doc").distinct()
    # An inner join: a semi-join would be pushed below the bitmap, and every text be shuffled.
    wanted = among(base.select("doc", "text"), "doc", docs).join(docs, "doc").dropDuplicates(["doc"])
    sets = wanted.mapInArrow(tidy(to_sets), "doc long, shingles binary")
    own = members.withColumn("blocks", F.ceil(F.col("size") / F.lit(BLOCK)).cast("long")).withColumn("mine", F.pmod(F.xxhash64("doc"), F.col("blocks")))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("with")
    dealt = own.select("v", "doc", "component", "resident", "mine", other).select("v", "doc", "component", "resident", "mine", F.least("mine", "with").alias("i"), F.greatest("mine", "with").alias("j"))

    def run(key, x: pd.DataFrame) -> pd.DataFrame:
        _, i, j = key
        mine, comp, ids, resident = x["mine"].to_numpy(), x["component"].to_numpy(), x["doc"].to_numpy(), x["resident"].to_numpy()
        left, right = np.flatnonzero(mine == i), np.flatnonzero(mine == j)
        made: list[tuple[int, int]] = []
        if len(left) and len(right) and len(set(comp)) > 1:
            held = [np.frombuffer(s, np.uint64) for s in x["shingles"]]
            sizes = np.array([len(s) for s in held])
            shared = _shared_counts([held[k] for k in left], [held[k] for k in right])
            near = (100 * shared >= percent * (sizes[left][:, None] + sizes[right][None, :] - shared)) & (comp[left][:, None] != comp[right][None, :])
            near &= resident[left][:, None] | resident[right][None, :]
            head = {c: c for c in comp.tolist()}

            def find(c: int) -> int:
                while head[c] != c:
                    head[c] = c = head[head[c]]
                return c

            for a, b in np.argwhere(near):
                p, q = left[a], right[b]
                u, v = find(int(comp[p])), find(int(comp[q]))
                if u != v:
                    head[u] = v
                    made.append((int(ids[p]), int(ids[q])))
        return pd.DataFrame(made, columns=["a", "b"]).astype("int64")

    return dealt.join(sets, "doc").groupBy("v", "i", "j").applyInPandas(run, "a long, b long")


def row_key() -> Column:
    """Key of a row of documents: a hash of its id and text."""
    return F.xxhash64(F.col("doc_id").cast("long"), F.xxhash64(F.col("text").cast("string")))


def judged(spark: SparkSession, docs: DataFrame, width: int = 4, percent: int = 80) -> DataFrame:
    """doc, doc_id, n_shingles, component_id, head: one row per row of ``docs`` (columns doc_id and text are read).

    ``doc`` is the ``row_key``.  ``component_id`` is the smallest doc_id that confirmed links reach, itself included.  ``head`` marks the
    row that stands for its group: of the rows with that id the one of the smallest key, and any row with an empty set.  Rows that repeat both
    id and text are heads together.
    """
    scratch = Scratch(spark, "near")
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).withColumn("doc", row_key())
    sk = scratch.put(sketches(base, width), "sketches")
    rank = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "doc")
    first = F.min(F.struct(rank.alias("rep"), "sketch", "m0", "m1")).alias("r")
    classes = scratch.put(sk.where("n_shingles > 0").groupBy("n_shingles", "h1", "h2").agg(first).select("r.rep.doc", "r.rep", F.col("n_shingles").alias("n"), "h1", "h2", "r.sketch", "r.m0", "r.m1"), "classes")
    sk = scratch.put(sk.select("doc", "doc_id", "n_shingles", "h1", "h2"), "sets")
    scratch.drop("sketches")
    placed = _with_component(classes.select("doc", "rep", "n", "h1", "h2"), components(_links(scratch, base, classes, width, percent), scratch, "final"))
    heads = placed.groupBy("component").agg(F.min("rep").alias("top"))
    found = scratch.put(placed.join(heads, "component").select(F.col("n").alias("n_shingles"), "h1", "h2", "top"), "tops")
    scratch.drop("classes")
    out = sk.select("doc", "doc_id", "n_shingles", "h1", "h2").join(found, ["n_shingles", "h1", "h2"], "left")
    return out.select("doc", "doc_id", "n_shingles", F.when(F.col("top").isNull(), F.col("doc_id")).otherwise(F.col("top.doc_id")).alias("component_id"), F.coalesce(F.col("top.doc") == F.col("doc"), F.lit(True)).alias("head"))


def near_duplicates(spark: SparkSession, docs: DataFrame, width: int = 4, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: as ``judged``, with kept where the row's id names its group (for rows without id: where it is the head)."""
    kept = F.coalesce(F.col("doc_id") == F.col("component_id"), F.col("doc_id").isNull() & F.col("head"))
    return judged(spark, docs, width, percent).select("doc_id", "n_shingles", "component_id", kept.alias("kept"))


def _links(scratch: Scratch, base: DataFrame, classes: DataFrame, width: int, percent: int) -> DataFrame:
    """Confirmed links between classes: enough of them to connect every group."""
    posted = scratch.put(_posted(classes, *_frequent(scratch.put(_value_counts(classes), "counts")), percent), "posted")
    scratch.drop("counts")
    leader = [F.min(F.struct(F.xxhash64("v", "doc", F.lit(i)).alias("h"), F.col("doc"), F.col("n"))).alias(f"l{i}") for i in range(2)]
    lists = scratch.put(posted.groupBy("v").agg(F.count(F.lit(1)).alias("size"), *leader).where("size > 1"), "lists")
    more = F.when(F.col("size") > LONG_LIST, F.array("l0", "l1")).otherwise(F.array("l0"))
    total = posted.count()
    live = scratch.put(by_key(posted, lists.select("v", "size", more.alias("leaders")), "v", total), "live")
    scratch.drop("posted", "lists")

    near_size = F.expr(f"100 * least(n, m) >= {percent} * greatest(n, m)")
    unlike = F.col("doc") != F.col("other")
    a_b = F.greatest("doc", "other").alias("a"), F.least("doc", "other").alias("b")
    led = live.select("doc", "n", F.explode("leaders").alias("l")).select("doc", "n", F.col("l.doc").alias("other"), F.col("l.n").alias("m")).where(near_size & unlike)
    led = scratch.put(_similar_marks(scratch.put(led.select(*a_b).distinct(), "led"), classes, scratch, percent), "marked")
    tried = scratch.put(_similar_sketches(led, classes, scratch, percent), "like1")
    links = scratch.put(_confirmed(tried, base, scratch, width, percent), "links1")
    scratch.drop("led", "marked")

    # Postings of lists that still hold several components, of documents with a possible partner among them.
    placed = scratch.put(_with_component(classes.select("doc", "m0", "m1"), components(links, scratch, "round")), "placed")
    held = live.where("size > 2").select("v", "doc", "n", "size")
    mixed = held.join(placed.select("doc", "component"), "doc").groupBy("v").agg(F.min("component").alias("c0"), F.max("component").alias("c1"), F.first("size").alias("size")).where("c0 <> c1").select("v", "size")
    mixed = scratch.put(mixed, "mixed")
    held = by_key(held.drop("size"), mixed, "v", total).join(placed, "doc")
    held = scratch.put(_with_partners(held, percent), "held")
    few = held.where(F.col("size") <= LONG_LIST)
    x = few.select("v", F.col("doc").alias("a"), "n", F.col("component").alias("ca"), F.col("m0").alias("p0"), F.col("m1").alias("p1"))
    y = few.select("v", F.col("doc").alias("b"), F.col("n").alias("m"), F.col("component").alias("cb"), F.col("m0").alias("q0"), F.col("m1").alias("q1"))
    alike = (F.col("ca") != F.col("cb")) & near_size & (_unlike("p", "q") <= most_unlike(percent))
    crossed = x.join(y, "v").where((F.col("a") > F.col("b")) & alike).select("a", "b").distinct().join(tried, ["a", "b"], "left_anti")
    rest = scratch.put(_similar_sketches(scratch.put(crossed, "crossed"), classes, scratch, percent), "like2")
    last = _confirmed(rest, base, scratch, width, percent).union(_links_in_blocks(held.where(F.col("size") > LONG_LIST).select("v", "doc", "n", "size", "component"), base, scratch, width, percent))
    links = scratch.put(links.union(last), "links")
    scratch.drop("live", "held", "placed", "links1", "like1", "like2", "crossed")
    return links


def _value_counts(classes: DataFrame) -> DataFrame:
    """How often the low bits of postable values occur: a table of a fixed size, over all representatives."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(COUNTERS, np.int64)
        for batch in batches:
            own = b"".join(x[: 8 * POSTED_FROM] for x in batch.column("sketch").to_pylist())
            total += np.bincount((np.frombuffer(own, np.uint64) & np.uint64(COUNTERS - 1)).astype(np.int64), minlength=COUNTERS)
        slots = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(slots), pa.array(total[slots])], ["slot", "c"])

    return classes.select("sketch").mapInArrow(tidy(run), "slot long, c long").groupBy("slot").agg(F.sum("c").alias("c"))
