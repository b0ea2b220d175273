"""URL filtering: fixed host and path rules, and association rules mined from labels.

Combinations of URL tokens that occur with a bad label are mined level by level.  Rules are kept by support and confidence, and a rule
whose antecedent contains that of a kept rule of no less confidence is dropped.  An inverted index over the rules' rarest tokens
finds the rules that a URL satisfies; one is enough to block it.  A fixed rule that fits a URL decides before.

A URL's tokens come from the whole of it: all labels of the host and segments of the path with their place, the words of either
without, the file ending, and the names of all query parameters.  Long URLs have many, so mining leaves out what the rule above would
drop anyway: supersets of a sure rule, and sets that occur wherever one of their subsets does, such as a segment with its parents.
A null URL, or one without ``://``, has an empty host and path and no tokens; it is allowed.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch

HELD = 200_000  # sets that a task counts before it passes them on
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def rest_of(url: Column) -> Column:
    """What follows the first ``://``; null where there is none."""
    at = F.instr(url, "://")
    return F.when(at > 0, url.substr(at + 3, F.length(url)))


def host_of(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(rest_of(url), r"^[^/?#]*", 0), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(rest_of(url), r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def tokens_of(url: Column) -> Column:
    """Distinct tokens of a whole URL."""
    def words(parts: Column, kind: str) -> Column:
        return F.flatten(F.transform(parts, lambda x: F.transform(F.filter(F.split(x, "-"), lambda y: y != ""), lambda y: F.concat(F.lit(kind), y))))

    labels = F.filter(F.split(host_of(url), r"\."), lambda x: x != "")
    by_label = F.transform(F.reverse(labels), lambda x, i: F.concat(F.lit("host"), i.cast("string"), F.lit("="), x))
    segments = F.transform(F.filter(F.split(path_of(url), "/"), lambda x: x != ""), lambda x: F.regexp_replace(x, r"[0-9]+", "0"))
    by_segment = F.transform(segments, lambda x, i: F.concat(F.lit("path"), i.cast("string"), F.lit("="), x))
    ending = F.filter(F.array(F.regexp_extract(path_of(url), r"\.([A-Za-z0-9]{1,8})$", 1)), lambda x: x != "")
    query = F.regexp_extract(rest_of(url), r"^[^?#]*\?([^#]*)", 1)
    names = F.filter(F.transform(F.split(query, "&"), lambda x: F.substring_index(x, "=", 1)), lambda x: x != "")
    tokens = F.concat(by_label, by_segment, words(labels, "word="), words(segments, "part="), F.transform(ending, lambda x: F.concat(F.lit("end="), x)), F.transform(names, lambda x: F.concat(F.lit("arg="), x)))
    return F.when(rest_of(url).isNotNull(), F.array_distinct(tokens)).otherwise(F.array().cast("array<string>"))


def fixed_rule(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> Column:
    """(rule, verdict) of the longest of ``rules`` (verdict, host, path) that fits; null if none does."""
    best = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, rule_host, rule_path in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == rule_host) | host.endswith("." + rule_host)) & path.startswith(rule_path)
        best = F.when(fits, F.struct(F.lit(rule_host + rule_path).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(best)
    return best


def grown(baskets: DataFrame, live: set[tuple[int, ...]], size: int) -> DataFrame:
    """(own, c, b): the sets of ``size`` tokens in baskets (own, c, b) whose subsets of one token less are all in ``live``, counted."""
    inner = {s[:k] for s in live for k in range(size)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count: dict[tuple[int, ...], list[int]] = {}

        def passed() -> pa.RecordBatch:
            made = pa.RecordBatch.from_arrays([pa.array([list(s) for s in count], pa.list_(pa.int32())), pa.array([x[0] for x in count.values()], pa.int64()), pa.array([x[1] for x in count.values()], pa.int64())], ["own", "c", "b"])
            count.clear()
            return made

        for batch in batches:
            for own, c, b in zip(*(batch.column(k).to_pylist() for k in ("own", "c", "b")), strict=True):
                stack: list[tuple[tuple[int, ...], int]] = [((), 0)]
                while stack:
                    head, at = stack.pop()
                    for j in range(at, len(own)):
                        s = (*head, own[j])
                        if len(s) < size:
                            if s in inner:
                                stack.append((s, j + 1))
                        elif all(s[:k] + s[k + 1 :] in live for k in range(size)):
                            x = count.setdefault(s, [0, 0])
                            x[0] += c
                            x[1] += b
                            if len(count) >= HELD:
                                yield passed()
        yield passed()

    return baskets.mapInArrow(run, "own array<int>, c long, b long").groupBy("own").agg(F.sum("c").alias("c"), F.sum("b").alias("b"))


def mine(labelled: DataFrame, support: float = 0.003, confidence: float = 0.6) -> list[tuple[tuple[str, ...], float, float]]:
    """(antecedent, confidence, support) of the rules for a bad label, best first.

    ``labelled`` has url and bad.  Each level reads the distinct sets of tokens that occur often enough in bad URLs; only sets as
    frequent reach the driver.
    """
    scratch = Scratch(labelled.sparkSession, "urls")
    rows = scratch.put(labelled.where("url is not null and bad is not null").select(tokens_of(F.col("url")).alias("items"), F.col("bad").cast("long").alias("b")), "rows")
    total, bad = rows.agg(F.count(F.lit(1)), F.sum("b")).collect()[0]
    if not total or bad in (0, total):
        return []
    least = max(1, math.ceil(support * total))
    often = rows.select(F.explode("items").alias("t"), "b").groupBy("t").agg(F.sum("b").alias("b")).where(F.col("b") >= least).select("t")
    names = sorted(r["t"] for r in often.collect())
    ids = labelled.sparkSession.createDataFrame(list(enumerate(names)), "id int, t string")
    kept_items = rows.withColumn("row", F.monotonically_increasing_id())
    kept_items = scratch.put(kept_items, "numbered").select("row", "b", F.explode("items").alias("t")).join(F.broadcast(ids), "t")
    baskets = kept_items.groupBy("row", "b").agg(F.array_sort(F.collect_list("id")).alias("own")).groupBy("own").agg(F.count(F.lit(1)).alias("c"), F.sum("b").alias("b"))
    baskets = scratch.put(baskets, "baskets")
    found: list[tuple[tuple[str, ...], float, float]] = []
    size, held = 0, {(): total}
    while held:
        size += 1
        sets = {tuple(r["own"]): (r["c"], r["b"]) for r in grown(baskets, set(held), size).where(F.col("b") >= least).collect()}
        sets = {s: (c, b) for s, (c, b) in sets.items() if all(c < held[s[:k] + s[k + 1 :]] for k in range(size))}
        found += [(tuple(names[i] for i in s), b / c, b / total) for s, (c, b) in sets.items() if b / c >= confidence and b * total > c * bad]
        # A set that is bad throughout is a rule already, unless the asked confidence is above one.
        held = {s: c for s, (c, b) in sets.items() if b < c}
    scratch.drop("rows", "numbered", "baskets")
    kept: list[tuple[tuple[str, ...], float, float]] = []
    for antecedent, sure, share in sorted(found, key=lambda r: (len(r[0]), -r[1], r[0])):
        own = frozenset(antecedent)
        if not any(set(k[0]) <= own and k[1] >= sure for k in kept):
            kept.append((antecedent, sure, share))
    return sorted(kept, key=lambda k: (-k[1], -k[2], k[0]))


def matches(pages: DataFrame, rules: list[tuple[tuple[str, ...], float, float]]) -> DataFrame:
    """``pages`` with mined_rule: the antecedent of the best rule that the URL satisfies, joined by blanks; else null."""
    often: dict[str, int] = {}
    for antecedent, *_ in rules:
        for t in antecedent:
            often[t] = often.get(t, 0) + 1
    index: dict[str, list[tuple[int, frozenset[str]]]] = {}
    for i, (antecedent, *_) in enumerate(rules):
        index.setdefault(min(antecedent, key=lambda t: (often[t], t)), []).append((i, frozenset(antecedent)))
    names = [" ".join(r[0]) for r in rules]

    @F.arrow_udf("string")
    def best(tokens: pa.Array) -> pa.Array:
        out = []
        for own in tokens.to_pylist():
            have = frozenset(own or ())
            fit = [i for t in have for i, need in index.get(t, ()) if need <= have]
            out.append(names[min(fit)] if fit else None)
        return pa.array(out, pa.string())

    return pages.withColumn("mined_rule", best(tokens_of(F.col("url"))) if rules else F.lit(None).cast("string"))


def judge(pages: DataFrame, labelled: DataFrame, fixed: list[tuple[str, str, str]], support: float = 0.003, confidence: float = 0.6) -> DataFrame:
    """page_id, host, path, rule, verdict, mined_rule for every row of ``pages``."""
    url = F.col("url")
    base = pages.select("page_id", F.col("url").cast("string").alias("url"))
    judged = matches(base, mine(labelled, support, confidence)).select("page_id", host_of(url).alias("host"), path_of(url).alias("path"), "mined_rule")
    judged = judged.withColumn("fixed", fixed_rule(F.col("host"), F.col("path"), fixed))
    verdict = F.coalesce("fixed.verdict", F.when(F.col("mined_rule").isNotNull(), "block").otherwise("allow"))
    return judged.select("page_id", "host", "path", F.col("fixed.rule").alias("rule"), verdict.alias("verdict"), "mined_rule")
