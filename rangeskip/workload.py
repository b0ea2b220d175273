"""Predicates as sets of closed intervals, predicate logs, and the popularity of values.

A predicate is a tuple: ("=", x), ("<>", x), ("<", x), ("<=", x), (">", x), (">=", x), ("between", a, b), ("in", (a, b, ...)),
("null",), ("notnull",), ("and", p, q), ("or", p, q) or ("not", p).  Its interval set is exact on integer ordinals; on a map that
is not one-to-one bounds round outward and ``not`` keeps what may match.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .ordinals import bounds
from .plans.ordered import cuts, next_key, running_sum

LOW, HIGH = -(2**62), 2**62
Interval = tuple[int, int]


def merged(intervals: list[Interval]) -> list[Interval]:
    """Disjoint ascending intervals with the same points; touching ones become one."""
    out: list[Interval] = []
    for lo, hi in sorted(i for i in intervals if i[0] <= i[1]):
        if out and lo <= out[-1][1] + 1:
            out[-1] = (out[-1][0], max(hi, out[-1][1]))
        else:
            out.append((lo, hi))
    return out


def complement(intervals: list[Interval]) -> list[Interval]:
    out, at = [], LOW
    for lo, hi in merged(intervals):
        if at < lo:
            out.append((at, lo - 1))
        at = hi + 1
    return [*out, (at, HIGH)] if at <= HIGH else out


def intersection(a: list[Interval], b: list[Interval]) -> list[Interval]:
    return complement(complement(a) + complement(b))


def intervals(pred: tuple, bound: Callable[[object], tuple[int, int, bool]] = lambda x: bounds(x, "int"), negate: bool = False) -> list[Interval]:
    """Interval set of the values that may satisfy ``pred`` (or its negation); null tests on non-null values.

    Negation goes inward, because the complement of an outward-rounded set would lose values.
    """
    op, *args = pred
    if op == "not":
        return intervals(args[0], bound, not negate)
    if op in ("and", "or"):
        a, b = (intervals(p, bound, negate) for p in args)
        return merged(a + b) if (op == "or") != negate else intersection(a, b)
    if op == "between":
        return intervals(("and", (">=", args[0]), ("<=", args[1])), bound, negate)
    if op == "in":
        sets = [intervals(("=", x), bound, negate) for x in args[0] if x is not None]
        if not negate:
            return merged([i for s in sets for i in s])
        out = [(LOW, HIGH)]
        for s in sets:
            out = intersection(out, s)
        return out
    if op in ("null", "notnull"):
        return [(LOW, HIGH)] if (op == "notnull") != negate else []
    if args[0] is None:
        return []
    if negate:
        op = {"=": "<>", "<>": "=", "<": ">=", "<=": ">", ">": "<=", ">=": "<"}[op]
    low, high, exact = bound(args[0])
    point = low == high
    if op == "=":
        return [(low, high)] if exact or not point else [(low, high)]
    if op == "<>":
        return complement([(low, low)]) if exact and point else [(LOW, HIGH)]
    if op == "<":
        return [(LOW, high - 1 if exact and point else high if not exact and point else low)]
    if op == "<=":
        return [(LOW, high if point else low)]
    if op == ">":
        return [(low + 1 if exact and point else low if point else high, HIGH)]
    return [(low if point else high, HIGH)]


def may_be_null(pred: tuple, negate: bool = False) -> bool:
    """Whether a null can satisfy ``pred``; only null tests can tell."""
    op, *args = pred
    if op == "not":
        return may_be_null(args[0], not negate)
    if op in ("and", "or"):
        a, b = (may_be_null(p, negate) for p in args)
        return (a or b) if (op == "or") != negate else (a and b)
    return (op == "null") != negate if op in ("null", "notnull") else False


def parse(spark: SparkSession, text: str, column: str) -> tuple:
    """Predicate of SQL text over one column, read from Spark's own parser."""

    def literal(node):
        if node.nodeName() == "UnaryMinus":
            return -literal(node.child())
        value = node.value()
        kind = node.dataType().simpleString()
        return None if value is None else (float if kind in ("double", "float") or kind.startswith("decimal") else int if kind in ("int", "bigint", "smallint", "tinyint") else str)(str(value))

    flip = {"<": ">", "<=": ">=", ">": "<", ">=": "<=", "=": "="}
    ops = {"EqualTo": "=", "LessThan": "<", "LessThanOrEqual": "<=", "GreaterThan": ">", "GreaterThanOrEqual": ">="}

    def is_column(node) -> bool:
        return node.getClass().getSimpleName() == "UnresolvedAttribute" and node.name() == column

    def visit(node) -> tuple:
        kind = node.getClass().getSimpleName()
        kids = [node.children().apply(i) for i in range(node.children().size())]
        if kind in ("And", "Or"):
            return (kind.lower(), visit(kids[0]), visit(kids[1]))
        if kind == "Not":
            return ("not", visit(kids[0]))
        if kind == "IsNull":
            return ("null",)
        if kind == "IsNotNull":
            return ("notnull",)
        if kind == "In":
            return ("in", tuple(literal(k) for k in kids[1:]))
        if kind == "UnresolvedFunction" and len(kids) == 3:
            return ("between", literal(kids[1]), literal(kids[2]))
        if kind in ops and is_column(kids[0]):
            return (ops[kind], literal(kids[1]))
        if kind in ops and is_column(kids[1]):
            return (flip[ops[kind]], literal(kids[0]))
        raise ValueError(f"not a predicate on {column}: {node}")

    return visit(spark._jsparkSession.sessionState().sqlParser().parseExpression(text))


def sql(pred: tuple, column: str) -> str:
    """The predicate as SQL text, for the residual filter of a pruned scan."""

    def text(x: object) -> str:
        return "NULL" if x is None else "'" + x.replace("'", "''") + "'" if isinstance(x, str) else repr(x)

    op, *args = pred
    if op == "not":
        return f"NOT ({sql(args[0], column)})"
    if op in ("and", "or"):
        return f"({sql(args[0], column)} {op.upper()} {sql(args[1], column)})"
    if op == "between":
        return f"{column} BETWEEN {text(args[0])} AND {text(args[1])}"
    if op == "in":
        return f"{column} IN ({', '.join(map(text, args[0]))})" if args[0] else "FALSE"
    if op in ("null", "notnull"):
        return f"{column} IS {'NOT ' * (op == 'notnull')}NULL"
    return f"{column} {op} {text(args[0])}"


# Predicate logs over ``events``: integer arithmetic on ids, so any engine makes the same ones.
LOGS = ("hot", "uniform", "point", "shift", "open", "in")


def log(events: DataFrame, domain: int, kind: str) -> DataFrame:
    """(pred_id, lo, hi, ts): one row per interval of each predicate, on ordinals 0 to ``domain`` - 1; every event is a predicate."""
    base = events.select(F.col("event_id").alias("pred_id"), "user_id", "ts")
    tenth, half = domain // 10, domain // 2
    hot = F.lit(domain * 3 // 10) + (F.col("pred_id") * 37) % max(1, tenth)
    spread = (F.col("pred_id") * 7919) % domain
    width = F.col("user_id") % 20
    if kind == "hot":
        lo, hi = hot, hot + width
    elif kind == "uniform":
        lo, hi = spread, spread + width
    elif kind == "point":
        lo, hi = spread, spread
    elif kind == "shift":
        lo = (hot + half) % domain
        hi = lo + width
    elif kind == "open":
        even = F.col("pred_id") % 2 == 0
        lo, hi = F.when(even, F.lit(LOW)).otherwise(spread), F.when(even, spread).otherwise(F.lit(HIGH))
    elif kind == "in":
        points = F.explode(F.array(spread, (spread + domain // 7) % domain, (spread + domain // 3) % domain))
        return base.select("pred_id", points.alias("lo"), "ts").select("pred_id", F.col("lo").cast("bigint").alias("lo"), F.col("lo").cast("bigint").alias("hi"), "ts")
    else:
        raise ValueError(kind)
    return base.select("pred_id", lo.cast("bigint").alias("lo"), hi.cast("bigint").alias("hi"), "ts")


def recent(log_rows: DataFrame, last: str | None = None, last_n: int | None = None) -> DataFrame:
    """The recent part of a log: an interval such as ``7 days`` before its last entry, or the last predicates by time."""
    if last_n is not None:
        keep = log_rows.groupBy("pred_id").agg(F.max("ts").alias("__ts")).orderBy(F.desc("__ts"), F.desc("pred_id")).limit(last_n)
        return log_rows.join(F.broadcast(keep.select("pred_id")), "pred_id", "left_semi")
    end = log_rows.agg(F.max("ts").alias("__end")).select((F.col("__end") - F.expr(f"INTERVAL {last}")).alias("__from"))
    return log_rows.join(F.broadcast(end), F.col("ts") > F.col("__from")).drop("__from")


def own_merged(log_rows: DataFrame) -> DataFrame:
    """Each predicate's own intervals merged, so that no value counts a predicate twice."""
    w = Window.partitionBy("pred_id").orderBy("lo", "hi")
    before = F.max("hi").over(w.rowsBetween(Window.unboundedPreceding, -1))
    marked = log_rows.where("lo <= hi").withColumn("new", F.when(before.isNull() | (F.col("lo") > before + 1), 1).otherwise(0))
    island = marked.withColumn("island", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return island.groupBy("pred_id", "island").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).drop("island")


def popularity(log_rows: DataFrame, low: int, high: int) -> DataFrame:
    """Step function (lo, hi, cnt, cum_before) over [low, high]: how many predicates each value satisfies, and the mass before.

    A difference array: the steps are at most two for each interval of the log, one more for the ends.
    """
    return steps_of(own_merged(log_rows), low, high)


def steps_of(intervals: DataFrame, low: int, high: int) -> DataFrame:
    """The step function of intervals (lo, hi) that each count by themselves.

    The points where it changes are at most as many as the ordinals or twice the intervals; they are stored, so the log is read once.
    """
    from .scan import stored

    clipped = intervals.select(F.greatest("lo", F.lit(low)).alias("lo"), F.least("hi", F.lit(high)).alias("hi")).where("lo <= hi")
    edges = clipped.select(F.explode(F.array(F.struct(F.col("lo").alias("at"), F.lit(1).alias("d")), F.struct((F.col("hi") + 1).alias("at"), F.lit(-1).alias("d")))).alias("e")).select("e.*")
    ends = intervals.sparkSession.createDataFrame([(low, 0), (high + 1, 0)], "at long, d int")
    points = stored(edges.union(ends).groupBy("at").agg(F.sum("d").cast("bigint").alias("d")))
    borders = cuts(points, "at")
    level = next_key(running_sum(points, "at", "d", "cnt", borders), "at", "next", borders)
    steps = level.select(F.col("at").alias("lo"), (F.col("next") - 1).alias("hi"), "cnt").where(f"lo <= {high}")
    massed = steps.withColumn("mass", F.col("cnt") * (F.col("hi") - F.col("lo") + 1))
    return running_sum(massed, "lo", "mass", "through", borders).select("lo", "hi", "cnt", (F.col("through") - F.col("mass")).cast("bigint").alias("cum_before"))


def classes(log_rows: DataFrame) -> DataFrame:
    """The log with one predicate for all that ask the same intervals: (pred_id, lo, hi, weight), weight being how many they are."""
    own = log_rows.groupBy("pred_id").agg(F.array_sort(F.collect_set(F.struct("lo", "hi"))).alias("own"))
    return own.groupBy("own").agg(F.min("pred_id").alias("pred_id"), F.count(F.lit(1)).alias("weight")).select("pred_id", F.explode("own").alias("i"), "weight").select("pred_id", "i.lo", "i.hi", "weight")


def uniform(spark: SparkSession, low: int, high: int) -> DataFrame:
    """Popularity without a log: every value counts one, so a hole costs its width."""
    return spark.createDataFrame([(low, high, 1, 0)], "lo long, hi long, cnt long, cum_before long")
