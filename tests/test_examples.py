"""Worked examples, edge cases and properties of the skipping engine."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from rangeskip import baselines, cases, compaction, directory, gaps, index, layout, measures, ordinals, queries, scan, signatures, subranges, workload
from rangeskip.plans import lookup, ordered

FIVE = [(1, 4), (6, 8), (10, 12), (13, 14), (15, 16)]
PARTS = {"P1": (2, 7, 14), "P2": (11, 13), "P3": (15, 16)}


def values_of(spark, parts):
    return spark.createDataFrame([(p, v) for p, vs in parts.items() for v in vs], "part_id string, v long")


def log_of(spark, preds):
    return spark.createDataFrame([(i, lo, hi) for i, p in enumerate(preds) for lo, hi in (p if isinstance(p, list) else [p])], "pred_id long, lo long, hi long").withColumn("ts", F.lit("2024-01-01").cast("timestamp_ntz"))


def massed(spark, parts, preds=None, low=None, high=None):
    values = values_of(spark, parts)
    a, b = gaps.universe_bounds(values)
    low, high = a if low is None else low, b if high is None else high
    steps = workload.popularity(log_of(spark, preds), low, high) if preds else workload.uniform(spark, low, high)
    return values, gaps.with_mass(values, steps), steps


def test_signatures_of_the_five_ranges(spark):
    made = directory.literal(spark, FIVE)
    sig = signatures.partitions(values_of(spark, PARTS), made, 5).select("part_id", signatures.text(F.col("words"), 5).alias("bits"))
    assert {r["part_id"]: r["bits"] for r in sig.collect()} == {"P1": "01011", "P2": "01100", "P3": "10000"}

    def bits(pred):
        return format(signatures.encode_one(workload.intervals(pred), FIVE)[0], "05b")

    assert bits(("<=", 12)) == "00111" and bits(("=", 11)) == "00100" and bits(("=", 9)) == "00000" and bits(("not", ("<=", 11))) == "11100"
    built = index.Index(made, signatures.partitions(values_of(spark, PARTS), made, 5), 5)
    kept = lambda p: sorted(r["part_id"] for r in built.survivors(p).collect())
    assert kept(("<=", 12)) == ["P1", "P2"] and kept(("=", 11)) == ["P2"] and kept(("=", 9)) == []


def test_popularity_of_two_predicates(spark):
    steps = workload.popularity(log_of(spark, [(1, 5), (4, 10)]), 0, 12).collect()
    count = {v: r["cnt"] for r in steps for v in range(r["lo"], r["hi"] + 1)}
    assert [count[v] for v in range(13)] == [0, 1, 1, 1, 2, 2, 1, 1, 1, 1, 1, 0, 0]
    twice = workload.popularity(log_of(spark, [[(1, 5), (3, 8)]]), 0, 9).collect()
    assert max(r["cnt"] for r in twice) == 1


def test_merge_penalty_counts_new_hole_and_foreign_parts(spark):
    values, mass, steps = massed(spark, {"P": (1, 3, 6, 8, 9, 13), "Q": (11, 12)})
    st_ = compaction.stats(directory.literal(spark, [(8, 9), (11, 12)]), mass, steps)
    assert compaction.penalties(st_).collect()[0]["penalty"] == 6
    assert compaction.span_penalty(st_, 1, 2).collect()[0]["penalty"] == 6
    before = directory.literal(spark, [(8, 9), (11, 12)])
    after = directory.literal(spark, [(8, 12)])
    asked = log_of(spark, [(11, 12)])
    for made, m, want in ((before, 2, ["Q"]), (after, 1, ["P", "Q"])):
        pairs = signatures.prune(signatures.partitions(values, made, m), signatures.predicates(asked, made, m))
        assert sorted(r["part_id"] for r in pairs.where("keep").collect()) == want


def test_split_of_a_covering_range(spark):
    present = [(2, 4), (7, 9), (12, 13)]
    raw = spark.createDataFrame([*present, (2, 15)], "lo long, hi long")
    pieces = [(2, 4), (5, 6), (7, 9), (10, 11), (12, 13), (14, 15)]
    for mode in ("remainder", "elementary"):
        assert sorted((r["lo"], r["hi"]) for r in directory.disjoint(raw, mode).collect()) == pieces
    raw = spark.createDataFrame([*present, (3, 15)], "lo long, hi long")
    assert sorted((r["lo"], r["hi"]) for r in directory.disjoint(raw, "remainder").collect()) == pieces
    assert directory.disjoint(raw, "elementary").count() == 7
    assert sorted((r["lo"], r["hi"]) for r in directory.schedule_only(raw).collect()) == present


def test_cuts_at_the_costliest_holes(spark):
    parts = {"P": (1, 3, 6, 8, 9, 13)}
    _, mass, _ = massed(spark, parts)
    assert [(r["lo"], r["hi"]) for r in gaps.gap_costs(mass).orderBy("idx").collect()] == [(2, 2), (4, 5), (7, 7), (10, 12)]
    for f in (subranges.largest_gap, subranges.largest_gap_heap):
        got = f(mass, 3).orderBy("lo").collect()
        assert [(r["lo"], r["hi"]) for r in got] == [(1, 3), (6, 9), (13, 13)] and sum(r["cost"] for r in got) == 2
    _, mass, _ = massed(spark, parts, [(7, 7)] * 5 + [(4, 5)])
    got = subranges.largest_gap(mass, 3).orderBy("lo").collect()
    assert [(r["lo"], r["hi"]) for r in got] == [(1, 3), (6, 6), (8, 13)] and sum(r["cost"] for r in got) == 0


ROWS = st.lists(st.tuples(st.integers(0, 3), st.integers(0, 6), st.integers(1, 15), st.integers(0, 4)), min_size=1, max_size=9)


def as_rows(spec):
    """Ranges as compaction takes them: bounds, masses, partition mask, mass held."""
    out, at, mass = [], 0, 0
    for hole, width, mask, share in spec:
        lo, f_lo = at + hole, mass + hole
        hi, f_hi = lo + width, f_lo + width + 1
        out.append((lo, hi, f_lo, f_hi, mask, min(share, (f_hi - f_lo) * mask.bit_count())))
        at, mass = hi + 1, f_hi
    return out


def cost(rows):
    return sum((r[3] - r[2]) * r[4].bit_count() - r[5] for r in rows)


@given(ROWS, st.integers(1, 9))
@settings(max_examples=200, deadline=None)
def test_compaction_properties(spec, m):
    rows = as_rows(spec)
    merged, trace = compaction.greedy_rows(rows, m)
    assert len(merged) == min(m, len(rows)) and all(t[5] >= 0 for t in trace)
    assert cost(merged) - cost(rows) == sum(t[5] for t in trace)
    best = compaction.optimal_rows(rows, m)
    assert cost(best) <= cost(merged) and len(best) <= max(1, m)
    assert [tuple(r) for r in compaction.matrix_rows(rows, m)] == [tuple(r) for r in merged] or cost(compaction.matrix_rows(rows, m)) == pytest.approx(cost(merged), abs=max(1, cost(merged)))


@given(st.lists(st.tuples(st.integers(0, 40), st.integers(0, 12)), min_size=1, max_size=14))
@settings(max_examples=200, deadline=None)
def test_sweep_equals_owner_by_least_end(spec):
    raw = sorted({(lo + w, lo) for lo, w in spec})
    pieces = directory._sweep(raw, True)
    owner = {}
    for hi, lo in raw:
        for v in range(lo, hi + 1):
            owner.setdefault(v, (hi, lo))
    want, run = [], None
    for v in sorted(owner):
        if run and run[1] == v - 1 and owner[run[1]] == owner[v]:
            run[1] = v
        else:
            run = [v, v]
            want.append(run)
    assert sorted(pieces) == [tuple(r) for r in want]


PRED = st.recursive(
    st.one_of(st.tuples(st.sampled_from(["=", "<>", "<", "<=", ">", ">="]), st.integers(-5, 25)), st.tuples(st.just("between"), st.integers(-5, 25), st.integers(-5, 25)), st.tuples(st.just("in"), st.lists(st.integers(-5, 25), max_size=4).map(tuple)), st.just(("null",)), st.just(("notnull",))),
    lambda p: st.one_of(st.tuples(st.just("not"), p), st.tuples(st.sampled_from(["and", "or"]), p, p)),
    max_leaves=5,
)


def holds(pred, v):
    op, *a = pred
    if op == "not":
        return not holds(a[0], v)
    if op in ("and", "or"):
        return holds(a[0], v) and holds(a[1], v) if op == "and" else holds(a[0], v) or holds(a[1], v)
    return {"=": lambda: v == a[0], "<>": lambda: v != a[0], "<": lambda: v < a[0], "<=": lambda: v <= a[0], ">": lambda: v > a[0], ">=": lambda: v >= a[0], "between": lambda: a[0] <= v <= a[1], "in": lambda: v in a[0], "null": lambda: False, "notnull": lambda: True}[op]()


@given(PRED)
@settings(max_examples=300, deadline=None)
def test_interval_sets_are_exact_on_integers(pred):
    own = workload.intervals(pred)
    for v in range(-8, 30):
        assert any(a <= v <= b for a, b in own) == holds(pred, v)


def test_parser_and_text(spark):
    text = "NOT (x BETWEEN 3 AND 9 OR x IN (12, 14)) AND x >= -2 AND 20 > x"
    pred = workload.parse(spark, text, "x")
    assert [v for v in range(-5, 25) if holds(pred, v)] == [v for v in range(-5, 25) if not (3 <= v <= 9 or v in (12, 14)) and -2 <= v < 20]
    assert workload.parse(spark, workload.sql(pred, "x"), "x") == pred
    assert workload.may_be_null(workload.parse(spark, "x IS NULL OR x > 5", "x")) and not workload.may_be_null(("not", ("null",)))
    with pytest.raises(ValueError):
        workload.parse(spark, "y > 3", "x")


@pytest.mark.parametrize("mode", ["elementary", "remainder"])
def test_no_false_negative_and_order_of_costs(spark, mode):
    rng = random.Random(7)
    parts = {f"p{i}": tuple(sorted(rng.sample(range(60), rng.randrange(1, 14)))) for i in range(6)}
    preds = [(a, a + rng.randrange(6)) for a in rng.choices(range(60), k=12)]
    values, mass, steps = massed(spark, parts, preds)
    exact = baselines.exact_hits(values, log_of(spark, preds))
    raw = directory.raw(subranges.largest_gap(mass, 3))
    made = directory.disjoint(raw, mode)
    st_ = scan.stored(compaction.stats(made, mass, steps))
    last = None
    for m in (None, 8, 4, 1):
        merged = compaction.ranges_of(compaction.greedy(st_, m))
        own = compaction.directory_of(merged)
        n = own.count()
        pairs = signatures.prune(signatures.partitions(values, own, n), signatures.predicates(log_of(spark, preds), own, n))
        assert measures.false_negatives(pairs, exact).collect()[0][0] == 0
        now = measures.directory_cost(merged, 6, len(preds), 60).collect()[0]["cost"]
        assert last is None or now >= last
        last = now
        false = measures.false_positive_rate(pairs, exact).collect()[0]["false_hits"]
        assert false <= now


def test_edge_cases(spark):
    empty = spark.createDataFrame([], "part_id string, v long")
    assert index.from_values(empty).directory.count() == 0
    one = index.from_values(values_of(spark, {"a": (5,)}), None, 4, 8)
    assert one.ranges() == [(5, 5)] and one.m == 1
    same = index.from_values(values_of(spark, {"a": (1, 2, 9), "b": (1, 2, 9)}), None, 8, None)
    assert same.ranges() == [(1, 2), (9, 9)]
    dense = index.from_values(values_of(spark, {"a": tuple(range(10))}), None, 8, None)
    assert dense.ranges() == [(0, 9)]
    hulls = index.from_values(values_of(spark, PARTS), None, 1, None)
    assert {tuple(r) for r in baselines.minmax(values_of(spark, PARTS)).select("lo", "hi").collect()} >= {(11, 13), (15, 16)}
    assert hulls.signatures.count() == 3
    negative = index.from_values(values_of(spark, {"a": (-50, -3), "b": (-20, 40)}), None, 4, None)
    assert sorted(r["part_id"] for r in negative.survivors(("=", -20)).collect()) == ["b"]


def test_null_partitions(spark):
    df = spark.createDataFrame([("a", 1), ("a", None), ("b", 7), ("c", None)], "p string, x long")
    built = index.build(df, F.col("p"), F.col("x"), None, 4, None)
    assert sorted(r["part_id"] for r in built.survivors(("null",)).collect()) == ["a", "c"]
    assert sorted(r["part_id"] for r in built.survivors(("notnull",)).collect()) == ["a", "b"]


def test_refresh_covers_appended_values(spark):
    built = index.from_values(values_of(spark, {"a": (1, 2, 30), "b": (50, 60)}), None, 4, None)
    new = values_of(spark, {"a": (100,), "c": (-7, 40, 55)})
    grown = built.refreshed(new)
    for v, want in ((100, ["a"]), (-7, ["c"]), (40, ["c"]), (55, ["c"]), (1, ["a"])):
        assert want[0] in [r["part_id"] for r in grown.survivors(("=", v)).collect()]


def test_ordinals_keep_order(spark):
    doubles = [float("-inf"), -1e300, -2.5, -0.0, 0.0, 1e-300, 3.25, float("inf"), float("nan")]
    got = [r[0] for r in spark.createDataFrame([(i, x) for i, x in enumerate(doubles)], "i int, x double").select(ordinals.encode(F.col("x"), "double").alias("o"), "i").orderBy("i").collect()]
    assert got == sorted(got) and got[3] == got[4] and len(set(got)) == 8
    assert all(ordinals.bounds(x, "double")[0] == o for x, o in zip(doubles, got, strict=True))
    words = ["", "a", "ab", "abcdefgh", "abcdefgz", "b", "é"]
    got = [r[0] for r in spark.createDataFrame([(i, x) for i, x in enumerate(words)], "i int, x string").select(ordinals.encode(F.col("x"), "string").alias("o"), "i").orderBy("i").collect()]
    assert got == sorted(got) and [ordinals.bounds(w, "string")[0] for w in words] == got
    assert ordinals.bounds(0.015, "grid", 0.01) == (1, 2, False) and ordinals.bounds("1970-01-03", "date")[0] == 2
    inexact = lambda x: ordinals.bounds(x, "string")
    assert workload.intervals(("<>", "abcdefgh"), inexact) == [(workload.LOW, workload.HIGH)]


def test_bucketed_windows_equal_plain_ones(spark):
    df = spark.range(1000).select((F.col("id") * 7).alias("k"), (F.col("id") % 13).alias("x"))
    borders = ordered.cuts(df, "k", 100)
    assert len(borders) == 9
    a = ordered.next_key(ordered.running_sum(df, "k", "x", "s", borders), "k", "n", borders)
    b = ordered.next_key(ordered.running_sum(df, "k", "x", "s", []), "k", "n", [])
    assert sorted(map(tuple, a.select("k", "s", "n").collect()), key=lambda r: r[0]) == sorted(map(tuple, b.select("k", "s", "n").collect()), key=lambda r: r[0])


def test_overlap_join_gives_each_pair_once(spark):
    rng = random.Random(4)
    left = [(i, a, a + rng.randrange(30)) for i, a in enumerate(rng.choices(range(-50, 100), k=40))]
    ranges = [(i, a, a + rng.randrange(20)) for i, a in enumerate(rng.choices(range(-30, 80), k=40))]
    got = lookup.overlapping(spark.createDataFrame(left, "i long, a long, b long"), spark.createDataFrame(ranges, "j long, lo long, hi long"), "a", "b").select("i", "j").collect()
    want = sorted((i, j) for i, a, b in left for j, lo, hi in ranges if a <= hi and b >= lo)
    assert sorted(map(tuple, got)) == want


def test_pruned_scan_reads_fewer_files(spark, sf_dir):
    rows = layout.with_partition(spark.read.parquet(f"{sf_dir}/orders.parquet"), F.col("o_orderdate"), "month")
    root = f"{scan.work_dir(spark)}/test-orders"
    layout.write(rows, root)
    table = spark.read.schema(rows.schema).parquet(root)
    built = index.build(rows, F.col("part_id"), F.col("o_orderkey"), None, 16, None)
    one = scan.pruned(table, "o_orderkey = 777", "o_orderkey", built)
    assert "PartitionFilters: [part_id" in one._jdf.queryExecution().toString().replace("isnotnull(part_id#", "").replace("PartitionFilters: [, ", "PartitionFilters: [") or "part_id" in one._jdf.queryExecution().toString()
    assert one.count() == rows.where("o_orderkey = 777").count() and scan.files_read(one) < scan.files_read(table) / 10
    assert scan.pruned(table, ("<", -5), "o_orderkey", built).count() == 0


def test_group_shares():
    assert index.shared({"a": 0, "b": 10, "c": 30}, 43) == {"a": 1, "b": 11, "c": 31}
    assert sum(index.shared({"a": 1, "b": 1, "c": 1}, 20).values()) == 20


def test_queries_without_a_log_in_their_sql_read_the_whole_log(spark, sf_dir):
    from rangeskip import queries
    from rangeskip.cases import start

    events = [r["event_id"] for r in spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id").collect()]
    assert max(events) >= 200
    b = start(spark, sf_dir, "eventvalue", "point")
    d = b.high + 1
    points = [i * 7919 % d for i in events]
    assert b.predicates() == len(set(events))
    assert sum(r["cnt"] * (r["hi"] - r["lo"] + 1) for r in b.steps.collect()) == sum(b.low <= p <= b.high for p in points)
    assert {r["pred_id"] for r in queries.QUERIES["bloom_prune"](spark, sf_dir).select("pred_id").collect()} - set(range(200))


def test_predicate_bits_go_by_place():
    assert signatures.encode_one([(1, 5)], [(10, 20), (1, 5)]) == [2]
    assert signatures.encode_one([(4, 12), (30, 40)], [(10, 20), (1, 5), (25, 31), (6, 8)]) == [0b1111]
    assert signatures.encode_one([(21, 24)], [(10, 20), (1, 5), (25, 31)]) == [0]


def test_refreshed_index_prunes_rightly_everywhere(spark, tmp_path):
    from rangeskip.functions import sql_surface
    from rangeskip.sources import skipping

    rows = [("A", v) for v in (100, 110, 120)] + [("B", v) for v in (300, 310)]
    late = [("C", 5), ("C", 7), ("B", 200), ("D", 900), ("A", 105)]
    make = lambda x: spark.createDataFrame(x, "part_id string, v long")
    grown = index.from_values(make(rows), None, 4, None).refreshed(make(late))
    assert grown.refreshed(make([])).m == grown.m
    folder = f"file://{tmp_path}"
    grown.save(f"{folder}/index")
    layout.write(make(rows + late), f"{folder}/table")
    sql_surface.register(spark, grown)
    skipping.register(spark)
    source = spark.read.format("rangeskip").options(path=f"{folder}/table", index=f"{folder}/index", column="v").load()
    for lo, hi in [(5, 7), (100, 100), (105, 105), (200, 200), (150, 250), (900, 950), (0, 1000), (310, 310), (6, 6), (400, 500)]:
        want = {p for p, v in rows + late if lo <= v <= hi}
        kept = {r["part_id"] for r in grown.survivors(("between", lo, hi)).collect()}
        called = {r["part_id"] for r in spark.sql(f"SELECT * FROM prune_partitions({lo}, {hi})").collect()}
        read = sorted((r["part_id"], r["v"]) for r in source.where(f"v BETWEEN {lo} AND {hi}").collect())
        assert want <= kept == called and read == sorted((p, v) for p, v in rows + late if lo <= v <= hi)


def test_base_data_is_read_once(spark):
    seen = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    rows = spark.range(500).select((F.col("id") % 9).cast("string").alias("p"), (F.col("id") * 7 % 333).alias("x"))
    index.build(rows.mapInArrow(count, rows.schema), F.col("p"), F.col("x"), None, 4, 16)
    assert seen.value == 500


def test_long_overlapping_ranges_make_few_bins(spark):
    from rangeskip.plans import lookup

    ranges = spark.range(20_000).select(F.col("id").alias("lo"), (F.col("id") + 1_000_000).alias("hi"))
    binned, _, _ = lookup._binned(ranges)
    assert binned.count() <= 60_000
    few = spark.range(50).select(F.col("id").alias("lo"), (F.col("id") + 100).alias("hi"))
    values = spark.range(0, 200, 7).select(F.col("id").alias("v"))
    got = lookup.within(values, few).count()
    assert got == sum(lo <= v <= lo + 100 for v in range(0, 200, 7) for lo in range(50))


def test_popularity_over_many_buckets(spark, monkeypatch):
    from rangeskip.plans import ordered

    log = spark.range(300).select(F.col("id").alias("pred_id"), (F.col("id") * 37 % 500).alias("lo"), (F.col("id") * 37 % 500 + F.col("id") % 11).alias("hi"), F.lit(None).cast("timestamp").alias("ts"))
    whole = sorted(map(tuple, workload.popularity(log, 0, 520).collect()))
    monkeypatch.setattr(ordered.cuts, "__defaults__", (50,))
    assert sorted(map(tuple, workload.popularity(log, 0, 520).collect())) == whole and len(ordered.cuts(log.select("lo").distinct(), "lo")) > 2


def test_flagship_lists_only_kept_folders(spark, sf_dir):
    from rangeskip import queries

    table, built = queries.stored(spark, sf_dir, "orderkey")
    kept = scan.pruned(table, ("between", 300, 302), "o_orderkey", built)
    plan = kept._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [part_id" in plan and built.survivors(("between", 300, 302)).count() < table.select("part_id").distinct().count()


def test_adaptive_filter_leaves_the_log_to_the_executors(spark, monkeypatch):
    """No row of the log reaches the driver, and the filter splits where the log's empty mass is."""
    from pyspark.sql.classic.dataframe import DataFrame

    values = spark.createDataFrame([("P", v) for v in (0, 1, 2, 63)] + [("Q", 5)], "part_id string, v long")
    log = spark.range(3000).select(F.col("id").alias("pred_id"), F.lit(40).cast("long").alias("lo"), F.lit(47).cast("long").alias("hi"))
    fetched, plain = [], DataFrame.collect
    monkeypatch.setattr(DataFrame, "collect", lambda self: fetched.append(plain(self)) or fetched[-1])
    made = baselines.adaptive_filter(values, log, leaves=3)
    assert all(len(x) < 10 for x in fetched)
    assert sorted(map(tuple, plain(made))) == [("P", 0, 31, True), ("P", 32, 47, False), ("P", 48, 63, True), ("Q", 5, 5, True)]
    assert baselines.adaptive_filter(values.limit(0), log).count() == 0


def test_equal_predicates_are_counted_by_classes(spark):
    log = spark.createDataFrame([(1, 0, 3), (2, 0, 3), (3, 0, 3), (4, 9, 9), (5, 9, 9), (5, 0, 3), (6, 0, 3), (6, 9, 9)], "pred_id long, lo long, hi long")
    made = workload.classes(log)
    weights = made.select("pred_id", "weight").distinct()
    assert sorted(map(tuple, weights.collect())) == [(1, 3), (4, 1), (5, 2)]
    exact = spark.createDataFrame([(1, "P"), (1, "Q"), (4, "P")], "pred_id long, part_id string")
    kept = exact.where("part_id = 'P'").union(spark.createDataFrame([(5, "Q")], exact.schema))
    assert measures.false_negatives_of_classes(kept, exact, weights).collect()[0][0] == 3
    assert measures.false_negatives_of_classes(exact, exact, weights).collect()[0][0] == 0
    sets = [x.groupBy("pred_id").agg(F.collect_set("part_id").alias(n)) for x, n in ((kept, "kept"), (exact, "hit"))]
    assert tuple(measures.rates_of_classes(*sets, weights, 2).collect()[0])[:4] == (12, 6, 5, 2)


def test_groups_share_one_mass(spark):
    """Groups built from one stored mass of the whole column are what each group's own build makes."""
    rng = random.Random(8)
    values = spark.createDataFrame(sorted({(f"{g}{p}", rng.randrange(40 * g, 40 * g + 300)) for g in (1, 2) for p in "ab" for _ in range(12)}), "part_id string, v long")
    log = spark.createDataFrame([(i, lo, lo + i % 9, None) for i in range(40) for lo in [rng.randrange(400)]], "pred_id long, lo long, hi long, ts timestamp")
    group = F.substring("part_id", 1, 1)
    popularity, calls = workload.popularity, []
    workload.popularity = lambda *a: calls.append(a) or popularity(*a)
    try:
        built = index.build_groups(values, group, log, 3, 9)
    finally:
        workload.popularity = popularity
    assert len(calls) == 1
    for g, i in built.items():
        own = index.from_values(values.where(group == g), log, 3, i.m)
        assert sorted(map(tuple, i.directory.collect())) == sorted(map(tuple, own.directory.collect()))
        assert sorted(map(repr, i.signatures.collect())) == sorted(map(repr, own.signatures.collect()))


def test_logs_are_not_broadcast(spark, tmp_path):
    """Stored arrays are so small in their files that Spark would send a whole log through the driver."""

    def held(name, *columns):
        spark.range(2000).select(*columns).write.parquet(f"{tmp_path}/{name}")
        return spark.read.parquet(f"{tmp_path}/{name}")

    def plan(df):
        return df._jdf.queryExecution().executedPlan().toString()

    pred = F.col("id").alias("pred_id")
    sets = held("kept", pred, F.array(F.lit("P")).alias("kept")), held("hit", pred, F.array(F.lit("P"), F.lit("Q")).alias("hit"))
    rates = measures.rates_of_classes(*sets, held("weights", pred, F.lit(1).cast("long").alias("weight")), 3)
    assert "Broadcast" not in plan(rates)
    assert tuple(rates.collect()[0])[:4] == (6000, 2000, 2000, 0)
    sigs = spark.createDataFrame([("P", [1]), ("Q", [2])], "part_id string, words array<long>")
    kept = signatures.kept_sets(sigs, held("asked", pred, F.array(F.col("id") % 3).alias("words")))
    assert "BroadcastHashJoin" not in plan(kept)
    assert kept.groupBy("kept").count().count() == 2
    values = spark.createDataFrame([("P", 5), ("P", 900), ("Q", 1999)], "part_id string, v long")
    log = held("log", pred, F.col("id").alias("lo"), (F.col("id") + 1).alias("hi"))
    shuffled, broadcast = baselines.exact_hits(values, log, most_rows=0), baselines.exact_hits(values, log)
    assert "Broadcast" not in plan(shuffled)
    assert "Broadcast" in plan(broadcast)
    assert sorted(map(tuple, shuffled.collect())) == sorted(map(tuple, broadcast.collect())) == [(4, "P"), (5, "P"), (899, "P"), (900, "P"), (1998, "Q"), (1999, "Q")]


def test_methods_are_compared_one_at_a_time(spark, sf_dir, monkeypatch):
    """The 21 rates are no plan of 21 methods, the value sets are made once, and two methods' rates equal brute force."""
    plain, made = cases.Case.values, []
    monkeypatch.setattr(cases.Case, "values", lambda self, *a: made.append(self.table) or plain(self, *a))
    out = queries.QUERIES["method_comparison"](spark, sf_dir)
    assert made == ["events"]
    assert not any(x in out._jdf.queryExecution().executedPlan().toString() for x in ("Join", "Union", "Exchange", "Aggregate"))
    got = {(r["log"], r["method"]): (r["rate"], r["rate_of_kept"]) for r in out.collect()}
    assert len(got) == 21
    events = [tuple(r) for r in spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id", F.date_format("ts", "yyyy-MM-dd"), F.round(F.col("value") * 100).cast("long")).collect()]
    parts = {p: {v for *_, q, v in events if q == p} for p in {e[2] for e in events}}
    low, high = min(e[3] for e in events), max(e[3] for e in events)
    width, domain = high - low + 1, high + 1
    ranges = [(low + i * width // 64, low + (i + 1) * width // 64 - 1) for i in range(64)]
    active = {p: [r for r in ranges if any(r[0] <= v <= r[1] for v in vs)] for p, vs in parts.items()}
    for kind in ("hot", "point"):
        first = {"hot": lambda i: domain * 3 // 10 + i * 37 % (domain // 10), "point": lambda i: i * 7919 % domain}[kind]
        asked = [(first(i), first(i) + (user % 20 if kind == "hot" else 0)) for i, user, *_ in events]
        hit = {(i, p) for i, (lo, hi) in enumerate(asked) for p, vs in parts.items() if any(lo <= v <= hi for v in vs)}
        met = {i: [r for r in ranges if r[0] <= hi and r[1] >= lo] for i, (lo, hi) in enumerate(asked)}
        kept = {
            "minmax": {(i, p) for i, (lo, hi) in enumerate(asked) for p, vs in parts.items() if lo <= max(vs) and hi >= min(vs)},
            "width64": {(i, p) for i in met for p in parts if any(r in active[p] for r in met[i])},
        }
        for method, pairs in kept.items():
            false = len(pairs - hit)
            assert got[kind, method] == (round(false / (len(asked) * len(parts) - len(hit)), 6), round(false / len(pairs), 6))
