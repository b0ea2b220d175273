"""Queries for every method, variant, baseline, measure and workload, with the DuckDB statement each is held against."""

from __future__ import annotations

import hashlib
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, compaction, directory, extensions, gaps, index, layout, measures, scan, signatures, subranges, workload
from . import oracles as o
from .cases import CASES, start

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return keep


def _with(*parts: str) -> str:
    return "WITH " + ", ".join(p for p in parts if p)


# Value sets and popularity


@add("value_sets_orders", _with(o.values("orderkey")) + " SELECT part_id, v FROM vals")
def value_sets_orders(spark, sf_dir):
    return CASES["orderkey"].values(spark, sf_dir)


def partition_counts(case: str, spark, sf_dir):
    return subranges.sparsity(CASES[case].values(spark, sf_dir))


for _case in CASES:
    add(f"partition_counts_{_case}", _with(o.values(_case)) + " SELECT part_id, count(*) AS n_values, max(v) - min(v) + 1 AS width, max(v) - min(v) + 1 - count(*) AS holes FROM vals GROUP BY 1")(partial(partition_counts, _case))


def _steps_sql(kind: str) -> str:
    return _with(o.base("orderkey", kind)) + """, points AS (SELECT lo AS x FROM clip UNION SELECT hi + 1 FROM clip UNION SELECT low FROM dom UNION SELECT high + 1 FROM dom),
seg AS (SELECT x AS lo, lead(x) OVER (ORDER BY x) - 1 AS hi FROM points),
counted AS (SELECT seg.lo, seg.hi, count(DISTINCT clip.pred_id) AS cnt FROM seg LEFT JOIN clip ON clip.lo <= seg.lo AND clip.hi >= seg.hi WHERE seg.hi IS NOT NULL GROUP BY 1, 2)
SELECT lo, hi, cnt, CAST(coalesce(sum(cnt * (hi - lo + 1)) OVER (ORDER BY lo ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS cum_before FROM counted"""


def popularity(kind: str, spark, sf_dir):
    return start(spark, sf_dir, "orderkey", kind).steps


for _kind in ("hot", "uniform", "point", "in", "open"):
    add(f"popularity_{_kind}", _steps_sql(_kind))(partial(popularity, _kind))


@add("popularity_values", _with(o.base("orderkey", "hot")) + " SELECT v, c FROM mass")
def popularity_values(spark, sf_dir):
    return start(spark, sf_dir, "orderkey", "hot").massed.select("v", "c").distinct()


@add("popularity_recent", _with(o.values("orderkey"), o.log("hot")) + ", late AS (SELECT event_id FROM (SELECT event_id, ts FROM events) ORDER BY ts DESC, event_id DESC LIMIT 50) SELECT pred_id, lo, hi FROM log WHERE pred_id IN (SELECT event_id FROM late)")
def popularity_recent(spark, sf_dir):
    return workload.recent(start(spark, sf_dir, "orderkey", "hot").log, last_n=50).select("pred_id", "lo", "hi")


# Holes and sub-ranges

_GAPS = "SELECT part_id, CAST(idx AS INTEGER) AS idx, v AS left_v, nv AS right_v, v + 1 AS lo, nv - 1 AS hi, CAST(cost AS BIGINT) AS cost FROM pos WHERE nv - v > 1"


@add("gap_costs_orderkey", _with(o.base("orderkey", "hot"), o.POS) + " " + _GAPS)
def gap_costs_orderkey(spark, sf_dir):
    return gaps.gap_costs(start(spark, sf_dir, "orderkey", "hot").massed)


@add("gap_costs_width", _with(o.base("partkey"), o.POS) + " " + _GAPS)
def gap_costs_width(spark, sf_dir):
    return gaps.gap_costs(start(spark, sf_dir, "partkey").massed)


_SUB = " SELECT part_id, sub_id, lo, hi, n_values, cost FROM sub"


def sub_query(case: str, kind: str | None, k: int, how: str, spark, sf_dir):
    b = start(spark, sf_dir, case, kind)
    return subranges.largest_gap_heap(b.massed, k) if how == "heap" else subranges.largest_gap(b.massed, k, how == "exact")


for _name, _case, _kind, _k, _how in (
    ("k4_orderkey", "orderkey", "hot", 4, ""),
    ("k8_orderkey", "orderkey", "hot", 8, ""),
    ("k4_partkey", "partkey", "hot", 4, ""),
    ("k4_lineorder", "lineorder", "uniform", 4, ""),
    ("price_cents", "price", None, 4, ""),
    ("exact_k", "orderkey", "hot", 4, "exact"),
    ("heap", "orderkey", "hot", 4, "heap"),
    ("md5_observed", "md5", None, 4, ""),
    ("docs", "docs", None, 4, ""),
    ("acctbal", "acctbal", None, 4, ""),
    ("retail", "retail", None, 4, ""),
    ("embeddings", "embeddings", None, 4, ""),
    ("eventuser", "eventuser", "hot", 4, ""),
):
    add(f"subranges_{_name}", _with(o.base(_case, _kind), o.sub(_k, _how == "exact")) + _SUB)(partial(sub_query, _case, _kind, _k, _how))


@add("subrange_cost_norm", _with(o.base("orderkey", "hot"), o.sub(4)) + " SELECT part_id, count(*) AS n_sub, CAST(sum(cost) AS BIGINT) AS cost, round(sum(cost) / CAST((SELECT count(DISTINCT pred_id) FROM log) * (SELECT high - low + 1 FROM dom) AS DOUBLE), 6) AS normalised FROM sub GROUP BY 1")
def subrange_cost_norm(spark, sf_dir):
    b = start(spark, sf_dir, "orderkey", "hot")
    return measures.subrange_cost(b.sub(4), b.predicates(), b.universe)


_BUDGET = 240
_GLOBAL = f"SELECT part_id, idx FROM (SELECT part_id, idx, row_number() OVER (ORDER BY cost DESC, part_id, idx) AS rk FROM pos WHERE nv IS NOT NULL AND cost > 0) WHERE rk <= {_BUDGET} - (SELECT count(DISTINCT part_id) FROM vals)"
_SHARES = f"""tot AS (SELECT part_id, sum(cost) AS t FROM pos GROUP BY 1), whole AS (SELECT sum(t) AS m, {_BUDGET} - count(*) AS spare FROM tot),
floors AS (SELECT part_id, (t * spare) // m AS w, t * spare - ((t * spare) // m) * m AS rest, spare FROM tot, whole),
shares AS (SELECT part_id, w + CASE WHEN row_number() OVER (ORDER BY rest DESC, part_id) <= spare - sum(w) OVER () THEN 1 ELSE 0 END AS share FROM floors)"""


@add("quota_global", _with(o.base("eventvalue", "hot"), o.sub(0, chosen=_GLOBAL)) + _SUB)
def quota_global(spark, sf_dir):
    return subranges.quota(start(spark, sf_dir, "eventvalue", "hot").massed, _BUDGET, "global")


@add("quota_proportional", _with(o.base("eventvalue", "hot"), o.sub(0, chosen="SELECT part_id, idx FROM (SELECT part_id, idx, row_number() OVER (PARTITION BY part_id ORDER BY cost DESC, idx) AS rk FROM pos WHERE nv IS NOT NULL AND cost > 0) JOIN shares USING (part_id) WHERE rk <= share").replace("cutset AS", _SHARES + ", cutset AS", 1)) + _SUB)
def quota_proportional(spark, sf_dir):
    return subranges.quota(start(spark, sf_dir, "eventvalue", "hot").massed, _BUDGET, "proportional")


# Directories


@add("raw_directory", _with(o.base("orderkey", "hot"), o.sub(4), o.RAW) + " SELECT lo, hi, support FROM raw")
def raw_directory(spark, sf_dir):
    return directory.raw(start(spark, sf_dir, "orderkey", "hot").sub(4))


def disjoint_query(mode: str, case: str, spark, sf_dir):
    return start(spark, sf_dir, case, "hot").disjoint(4, mode)


for _mode in ("remainder", "elementary"):
    for _case in ("orderkey", "eventvalue"):
        add(f"disjoint_{_mode}" + ("" if _case == "orderkey" else f"_{_case}"), _with(o.base(_case, "hot"), o.sub(4), o.RAW, o.directory(_mode)) + " SELECT range_id, lo, hi FROM dir")(partial(disjoint_query, _mode, _case))


@add("schedule_only")
def schedule_only(spark, sf_dir):
    return directory.schedule_only(directory.raw(start(spark, sf_dir, "orderkey", "hot").sub(4)))


@add("disjoint_without_empty", _with(o.base("eventvalue", "hot"), o.sub(4), o.RAW, o.directory("remainder")) + " SELECT CAST(row_number() OVER (ORDER BY lo) AS INTEGER) AS range_id, lo, hi FROM dir WHERE EXISTS (SELECT 1 FROM vals WHERE v BETWEEN lo AND hi)")
def disjoint_without_empty(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    made = b.disjoint(4, "remainder")
    return directory.drop_empty(made, compaction.stats(made, b.massed, b.steps))


_SINGLE = """, uni AS (SELECT DISTINCT v, c, f FROM mass), line AS (SELECT v, lead(v) OVER (ORDER BY v) AS nv, lead(f - c) OVER (ORDER BY v) - f AS cost FROM uni),
cuts AS (SELECT v, nv FROM line WHERE nv IS NOT NULL AND cost > 0 ORDER BY cost DESC, v LIMIT 63),
seg AS (SELECT u.v, (SELECT count(*) FROM cuts c WHERE c.v < u.v) + 1 AS range_id FROM uni u)
SELECT CAST(range_id AS INTEGER) AS range_id, min(v) AS lo, max(v) AS hi FROM seg GROUP BY 1"""


@add("single_phase_directory", _with(o.base("eventvalue", "hot")) + _SINGLE)
def single_phase_directory(spark, sf_dir):
    return directory.single_phase(start(spark, sf_dir, "eventvalue", "hot").massed, 64)


@add("equal_width_directory", _with(o.values("orderkey"), o.equal_width(64)) + " SELECT range_id, lo, hi FROM dir")
def equal_width_directory(spark, sf_dir):
    return directory.equal_width(CASES["orderkey"].values(spark, sf_dir), 64)


@add("equal_depth_directory", _with(o.values("orderkey")) + ", t AS (SELECT v, ntile(64) OVER (ORDER BY v) AS n FROM (SELECT DISTINCT v FROM vals)) SELECT CAST(n AS INTEGER) AS range_id, min(v) AS lo, max(v) AS hi FROM t GROUP BY 1")
def equal_depth_directory(spark, sf_dir):
    return directory.equal_depth(CASES["orderkey"].values(spark, sf_dir), 64)


def _cost_sql(mode: str) -> str:
    return _with(o.base("eventvalue", "hot"), o.sub(4), o.RAW, o.directory(mode), o.cost_rows("hot")) + " SELECT (SELECT count(*) FROM dir) AS n_ranges, CAST(sum(cost) AS BIGINT) AS cost, round(sum(cost) / CAST((SELECT count(DISTINCT pred_id) FROM log) * (SELECT (high - low + 1) * (SELECT count(DISTINCT part_id) FROM vals) FROM dom) AS DOUBLE), 6) AS normalised FROM charged"


def cost_query(mode: str, spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return measures.directory_cost(compaction.stats(b.disjoint(4, mode), b.massed, b.steps), b.partitions(), b.predicates(), b.universe)


for _mode in ("remainder", "elementary"):
    add(f"directory_cost_{_mode}", _cost_sql(_mode))(partial(cost_query, _mode))


@add("directory_cost_raw", _with(o.base("eventvalue", "hot"), o.sub(4), o.RAW, o.cost_rows("hot", "raw")) + " SELECT (SELECT count(*) FROM raw) AS n_ranges, CAST(sum(cost) AS BIGINT) AS cost FROM charged")
def directory_cost_raw(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return measures.raw_cost(directory.raw(b.sub(4)), b.massed, b.steps)


@add("directory_cost_minmax", _with(o.base("eventvalue", "hot"), o.sub(1), o.RAW, o.cost_rows("hot", "raw")) + " SELECT (SELECT count(*) FROM raw) AS n_ranges, CAST(sum(cost) AS BIGINT) AS cost FROM charged")
def directory_cost_minmax(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return measures.raw_cost(directory.raw(b.sub(1)), b.massed, b.steps)


@add("directory_cost_hull", _with(o.base("eventvalue", "hot"), o.sub(4), o.RAW, o.directory("remainder")) + f""", hull AS (SELECT part_id, min(v) AS a, max(v) AS b FROM vals GROUP BY 1),
per AS (SELECT dir.lo, dir.hi, part_id, sum(c) AS held FROM dir JOIN vals ON v BETWEEN lo AND hi JOIN mass USING (v) GROUP BY 1, 2, 3)
SELECT CAST(sum({o.upto('least(per.hi, hull.b)', 'hot')} - {o.upto('greatest(per.lo, hull.a) - 1', 'hot')} - held) AS BIGINT) AS cost FROM per JOIN hull USING (part_id)""")
def directory_cost_hull(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return measures.hull_cost(b.disjoint(4, "remainder"), b.massed, b.steps)


# Merging

_ST = _with(o.base("eventvalue", "hot"), o.sub(4), o.RAW, o.directory("elementary"), o.stats("hot"))


def _stats(spark, sf_dir, case: str = "eventvalue"):
    """Statistics of the unmerged directory, written once: every merge and measure starts from them."""
    b = start(spark, sf_dir, case, "hot")
    return b, scan.stored(compaction.stats(b.disjoint(4), b.massed, b.steps).where(F.size("active") > 0))


@add("merge_penalties", _ST + f", nxt AS (SELECT *, lead(lo) OVER w AS nlo, lead(hi) OVER w AS nhi, lead(flo) OVER w AS nflo, lead(fhi) OVER w AS nfhi, lead(mask) OVER w AS nmask FROM st WINDOW w AS (ORDER BY lo)) SELECT lo, hi, nlo AS next_lo, nhi AS next_hi, CAST({o.PENALTY} AS BIGINT) AS penalty FROM nxt WHERE nlo IS NOT NULL")
def merge_penalties(spark, sf_dir):
    return compaction.penalties(_stats(spark, sf_dir)[1]).drop("range_id")


@add("span_penalty", _ST + ", num AS (SELECT *, row_number() OVER (ORDER BY lo) AS i FROM st), own AS (SELECT * FROM num WHERE i BETWEEN 3 AND 7) SELECT CAST((max(fhi) - min(flo)) * bit_count(bit_or(mask)) - sum((fhi - flo) * bit_count(mask)) AS BIGINT) AS penalty FROM own")
def span_penalty(spark, sf_dir):
    st = _stats(spark, sf_dir)[1]
    st = st.drop("range_id").join(directory.numbered(st), ["lo", "hi"])
    return compaction.span_penalty(st, 3, 7)


def compact_query(m: int, spark, sf_dir):
    return compaction.ranges_of(compaction.greedy(_stats(spark, sf_dir)[1], m)).select("lo", "hi", F.size("active").alias("n_active"))


for _m in (16, 64):
    add(f"compact_m{_m}", _ST.replace("WITH ", "WITH RECURSIVE ", 1) + ", " + o.merging(_m) + " SELECT lo, hi, CAST(bit_count(mask) AS INTEGER) AS n_active FROM r WHERE step = (SELECT max(step) FROM r)")(partial(compact_query, _m))


@add("compact_trace", _ST.replace("WITH ", "WITH RECURSIVE ", 1) + ", " + o.merging(16) + " SELECT DISTINCT CAST(step AS INTEGER) AS step, m_lo AS left_lo, m_hi AS left_hi, m_nlo AS right_lo, m_nhi AS right_hi, CAST(pen AS BIGINT) AS penalty FROM r WHERE step > 0")
def compact_trace(spark, sf_dir):
    return compaction.trace_of(compaction.greedy(_stats(spark, sf_dir)[1], 16))


@add("compact_at_budget", ORACLE["compact_m64"].replace(", CAST(bit_count(mask) AS INTEGER) AS n_active", ""))
def compact_at_budget(spark, sf_dir):
    _, st = _stats(spark, sf_dir)
    made = directory.numbered(st)
    return compaction.merged_ranges(compaction.at_budget(made, compaction.trace_of(compaction.greedy(st, 1)), 64)).select("lo", "hi")


@add("compact_optimal")
def compact_optimal(spark, sf_dir):
    return compaction.ranges_of(compaction.optimal(_stats(spark, sf_dir)[1], 16)).select("lo", "hi", F.size("active").alias("n_active"))


@add("compact_matrix", ORACLE["compact_m16"])
def compact_matrix(spark, sf_dir):
    """The full-matrix form on a list already merged to 40 ranges; it must end where the one-dimensional form ends."""
    st = compaction.ranges_of(compaction.greedy(_stats(spark, sf_dir)[1], 40))
    return compaction.ranges_of(compaction.greedy_matrix(st, 16)).select("lo", "hi", F.size("active").alias("n_active"))


# Signatures and pruning

_W = 64
_EQ = _with(o.base("orderkey", "hot"), o.equal_width(_W), o.ACTIVE)


def _equal(spark, sf_dir, kind: str = "hot"):
    b = start(spark, sf_dir, "orderkey", kind)
    return b, directory.equal_width(b.values, _W)


@add("partition_signatures", _EQ + f", sig AS ({o.words('active', 'part_id', _W)}) SELECT part_id, words FROM sig")
def partition_signatures(spark, sf_dir):
    b, made = _equal(spark, sf_dir)
    return signatures.partitions(b.values, made, _W).select("part_id", "words")


@add("signature_text", _EQ + f" SELECT part_id, string_agg(CASE WHEN on_ THEN '1' ELSE '0' END, '' ORDER BY i DESC) AS bits FROM (SELECT p.part_id, d.range_id AS i, a.range_id IS NOT NULL AS on_ FROM (SELECT DISTINCT part_id FROM vals) p CROSS JOIN dir d LEFT JOIN active a ON a.part_id = p.part_id AND a.range_id = d.range_id) GROUP BY 1")
def signature_text(spark, sf_dir):
    b, made = _equal(spark, sf_dir)
    return signatures.partitions(b.values, made, _W).select("part_id", signatures.text(F.col("words"), _W).alias("bits"))


def predicate_signatures(kind: str, spark, sf_dir):
    b, made = _equal(spark, sf_dir, kind)
    return signatures.predicates(b.log, made, _W)


for _kind in ("hot", "open", "in"):
    _src = "log2" if _kind == "in" else "log"
    add(f"predicate_signatures_{_kind}", _with(o.base("orderkey", _kind), o.equal_width(_W)) + f", met AS (SELECT DISTINCT pred_id, range_id FROM {_src} l JOIN dir d ON l.lo <= d.hi AND l.hi >= d.lo), sig AS ({o.words('met', 'pred_id', _W)}) SELECT p.pred_id, coalesce(words, [0, 0]::BIGINT[]) AS words FROM (SELECT DISTINCT pred_id FROM {_src}) p LEFT JOIN sig USING (pred_id)")(partial(predicate_signatures, _kind))


@add("signatures_remapped", _with(o.base("eventvalue", "hot"), o.sub(4), o.RAW, o.directory("elementary"), o.stats("hot")).replace("WITH ", "WITH RECURSIVE ", 1) + ", " + o.merging(64) + ", fin AS (SELECT lo, hi FROM r WHERE step = (SELECT max(step) FROM r)) SELECT part_id, count(*) AS n_set FROM (SELECT DISTINCT part_id, lo FROM vals JOIN fin ON v BETWEEN lo AND hi) GROUP BY 1")
def signatures_remapped(spark, sf_dir):
    b, st = _stats(spark, sf_dir)
    made = directory.numbered(st)
    mapping = compaction.at_budget(made, compaction.trace_of(compaction.greedy(st, 64)), 64)
    return signatures.remap(signatures.pairs(b.values, made), mapping, 64).select("part_id", F.col("n_set").cast("long").alias("n_set"))


_PRUNED = _EQ + ", " + o.kept() + ", " + o.every()


@add("prune_pairs", _PRUNED + " SELECT pred_id, part_id, k.pred_id IS NOT NULL AS keep FROM every LEFT JOIN kept k USING (pred_id, part_id)")
def prune_pairs(spark, sf_dir):
    b, made = _equal(spark, sf_dir)
    return signatures.prune(signatures.partitions(b.values, made, _W), signatures.predicates(b.log, made, _W))


@add("prune_survivors", _PRUNED + " SELECT pred_id, part_id FROM kept")
def prune_survivors(spark, sf_dir):
    b, made = _equal(spark, sf_dir)
    return signatures.survivors(signatures.partitions(b.values, made, _W), signatures.predicates(b.log, made, _W))


_MULTI = "WITH o AS (SELECT strftime(o_orderdate, '%Y-%m') AS part_id, o_orderkey AS k, CAST(round(o_totalprice * 100) AS BIGINT) AS p FROM orders), kw AS (SELECT min(k) AS a, max(k) - min(k) + 1 AS w FROM o), pw AS (SELECT min(p) AS a, max(p) - min(p) + 1 AS w FROM o), ks AS (SELECT DISTINCT part_id FROM o, kw WHERE EXISTS (SELECT 1 FROM range(64) t(i) WHERE k BETWEEN a + (i * w) // 64 AND a + ((i + 1) * w) // 64 - 1 AND a + (i * w) // 64 <= 400 AND a + ((i + 1) * w) // 64 - 1 >= 300)), ps AS (SELECT DISTINCT part_id FROM o, pw WHERE EXISTS (SELECT 1 FROM range(64) t(i) WHERE p BETWEEN a + (i * w) // 64 AND a + ((i + 1) * w) // 64 - 1 AND a + (i * w) // 64 <= 200000)) "


@add("prune_multi_and", _MULTI + "SELECT part_id FROM ks INTERSECT SELECT part_id FROM ps")
def prune_multi_and(spark, sf_dir, how: str = "and"):
    kept = []
    for case, pred in (("orderkey", ("between", 300, 400)), ("price", ("<=", 200000))):
        values = CASES[case].values(spark, sf_dir)
        made = directory.equal_width(values, _W)
        kept.append(index.Index(made, signatures.partitions(values, made, _W), _W).survivors(pred))
    return signatures.prune_multi(kept, how)


@add("prune_multi_or", _MULTI + "SELECT part_id FROM ks UNION SELECT part_id FROM ps")
def prune_multi_or(spark, sf_dir):
    return prune_multi_and(spark, sf_dir, "or")


_stored: dict[str, tuple[DataFrame, index.Index]] = {}  # by folder; a folder belongs to one application and is written once


def _version(spark, sf_dir: str, table: str) -> str:
    """A digest of a table's files, their sizes and times, so that no copy outlives what it was made from."""
    rows = spark.read.parquet(f"{sf_dir}/{table}.parquet").select("_metadata.file_path", "_metadata.file_size", "_metadata.file_modification_time").distinct()
    return hashlib.blake2b(repr(sorted(map(tuple, rows.collect()))).encode(), digest_size=8).hexdigest()


def stored(spark, sf_dir, case: str, kind: str | None = "hot", k: int = 8, m: int = 64) -> tuple[DataFrame, index.Index]:
    """A partitioned copy of a case's table and an index over it, in the work folder."""
    c = CASES[case]
    root = f"{scan.work_dir(spark)}/{_version(spark, sf_dir, c.table)}-{case}-{kind}-{k}-{m}"
    if root in _stored:
        return _stored[root]
    rows = layout.with_partition(c.rows(spark, sf_dir), F.col(c.part), c.unit)
    layout.write(rows, f"{root}/table")
    asked = start(spark, sf_dir, case, kind).log if kind else None
    index.build(rows, F.col("part_id"), c.value_column(), asked, k, m).save(f"{root}/index")
    table = spark.read.schema(rows.schema).parquet(f"{root}/table")
    _stored[root] = table, index.Index.load(spark, f"{root}/index")
    return _stored[root]


def pruned_scan(pred, spark, sf_dir):
    table, built = stored(spark, sf_dir, "orderkey")
    return scan.pruned(table, pred, "o_orderkey", built).select("o_orderkey", "o_custkey", "part_id")


for _name, _pred, _where in (
    ("range", ("between", 300, 420), "o_orderkey BETWEEN 300 AND 420"),
    ("point", ("=", 777), "o_orderkey = 777"),
    ("in", ("in", (5, 500, 1200)), "o_orderkey IN (5, 500, 1200)"),
    ("open", (">=", 1400), "o_orderkey >= 1400"),
    ("text", "NOT (o_orderkey > 40 OR o_orderkey IN (7, 8))", "NOT (o_orderkey > 40 OR o_orderkey IN (7, 8))"),
    ("nothing", ("<", 0), "o_orderkey < 0"),
):
    add(f"pruned_scan_{_name}", f"SELECT o_orderkey, o_custkey, strftime(o_orderdate, '%Y-%m') AS part_id FROM orders WHERE {_where}")(partial(pruned_scan, _pred))


# Baselines


@add("minmax_zone_map", _with(o.values("orderkey")) + " SELECT part_id, min(v) AS lo, max(v) AS hi FROM vals GROUP BY 1")
def minmax_zone_map(spark, sf_dir):
    return baselines.minmax(CASES["orderkey"].values(spark, sf_dir))


def _keep_sql(hits: str, case: str = "eventvalue", kind: str = "hot", extra: str = "") -> str:
    return _with(o.base(case, kind), extra, f"h AS ({hits})", o.every()) + " SELECT pred_id, part_id, h.pred_id IS NOT NULL AS keep FROM every LEFT JOIN h USING (pred_id, part_id)"


@add("minmax_prune", _keep_sql("SELECT pred_id, part_id FROM (SELECT part_id, min(v) AS a, max(v) AS b FROM vals GROUP BY 1) JOIN log ON lo <= b AND hi >= a"))
def minmax_prune(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return baselines.minmax_prune(baselines.minmax(b.values), b.log)


@add("local_ranges_prune", _keep_sql("SELECT DISTINCT pred_id, part_id FROM sub s JOIN log l ON l.lo <= s.hi AND l.hi >= s.lo", extra=o.sub(4)))
def local_ranges_prune(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return baselines.local_prune(b.sub(4), b.log)


@add("exact_hits", _with(o.base("eventvalue", "hot"), o.HITS.format(log="log")) + " SELECT pred_id, part_id FROM hits")
def exact_hits(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return baselines.exact_hits(b.values, b.log)


@add("no_pruning", _keep_sql("SELECT pred_id, part_id FROM (SELECT DISTINCT part_id FROM vals), (SELECT DISTINCT pred_id FROM log)"))
def no_pruning(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return baselines.no_prune(b.values, b.log)


@add("partition_column_pruning", "SELECT count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders WHERE strftime(o_orderdate, '%Y-%m') BETWEEN '1995-01' AND '1995-03'")
def partition_column_pruning(spark, sf_dir):
    table, _ = stored(spark, sf_dir, "orderkey")
    return table.where("part_id BETWEEN '1995-01' AND '1995-03'").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


_ZERO = "SELECT CAST(0 AS BIGINT) AS false_negatives"


def bloom_prune(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "point")
    return b, baselines.bloom_prune(baselines.bloom(b.values, 4096), b.log, 4096)


add("bloom_prune")(lambda spark, sf_dir: bloom_prune(spark, sf_dir)[1])


@add("bloom_false_negatives", _ZERO)
def bloom_false_negatives(spark, sf_dir):
    b, pairs = bloom_prune(spark, sf_dir)
    return measures.false_negatives(pairs, baselines.exact_hits(b.values, b.log))


@add("adaptive_filter")
def adaptive_filter(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return baselines.adaptive_filter(b.values, b.log)


@add("adaptive_false_negatives", _ZERO)
def adaptive_false_negatives(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    asked = scan.stored(workload.classes(b.log))
    weights = asked.select("pred_id", "weight").distinct()
    return measures.false_negatives_of_classes(baselines.adaptive_hits(scan.stored(baselines.adaptive_filter(b.values, b.log)), asked), baselines.exact_hits(b.values, asked), weights)


# Measures

_ELEM = _with(o.base("eventvalue", "hot"), o.sub(4), o.RAW, o.directory("elementary"), o.ACTIVE)


@add("gaps_preserved", _ELEM + """, hull AS (SELECT part_id, min(v) AS a, max(v) AS b, count(*) AS n FROM vals GROUP BY 1),
cov AS (SELECT part_id, sum(least(hi, b) - greatest(lo, a) + 1) AS c FROM active JOIN hull USING (part_id) GROUP BY 1)
SELECT part_id, b - a + 1 - n AS holes, CAST(b - a + 1 - c AS BIGINT) AS preserved, CASE WHEN b - a + 1 - n = 0 THEN 0.0 ELSE round((b - a + 1 - c) / CAST(b - a + 1 - n AS DOUBLE), 6) END AS share_of_holes, round((b - a + 1 - c) / CAST(b - a + 1 AS DOUBLE), 6) AS share_of_hull FROM hull JOIN cov USING (part_id)""")
def gaps_preserved(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return measures.gaps_preserved(b.values, b.disjoint(4))


@add("gaps_preserved_minmax", _with(o.values("eventvalue")) + " SELECT part_id, max(v) - min(v) + 1 - count(*) AS holes, CAST(0 AS BIGINT) AS preserved, 0.0::DOUBLE AS share_of_holes, 0.0::DOUBLE AS share_of_hull FROM vals GROUP BY 1")
def gaps_preserved_minmax(spark, sf_dir):
    """Each partition under its own hull as the only range: nothing absent is excluded."""
    values = CASES["eventvalue"].values(spark, sf_dir)
    hull = values.groupBy("part_id").agg(F.min("v").alias("a"), F.max("v").alias("b"), F.count(F.lit(1)).alias("n"))
    covered = baselines.minmax(values).join(hull, "part_id")
    wide = F.col("b") - F.col("a") + 1
    left = wide - (F.least("hi", "b") - F.greatest("lo", "a") + 1)
    return covered.select("part_id", (wide - F.col("n")).alias("holes"), left.alias("preserved"), measures.ratio(left, wide - F.col("n")).alias("share_of_holes"), measures.ratio(left, wide).alias("share_of_hull"))


_RATES = """judged AS (SELECT e.pred_id, e.part_id, k.pred_id IS NOT NULL AS keep, h.pred_id IS NOT NULL AS hit FROM every e LEFT JOIN kept k USING (pred_id, part_id) LEFT JOIN hits h USING (pred_id, part_id)),
counts AS (SELECT count(*) AS pairs, count(*) FILTER (keep) AS kept, count(*) FILTER (NOT hit) AS empty, count(*) FILTER (keep AND NOT hit) AS false_hits FROM judged)
SELECT *, CASE WHEN empty = 0 THEN 0.0 ELSE round(false_hits / CAST(empty AS DOUBLE), 6) END AS rate, CASE WHEN kept = 0 THEN 0.0 ELSE round(false_hits / CAST(kept AS DOUBLE), 6) END AS rate_of_kept FROM counts"""


def _judge(b, made, asked=None):
    made = scan.stored(made)
    m = made.count()
    asked = b.log if asked is None else asked
    return signatures.prune(signatures.partitions(b.values, made, m), signatures.predicates(asked, made, m)), baselines.exact_hits(b.values, asked)


def false_positive_rate(case: str, kind: str, spark, sf_dir):
    b = start(spark, sf_dir, case, kind)
    return measures.false_positive_rate(*_judge(b, b.disjoint(4)))


for _case, _kind in (("eventvalue", "hot"), ("eventvalue", "point"), ("eventvalue", "uniform"), ("orderkey", "hot"), ("partkey", "hot")):
    add(f"false_positive_rate_{_case}_{_kind}", _with(o.base(_case, _kind), o.sub(4), o.RAW, o.directory("elementary"), o.ACTIVE, o.kept(), o.every(), o.HITS.format(log="log")) + ", " + _RATES)(partial(false_positive_rate, _case, _kind))


@add("false_positive_rate_minmax", _with(o.base("eventvalue", "hot"), "kept AS (SELECT pred_id, part_id FROM (SELECT part_id, min(v) AS a, max(v) AS b FROM vals GROUP BY 1) JOIN log ON lo <= b AND hi >= a)", o.every(), o.HITS.format(log="log")) + ", " + _RATES)
def false_positive_rate_minmax(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return measures.false_positive_rate(baselines.minmax_prune(baselines.minmax(b.values), b.log), baselines.exact_hits(b.values, b.log))


@add("predicate_shift", _with(o.base("eventvalue", "hot"), o.log("shift", "later"), o.sub(4), o.RAW, o.directory("elementary"), o.ACTIVE, o.kept("later"), o.every("later"), o.HITS.format(log="later")) + ", " + _RATES)
def predicate_shift(spark, sf_dir):
    """Built for one log, probed with another: still no false negative, but less good."""
    b = start(spark, sf_dir, "eventvalue", "hot")
    later = workload.log(spark.read.parquet(f"{sf_dir}/events.parquet"), b.high + 1, "shift")
    return measures.false_positive_rate(*_judge(b, b.disjoint(4), later))


@add("false_negatives", _ZERO)
def false_negatives(spark, sf_dir):
    b, st = _stats(spark, sf_dir)
    return measures.false_negatives(*_judge(b, compaction.directory_of(compaction.ranges_of(compaction.greedy(st, 64)))))


@add("prune_counts", _ELEM + ", " + o.kept() + ", " + o.every() + " SELECT e.pred_id, count(*) FILTER (k.pred_id IS NOT NULL) AS kept, count(*) FILTER (k.pred_id IS NULL) AS pruned FROM every e LEFT JOIN kept k USING (pred_id, part_id) GROUP BY 1")
def prune_counts(spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    return measures.prune_counts(_judge(b, b.disjoint(4))[0])


@add("false_hit_bound", _with(o.base("eventvalue", "point"), o.sub(4), o.RAW, o.directory("elementary"), o.ACTIVE, o.kept(), o.every(), o.HITS.format(log="log")) + " SELECT round(count(*) FILTER (k.pred_id IS NOT NULL AND h.pred_id IS NULL) / CAST(count(*) AS DOUBLE), 6) AS bound FROM every e LEFT JOIN kept k USING (pred_id, part_id) LEFT JOIN hits h USING (pred_id, part_id)")
def false_hit_bound(spark, sf_dir):
    """On point predicates the bound is the measured share of false hits, which the oracle counts."""
    b = start(spark, sf_dir, "eventvalue", "point")
    return measures.false_hit_bound(compaction.stats(b.disjoint(4), b.massed, b.steps), b.partitions(), b.predicates())


@add("memory_bits", _EQ + ", " + o.sub(4) + f""", bits AS (SELECT p.part_id, string_agg(CASE WHEN a.range_id IS NULL THEN '0' ELSE '1' END, '' ORDER BY d.range_id) AS s FROM (SELECT DISTINCT part_id FROM vals) p CROSS JOIN dir d LEFT JOIN active a ON a.part_id = p.part_id AND a.range_id = d.range_id GROUP BY 1),
runs AS (SELECT sum(length(regexp_replace(regexp_replace(s, '0+', '0', 'g'), '1+', '1', 'g'))) AS n FROM bits)
SELECT (SELECT count(DISTINCT part_id) FROM vals) * 128 AS minmax_bits, (SELECT count(*) FROM sub) * 128 AS local_bits, (SELECT count(DISTINCT part_id) FROM vals) * {_W} + 128 * {_W} AS signature_bits, CAST(n * 16 + 128 * {_W} AS BIGINT) AS run_length_bits FROM runs""")
def memory_bits(spark, sf_dir):
    b, made = _equal(spark, sf_dir)
    return measures.memory(signatures.partitions(b.values, made, _W), b.sub(4), _W)


@add("range_counts", _ST + " SELECT 'raw' AS list, count(*) AS n_ranges FROM raw UNION ALL SELECT 'disjoint', count(*) FROM dir UNION ALL SELECT 'compact', least(64, count(*)) FROM st")
def range_counts(spark, sf_dir):
    b, st = _stats(spark, sf_dir)
    return measures.range_counts(directory.raw(b.sub(4)), b.disjoint(4), compaction.ranges_of(compaction.greedy(st, 64)))




def _fpr_base(spark, sf_dir):
    out = None
    for kind in ("hot", "point"):
        b = start(spark, sf_dir, "orderkey", kind)
        pairs, exact = _judge(b, directory.equal_width(b.values, _W))
        rows = measures.judged(pairs, exact).select(F.lit(kind).alias("log"), F.substring("part_id", 1, 4).alias("year"), "keep", "hit")
        out = rows if out is None else out.union(rows)
    return out


def _fpr_sql(grouping: str) -> str:
    parts = [o.values("orderkey"), o.equal_width(_W), o.ACTIVE]
    for kind in ("hot", "point"):
        parts += [o.log(kind, f"l_{kind}"), o.kept(f"l_{kind}", f"k_{kind}"), f"h_{kind} AS (SELECT DISTINCT pred_id, part_id FROM vals JOIN l_{kind} ON v BETWEEN lo AND hi)", f"e_{kind} AS (SELECT '{kind}' AS log, substr(part_id, 1, 4) AS year, k.pred_id IS NOT NULL AS keep, h.pred_id IS NOT NULL AS hit FROM (SELECT part_id, pred_id FROM (SELECT DISTINCT part_id FROM vals), (SELECT DISTINCT pred_id FROM l_{kind})) e LEFT JOIN k_{kind} k USING (pred_id, part_id) LEFT JOIN h_{kind} h USING (pred_id, part_id))"]
    return _with(*parts) + f", j AS (SELECT * FROM e_hot UNION ALL SELECT * FROM e_point) SELECT log, year, count(*) FILTER (keep AND NOT hit) AS false_hits, count(*) FILTER (NOT hit) AS empty FROM j GROUP BY {grouping}"


def _false_hits():
    return F.count_if(F.col("keep") & ~F.col("hit")).alias("false_hits"), F.count_if(~F.col("hit")).alias("empty")


@add("fpr_cube", _fpr_sql("CUBE (log, year)"))
def fpr_cube(spark, sf_dir):
    return _fpr_base(spark, sf_dir).cube("log", "year").agg(*_false_hits())


@add("fpr_rollup", _fpr_sql("ROLLUP (log, year)"))
def fpr_rollup(spark, sf_dir):
    return _fpr_base(spark, sf_dir).rollup("log", "year").agg(*_false_hits())


@add("fpr_grouping_sets", _fpr_sql("GROUPING SETS ((log), (year))"))
def fpr_grouping_sets(spark, sf_dir):
    return _fpr_base(spark, sf_dir).groupingSets([["log"], ["year"]], "log", "year").agg(*_false_hits())


# Sweeps of the experiments

BUDGETS = (16, 32, 64, 128, 256, 512, 1024)


def bits_sweep(case: str, spark, sf_dir) -> DataFrame:
    """(m, n_ranges, cost, normalised, preserved) for every budget and unmerged (m = 0), from one trace of merges."""
    b, st = _stats(spark, sf_dir, case)
    held = st
    n, parts, asked = held.count(), b.partitions(), b.predicates()
    trace = scan.stored(compaction.trace_of(compaction.greedy(held, min(BUDGETS))))
    out = None
    for m in (*BUDGETS, 0):
        mapping = compaction.at_budget(directory.numbered(held), trace, min(m or n, n))
        mapping = scan.stored(mapping)
        made = compaction.merged_ranges(mapping)
        merged = held.drop("range_id").join(F.broadcast(mapping.select("lo", "new_id")), "lo").groupBy("new_id").agg(F.min("f_lo").alias("f_lo"), F.max("f_hi").alias("f_hi"), F.array_distinct(F.flatten(F.collect_list("active"))).alias("active"), F.sum("present_pop").alias("present_pop"))
        kept = measures.gaps_preserved(b.values, made).agg(F.round(F.avg("share_of_holes"), 6).alias("preserved"))
        row = measures.directory_cost(merged, parts, asked, b.universe).crossJoin(kept).select(F.lit(m).alias("m"), "n_ranges", "cost", "normalised", "preserved")
        out = row if out is None else out.union(row)
    return out


add("bits_sweep_eventvalue")(partial(bits_sweep, "eventvalue"))
add("bits_sweep_orderkey")(partial(bits_sweep, "orderkey"))
add("bits_sweep_partkey")(partial(bits_sweep, "partkey"))
add("bits_sweep_lineorder")(partial(bits_sweep, "lineorder"))


def rows_sweep(case: str, key: str, spark, sf_dir):
    """(tenths, n_rows, unmerged, merged): normalised cost on growing row fractions over one fixed domain."""
    c = CASES[case]
    rows = c.rows(spark, sf_dir)
    whole = start(spark, sf_dir, case, "hot")
    asked = whole.predicates()
    out = None
    for tenths in (1, 2, 4, 6, 8, 10):
        some = rows.where(F.col(key) % 10 < tenths)
        values = scan.stored(gaps.value_sets(some, c.part_column(), c.value_column()))
        massed = gaps.with_mass(values, whole.steps)
        st = scan.stored(compaction.stats(directory.disjoint(directory.raw(subranges.largest_gap(massed, 4)), "elementary"), massed, whole.steps).where(F.size("active") > 0))
        args = (values.select("part_id").distinct().count(), asked, whole.universe)
        a = measures.directory_cost(st, *args).select(F.col("normalised").alias("unmerged"))
        z = measures.directory_cost(compaction.ranges_of(compaction.greedy(st, 16)), *args).select(F.col("normalised").alias("merged"))
        row = some.agg(F.count(F.lit(1)).alias("n_rows")).crossJoin(a).crossJoin(z).select(F.lit(tenths).alias("tenths"), "n_rows", "unmerged", "merged")
        out = row if out is None else out.union(row)
    return out


# Yearly partitions fill up as rows grow, so holes vanish; daily event values stay sparse, so holes first grow in number.
add("rows_sweep")(partial(rows_sweep, "partyear", "l_orderkey"))
add("rows_sweep_sparse")(partial(rows_sweep, "eventvalue", "event_id"))


def _sets(pairs: DataFrame, name: str) -> DataFrame:
    return pairs.groupBy("pred_id").agg(F.collect_set("part_id").alias(name))


def _signed(values: DataFrame, ranges: DataFrame) -> tuple[DataFrame, DataFrame, int]:
    """The directory, the partitions' signatures over it, stored, and its length."""
    m = ranges.count()
    return ranges, scan.stored(signatures.partitions(values, ranges, m)), m


# A log of more predicates in bins than this is shuffled by method_comparison.
_ASKED_ROWS = 50_000


@add("method_comparison")
def method_comparison(spark, sf_dir):
    """(log, method, rate, rate_of_kept): false-positive rates of all methods under three logs.

    Each method's two rates are computed by a job of its own, so the driver holds the plan and the broadcasts of one method, not of all
    21.  What does not depend on the log is made once.
    """
    values = scan.stored(CASES["eventvalue"].values(spark, sf_dir))
    zones = scan.stored(baselines.minmax(values))
    n = zones.count()
    plain = {"width64": _signed(values, index.pinned(directory.equal_width(values, 64))), "depth64": _signed(values, index.pinned(directory.equal_depth(values, 64)))}
    rates, schema = [], None
    for kind in ("hot", "uniform", "point"):
        b = start(spark, sf_dir, "eventvalue", kind, values)
        asked = scan.stored(workload.classes(b.log))
        weights = scan.stored(asked.select("pred_id", "weight").distinct())
        exact = scan.stored(_sets(baselines.exact_hits(values, asked, _ASKED_ROWS), "hit"))
        sub = scan.stored(b.sub(4))
        unmerged = scan.stored(directory.disjoint(directory.raw(sub), "elementary"))
        st = scan.stored(compaction.stats(unmerged, b.massed, b.steps).where(F.size("active") > 0))
        made = {
            "unmerged": unmerged,
            "merged64": index.pinned(compaction.directory_of(compaction.ranges_of(compaction.greedy(st, 64)))),
            "single64": index.pinned(directory.single_phase(b.massed, 64)),
        }
        signed = {method: _signed(values, ranges) for method, ranges in made.items()} | plain
        sets = {"minmax": _sets(baselines.hits(asked, zones), "kept"), "local": _sets(baselines.hits(asked, sub), "kept")}
        for method in (*sets, *signed):
            if method in sets:
                kept = sets[method]
            else:
                ranges, sigs, m = signed[method]
                kept = signatures.kept_sets(sigs, scan.stored(signatures.predicates(asked, ranges, m)))
            row = measures.rates_of_classes(kept, exact, weights, n).select(F.lit(kind).alias("log"), F.lit(method).alias("method"), "rate", "rate_of_kept")
            rates, schema = rates + row.collect(), row.schema
    return spark.createDataFrame(rates, schema)


@add("group_budgets")
def group_budgets(spark, sf_dir):
    """(group_id, m, n_parts): one index per year of orders under 256 bits in all."""
    values = CASES["orderkey"].values(spark, sf_dir)
    asked = start(spark, sf_dir, "orderkey", "hot").log
    built = index.build_groups(values, F.substring("part_id", 1, 4), asked, 4, 256)
    out = None
    for g, i in built.items():
        row = i.signatures.agg(F.count(F.lit(1)).alias("n_parts")).select(F.lit(g).alias("group_id"), F.lit(i.m).alias("m"), "n_parts")
        out = row if out is None else out.union(row)
    return out


# What a pruned scan reads

_READS = (("range", ("between", 300, 420), "BETWEEN 300 AND 420"), ("point", ("=", 777), "= 777"), ("in", ("in", (5, 500, 1200)), "IN (5, 500, 1200)"), ("open", (">=", 1400), ">= 1400"), ("nothing", ("<", 0), "< 0"))


def _reads_sql() -> str:
    met = {"range": "hi >= 300 AND lo <= 420", "point": "777 BETWEEN lo AND hi", "in": "(5 BETWEEN lo AND hi OR 500 BETWEEN lo AND hi OR 1200 BETWEEN lo AND hi)", "open": "hi >= 1400", "nothing": "lo < 0"}
    each = [f"SELECT '{n}' AS pred, count(DISTINCT part_id) AS partitions_read, count(*) AS rows_read, count(*) FILTER (o_orderkey {w}) AS rows_found FROM rows WHERE part_id IN (SELECT part_id FROM active WHERE {met[n]})" for n, _, w in _READS]
    return _with(o.values("orderkey"), o.equal_width(_W), o.ACTIVE, "rows AS (SELECT strftime(o_orderdate, '%Y-%m') AS part_id, o_orderkey FROM orders)") + " " + " UNION ALL ".join(each)


@add("files_and_rows_read", _reads_sql())
def files_and_rows_read(spark, sf_dir):
    """(pred, partitions_read, rows_read, rows_found): what scans of the partitioned copy read under 64 ranges of equal width."""
    table, _ = stored(spark, sf_dir, "orderkey")
    values = scan.stored(CASES["orderkey"].values(spark, sf_dir))
    made = scan.stored(directory.equal_width(values, _W))
    built = index.Index(made, scan.stored(signatures.partitions(values, made, _W)), _W)
    out = None
    for name, pred, _ in _READS:
        read = scan.keep_only(table, built.survivors(pred))
        row = read.agg(F.countDistinct("part_id").alias("partitions_read"), F.count(F.lit(1)).alias("rows_read"), F.count_if(F.expr(workload.sql(pred, "o_orderkey"))).alias("rows_found"))
        row = row.select(F.lit(name).alias("pred"), "partitions_read", "rows_read", "rows_found")
        out = row if out is None else out.union(row)
    return out


# Worked examples on the given tables: few ranges, predicates or cuts, so that results can be followed by hand

_FIVE = [(1, 40), (60, 80), (100, 120), (130, 140), (150, 160)]


@add("example_encoding", _with(o.values("orderkey")) + f""", dir AS (SELECT * FROM (VALUES {", ".join(str((i, *r)) for i, r in enumerate(_FIVE, 1))}) t(range_id, lo, hi)), {o.ACTIVE}
SELECT part_id, {" || ".join(f"CASE WHEN bool_or(range_id = {i}) THEN '1' ELSE '0' END" for i in (5, 4, 3, 2, 1))} AS bits, bool_or(range_id <= 3) AS up_to_120, bool_or(range_id = 3) AS exactly_110 FROM active GROUP BY 1""")
def example_encoding(spark, sf_dir):
    """Signatures of the months of orders over five ranges of keys, and which months two predicates keep."""
    made = directory.literal(spark, _FIVE)
    sig = signatures.partitions(CASES["orderkey"].values(spark, sf_dir), made, 5)
    keep = {n: signatures.meets(F.col("words"), F.array(*(F.lit(w).cast("bigint") for w in signatures.encode_one(workload.intervals(p), _FIVE)))).alias(n) for n, p in (("up_to_120", ("<=", 120)), ("exactly_110", ("=", 110)))}
    return sig.select("part_id", signatures.text(F.col("words"), 5).alias("bits"), *keep.values())


@add("example_popularity", """WITH log AS (SELECT o_custkey % 50 AS lo, o_custkey % 50 + o_orderkey % 7 AS hi FROM orders), points AS (SELECT lo AS x FROM log UNION SELECT hi + 1 FROM log UNION SELECT 0 UNION SELECT 61),
seg AS (SELECT x AS lo, lead(x) OVER (ORDER BY x) - 1 AS hi FROM points),
counted AS (SELECT seg.lo, seg.hi, count(log.lo) AS cnt FROM seg LEFT JOIN log ON log.lo <= seg.lo AND log.hi >= seg.hi WHERE seg.hi IS NOT NULL GROUP BY 1, 2),
summed AS (SELECT lo, hi, cnt, CAST(coalesce(sum(cnt * (hi - lo + 1)) OVER (ORDER BY lo ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS cum_before FROM counted)
SELECT CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi, cnt, cum_before FROM summed WHERE cnt > 0""")
def example_popularity(spark, sf_dir):
    """Each order asks for a short interval from 0 to 60: how many ask for each value."""
    lo = F.col("o_custkey") % 50
    log = spark.read.parquet(f"{sf_dir}/orders.parquet").select(F.col("o_orderkey").alias("pred_id"), lo.alias("lo"), (lo + F.col("o_orderkey") % 7).alias("hi"))
    return workload.popularity(log, 0, 60).where("cnt > 0")


@add("example_cuts", _with(o.base("partkey"), o.sub(3)) + " SELECT part_id, sub_id, lo, hi, cost FROM sub")
def example_cuts(spark, sf_dir):
    """The part keys of each shipping month, cut at their two widest holes."""
    return subranges.largest_gap(start(spark, sf_dir, "partkey").massed, 3).select("part_id", "sub_id", "lo", "hi", "cost")


@add("example_split", " UNION ALL ".join(f"SELECT '{m}' AS mode, lo, hi FROM ({_with(o.base('partkey'), o.sub(2), o.RAW, o.directory(m))} SELECT lo, hi FROM dir)" for m in ("remainder", "elementary")))
def example_split(spark, sf_dir):
    """Two ranges of part keys a month in one list: what is covered already is not repeated; the other form cuts at every bound."""
    raw = scan.stored(directory.raw(start(spark, sf_dir, "partkey").sub(2)))
    both = [directory.disjoint(raw, m).select(F.lit(m).alias("mode"), "lo", "hi") for m in ("remainder", "elementary")]
    return both[0].union(both[1])


@add("example_merge", _with(o.values("partkey")) + """, a AS (SELECT DISTINCT part_id FROM vals WHERE v BETWEEN 8 AND 9), b AS (SELECT DISTINCT part_id FROM vals WHERE v BETWEEN 11 AND 12)
SELECT 8::BIGINT AS lo, 9::BIGINT AS hi, 11::BIGINT AS next_lo, 12::BIGINT AS next_hi, (SELECT count(*) FROM (FROM a UNION FROM b)) + 2 * (SELECT count(*) FROM (FROM b EXCEPT FROM a)) + 2 * (SELECT count(*) FROM (FROM a EXCEPT FROM b)) AS penalty""")
def example_merge(spark, sf_dir):
    """Joining two ranges of part keys charges each month the values of the other range, and both the hole between."""
    b = start(spark, sf_dir, "partkey")
    made = directory.literal(spark, [(8, 9), (11, 12)])
    return compaction.penalties(compaction.stats(made, b.massed, b.steps)).drop("range_id")


# Extensions


@add("semi_join_reduced", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_totalprice > 480000)")
def semi_join_reduced(spark, sf_dir):
    fact, built = stored(spark, sf_dir, "lineorder", None, 8, 128)
    keys = spark.read.parquet(f"{sf_dir}/orders.parquet").where("o_totalprice > 480000").select(F.col("o_orderkey").alias("v"))
    return extensions.semi_join_reduce(fact, "l_orderkey", keys, built).select("l_orderkey", "l_linenumber")


@add("unique_violations", "WITH batch AS (SELECT event_id * 7 % 3000 AS v FROM events UNION ALL SELECT 1000000 + event_id % 10 FROM events), b AS (SELECT v, count(*) AS in_batch FROM batch GROUP BY 1), t AS (SELECT o_orderkey AS v, count(*) AS n FROM orders GROUP BY 1) SELECT v, coalesce(n, 0) AS in_table, in_batch FROM b LEFT JOIN t USING (v) WHERE coalesce(n, 0) > 0 OR in_batch > 1")
def unique_violations(spark, sf_dir):
    table, built = stored(spark, sf_dir, "orderkey")
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    batch = events.select((F.col("event_id") * 7 % 3000).alias("v")).union(events.select((F.lit(1000000) + F.col("event_id") % 10).alias("v")))
    return extensions.unique_violations(table, "o_orderkey", batch, built)


@add("refreshed_signatures", _with(o.values("orderkey")) + " SELECT (SELECT count(*) FROM vals) AS pairs, CAST(0 AS BIGINT) AS uncovered, CAST(0 AS BIGINT) AS missing_bits")
def refreshed_signatures(spark, sf_dir):
    """An index of the first half of the keys, refreshed with the rest: every value is covered and its bit is set."""
    values = CASES["orderkey"].values(spark, sf_dir)
    half = gaps.universe_bounds(values)[1] // 2
    first = index.from_values(values.where(F.col("v") <= half), None, 4, 64)
    grown = first.refreshed(values.where(F.col("v") > half))
    from .plans.lookup import within

    held = within(values, grown.directory).select("part_id", "v", "range_id")
    bits = grown.signatures.select("part_id", F.posexplode("words").alias("i", "w"))
    on = held.withColumn("i", F.expr("(range_id - 1) div 32").cast("int")).join(bits, ["part_id", "i"], "left").withColumn("bit", F.expr("shiftright(coalesce(w, 0L), (range_id - 1) % 32) & 1"))
    uncovered = values.count() - held.count()
    return on.agg(F.count(F.lit(1)).alias("pairs"), F.lit(uncovered).cast("long").alias("uncovered"), F.count_if(F.col("bit") == 0).alias("missing_bits"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Count and sum over the orders of a key range, read from the partitions that the saved index keeps; the others' folders are not listed."""
    table, built = stored(spark, sf_dir, "orderkey")
    return scan.pruned(table, ("between", 300, 420), "o_orderkey", built).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


add("flagship", "SELECT o_orderstatus, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders WHERE o_orderkey BETWEEN 300 AND 420 GROUP BY 1")(flagship)
