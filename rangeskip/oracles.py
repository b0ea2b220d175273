"""DuckDB statements for the queries: each states a result from its definition, not by the engine's way to it."""

from __future__ import annotations

from .cases import CASES
from .workload import HIGH, LOW

WORD = 32


def values(case: str) -> str:
    c = CASES[case]
    return f"vals AS (SELECT DISTINCT {c.part_sql} AS part_id, {c.value_sql} AS v FROM {c.table} WHERE {c.value_sql} IS NOT NULL), dom AS (SELECT min(v) AS low, max(v) AS high, max(v) + 1 AS d FROM vals)"


LOGS = {
    "hot": ("d * 3 // 10 + (event_id * 37) % greatest(1, d // 10)", "{lo} + user_id % 20"),
    "uniform": ("(event_id * 7919) % d", "{lo} + user_id % 20"),
    "point": ("(event_id * 7919) % d", "{lo}"),
    "shift": ("(d * 3 // 10 + (event_id * 37) % greatest(1, d // 10) + d // 2) % d", "{lo} + user_id % 20"),
    "open": (f"CASE WHEN event_id % 2 = 0 THEN {LOW} ELSE (event_id * 7919) % d END", f"CASE WHEN event_id % 2 = 0 THEN (event_id * 7919) % d ELSE {HIGH} END"),
}


def log(kind: str, name: str = "log") -> str:
    if kind == "in":
        x = "(event_id * 7919) % d"
        return f"{name} AS (SELECT DISTINCT event_id AS pred_id, unnest([{x}, ({x} + d // 7) % d, ({x} + d // 3) % d]) AS lo FROM events, dom), {name}2 AS (SELECT pred_id, lo, lo AS hi FROM {name})"
    lo, hi = LOGS[kind]
    return f"{name} AS (SELECT event_id AS pred_id, {lo} AS lo, {hi.format(lo=f'({lo})')} AS hi FROM events, dom)"


def mass(kind: str | None, universe: str = "lattice") -> str:
    """c and f of each value; f counts from the lower end of the universe."""
    if universe == "observed":
        return "mass AS (SELECT v, 1 AS c, row_number() OVER (ORDER BY v) AS f FROM (SELECT DISTINCT v FROM vals))"
    if kind is None:
        return "mass AS (SELECT DISTINCT v, 1 AS c, v - low + 1 AS f FROM vals, dom)"
    src = "log2" if kind == "in" else "log"
    return f"clip AS (SELECT pred_id, greatest(lo, low) AS lo, least(hi, high) AS hi FROM {src}, dom WHERE lo <= high AND hi >= low), mass AS (SELECT v, CAST(count(*) FILTER (v BETWEEN lo AND hi) AS BIGINT) AS c, CAST(coalesce(sum(greatest(0, least(v, hi) - lo + 1)), 0) AS BIGINT) AS f FROM (SELECT DISTINCT v FROM vals) LEFT JOIN clip ON TRUE GROUP BY v)"


def base(case: str, kind: str | None = None) -> str:
    parts = [values(case)] + ([log(kind)] if kind else []) + [mass(kind, CASES[case].universe)]
    return ", ".join(parts)


POS = """pos AS (SELECT part_id, v, row_number() OVER w AS idx, lead(v) OVER w AS nv, coalesce(lead(f - c) OVER w - f, 0) AS cost
  FROM vals JOIN mass USING (v) WINDOW w AS (PARTITION BY part_id ORDER BY v))"""


def sub(k: int, exact: bool = False, chosen: str | None = None) -> str:
    cut = chosen or f"SELECT part_id, idx FROM (SELECT part_id, idx, row_number() OVER (PARTITION BY part_id ORDER BY cost DESC, idx) AS rk FROM pos WHERE nv IS NOT NULL {'' if exact else 'AND cost > 0'}) WHERE rk <= {k - 1}"
    return f"""{POS}, cutset AS ({cut}),
flagged AS (SELECT pos.*, CASE WHEN cutset.idx IS NULL THEN 0 ELSE 1 END AS cut FROM pos LEFT JOIN cutset USING (part_id, idx)),
grouped AS (SELECT *, 1 + coalesce(sum(cut) OVER (PARTITION BY part_id ORDER BY idx ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS sub_id FROM flagged),
sub AS (SELECT part_id, CAST(sub_id AS INTEGER) AS sub_id, min(v) AS lo, max(v) AS hi, count(*) AS n_values, CAST(sum(CASE WHEN cut = 0 THEN cost ELSE 0 END) AS BIGINT) AS cost FROM grouped GROUP BY 1, 2)"""


RAW = "raw AS (SELECT lo, hi, count(*) AS support FROM sub GROUP BY 1, 2)"
ELEMENTARY = """points AS (SELECT lo AS x FROM raw UNION SELECT hi + 1 FROM raw),
segments AS (SELECT x AS lo, lead(x) OVER (ORDER BY x) - 1 AS hi FROM points),
elementary AS (SELECT lo, hi FROM segments s WHERE hi IS NOT NULL AND EXISTS (SELECT 1 FROM raw r WHERE r.lo <= s.lo AND r.hi >= s.hi))"""
REMAINDER = ELEMENTARY + """,
owned AS (SELECT s.lo, s.hi, min(struct_pack(h := r.hi, l := r.lo)) AS owner FROM elementary s JOIN raw r ON r.lo <= s.lo AND r.hi >= s.hi GROUP BY 1, 2),
marked AS (SELECT *, CASE WHEN lag(owner) OVER (ORDER BY lo) = owner AND lag(hi) OVER (ORDER BY lo) = lo - 1 THEN 0 ELSE 1 END AS fresh FROM owned),
islands AS (SELECT *, sum(fresh) OVER (ORDER BY lo) AS island FROM marked),
remainder AS (SELECT min(lo) AS lo, max(hi) AS hi FROM islands GROUP BY island)"""


def directory(mode: str) -> str:
    return f"{REMAINDER if mode == 'remainder' else ELEMENTARY}, dir AS (SELECT CAST(row_number() OVER (ORDER BY lo) AS INTEGER) AS range_id, lo, hi FROM {mode})"


def equal_width(m: int) -> str:
    return f"size AS (SELECT least({m}, high - low + 1) AS n, low, high - low + 1 AS w FROM dom), dir AS (SELECT CAST(i + 1 AS INTEGER) AS range_id, low + (i * w) // n AS lo, low + ((i + 1) * w) // n - 1 AS hi FROM size, range({m}) t(i) WHERE i < n)"


ACTIVE = "active AS (SELECT DISTINCT part_id, range_id, lo, hi FROM vals JOIN dir ON v BETWEEN lo AND hi)"


def upto(x: str, kind: str | None) -> str:
    if kind is None:
        return f"(SELECT least({x}, high) - low + 1 FROM dom)"
    return f"(SELECT coalesce(sum(greatest(0, least({x}, c.hi) - c.lo + 1)), 0) FROM clip c)"


def cost_rows(kind: str | None, ranges: str = "dir") -> str:
    """Cost of each range from its definition: over active partitions, mass of the range less mass of the values held."""
    return f"""pops AS (SELECT lo, hi, {upto('r.hi', kind)} - {upto('r.lo - 1', kind)} AS pop FROM (SELECT DISTINCT lo, hi FROM {ranges}) r),
charged AS (SELECT r.lo, r.hi, part_id, any_value(pop) - sum(c) AS cost FROM pops r JOIN vals ON v BETWEEN lo AND hi JOIN mass USING (v) GROUP BY 1, 2, 3)"""


STATS = """idx AS (SELECT part_id, row_number() OVER (ORDER BY part_id) - 1 AS part FROM (SELECT DISTINCT part_id FROM vals)),
st AS (SELECT dir.lo, dir.hi, any_value({flo}) AS flo, any_value({fhi}) AS fhi, bit_or(CAST(1 AS BIGINT) << CAST(part AS INTEGER)) AS mask
  FROM dir JOIN vals ON v BETWEEN lo AND hi JOIN idx USING (part_id) GROUP BY 1, 2)"""


def stats(kind: str | None) -> str:
    return STATS.format(flo=upto("dir.lo - 1", kind), fhi=upto("dir.hi", kind))


PENALTY = "(nflo - fhi) * bit_count(mask | nmask) + (fhi - flo) * bit_count(nmask & ~mask) + (nfhi - nflo) * bit_count(mask & ~nmask)"


def merging(m: int) -> str:
    """Greedy merging, one merge a level; each level states the whole list."""
    return f"""r AS (
  SELECT 0 AS step, lo, hi, flo, fhi, mask, CAST(NULL AS BIGINT) AS m_lo, CAST(NULL AS BIGINT) AS m_hi, CAST(NULL AS BIGINT) AS m_nlo, CAST(NULL AS BIGINT) AS m_nhi, CAST(NULL AS HUGEINT) AS pen FROM st
  UNION ALL
  SELECT step + 1, lo, CASE WHEN lo = b.lo0 THEN nhi ELSE hi END, flo, CASE WHEN lo = b.lo0 THEN nfhi ELSE fhi END, CASE WHEN lo = b.lo0 THEN mask | nmask ELSE mask END, b.lo0, b.hi0, b.nlo0, b.nhi0, b.pen0
  FROM (
    SELECT *, first_value(struct_pack(lo0 := lo, hi0 := hi, nlo0 := nlo, nhi0 := nhi, pen0 := p)) OVER (ORDER BY p NULLS LAST, lo) AS b
    FROM (
      SELECT *, CASE WHEN nlo IS NULL THEN NULL ELSE CAST({PENALTY} AS HUGEINT) END AS p
      FROM (
        SELECT step, lo, hi, flo, fhi, mask, lag(lo) OVER w AS plo, lead(lo) OVER w AS nlo, lead(hi) OVER w AS nhi, lead(flo) OVER w AS nflo, lead(fhi) OVER w AS nfhi, lead(mask) OVER w AS nmask, count(*) OVER () AS n
        FROM r WINDOW w AS (ORDER BY lo)))
    WHERE n > {m})
  WHERE plo IS NULL OR plo <> b.lo0)"""


def words(pairs: str, key: str, m: int) -> str:
    n = -(-m // WORD)
    each = ", ".join(f"CAST(coalesce(bit_or(CASE WHEN (range_id - 1) // {WORD} = {i} THEN CAST(1 AS BIGINT) << ((range_id - 1) % {WORD}) END), 0) AS BIGINT)" for i in range(n))
    return f"SELECT {key}, [{each}] AS words FROM {pairs} GROUP BY {key}"


HITS = "hits AS (SELECT DISTINCT pred_id, part_id FROM vals JOIN {log} ON v BETWEEN lo AND hi)"


def every(log_name: str = "log") -> str:
    return f"every AS (SELECT part_id, pred_id FROM (SELECT DISTINCT part_id FROM vals), (SELECT DISTINCT pred_id FROM {log_name}))"


def kept(log_name: str = "log", name: str = "kept") -> str:
    """Pairs that share a range of ``dir``."""
    return f"{name} AS (SELECT DISTINCT pred_id, part_id FROM active a JOIN {log_name} l ON l.lo <= a.hi AND l.hi >= a.lo)"
