"""Operator queries: the Spark operators that users of the methods need around them, each on a step or a diagnostic of the methods."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import baselines, directory, gaps, index, layout, scan, signatures, workload
from .. import oracles as o
from ..cases import CASES, start
from ..functions import sql_surface
from ..plans.lookup import overlapping, within
from ..sources import skipping

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[f"op_{name}"] = f
        if sql:
            ORACLE[f"op_{name}"] = sql
        return f

    return keep


def read(spark, sf_dir, name):
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_MONTH = "strftime(o_orderdate, '%Y-%m')"
_VALS = "WITH " + o.values("orderkey")
_ZONES = "SELECT part_id, min(v) AS lo, max(v) AS hi FROM vals GROUP BY 1"


def orders(spark, sf_dir):
    return layout.with_partition(read(spark, sf_dir, "orders"), F.col("o_orderdate"), "month")


def zones(spark, sf_dir):
    return baselines.minmax(CASES["orderkey"].values(spark, sf_dir))


# Sources and sinks


@add("scan_prune_columns", "SELECT count(*) AS n, min(o_orderkey) AS lo, max(o_orderkey) AS hi FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01'")
def scan_prune_columns(spark, sf_dir):
    return read(spark, sf_dir, "orders").where("o_orderdate >= timestamp_ntz'1995-01-01'").agg(F.count(F.lit(1)).alias("n"), F.min("o_orderkey").alias("lo"), F.max("o_orderkey").alias("hi"))


def roundtrip(kind: str, spark, sf_dir):
    z = zones(spark, sf_dir)
    path = f"{scan.work_dir(spark)}/zones-{sf_dir.rstrip('/').split('/')[-1]}-{kind}"
    z.write.mode("overwrite").option("header", True).format(kind).save(path)
    return spark.read.schema(z.schema).option("header", True).format(kind).load(path)


for _kind in ("csv", "json", "orc", "parquet"):
    add(f"{_kind}_roundtrip", f"{_VALS} {_ZONES}")(partial(roundtrip, _kind))


@add("text_roundtrip", f"{_VALS} SELECT part_id || ' ' || min(v) AS line FROM vals GROUP BY part_id")
def text_roundtrip(spark, sf_dir):
    path = f"{scan.work_dir(spark)}/zones-{sf_dir.rstrip('/').split('/')[-1]}-text"
    zones(spark, sf_dir).select(F.concat_ws(" ", "part_id", "lo").alias("value")).write.mode("overwrite").text(path)
    return spark.read.text(path).select(F.col("value").alias("line"))


@add("partitioned_write_read", "SELECT year(o_orderdate) AS year, count(*) AS n FROM orders WHERE year(o_orderdate) IN (1995, 1996) GROUP BY 1")
def partitioned_write_read(spark, sf_dir):
    path = f"{scan.work_dir(spark)}/by-year-{sf_dir.rstrip('/').split('/')[-1]}"
    read(spark, sf_dir, "orders").withColumn("year", F.year("o_orderdate").cast("long")).repartition("year").sortWithinPartitions("o_orderkey").write.mode("overwrite").partitionBy("year").parquet(path)
    return spark.read.parquet(path).where("year in (1995, 1996)").groupBy(F.col("year").cast("long").alias("year")).agg(F.count(F.lit(1)).alias("n"))


@add("bucketed_join", "SELECT strftime(o_orderdate, '%Y') AS year, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def bucketed_join(spark, sf_dir):
    tag = "b" + "".join(c for c in sf_dir if c.isalnum())[-24:]
    for name, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        read(spark, sf_dir, name).write.mode("overwrite").bucketBy(4, key).sortBy(key).option("path", f"{scan.work_dir(spark)}/{tag}{name}").saveAsTable(f"{tag}{name}")
    return spark.table(f"{tag}orders").join(spark.table(f"{tag}lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.date_format("o_orderdate", "yyyy").alias("year")).agg(F.count(F.lit(1)).alias("n"))


@add("file_metadata")
def file_metadata(spark, sf_dir):
    return read(spark, sf_dir, "orders").groupBy(F.col("_metadata.file_name").alias("file")).agg(F.count(F.lit(1)).alias("n"))


@add("data_source", "SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS part_id FROM orders WHERE o_orderkey BETWEEN 100 AND 160")
def data_source(spark, sf_dir):
    """The Python source with pushed filters where the session allows them; Spark keeps the filter either way."""
    c = CASES["orderkey"]
    root = f"{scan.work_dir(spark)}/source-{sf_dir.rstrip('/').split('/')[-1]}"
    rows = orders(spark, sf_dir).select("o_orderkey", "part_id")
    layout.write(rows, f"{root}/table")
    index.build(rows, F.col("part_id"), c.value_column(), None, 8, 64).save(f"{root}/index")
    skipping.register(spark)
    table = spark.read.format("rangeskip").option("path", f"{root}/table").option("index", f"{root}/index").option("column", "o_orderkey").load()
    return table.where("o_orderkey BETWEEN 100 AND 160").select("o_orderkey", "part_id")


# Filters and projections

_FORMS = {
    "eq": "o_orderkey = 500",
    "ne": "o_orderkey <> 500",
    "lt": "o_orderkey < 500",
    "le": "o_orderkey <= 500",
    "gt": "o_orderkey > 500",
    "ge": "o_orderkey >= 500",
    "between": "o_orderkey BETWEEN 100 AND 500",
    "in_": "o_orderkey IN (1, 5, 9)",
    "not_": "NOT (o_orderkey < 100)",
    "or_": "o_orderkey < 100 OR o_orderkey > 900",
    "null_": "o_orderkey IS NULL",
}


@add("filter_forms", "SELECT " + ", ".join(f"count(*) FILTER ({p}) AS n_{k}" for k, p in _FORMS.items()) + ", count(*) FILTER (o_orderstatus IS NOT DISTINCT FROM 'F') AS n_safe FROM orders")
def filter_forms(spark, sf_dir):
    return read(spark, sf_dir, "orders").agg(*(F.count_if(F.expr(p)).alias(f"n_{k}") for k, p in _FORMS.items()), F.count_if(F.expr("o_orderstatus <=> 'F'")).alias("n_safe"))


@add("like_prefix", "SELECT p_brand, count(*) AS n FROM part WHERE p_name LIKE 'p%' GROUP BY 1")
def like_prefix(spark, sf_dir):
    return read(spark, sf_dir, "part").where(F.col("p_name").like("p%")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


@add("case_buckets", "SELECT CASE WHEN o_totalprice >= 400000 THEN 9 ELSE CAST(floor(o_totalprice / 50000) AS INTEGER) + 1 END AS bucket, count(*) AS n FROM orders GROUP BY 1")
def case_buckets(spark, sf_dir):
    bucket = F.width_bucket("o_totalprice", F.lit(0.0), F.lit(400000.0), F.lit(8)).cast("int")
    return read(spark, sf_dir, "orders").groupBy(bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


# Joins


@add("broadcast_join", "SELECT r_name, min(c_acctbal) AS lo, max(c_acctbal) AS hi FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def broadcast_join(spark, sf_dir):
    n, r = read(spark, sf_dir, "nation"), read(spark, sf_dir, "region")
    c = read(spark, sf_dir, "customer")
    return c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.min("c_acctbal").alias("lo"), F.max("c_acctbal").alias("hi"))


def hinted_join(hint: str, spark, sf_dir):
    li = read(spark, sf_dir, "lineitem").select("l_orderkey")
    return orders(spark, sf_dir).join(li.hint(hint), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("part_id").agg(F.count(F.lit(1)).alias("n"))


_JOINED = f"SELECT {_MONTH} AS part_id, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"
add("sort_merge_join", _JOINED)(partial(hinted_join, "merge"))
add("salted_join", _JOINED)(lambda spark, sf_dir: _salted(spark, sf_dir))


def _salted(spark, sf_dir, salts: int = 4):
    """The build side copied once per salt, the probe side dealt over salts: for a key too hot for one task."""
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber").withColumn("salt", F.pmod(F.xxhash64("l_linenumber"), F.lit(salts)))
    od = orders(spark, sf_dir).withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return od.join(li, (F.col("o_orderkey") == F.col("l_orderkey")) & (od["salt"] == li["salt"])).groupBy("part_id").agg(F.count(F.lit(1)).alias("n"))


@add("shuffle_hash_join", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def shuffle_hash_join(spark, sf_dir):
    p = read(spark, sf_dir, "part").hint("shuffle_hash")
    return read(spark, sf_dir, "lineitem").join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


_PRED = "WITH " + o.values("orderkey") + ", " + o.log("hot") + f", z AS ({_ZONES})"


@add("range_join", _PRED + " SELECT pred_id, part_id FROM log JOIN z ON log.lo <= z.hi AND log.hi >= z.lo")
def range_join(spark, sf_dir):
    b = start(spark, sf_dir, "orderkey", "hot")
    asked = b.log.select("pred_id", F.col("lo").alias("a"), F.col("hi").alias("b"))
    return overlapping(asked, zones(spark, sf_dir), "a", "b").select("pred_id", "part_id")


@add("theta_join", f"WITH h AS (SELECT {_MONTH} AS part_id, min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM orders GROUP BY 1) SELECT a.part_id AS outer_id, b.part_id AS inner_id FROM h a JOIN h b ON a.lo < b.lo AND b.hi < a.hi")
def theta_join(spark, sf_dir):
    h = orders(spark, sf_dir).groupBy("part_id").agg(F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi"))
    a, b = h.toDF("outer_id", "alo", "ahi"), h.toDF("inner_id", "blo", "bhi")
    return a.join(b, (F.col("alo") < F.col("blo")) & (F.col("bhi") < F.col("ahi"))).select("outer_id", "inner_id")


@add("asof_join", "SELECT p.event_id, (SELECT max(c.ts) FROM events c WHERE c.user_id = p.user_id AND c.event_type = 'click' AND c.ts < p.ts) AS click_ts FROM events p WHERE p.event_type = 'purchase'")
def asof_join(spark, sf_dir):
    """The latest earlier click in one pass over each user's events in time order."""
    e = read(spark, sf_dir, "events").where("event_type in ('click', 'purchase')")
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    seen = e.withColumn("click_ts", F.max(F.when(F.col("event_type") == "click", F.col("ts"))).over(w))
    return seen.where("event_type = 'purchase'").select("event_id", "click_ts")


@add("interval_join", "SELECT a.event_id AS view_id, b.event_id AS buy_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase'")
def interval_join(spark, sf_dir):
    e = read(spark, sf_dir, "events")
    a = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("ts").alias("a"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("buy_id"), "user_id", F.col("ts").alias("b"))
    return a.join(b, "user_id").where("b >= a AND b <= a + INTERVAL 1 HOUR").select("view_id", "buy_id")


_OUT = "WITH " + o.base("eventvalue", "hot") + ", k AS (SELECT pred_id, part_id FROM (SELECT part_id, min(v) AS a, max(v) AS b FROM vals GROUP BY 1) JOIN log ON lo <= b AND hi >= a), h AS (SELECT DISTINCT pred_id, part_id FROM vals JOIN log ON v BETWEEN lo AND hi)"


def outer_join(how: str, spark, sf_dir):
    b = start(spark, sf_dir, "eventvalue", "hot")
    k = baselines.minmax_prune(baselines.minmax(b.values), b.log).where("keep").select("pred_id", "part_id", F.lit(True).alias("kept"))
    h = baselines.exact_hits(b.values, b.log).withColumn("hit", F.lit(True))
    return k.join(h, ["pred_id", "part_id"], how).groupBy(F.coalesce("kept", F.lit(False)).alias("kept"), F.coalesce("hit", F.lit(False)).alias("hit")).agg(F.count(F.lit(1)).alias("n"))


for _how in ("left", "right", "full"):
    add(f"{_how}_join", _OUT + f" SELECT k.pred_id IS NOT NULL AS kept, h.pred_id IS NOT NULL AS hit, count(*) AS n FROM k {_how} JOIN h ON k.pred_id = h.pred_id AND k.part_id = h.part_id GROUP BY 1, 2")(partial(outer_join, _how))


def existence(how: str, spark, sf_dir):
    b = start(spark, sf_dir, "orderkey", "point")
    hit = within(b.values, b.log.select("lo", "hi").distinct()).select("part_id").distinct()
    return b.values.select("part_id").distinct().join(hit, "part_id", how)


_POINT = "WITH " + o.values("orderkey") + ", " + o.log("point") + " SELECT DISTINCT part_id FROM vals p WHERE {} (SELECT 1 FROM vals q JOIN log ON q.v BETWEEN lo AND hi WHERE q.part_id = p.part_id)"
add("semi_join", _POINT.format("EXISTS"))(partial(existence, "left_semi"))
add("anti_join", _POINT.format("NOT EXISTS"))(partial(existence, "left_anti"))


@add("cross_join", "WITH " + o.values("orderkey") + ", " + o.log("hot") + " SELECT count(*) AS n FROM (SELECT DISTINCT part_id FROM vals), log")
def cross_join(spark, sf_dir):
    b = start(spark, sf_dir, "orderkey", "hot")
    return b.values.select("part_id").distinct().crossJoin(F.broadcast(b.log.select("pred_id"))).agg(F.count(F.lit(1)).alias("n"))


@add("self_join", "WITH " + o.values("partkey") + ", m AS (SELECT part_id, row_number() OVER (ORDER BY part_id) AS i FROM (SELECT DISTINCT part_id FROM vals)), x AS (SELECT i, v FROM vals JOIN m USING (part_id)) SELECT a.i AS i, count(*) AS shared FROM x a JOIN x b ON a.v = b.v AND b.i = a.i + 1 GROUP BY 1")
def self_join(spark, sf_dir):
    values = CASES["partkey"].values(spark, sf_dir)
    m = values.select("part_id").distinct().withColumn("i", F.row_number().over(Window.orderBy("part_id")).cast("long"))
    x = values.join(F.broadcast(m), "part_id").select("i", "v")
    return x.join(x.select((F.col("i") - 1).alias("i"), "v"), ["i", "v"]).groupBy("i").agg(F.count(F.lit(1)).alias("shared"))


# Aggregation


@add("group_agg", f"SELECT {_MONTH} AS part_id, count(*) AS n, count(DISTINCT o_orderkey) AS n_values, min(o_orderkey) AS lo, max(o_orderkey) AS hi FROM orders GROUP BY 1")
def group_agg(spark, sf_dir):
    return orders(spark, sf_dir).groupBy("part_id").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("o_orderkey").alias("n_values"), F.min("o_orderkey").alias("lo"), F.max("o_orderkey").alias("hi"))


@add("distinct_agg", "SELECT count(DISTINCT l_partkey) AS a, count(DISTINCT l_suppkey) AS b, count(DISTINCT l_partkey % 10) AS c FROM lineitem")
def distinct_agg(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").agg(F.count_distinct("l_partkey").alias("a"), F.count_distinct("l_suppkey").alias("b"), F.count_distinct(F.col("l_partkey") % 10).alias("c"))


@add("sort_agg", f"SELECT part_id, string_agg(k, ',' ORDER BY k) AS first_keys FROM (SELECT {_MONTH} AS part_id, o_orderkey AS k, row_number() OVER (PARTITION BY {_MONTH} ORDER BY o_orderkey) AS r FROM orders) WHERE r <= 5 GROUP BY 1")
def sort_agg(spark, sf_dir):
    w = Window.partitionBy("part_id").orderBy("o_orderkey")
    five = orders(spark, sf_dir).withColumn("r", F.row_number().over(w)).where("r <= 5")
    return five.groupBy("part_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list("o_orderkey")), lambda x: x.cast("string")), ",").alias("first_keys"))


_GROUPS = "SELECT year(o_orderdate) AS year, o_orderstatus AS status, count(DISTINCT o_custkey) AS n FROM orders GROUP BY {} (year(o_orderdate), o_orderstatus)"


def levels(how: str, spark, sf_dir):
    x = read(spark, sf_dir, "orders").select(F.year("o_orderdate").cast("long").alias("year"), F.col("o_orderstatus").alias("status"), "o_custkey")
    return getattr(x, how)("year", "status").agg(F.count_distinct("o_custkey").alias("n"))


add("rollup", _GROUPS.format("ROLLUP"))(partial(levels, "rollup"))
add("cube", _GROUPS.format("CUBE"))(partial(levels, "cube"))


@add("grouping_sets", "SELECT year(o_orderdate) AS year, o_orderpriority AS priority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((year(o_orderdate)), (o_orderpriority), ())")
def grouping_sets(spark, sf_dir):
    x = read(spark, sf_dir, "orders").select(F.year("o_orderdate").cast("long").alias("year"), F.col("o_orderpriority").alias("priority"))
    return x.groupingSets([["year"], ["priority"], []], "year", "priority").agg(F.count(F.lit(1)).alias("n"))


@add("pivot", "WITH " + o.values("orderkey") + ", " + o.equal_width(8) + ", " + o.ACTIVE + " SELECT part_id, " + ", ".join(f"max(CASE WHEN range_id = {i} THEN 1 END) AS r{i}" for i in range(1, 9)) + " FROM active GROUP BY 1")
def pivot(spark, sf_dir):
    values = CASES["orderkey"].values(spark, sf_dir)
    held = signatures.pairs(values, directory.equal_width(values, 8))
    return held.groupBy("part_id").pivot("range_id", list(range(1, 9))).agg(F.max(F.lit(1))).toDF("part_id", *(f"r{i}" for i in range(1, 9)))


@add("unpivot", _VALS + " SELECT part_id, 'lo' AS which, min(v) AS v FROM vals GROUP BY 1 UNION ALL SELECT part_id, 'hi', max(v) FROM vals GROUP BY 1")
def unpivot(spark, sf_dir):
    return zones(spark, sf_dir).unpivot("part_id", ["lo", "hi"], "which", "v")


@add("filtered_agg", "WITH " + o.values("orderkey") + ", " + o.equal_width(8) + ", " + o.ACTIVE + " SELECT range_id, count(DISTINCT part_id) AS n_set, (SELECT count(DISTINCT part_id) FROM vals) - count(DISTINCT part_id) AS n_unset FROM active GROUP BY 1")
def filtered_agg(spark, sf_dir):
    values = CASES["orderkey"].values(spark, sf_dir)
    made = directory.equal_width(values, 8)
    sig = signatures.partitions(values, made, 8).select("part_id", F.explode(F.sequence(F.lit(1), F.lit(8))).alias("range_id"), F.col("words")[0].alias("w"))
    on = F.expr("(shiftright(w, range_id - 1) & 1) = 1")
    return sig.groupBy("range_id").agg(F.count_if(on).alias("n_set"), F.count_if(~on).alias("n_unset"))


@add("bitwise_agg", "SELECT o_orderpriority AS priority, bit_or(CAST(1 AS BIGINT) << CAST(month(o_orderdate) - 1 AS INTEGER)) AS any_month, bit_and(CAST(1 AS BIGINT) << CAST(month(o_orderdate) - 1 AS INTEGER)) AS all_months, bit_xor(CAST(1 AS BIGINT) << CAST(month(o_orderdate) - 1 AS INTEGER)) AS odd_months FROM orders GROUP BY 1")
def bitwise_agg(spark, sf_dir):
    bit = F.expr("shiftleft(1L, month(o_orderdate) - 1)")
    return read(spark, sf_dir, "orders").groupBy(F.col("o_orderpriority").alias("priority")).agg(F.bit_or(bit).alias("any_month"), F.bit_and(bit).alias("all_months"), F.bit_xor(bit).alias("odd_months"))


@add("approx_distinct", f"SELECT DISTINCT {_MONTH} AS part_id, TRUE AS close FROM orders")
def approx_distinct(spark, sf_dir):
    exact, near = F.count_distinct("o_orderkey"), F.approx_count_distinct("o_orderkey", 0.02)
    return orders(spark, sf_dir).groupBy("part_id").agg((F.abs(near - exact) <= 0.1 * exact + 1).alias("close"))


@add("approx_percentile", "SELECT TRUE AS close")
def approx_percentile(spark, sf_dir):
    return read(spark, sf_dir, "orders").agg((F.abs(F.percentile_approx("o_orderkey", 0.5, 10000) - F.percentile("o_orderkey", 0.5)) <= 0.01 * F.max("o_orderkey")).alias("close"))


@add("bitmap_agg", "WITH " + o.values("partkey") + " SELECT part_id, count(*) AS n FROM vals GROUP BY 1")
def bitmap_agg(spark, sf_dir):
    """Exact distinct counts by bitmaps of 32,768 bits per bucket."""
    values = CASES["partkey"].values(spark, sf_dir)
    per = values.groupBy("part_id", F.bitmap_bucket_number("v").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("v")).alias("bits"))
    return per.groupBy("part_id").agg(F.sum(F.bitmap_count("bits")).alias("n"))


@add("min_by", f"SELECT {_MONTH} AS part_id, arg_min(o_orderkey, struct_pack(a := o_totalprice, b := o_orderkey)) AS cheapest, arg_max(o_orderkey, struct_pack(a := o_totalprice, b := o_orderkey)) AS dearest FROM orders GROUP BY 1")
def min_by(spark, sf_dir):
    key = F.struct("o_totalprice", "o_orderkey")
    return orders(spark, sf_dir).groupBy("part_id").agg(F.min_by("o_orderkey", key).alias("cheapest"), F.max_by("o_orderkey", key).alias("dearest"))


# Windows, sorts, sets

_HOLES = "WITH " + o.base("orderkey") + ", " + o.POS + ", g AS (SELECT part_id, idx, cost FROM pos WHERE nv - v > 1)"


def holes(spark, sf_dir):
    return gaps.gap_costs(start(spark, sf_dir, "orderkey").massed)


@add("window_rank", _HOLES + " SELECT part_id, CAST(idx AS INTEGER) AS idx, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER c AS INTEGER) AS rk, CAST(dense_rank() OVER c AS INTEGER) AS dr, CAST(ntile(4) OVER w AS INTEGER) AS nt, round(percent_rank() OVER c, 6) AS pr FROM g WINDOW w AS (PARTITION BY part_id ORDER BY cost DESC, idx), c AS (PARTITION BY part_id ORDER BY cost DESC)")
def window_rank(spark, sf_dir):
    w, c = Window.partitionBy("part_id").orderBy(F.desc("cost"), "idx"), Window.partitionBy("part_id").orderBy(F.desc("cost"))
    return holes(spark, sf_dir).select("part_id", "idx", F.row_number().over(w).alias("rn"), F.rank().over(c).alias("rk"), F.dense_rank().over(c).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(c), 6).alias("pr"))


@add("window_lead_lag", _VALS + " SELECT part_id, v, lag(v) OVER w AS before, lead(v) OVER w AS after FROM vals WINDOW w AS (PARTITION BY part_id ORDER BY v)")
def window_lead_lag(spark, sf_dir):
    w = Window.partitionBy("part_id").orderBy("v")
    return CASES["orderkey"].values(spark, sf_dir).select("part_id", "v", F.lag("v").over(w).alias("before"), F.lead("v").over(w).alias("after"))


_TOTALS = f"WITH t AS (SELECT {_MONTH} AS part_id, count(*) AS n FROM orders GROUP BY 1)"


def monthly(spark, sf_dir):
    return orders(spark, sf_dir).groupBy("part_id").agg(F.count(F.lit(1)).alias("n"))


@add("window_running", _TOTALS + " SELECT part_id, CAST(sum(n) OVER (ORDER BY part_id) AS BIGINT) AS total FROM t")
def window_running(spark, sf_dir):
    return monthly(spark, sf_dir).select("part_id", F.sum("n").over(Window.orderBy("part_id").rowsBetween(Window.unboundedPreceding, 0)).alias("total"))


@add("window_sliding", _TOTALS + " SELECT part_id, CAST(sum(n) OVER (ORDER BY part_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS total FROM t")
def window_sliding(spark, sf_dir):
    return monthly(spark, sf_dir).select("part_id", F.sum("n").over(Window.orderBy("part_id").rowsBetween(-2, 0)).alias("total"))


@add("window_range", "WITH t AS (SELECT CAST(o_orderdate AS DATE) AS day, count(*) AS n FROM orders GROUP BY 1) SELECT day, CAST(sum(n) OVER (ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM t")
def window_range(spark, sf_dir):
    t = read(spark, sf_dir, "orders").groupBy(F.to_date("o_orderdate").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    return t.select("day", F.sum("n").over(Window.orderBy(F.unix_date("day")).rangeBetween(-6, 0)).alias("week"))


@add("window_first_last", _VALS + " SELECT DISTINCT part_id, first_value(v) OVER w AS a, nth_value(v, 2) OVER w AS b, last_value(v) OVER w AS z FROM vals WINDOW w AS (PARTITION BY part_id ORDER BY v ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def window_first_last(spark, sf_dir):
    w = Window.partitionBy("part_id").orderBy("v").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return CASES["orderkey"].values(spark, sf_dir).select("part_id", F.first("v").over(w).alias("a"), F.nth_value("v", 2).over(w).alias("b"), F.last("v").over(w).alias("z")).distinct()


_TOP = _HOLES + " SELECT part_id, CAST(idx AS INTEGER) AS idx, cost FROM g"


@add("topk", _TOP + " ORDER BY cost DESC, part_id, idx LIMIT 10")
def topk(spark, sf_dir):
    return holes(spark, sf_dir).select("part_id", "idx", "cost").orderBy(F.desc("cost"), "part_id", "idx").limit(10)


@add("offset", _TOP + " ORDER BY cost DESC, part_id, idx LIMIT 10 OFFSET 10")
def offset(spark, sf_dir):
    return holes(spark, sf_dir).select("part_id", "idx", "cost").orderBy(F.desc("cost"), "part_id", "idx").offset(10).limit(10)


@add("topk_per_group", _TOP + " QUALIFY row_number() OVER (PARTITION BY part_id ORDER BY cost DESC, idx) <= 3")
def topk_per_group(spark, sf_dir):
    w = Window.partitionBy("part_id").orderBy(F.desc("cost"), "idx")
    return holes(spark, sf_dir).withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("part_id", "idx", "cost")


@add("sort_multi", "SELECT row_number() OVER (ORDER BY e.ts DESC NULLS LAST, event_id) AS place, event_id FROM events e")
def sort_multi(spark, sf_dir):
    e = read(spark, sf_dir, "events").orderBy(F.col("ts").desc_nulls_last(), "event_id").select("event_id")
    return e.withColumn("place", F.row_number().over(Window.orderBy(F.monotonically_increasing_id())).cast("long"))


_SETS = _VALS + f", z AS ({_ZONES}), a AS (SELECT part_id FROM z WHERE lo <= 300), b AS (SELECT part_id FROM z WHERE hi >= 1400)"


def sets(how: str, spark, sf_dir):
    z = zones(spark, sf_dir)
    return getattr(z.where("lo <= 300").select("part_id"), how)(z.where("hi >= 1400").select("part_id"))


add("union", _SETS + " SELECT part_id FROM a UNION ALL SELECT part_id FROM b")(partial(sets, "union"))
add("intersect", _SETS + " SELECT part_id FROM a INTERSECT SELECT part_id FROM b")(partial(sets, "intersect"))
add("except", _SETS + " SELECT part_id FROM a EXCEPT SELECT part_id FROM b")(partial(sets, "subtract"))
add("except_all", _SETS + " SELECT part_id FROM a EXCEPT ALL SELECT part_id FROM b")(partial(sets, "exceptAll"))


# Scalar functions and nested types


@add("string_funcs", "SELECT o_orderkey, md5(CAST(o_orderkey AS VARCHAR)) AS h, substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 4) AS p, lpad(bin(o_orderkey), 24, '0') AS bits, reverse(o_orderpriority) AS r, regexp_extract(o_orderpriority, '^([0-9])', 1) AS d FROM orders")
def string_funcs(spark, sf_dir):
    k = F.col("o_orderkey")
    return read(spark, sf_dir, "orders").select("o_orderkey", F.md5(k.cast("string")).alias("h"), F.substring(F.md5(k.cast("string")), 1, 4).alias("p"), F.lpad(F.conv(k.cast("string"), 10, 2), 24, "0").alias("bits"), F.reverse("o_orderpriority").alias("r"), F.regexp_extract("o_orderpriority", "^([0-9])", 1).alias("d"))


@add("date_funcs", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(o_orderdate + INTERVAL 1 MONTH AS DATE) AS later, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, year(o_orderdate) AS y FROM orders")
def date_funcs(spark, sf_dir):
    d = F.to_date("o_orderdate")
    return read(spark, sf_dir, "orders").select("o_orderkey", F.trunc(d, "month").alias("m"), F.add_months(d, 1).alias("later"), F.datediff(d, F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.year(d).cast("long").alias("y"))


@add("math_funcs", "SELECT o_orderkey, bit_count(o_orderkey) AS ones, o_orderkey >> 3 AS sr, (o_orderkey % 1000) << 4 AS sl, o_orderkey & 255 AS low, xor(o_orderkey, 170) AS x, CAST(floor(o_totalprice) AS BIGINT) AS f, CAST(ceil(o_totalprice) AS BIGINT) AS c, greatest(o_orderkey, 700) AS g FROM orders")
def math_funcs(spark, sf_dir):
    k = F.col("o_orderkey")
    return read(spark, sf_dir, "orders").select("o_orderkey", F.bit_count(k).alias("ones"), F.shiftright(k, 3).alias("sr"), F.shiftleft(F.pmod(k, F.lit(1000)), 4).alias("sl"), k.bitwiseAND(255).alias("low"), k.bitwiseXOR(170).alias("x"), F.floor("o_totalprice").alias("f"), F.ceil("o_totalprice").alias("c"), F.greatest(k, F.lit(700).cast("long")).alias("g"))


@add("array_funcs", _VALS + ", n AS (SELECT part_id, list(v ORDER BY v) AS a FROM vals GROUP BY 1) SELECT part_id, a[1:3] AS first3, list_sum(a) AS total, len(list_filter(a, lambda x: x % 2 = 0)) AS evens, list_contains(a, 5) AS has5 FROM n")
def array_funcs(spark, sf_dir):
    n = CASES["orderkey"].values(spark, sf_dir).groupBy("part_id").agg(F.array_sort(F.collect_list("v")).alias("a"))
    return n.select("part_id", F.slice("a", 1, 3).alias("first3"), F.aggregate("a", F.lit(0).cast("long"), lambda x, y: x + y).alias("total"), F.size(F.filter("a", lambda x: x % 2 == 0)).cast("long").alias("evens"), F.array_contains("a", F.lit(5).cast("long")).alias("has5"))


@add("word_and", _VALS + ", w AS (SELECT part_id, bit_or(CAST(1 AS BIGINT) << CAST(v % 32 AS INTEGER)) AS a, bit_or(CAST(1 AS BIGINT) << CAST(v % 31 AS INTEGER)) AS b FROM vals GROUP BY 1) SELECT part_id, [a & 65535, b & 255] AS anded FROM w")
def word_and(spark, sf_dir):
    w = CASES["orderkey"].values(spark, sf_dir).groupBy("part_id").agg(F.array(F.bit_or(F.expr("shiftleft(1L, cast(v % 32 as int))")), F.bit_or(F.expr("shiftleft(1L, cast(v % 31 as int))"))).alias("a"))
    return w.select("part_id", F.zip_with("a", F.array(F.lit(65535).cast("long"), F.lit(255).cast("long")), lambda x, y: x.bitwiseAND(y)).alias("anded"))


@add("map_funcs", "SELECT year(o_orderdate) AS year, count(*) FILTER (o_orderstatus = 'F') AS n_f, count(*) FILTER (o_orderstatus = 'O') AS n_o FROM orders GROUP BY 1")
def map_funcs(spark, sf_dir):
    per = read(spark, sf_dir, "orders").groupBy(F.year("o_orderdate").cast("long").alias("year"), "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    m = per.groupBy("year").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    return m.select("year", F.coalesce(F.try_element_at("m", F.lit("F")), F.lit(0)).cast("long").alias("n_f"), F.coalesce(F.try_element_at("m", F.lit("O")), F.lit(0)).cast("long").alias("n_o"))


@add("json_funcs", "SELECT strftime(ts, '%Y-%m-%d') AS part_id, min(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS lo, max(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS hi FROM events GROUP BY 1")
def json_funcs(spark, sf_dir):
    k = F.from_json("props", "k bigint")["k"]
    return read(spark, sf_dir, "events").groupBy(layout.part_of(F.col("ts"), "day").alias("part_id")).agg(F.min(k).alias("lo"), F.max(k).alias("hi"))


@add("explode", "WITH " + o.values("orderkey") + ", " + o.log("in") + " SELECT pred_id, lo AS v FROM log2")
def explode(spark, sf_dir):
    b = start(spark, sf_dir, "orderkey", "in")
    points = b.log.groupBy("pred_id").agg(F.collect_set("lo").alias("vs"))
    return points.select("pred_id", F.explode("vs").alias("v"))


_LOOK = "WITH " + o.values("orderkey") + ", " + o.equal_width(16) + " SELECT range_id, count(*) AS n FROM vals JOIN dir ON v BETWEEN lo AND hi GROUP BY 1"


@add("udf_scalar", _LOOK)
def udf_scalar(spark, sf_dir):
    """Range lookup as an Arrow function by binary search: the twin of the bin join."""
    import numpy as np

    values = CASES["orderkey"].values(spark, sf_dir)
    starts = np.array([r["lo"] for r in directory.equal_width(values, 16).orderBy("lo").collect()])

    @F.arrow_udf("int")
    def look(v: pa.Array) -> pa.Array:
        return pa.array(np.searchsorted(starts, v.to_numpy(), "right").astype(np.int32))

    return values.select(look("v").alias("range_id")).groupBy("range_id").agg(F.count(F.lit(1)).alias("n"))


@add("lookup_join", _LOOK)
def lookup_join(spark, sf_dir):
    values = CASES["orderkey"].values(spark, sf_dir)
    return within(values, directory.equal_width(values, 16)).groupBy("range_id").agg(F.count(F.lit(1)).alias("n"))


@add("udaf", _VALS + " SELECT part_id, bit_or(CAST(1 AS BIGINT) << CAST(v % 32 AS INTEGER)) AS bits FROM vals GROUP BY 1")
def udaf(spark, sf_dir):
    @F.pandas_udf("bigint")
    def bits(v: pd.Series) -> int:
        out = 0
        for x in v:
            out |= 1 << (int(x) % 32)
        return out

    return CASES["orderkey"].values(spark, sf_dir).groupBy("part_id").agg(bits("v").alias("bits"))


@add("udtf", "SELECT o_orderkey FROM orders WHERE o_orderkey BETWEEN 10 AND 20")
def udtf(spark, sf_dir):
    rows = orders(spark, sf_dir)
    sql_surface.register(spark, index.build(rows, F.col("part_id"), F.col("o_orderkey"), None, 8, 64))
    rows.createOrReplaceTempView("partitioned_orders")
    return spark.sql("SELECT o_orderkey FROM partitioned_orders WHERE part_id IN (SELECT part_id FROM prune_partitions(10, 20)) AND o_orderkey BETWEEN 10 AND 20")


@add("decimal", f"SELECT {_MONTH} AS part_id, CAST(min(CAST(o_totalprice AS DECIMAL(12, 2)) * 100) AS BIGINT) AS lo, CAST(max(CAST(o_totalprice AS DECIMAL(12, 2)) * 100) AS BIGINT) AS hi FROM orders GROUP BY 1")
def decimal(spark, sf_dir):
    from ..ordinals import encode

    cents = encode(F.col("o_totalprice").cast("decimal(12,2)"), "decimal", scale=2)
    return orders(spark, sf_dir).groupBy("part_id").agg(F.min(cents).alias("lo"), F.max(cents).alias("hi"))


@add("interval_type", "SELECT strftime(ts, '%Y-%m-%d') AS part_id, date_diff('microsecond', min(ts), max(ts)) AS span FROM events GROUP BY 1")
def interval_type(spark, sf_dir):
    from ..ordinals import encode

    days = read(spark, sf_dir, "events").groupBy(layout.part_of(F.col("ts"), "day").alias("part_id")).agg((F.max("ts") - F.min("ts")).alias("span"))
    return days.select("part_id", encode(F.col("span"), "interval").alias("span"))


# Subqueries


def sql_query(text: str, spark, sf_dir):
    for name in ("orders", "customer", "nation", "lineitem"):
        read(spark, sf_dir, name).createOrReplaceTempView(f"t_{name}")
    return spark.sql(text)


def both(name: str, text: str, duck: str | None = None) -> None:
    add(name, duck or text.replace("t_orders", "orders").replace("t_customer", "customer").replace("t_nation", "nation").replace("t_lineitem", "lineitem"))(partial(sql_query, text))


both("subquery_scalar", "SELECT o_orderstatus, count(*) AS n FROM t_orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM t_orders) GROUP BY o_orderstatus")
both("exists", "SELECT n_name FROM t_nation n WHERE EXISTS (SELECT 1 FROM t_customer c WHERE c.c_nationkey = n.n_nationkey AND c.c_acctbal < -900)")
both("lateral", "SELECT n.n_name, x.c_custkey FROM t_nation n, LATERAL (SELECT c_custkey FROM t_customer c WHERE c.c_nationkey = n.n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) x")
both("cte", "WITH big AS (SELECT l_orderkey, sum(l_quantity) AS q FROM t_lineitem GROUP BY l_orderkey) SELECT count(*) AS n, max(q) AS most FROM big WHERE q > 100")


# Breadth tables


def density(table: str, part: str, value: str, spark, sf_dir):
    return read(spark, sf_dir, table).groupBy(F.col(part).cast("string").alias("part_id")).agg(F.count_distinct(value).alias("n_values"), F.min(value).alias("lo"), F.max(value).alias("hi"))


for _name, _table, _part, _value in (
    ("docs_density", "documents", "source", "n_chars"),
    ("embeddings_density", "embeddings", "label", "vec_id"),
    ("labels_prune", "labels", "quality", "doc_id"),
    ("conversations_turns", "conversations", "role", "turn"),
    ("supplier_density", "supplier", "s_nationkey", "s_suppkey"),
):
    add(_name, f"SELECT CAST({_part} AS VARCHAR) AS part_id, count(DISTINCT {_value}) AS n_values, min({_value}) AS lo, max({_value}) AS hi FROM {_table} GROUP BY 1")(partial(density, _table, _part, _value))


@add("pages_prefix", "SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, count(*) AS n, min(page_id) AS lo, max(page_id) AS hi FROM pages GROUP BY 1")
def pages_prefix(spark, sf_dir):
    return read(spark, sf_dir, "pages").groupBy(F.regexp_extract("url", "://([^/?#]*)", 1).alias("host")).agg(F.count(F.lit(1)).alias("n"), F.min("page_id").alias("lo"), F.max("page_id").alias("hi"))


@add("predicate_algebra", "SELECT count(*) FILTER (NOT (o_orderkey BETWEEN 100 AND 500 OR o_orderkey = 700) AND o_orderkey <> 3) AS n FROM orders")
def predicate_algebra(spark, sf_dir):
    """A predicate's interval set, counted by range lookup; the oracle counts by the predicate itself."""
    pred = workload.parse(spark, "NOT (o_orderkey BETWEEN 100 AND 500 OR o_orderkey = 700) AND o_orderkey <> 3", "o_orderkey")
    rows = read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("v"))
    low, high = gaps.universe_bounds(rows)
    own = [(max(a, low), min(b, high)) for a, b in workload.intervals(pred) if a <= high and b >= low]
    return within(rows, spark.createDataFrame(own, "lo long, hi long")).agg(F.count(F.lit(1)).alias("n"))
