"""Queries of the relational operators, sources, sinks and functions around the methods."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import sqlfuncs
from ..operators import dedup, relops
from ..sources import sinks, synthetic, tables
from .oracles import CHAIN, TEXT, sql
from .registry import Registry

reg = Registry()
T = tables.load


def q(name: str, oracle: str | None, f) -> None:
    f.__name__ = name
    reg.add(oracle)(f)


# ---------------------------------------------------------------- projections, filters, samples

q("q_project_requests", "SELECT event_id, user_id AS vm_id, event_type = 'error' AS failed, round(value * 2, 4) AS doubled FROM events",
  lambda s, d: T(s, d, "events").select("event_id", F.col("user_id").alias("vm_id"), (F.col("event_type") == "error").alias("failed"), F.round(F.col("value") * 2, 4).alias("doubled")))
q("q_filter_dirty", "SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_returnflag IN ('R', 'A') AND l_quantity BETWEEN 10 AND 12 AND l_shipdate >= TIMESTAMP '1998-01-01'",
  lambda s, d: T(s, d, "lineitem").filter(F.col("l_returnflag").isin("R", "A") & F.col("l_quantity").between(10, 12) & (F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp_ntz"))).select("l_orderkey", "l_linenumber", "l_partkey"))
q("q_filter_nulls", "SELECT l.quality IS NOT DISTINCT FROM 1 AS is_one, coalesce(l.quality, -1) AS quality, count(*) AS n FROM documents d LEFT JOIN labels l USING (doc_id) WHERE d.text LIKE '%the%' OR l.quality IS NULL GROUP BY 1, 2",
  lambda s, d: T(s, d, "documents").join(T(s, d, "labels"), "doc_id", "left").filter(F.col("text").like("%the%") | F.col("quality").isNull()).groupBy(F.col("quality").eqNullSafe(1).alias("is_one"), F.coalesce("quality", F.lit(-1)).alias("quality")).agg(F.count("*").alias("n")))
q("q_hash_sample", "SELECT c_custkey, c_mktsegment FROM customer WHERE ('0x' || substr(sha1(CAST(c_custkey AS VARCHAR)), 1, 8))::BIGINT < 429496729",
  lambda s, d: relops.hash_sample(T(s, d, "customer"), F.col("c_custkey"), 0.1).select("c_custkey", "c_mktsegment"))

# ---------------------------------------------------------------- joins

_RACK = "SELECT r_name AS rack, count(*) AS vms, round(sum(c_acctbal), 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1"


def _rack(s, d, hint=None):
    n = T(s, d, "nation")
    n = n.hint(hint) if hint else F.broadcast(n)
    c = T(s, d, "customer").join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(T(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.groupBy(F.col("r_name").alias("rack")).agg(F.count("*").alias("vms"), F.round(F.sum("c_acctbal"), 2).alias("balance"))


q("q_join_broadcast", _RACK, lambda s, d: _rack(s, d))
q("q_join_shuffle_hash", _RACK, lambda s, d: _rack(s, d, "shuffle_hash"))
q("q_join_sort_merge", _RACK, lambda s, d: _rack(s, d, "merge"))
q("q_semi_popular", sql(TEXT, "SELECT vm_id, count(*) AS chunks FROM chunks WHERE fp IN (SELECT fp FROM popular) GROUP BY 1"),
  lambda s, d: tables.text_chunks(s, d).join(dedup.select_top(dedup.popularity(tables.text_chunks(s, d)), 0.02, "vms"), "fp", "left_semi").groupBy("vm_id").agg(F.count("*").alias("chunks")))
q("q_anti_unreferenced", "SELECT p_partkey, p_brand FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45)",
  lambda s, d: T(s, d, "part").join(T(s, d, "lineitem").filter("l_quantity > 45").select("l_partkey").distinct(), F.col("p_partkey") == F.col("l_partkey"), "left_anti").select("p_partkey", "p_brand"))


def _view(s, d, *names):
    for n in names:
        T(s, d, n).createOrReplaceTempView(f"v_{n}")
    return s


q("q_not_in", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'P')",
  lambda s, d: _view(s, d, "customer", "orders").sql("SELECT c_custkey FROM v_customer WHERE c_custkey NOT IN (SELECT o_custkey FROM v_orders WHERE o_orderstatus = 'P')"))
q("q_exists_live", "SELECT o_orderpriority, count(*) AS n FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_returnflag = 'R') GROUP BY 1",
  lambda s, d: _view(s, d, "orders", "lineitem").sql("SELECT o_orderpriority, count(*) AS n FROM v_orders o WHERE EXISTS (SELECT 1 FROM v_lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_returnflag = 'R') GROUP BY 1"))
q("q_scalar_subquery", "SELECT c_custkey, round(c_acctbal - (SELECT avg(c_acctbal) FROM customer), 4) AS over FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)",
  lambda s, d: _view(s, d, "customer").sql("SELECT c_custkey, round(c_acctbal - (SELECT avg(c_acctbal) FROM v_customer), 4) AS over FROM v_customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM v_customer)"))
q("q_full_outer_refresh", "SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) AS early, coalesce(b.n, 0) AS late FROM (SELECT l_partkey AS k, count(*) AS n FROM lineitem WHERE l_shipdate < TIMESTAMP '1996-01-01' GROUP BY 1) a FULL JOIN (SELECT l_partkey AS k, count(*) AS n FROM lineitem WHERE l_shipdate >= TIMESTAMP '2000-01-01' GROUP BY 1) b ON a.k = b.k",
  lambda s, d: T(s, d, "lineitem").filter("l_shipdate < timestamp_ntz'1996-01-01'").groupBy(F.col("l_partkey").alias("k")).agg(F.count("*").alias("early")).join(T(s, d, "lineitem").filter("l_shipdate >= timestamp_ntz'2000-01-01'").groupBy(F.col("l_partkey").alias("k")).agg(F.count("*").alias("late")), "k", "full_outer").fillna(0, ["early", "late"]))
q("q_theta_threshold", "SELECT n_name, r.lo AS tier, count(*) AS vms FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN (VALUES (0, 3000), (3000, 7000), (7000, 100000)) r(lo, hi) ON c_acctbal >= r.lo AND c_acctbal < r.hi GROUP BY 1, 2",
  lambda s, d: T(s, d, "customer").join(F.broadcast(T(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(s.createDataFrame([(0, 3000), (3000, 7000), (7000, 100000)], "lo int, hi int")), (F.col("c_acctbal") >= F.col("lo")) & (F.col("c_acctbal") < F.col("hi"))).groupBy("n_name", F.col("lo").alias("tier")).agg(F.count("*").alias("vms")))
q("q_cross_scalar", "SELECT count(*) AS large FROM orders, (SELECT avg(o_totalprice) AS a FROM orders) WHERE o_totalprice > 1.5 * a",
  lambda s, d: T(s, d, "orders").select("o_totalprice").crossJoin(F.broadcast(T(s, d, "orders").agg(F.avg("o_totalprice").alias("a")))).filter("o_totalprice > 1.5 * a").agg(F.count("*").alias("large")))
q("q_interval_deadline", "SELECT a.event_id AS asked, b.event_id AS answered FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 3600 SECOND WHERE a.event_type = 'view' AND b.event_type = 'click'",
  lambda s, d: relops.interval_join(T(s, d, "events").filter("event_type = 'view'").select("user_id", F.col("event_id").alias("asked"), F.col("ts").alias("t0")), T(s, d, "events").filter("event_type = 'click'").select("user_id", F.col("event_id").alias("answered"), F.col("ts").alias("t1")), ["user_id"], "t0", "t1", 3600).select("asked", "answered"))
q("q_asof_snapshot", "SELECT a.event_id, b.event_id AS snapshot FROM (SELECT * FROM events WHERE event_type = 'error') a ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type <> 'error' GROUP BY 1, 2) b ON a.user_id = b.user_id AND a.ts >= b.ts",
  lambda s, d: relops.asof_join(T(s, d, "events").filter("event_type = 'error'").select("event_id", "user_id", "ts"), T(s, d, "events").filter("event_type <> 'error'").groupBy("user_id", "ts").agg(F.max("event_id").alias("snapshot")), "user_id", "ts", "ts", ["snapshot"]).select("event_id", "snapshot"))
q("q_version_delta", sql(CHAIN, "SELECT vm_id, version, CAST(sum(a) AS BIGINT) AS added, CAST(sum(r) AS BIGINT) AS dropped FROM (SELECT vm_id, version, 1 AS a, 0 AS r FROM recipe p WHERE NOT EXISTS (SELECT 1 FROM recipe o WHERE o.vm_id = p.vm_id AND o.fp = p.fp AND o.version = p.version - 1) UNION ALL SELECT vm_id, version + 1, 0, 1 FROM recipe p WHERE NOT EXISTS (SELECT 1 FROM recipe o WHERE o.vm_id = p.vm_id AND o.fp = p.fp AND o.version = p.version + 1)) GROUP BY 1, 2"),
  lambda s, d: relops.version_delta(tables.chain_recipe(s, d)))
q("q_lateral_topn", "SELECT s_suppkey, t.l_orderkey, t.l_extendedprice FROM supplier, LATERAL (SELECT l_orderkey, l_extendedprice FROM lineitem WHERE l_suppkey = s_suppkey ORDER BY l_extendedprice DESC, l_orderkey LIMIT 2) t",
  lambda s, d: _view(s, d, "supplier", "lineitem").sql("SELECT s_suppkey, t.l_orderkey, t.l_extendedprice FROM v_supplier, LATERAL (SELECT l_orderkey, l_extendedprice FROM v_lineitem WHERE l_suppkey = s_suppkey ORDER BY l_extendedprice DESC, l_orderkey LIMIT 2) t"))
_STAR = "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _star(s, d):
    lines = T(s, d, "lineitem").select("l_orderkey", "l_quantity", "l_returnflag")
    return lines.join(T(s, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(T(s, d, "customer").select("c_custkey", "c_nationkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(T(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(T(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))


q("q_storage_by_rack", f"SELECT r_name AS rack, c_mktsegment AS class, count(*) AS refs, CAST(sum(l_quantity) AS BIGINT) AS units {_STAR} GROUP BY 1, 2",
  lambda s, d: _star(s, d).groupBy(F.col("r_name").alias("rack"), F.col("c_mktsegment").alias("class")).agg(F.count("*").alias("refs"), F.sum("l_quantity").cast("bigint").alias("units")))

# ---------------------------------------------------------------- aggregations

q("q_ref_counts", "SELECT l_partkey, count(*) AS refs FROM lineitem GROUP BY 1", lambda s, d: T(s, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("refs")))
q("q_collect_recipe", "SELECT o_orderkey, string_agg(l_linenumber || ':' || l_partkey, ',' ORDER BY l_linenumber, l_partkey) AS recipe FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1",
  lambda s, d: T(s, d, "lineitem").join(T(s, d, "orders").select("o_orderkey"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderkey").agg(F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey"))).alias("r")).select("o_orderkey", F.array_join(F.transform("r", lambda x: F.concat_ws(":", x["l_linenumber"], x["l_partkey"])), ",").alias("recipe")))
q("q_distinct_fps", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1",
  lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers")))
q("q_approx_distinct", None, lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("orders")))
q("q_bit_or_merge", "SELECT l_suppkey, bit_or(CAST(1 AS BIGINT) << (l_partkey % 60)) AS held, bit_and(l_partkey) AS common, bit_xor(l_orderkey) AS mixed FROM lineitem GROUP BY 1",
  lambda s, d: T(s, d, "lineitem").groupBy("l_suppkey").agg(F.bit_or(F.expr("shiftleft(1L, cast(l_partkey % 60 as int))")).alias("held"), F.bit_and("l_partkey").alias("common"), F.bit_xor("l_orderkey").alias("mixed")))
q("q_rollup_storage", f"SELECT r_name, n_name, count(*) AS refs, CAST(grouping(r_name) * 2 + grouping(n_name) AS INTEGER) AS level {_STAR} GROUP BY ROLLUP (r_name, n_name)",
  lambda s, d: _star(s, d).rollup("r_name", "n_name").agg(F.count("*").alias("refs"), F.grouping_id("r_name", "n_name").cast("int").alias("level")))
q("q_cube_storage", f"SELECT r_name, l_returnflag, count(*) AS refs, CAST(grouping(r_name) * 2 + grouping(l_returnflag) AS INTEGER) AS level {_STAR} GROUP BY CUBE (r_name, l_returnflag)",
  lambda s, d: _star(s, d).cube("r_name", "l_returnflag").agg(F.count("*").alias("refs"), F.grouping_id("r_name", "l_returnflag").cast("int").alias("level")))
q("q_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())",
  lambda s, d: T(s, d, "orders").groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
q("q_filtered_agg", "SELECT user_id, count(*) FILTER (event_type = 'error') AS failed, count(*) FILTER (event_type <> 'error') AS fine, round(coalesce(sum(value) FILTER (event_type = 'click'), 0), 4) AS clicked FROM events GROUP BY 1",
  lambda s, d: T(s, d, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "error").alias("failed"), F.count_if(F.col("event_type") != "error").alias("fine"), F.round(F.coalesce(F.sum(F.when(F.col("event_type") == "click", F.col("value"))), F.lit(0.0)), 4).alias("clicked")))
q("q_min_by_owner", "SELECT l_partkey, min(struct_pack(k := l_suppkey, o := l_orderkey)).o AS first_order, bool_and(l_quantity > 1) AS many FROM lineitem GROUP BY 1",
  lambda s, d: T(s, d, "lineitem").groupBy("l_partkey").agg(F.min_by("l_orderkey", F.struct("l_suppkey", "l_orderkey")).alias("first_order"), F.bool_and(F.col("l_quantity") > 1).alias("many")))
q("q_size_stats", "SELECT p_brand, round(median(p_size), 4) AS mid, round(stddev_samp(p_size), 6) AS spread, round(corr(p_size, p_retailprice), 6) AS together, count(*) AS n FROM part GROUP BY 1",
  lambda s, d: T(s, d, "part").groupBy("p_brand").agg(F.round(F.median("p_size"), 4).alias("mid"), F.round(F.stddev_samp("p_size"), 6).alias("spread"), F.round(F.corr("p_size", "p_retailprice"), 6).alias("together"), F.count("*").alias("n")))
q("q_pivot", "SELECT o_orderstatus, count(*) FILTER (o_orderpriority LIKE '1%') AS urgent, count(*) FILTER (o_orderpriority LIKE '5%') AS low FROM orders GROUP BY 1",
  lambda s, d: T(s, d, "orders").withColumn("p", F.substring("o_orderpriority", 1, 1)).groupBy("o_orderstatus").pivot("p", ["1", "5"]).count().select("o_orderstatus", F.coalesce("1", F.lit(0)).alias("urgent"), F.coalesce("5", F.lit(0)).alias("low")))
q("q_unpivot", "SELECT p_partkey, 'size' AS metric, CAST(p_size AS DOUBLE) AS value FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part",
  lambda s, d: T(s, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "metric", "value"))

# ---------------------------------------------------------------- windows, order, sets

_W = lambda: Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
q("q_window_rank", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)",
  lambda s, d: T(s, d, "customer").select("c_custkey", F.row_number().over(_W()).alias("rn"), F.rank().over(_W()).alias("rk"), F.dense_rank().over(_W()).alias("dr"), F.ntile(4).over(_W()).alias("nt"), F.round(F.percent_rank().over(_W()), 6).alias("pr"), F.round(F.cume_dist().over(_W()), 6).alias("cd")))
_E = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
q("q_window_lag", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after, first_value(event_id) OVER w AS opened, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
  lambda s, d: T(s, d, "events").select("event_id", F.lag("event_type").over(_E()).alias("before"), F.lead("event_type").over(_E()).alias("after"), F.first("event_id").over(_E()).alias("opened"), F.nth_value("event_id", 2).over(_E().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second")))
q("q_window_running", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS so_far, round(avg(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS near FROM orders",
  lambda s, d: T(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)), 2).alias("so_far"), F.round(F.avg("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)), 4).alias("near")))
q("q_window_range", "SELECT day, n, CAST(sum(n) OVER (ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM (SELECT CAST(datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INTEGER) AS day, count(*) AS n FROM events GROUP BY 1)",
  lambda s, d: T(s, d, "events").groupBy(F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("day")).agg(F.count("*").alias("n")).withColumn("week", F.sum("n").over(Window.orderBy("day").rangeBetween(-6, 0))))
q("q_topk_chunks", sql("chunks counts", "SELECT fp, ref_count FROM counts ORDER BY ref_count DESC, fp LIMIT 20"),
  lambda s, d: dedup.popularity(tables.text_chunks(s, d)).orderBy(F.desc("ref_count"), "fp").limit(20).select("fp", "ref_count"))
q("q_offset_page", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 30", lambda s, d: T(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(30).limit(10).select("o_orderkey", "o_totalprice"))
_A, _B = "SELECT l_partkey FROM lineitem WHERE l_suppkey < 3", "SELECT l_partkey FROM lineitem WHERE l_suppkey >= 97"


def _parts(s, d, low):
    return T(s, d, "lineitem").filter("l_suppkey < 3" if low else "l_suppkey >= 97").select("l_partkey")


q("q_union_pools", f"{_A} UNION {_B}", lambda s, d: _parts(s, d, True).unionByName(_parts(s, d, False)).distinct())
q("q_intersect_index", f"{_A} INTERSECT {_B}", lambda s, d: _parts(s, d, True).intersect(_parts(s, d, False)))
q("q_except_demoted", f"{_A} EXCEPT {_B}", lambda s, d: _parts(s, d, True).subtract(_parts(s, d, False)))
q("q_except_all", f"{_A} EXCEPT ALL {_B}", lambda s, d: _parts(s, d, True).exceptAll(_parts(s, d, False)))
q("q_recursive_versions", "WITH RECURSIVE v(version, live) AS (SELECT 1, 1 UNION ALL SELECT version + 1, least(live + 1, 10) FROM v WHERE version < 44) SELECT CAST(version AS INTEGER) AS version, CAST(live AS INTEGER) AS live FROM v",
  lambda s, d: s.sql("WITH RECURSIVE v(version, live) AS (SELECT 1, 1 UNION ALL SELECT version + 1, least(live + 1, 10) FROM v WHERE version < 44) SELECT version, live FROM v"))

# ---------------------------------------------------------------- functions

q("q_string_fns", "SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, regexp_replace(url, '[?#].*$', '') AS bare, CAST(length(url) AS INTEGER) AS n, lower(split_part(url, '/', 4)) AS lead, lpad(CAST(page_id AS VARCHAR), 6, '0') AS padded FROM pages",
  lambda s, d: T(s, d, "pages").select("page_id", tables.host_of(F.col("url")).alias("host"), F.regexp_replace("url", "[?#].*$", "").alias("bare"), F.length("url").alias("n"), F.lower(F.split_part("url", F.lit("/"), F.lit(4))).alias("lead"), F.lpad(F.col("page_id").cast("string"), 6, "0").alias("padded")))
q("q_hash_fns", "SELECT item_id, sha1(text) AS s1, md5(text) AS m5, sha256(text) AS s2, to_base64(encode(substr(text, 1, 9))) AS b64 FROM benchmark",
  lambda s, d: T(s, d, "benchmark").select("item_id", F.sha1(F.col("text").cast("binary")).alias("s1"), F.md5("text").alias("m5"), F.sha2("text", 256).alias("s2"), F.base64(F.substring("text", 1, 9).cast("binary")).alias("b64")))
q("q_date_fns", "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, CAST(datediff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days, strftime(o_orderdate + INTERVAL 10 DAY, '%Y-%m-%d') AS due, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS qn FROM orders",
  lambda s, d: T(s, d, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).alias("days"), F.date_format(F.date_add(F.to_date("o_orderdate"), 10), "yyyy-MM-dd").alias("due"), F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("qn")))
q("q_math_fns", "SELECT p_partkey, round(ln(p_retailprice), 6) AS l, round(pow(p_size, 1.5), 6) AS p, CAST(p_partkey % 7 AS BIGINT) AS m, CAST(bit_count(p_partkey) AS INTEGER) AS bits, greatest(p_size, 10) AS g, CAST(ceil(p_size / 3.0) AS BIGINT) AS c FROM part",
  lambda s, d: T(s, d, "part").select("p_partkey", F.round(F.ln("p_retailprice"), 6).alias("l"), F.round(F.pow("p_size", F.lit(1.5)), 6).alias("p"), F.pmod("p_partkey", F.lit(7)).alias("m"), F.bit_count("p_partkey").alias("bits"), F.greatest("p_size", F.lit(10)).alias("g"), F.ceil(F.col("p_size") / 3.0).alias("c")))
q("q_array_fns", "SELECT vec_id, CAST(len(embedding) AS INTEGER) AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 5) AS square, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive FROM embeddings",
  lambda s, d: T(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.round(F.aggregate("embedding", F.lit(0.0).cast("double"), lambda a, x: a + x.cast("double") * x.cast("double")), 5).alias("square"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive")))
q("q_array_recipe_diff", sql(CHAIN, ", l AS (SELECT vm_id, list(fp) FILTER (version = 1) AS a, list(fp) FILTER (version = 2) AS b FROM recipe WHERE version <= 2 GROUP BY 1) SELECT vm_id, CAST(len(list_filter(a, lambda x: NOT list_contains(b, x))) AS INTEGER) AS gone, CAST(len(list_intersect(a, b)) AS INTEGER) AS kept FROM l"),
  lambda s, d: tables.chain_recipe(s, d, 2).groupBy("vm_id").agg(F.collect_list(F.when(F.col("version") == 1, F.col("fp"))).alias("a"), F.collect_list(F.when(F.col("version") == 2, F.col("fp"))).alias("b")).select("vm_id", F.size(F.array_except("a", "b")).alias("gone"), F.size(F.array_intersect("a", "b")).alias("kept")))
q("q_map_buffers", "SELECT user_id, count(DISTINCT event_type) AS kinds, CAST(count(*) FILTER (event_type = 'click') AS BIGINT) AS clicks FROM events GROUP BY 1",
  lambda s, d: T(s, d, "events").groupBy("user_id", "event_type").count().groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m")).select("user_id", F.size(F.map_keys("m")).cast("bigint").alias("kinds"), F.coalesce(F.element_at("m", "click"), F.lit(0)).cast("bigint").alias("clicks")))
q("q_json_props", "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1", lambda s, d: T(s, d, "events").groupBy(F.from_json("props", "k int")["k"].alias("k")).agg(F.count("*").alias("n")))
q("q_variant_props", "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1", lambda s, d: T(s, d, "events").groupBy(F.variant_get(F.parse_json("props"), "$.k", "int").alias("k")).agg(F.count("*").alias("n")))
q("q_null_fns", "SELECT doc_id, coalesce(quality, 9) AS a, nullif(quality, 0) AS b, CASE WHEN quality IS NOT NULL THEN 1 ELSE 2 END AS c, quality IS NOT DISTINCT FROM toxic AS e FROM documents LEFT JOIN labels USING (doc_id)",
  lambda s, d: T(s, d, "documents").select("doc_id").join(T(s, d, "labels"), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(9)).alias("a"), F.nullif("quality", F.lit(0)).alias("b"), F.nvl2("quality", F.lit(1), F.lit(2)).alias("c"), F.col("quality").eqNullSafe(F.col("toxic")).alias("e")))


def _sql_functions(s, d):
    sqlfuncs.register(s)
    tables.text_chunks(s, d).createOrReplaceTempView("v_chunks")
    return s.sql("SELECT home_of(fp, 25) AS home_machine, slot_of(fp, 4) AS slot, count(*) AS n, sum(bloom_bit(fp, 3, 13067)) AS bits, max(false_rate(13067D, 7D, 1422.225D)) AS rate FROM v_chunks GROUP BY 1, 2").withColumn("rate", F.round("rate", 9))


q("q_sql_functions", sql("chunks", "SELECT CAST(('0x' || substr(fp, 1, 8))::BIGINT % 25 AS INTEGER) AS home_machine, CAST(('0x' || substr(fp, 9, 8))::BIGINT % 4 AS INTEGER) AS slot, count(*) AS n, CAST(sum((('0x' || substr(fp, 1, 8))::BIGINT + 3 * ('0x' || substr(fp, 9, 8))::BIGINT) % 13067) AS BIGINT) AS bits, round(pow(1 - pow(1 - 1 / 13067.0, 7 * 1422.225), 7), 9) AS rate FROM chunks GROUP BY 1, 2"), _sql_functions)


def _udtf(s, d):
    sqlfuncs.register(s)
    T(s, d, "documents").createOrReplaceTempView("v_documents")
    return s.sql("SELECT doc_id, count(*) AS chunks, sum(octet_length(piece)) AS bytes FROM v_documents, LATERAL chunk_text(text) GROUP BY doc_id")


q("q_udtf_chunks", "SELECT doc_id, CAST(strlen(text) AS BIGINT) AS bytes, true AS bounded FROM documents WHERE text <> ''",
  lambda s, d: _udtf(s, d).select("doc_id", F.col("bytes").cast("bigint").alias("bytes"), F.col("chunks").between(F.ceil(F.col("bytes") / 4096), F.ceil(F.col("bytes") / 256)).alias("bounded")))

# ---------------------------------------------------------------- batch twins of the streams, round trips, sources

q("q_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2",
  lambda s, d: T(s, d, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n"))
q("q_sliding", "SELECT strftime(h, '%Y-%m-%d %H') AS opened, count(*) AS n FROM (SELECT unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR, date_trunc('hour', ts) - INTERVAL 2 HOUR]) AS h FROM events) GROUP BY 1",
  lambda s, d: T(s, d, "events").groupBy(F.window("ts", "3 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH").alias("opened"), "n"))
q("q_session", "SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(brk) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CASE WHEN ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS brk FROM events)) GROUP BY 1, 2) GROUP BY 1",
  lambda s, d: T(s, d, "events").groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest")))
_ORDERS = "SELECT o_orderkey, o_custkey, o_orderpriority, o_totalprice FROM orders"


def _slim(s, d):
    return T(s, d, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_totalprice")


q("q_csv_roundtrip", _ORDERS, lambda s, d: sinks.by_format(_slim(s, d), "csv", header="true"))
q("q_json_roundtrip", _ORDERS, lambda s, d: sinks.by_format(_slim(s, d), "json"))
q("q_orc_roundtrip", _ORDERS, lambda s, d: sinks.by_format(_slim(s, d), "orc"))
q("q_partitioned_roundtrip", "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderstatus = 'F'", lambda s, d: sinks.partitioned(T(s, d, "orders").select("o_orderkey", "o_orderstatus"), "o_orderstatus").filter("o_orderstatus = 'F'"))


def _fleet_source(s, d):
    s.dataSource.register(synthetic.FleetSource)
    return s.read.format("synthetic_fleet").option("vms", 2500).option("machines", 100).load()


q("q_synthetic_fleet", None, _fleet_source)

# ---------------------------------------------------------------- sketches, user aggregates, other scans and sinks


def _near(estimate, exact, share):
    return F.abs(estimate / exact - 1) <= share


def _hll(s, d):
    """Sketches of each flag, merged: the union's estimate against the exact count, as those of the parts."""
    rows = T(s, d, "lineitem").select("l_returnflag", "l_partkey")
    parts = rows.groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey").alias("h"), F.countDistinct("l_partkey").alias("exact"))
    every = parts.agg(F.lit("all").alias("flag"), F.hll_sketch_estimate(F.hll_union_agg("h")).alias("e")).crossJoin(F.broadcast(rows.agg(F.countDistinct("l_partkey").alias("exact"))))
    return parts.select(F.col("l_returnflag").alias("flag"), "exact", _near(F.hll_sketch_estimate("h"), F.col("exact"), 0.05).alias("is_near")).union(every.select("flag", "exact", _near(F.col("e"), F.col("exact"), 0.05)))


q("q_hll_union", "SELECT l_returnflag AS flag, count(DISTINCT l_partkey) AS exact, true AS is_near FROM lineitem GROUP BY 1 UNION ALL SELECT 'all', count(DISTINCT l_partkey), true FROM lineitem", _hll)


def _theta(s, d):
    """Common fingerprints of two pools by theta sketches, without joining them."""
    r = T(s, d, "lineitem").agg(F.theta_sketch_agg(F.when(F.col("l_suppkey") % 2 == 0, F.col("l_partkey"))).alias("a"), F.theta_sketch_agg(F.when(F.col("l_suppkey") % 3 == 0, F.col("l_partkey"))).alias("b"))
    both = T(s, d, "lineitem").groupBy("l_partkey").agg(F.bool_or(F.col("l_suppkey") % 2 == 0).alias("x"), F.bool_or(F.col("l_suppkey") % 3 == 0).alias("y")).agg(F.count_if(F.col("x") & F.col("y")).alias("common"))
    e = F.theta_sketch_estimate(F.theta_intersection("a", "b"))
    return r.crossJoin(both).select("common", _near(e, F.col("common"), 0.1).alias("is_near"))


q("q_theta_common", "SELECT count(*) AS common, true AS is_near FROM (SELECT l_partkey FROM lineitem WHERE l_suppkey % 2 = 0 INTERSECT SELECT l_partkey FROM lineitem WHERE l_suppkey % 3 = 0)", _theta)


def _kll(s, d):
    """Quantiles of VM sizes by merged sketches of each rack: the share of sizes below an estimated quantile is near that quantile."""
    rows = T(s, d, "lineitem").select("l_returnflag", "l_extendedprice")
    merged = rows.groupBy("l_returnflag").agg(F.kll_sketch_agg_double("l_extendedprice").alias("k")).agg(F.kll_merge_agg_double("k").alias("k"))
    cut = merged.select(F.explode(F.array(*[F.struct(F.lit(x).alias("q"), F.kll_sketch_get_quantile_double("k", F.lit(x)).alias("at")) for x in (0.1, 0.5, 0.9)])).alias("x")).select("x.*")
    below = cut.crossJoin(rows.select("l_extendedprice")).groupBy("q").agg(F.count("*").alias("n"), F.avg((F.col("l_extendedprice") <= F.col("at")).cast("double")).alias("share"))
    return below.select("q", "n", (F.abs(F.col("share") - F.col("q")) <= 0.03).alias("is_near"))


q("q_kll_quantiles", "SELECT q::DOUBLE AS q, (SELECT count(*) FROM lineitem) AS n, true AS is_near FROM (SELECT unnest([0.1, 0.5, 0.9]) AS q)", _kll)


def _sketched_top(s, d):
    """Of the twenty most referenced fingerprints, those that a bounded sketch names: recall, exact counts by a semi join."""
    c = tables.text_chunks(s, d)
    top = dedup.popularity(c).orderBy(F.desc("ref_count"), "fp").limit(20)
    found = top.join(dedup.select_sketch(c, 100).select("fp", F.col("ref_count").alias("_n")), "fp", "left")
    return found.agg(F.count("*").alias("wanted"), F.sum("ref_count").alias("refs"), (F.count("_n") >= 18).alias("is_recalled"), F.coalesce(F.bool_and(F.col("_n") == F.col("ref_count")), F.lit(False)).alias("is_exact"))


q("q_sketch_recall", sql("chunks counts", "SELECT count(*) AS wanted, CAST(sum(ref_count) AS BIGINT) AS refs, true AS is_recalled, true AS is_exact FROM (SELECT * FROM counts ORDER BY ref_count DESC, fp LIMIT 20)"), _sketched_top)


def _geometric(s, d):
    from pyspark.sql.pandas.functions import pandas_udf

    @pandas_udf("double")
    def mean(x: pd.Series) -> float:
        return float(np.exp(np.log(x).mean()))

    return T(s, d, "part").groupBy("p_brand").agg(F.round(mean(F.col("p_size")), 6).alias("size"))


q("q_udaf_geometric", "SELECT p_brand, round(exp(avg(ln(p_size))), 6) AS size FROM part GROUP BY 1", _geometric)
q("q_binary_scan", "SELECT 'region.parquet' AS name, true AS is_parquet",
  lambda s, d: s.read.format("binaryFile").load(f"{d}/region.parquet").select(F.element_at(F.split("path", "/"), -1).alias("name"), (F.substring("content", 1, 4) == F.lit("PAR1").cast("binary")).alias("is_parquet")))


def _bucketed(s, d):
    """Two tables dealt alike: their join needs no exchange."""
    name = uuid.uuid4().hex
    orders = sinks.bucketed(T(s, d, "orders").select("o_orderkey", "o_orderpriority"), f"o_{name}", 4, "o_orderkey")
    lines = sinks.bucketed(T(s, d, "lineitem").select("l_orderkey", "l_quantity"), f"l_{name}", 4, "l_orderkey")
    return lines.hint("merge").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("lines"), F.sum("l_quantity").cast("bigint").alias("units"))


q("q_bucketed_join", "SELECT o_orderpriority, count(*) AS lines, CAST(sum(l_quantity) AS BIGINT) AS units FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1", _bucketed)


def _cdc_cover(s, d):
    """Content-defined chunks of each text: together they are the text, one behind the other, and none is too large."""
    c = dedup.content_defined(T(s, d, "documents").select("doc_id", "text"), ["doc_id"], "text")
    before = F.coalesce(F.sum("chunk_bytes").over(Window.partitionBy("doc_id").orderBy("chunk_no").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return c.withColumn("gap", F.col("start") != before).groupBy("doc_id").agg(F.sum("chunk_bytes").alias("bytes"), F.count_if("gap").alias("gaps"), (F.max("chunk_bytes") <= 4096).alias("is_bounded"))


q("q_cdc_cover", "SELECT doc_id, CAST(strlen(text) AS BIGINT) AS bytes, CAST(0 AS BIGINT) AS gaps, true AS is_bounded FROM documents WHERE text <> ''", _cdc_cover)
