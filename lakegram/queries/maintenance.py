"""Index maintenance: mergeable states against recomputation."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from lakegram.operators import aggregate
from lakegram.queries.registry import query
from lakegram.sources.lake import load
from lakegram.streaming import maintain, windows


@query("maint_append_equals_rebase", """SELECT CAST(o_custkey AS VARCHAR) AS token, count(*) AS n, round(avg(o_totalprice), 6) AS mean, min(o_totalprice) AS low, max(o_totalprice) AS high FROM orders GROUP BY 1""")
def maint_append_equals_rebase(spark, sf_dir):
    """States of five disjoint batches merged one after another."""
    o = load(spark, sf_dir, "orders")
    parts = [maintain.numeric_state(o.where(F.col("o_orderkey") % 5 == i), "o_custkey", ["o_totalprice"]) for i in range(5)]
    s = reduce(maintain.merge_state, parts)
    return s.select("token", "n", F.round(F.col("sum") / F.col("n"), 6).alias("mean"), F.col("min").alias("low"), F.col("max").alias("high"))


@query("maint_new_table", """SELECT CAST(s_nationkey AS VARCHAR) AS token, count(*) AS n, round(avg(s_acctbal), 4) AS mean, max(s_acctbal) AS high FROM supplier GROUP BY 1""")
def maint_new_table(spark, sf_dir):
    s = maintain.numeric_state(load(spark, sf_dir, "supplier"), "s_nationkey", ["s_acctbal"])
    return s.select("token", "n", F.round(F.col("sum") / F.col("n"), 4).alias("mean"), F.col("max").alias("high"))


@query("freq_merge", """SELECT CAST(k AS VARCHAR) AS token, round(max(c) / sum(c)::DOUBLE, 6) AS top, CAST(count(*) AS DOUBLE) AS kinds
FROM (SELECT o_custkey AS k, o_orderpriority, count(*) AS c FROM orders GROUP BY 1, 2) GROUP BY 1""")
def freq_merge(spark, sf_dir):
    o = load(spark, sf_dir, "orders")
    parts = [maintain.category_state(o.where(F.year("o_orderdate") % 2 == i), "o_custkey", ["o_orderpriority"]) for i in (0, 1)]
    m = maintain.merge_freq(*parts)
    return m.groupBy("token").agg(F.round(F.max("n") / F.sum("n"), 6).alias("top"), F.count(F.lit(1)).cast("double").alias("kinds"))


@query("map_freq", """SELECT token, string_agg(f || '=' || c, ',' ORDER BY f) AS freq FROM (SELECT CAST(l_orderkey AS VARCHAR) AS token, l_returnflag AS f, count(*) AS c FROM lineitem GROUP BY 1, 2) GROUP BY 1""")
def map_freq(spark, sf_dir):
    """Two halves of the table as maps, merged."""
    li = load(spark, sf_dir, "lineitem")
    a, b = (aggregate.category_map(li.where(F.col("l_linenumber") % 2 == i), "l_orderkey", "l_returnflag") for i in (0, 1))
    m = maintain.merge_freq_maps(a, b)
    pairs = F.sort_array(F.transform(F.map_entries("freq"), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string"))))
    return m.select("token", F.array_join(pairs, ",").alias("freq"))


@query("median_kll_error", """SELECT count(*) AS keys, 0 AS beyond FROM (SELECT o_custkey FROM orders GROUP BY 1)""")
def median_kll_error(spark, sf_dir):
    """Keys whose sketched median lies outside the middle rank by more than 2 per cent of the group (and one row)."""
    o = load(spark, sf_dir, "orders").select(F.col("o_custkey").cast("string").alias("token"), F.col("o_totalprice").alias("x"))
    parts = [maintain.numeric_state(o.withColumnRenamed("token", "k").where(F.pmod(F.xxhash64("x"), F.lit(3)) == i), "k", ["x"]) for i in range(3)]
    med = maintain.state_features(reduce(maintain.merge_state, parts)).where("agg = 'median'").select(F.col("token").alias("t"), F.col("x").alias("m"))
    r = o.join(med, F.col("token") == F.col("t")).groupBy("token").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("x") <= F.col("m")).alias("le"))
    off = F.abs(F.col("le") - F.col("n") / 2) > F.col("n") * 0.02 + 1
    return r.agg(F.count(F.lit(1)).alias("keys"), F.count_if(off).cast("int").alias("beyond"))


@query("stream_tumbling_batch", """SELECT strftime(ts, '%Y-%m-%d') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2""")
def stream_tumbling_batch(spark, sf_dir):
    w = windows.windowed_counts(load(spark, sf_dir, "events"))
    return w.select(F.date_format("start", "yyyy-MM-dd").alias("start"), "event_type", "n", F.round("total", 4).alias("total"))


@query("session_users", """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM e)
SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, sid, count(*) AS n FROM s GROUP BY 1, 2) GROUP BY 1""")
def session_users(spark, sf_dir):
    s = windows.sessions(load(spark, sf_dir, "events"))
    return s.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("n").alias("longest"))
