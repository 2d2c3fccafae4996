"""Baselines, regimes and measures on the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from lakegram import evaluate
from lakegram.baselines import retrieval, univariate
from lakegram.operators import aggregate, profile, relational
from lakegram.queries.core import FEATURE_SQL, JOINED_SQL, KEYS, LONG_SQL, NAMES, POST_SQL, REVENUE_SQL, Z_SQL, line_pool, revenue, lake_postings
from lakegram.queries.registry import query
from lakegram.sources.lake import load

R6 = lambda c: F.round(c, 6)


def _joined(spark, sf_dir):
    y = revenue(spark, sf_dir).select(profile.to_token("o_orderkey").alias("token"), "y")
    return line_pool(spark, sf_dir).join(y, "token")


@query("baseline_univariate_corr", f"{JOINED_SQL} SELECT cand_id, round(corr(x, y), 6) AS r FROM j GROUP BY 1 ORDER BY abs(corr(x, y)) DESC, cand_id LIMIT 4")
def baseline_univariate_corr(spark, sf_dir):
    return univariate.rank_by_corr(_joined(spark, sf_dir), 4).select("cand_id", R6("r").alias("r"))


@query("baseline_mutual_information", f"""{JOINED_SQL.replace('SELECT cand_id, x, y FROM', 'SELECT cand_id, k, x, y FROM')},
b AS (SELECT cand_id, ntile(8) OVER (PARTITION BY cand_id ORDER BY x, CAST(k AS VARCHAR)) AS bx, ntile(8) OVER (PARTITION BY cand_id ORDER BY y, CAST(k AS VARCHAR)) AS by_ FROM j),
c AS (SELECT cand_id, bx, by_, count(*) AS n FROM b GROUP BY 1, 2, 3),
d AS (SELECT cand_id, n, sum(n) OVER (PARTITION BY cand_id) AS t, sum(n) OVER (PARTITION BY cand_id, bx) AS nx, sum(n) OVER (PARTITION BY cand_id, by_) AS ny FROM c)
SELECT cand_id, round(sum(n / t::DOUBLE * ln(n * t::DOUBLE / (nx * ny))), 5) AS mi FROM d GROUP BY 1""")
def baseline_mutual_information(spark, sf_dir):
    return univariate.rank_by_mi(_joined(spark, sf_dir)).select("cand_id", F.round("mi", 5).alias("mi"))


@query("baseline_quadrant_topk", f"""WITH {FEATURE_SQL}, {LONG_SQL}, {REVENUE_SQL},
t AS (SELECT l.cand_id, md5(CAST(k AS VARCHAR)) AS h, x >= mx AS up FROM long l JOIN (SELECT cand_id, avg(x) AS mx FROM long GROUP BY 1) USING (cand_id)
      QUALIFY row_number() OVER (PARTITION BY l.cand_id ORDER BY md5(CAST(k AS VARCHAR))) <= 512),
q AS (SELECT md5(CAST(k AS VARCHAR)) AS h, y >= (SELECT avg(y) FROM rev) AS up FROM rev QUALIFY row_number() OVER (ORDER BY h) <= 512)
SELECT cand_id, count(*) AS matches, round(sum(CASE WHEN t.up = q.up THEN 1 ELSE -1 END) / count(*)::DOUBLE, 6) AS qcr FROM t JOIN q USING (h) GROUP BY 1 ORDER BY abs(qcr) DESC, cand_id LIMIT 2""")
def baseline_quadrant_topk(spark, sf_dir):
    y = revenue(spark, sf_dir).select(profile.to_token("o_orderkey").alias("token"), "y")
    return univariate.quadrant_topk(line_pool(spark, sf_dir), y, 2, 512).select("cand_id", "matches", R6("qcr").alias("qcr"))


@query("baseline_mean_only", """SELECT CAST(l_orderkey AS VARCHAR) AS token, round(avg(l_extendedprice), 5) AS mean_price, round(avg(l_quantity), 5) AS mean_qty FROM lineitem GROUP BY 1""")
def baseline_mean_only(spark, sf_dir):
    a = aggregate.aggregate_numeric(load(spark, sf_dir, "lineitem"), "l_orderkey", ["l_extendedprice", "l_quantity"], aggs=("mean",))
    return a.select("token", F.round("mean_l_extendedprice", 5).alias("mean_price"), F.round("mean_l_quantity", 5).alias("mean_qty"))


def _columns(spark, sf_dir):
    return lake_postings(spark, sf_dir).select(F.concat_ws(".", "table_id", "key_col_id").alias("col_id"), "token")


_H = "CAST(('0x' || substr(md5('{i}:' || token), 1, 8)) AS BIGINT)"
COL_SQL = f"WITH {POST_SQL}, cols AS (SELECT table_id || '.' || key_col_id AS col_id, token FROM post)"


@query("baseline_minhash_bands", COL_SQL + ", s AS (SELECT col_id, count(DISTINCT token) AS size, " + ", ".join(f"min({_H.format(i=i)}) AS h{i}" for i in range(8)) + " FROM cols GROUP BY 1) " + " UNION ALL ".join(
    f"SELECT CAST(floor(log2(size)) AS BIGINT) AS part, {b} AS band, h{2 * b} || '-' || h{2 * b + 1} AS key, col_id, size FROM s" for b in range(4)))
def baseline_minhash_bands(spark, sf_dir):
    return retrieval.minhash_index(_columns(spark, sf_dir), 8, 2)


@query("baseline_exact_topk", COL_SQL + ", q AS (SELECT DISTINCT CAST(user_id AS VARCHAR) AS token FROM events) SELECT col_id, count(*) AS overlap FROM cols JOIN q USING (token) GROUP BY 1 ORDER BY overlap DESC, col_id LIMIT 4")
def baseline_exact_topk(spark, sf_dir):
    q = load(spark, sf_dir, "events").select(profile.to_token("user_id").alias("token")).distinct()
    return retrieval.exact_topk(_columns(spark, sf_dir), q, 4)


_SIG = "SELECT {c} AS col_id, count(DISTINCT token) AS size, list_value(" + ", ".join(f"min({_H.format(i=i)})" for i in range(32)) + ") AS sig FROM {t} GROUP BY 1"


@query("baseline_minhash_containment", f"""{COL_SQL}, tok AS (SELECT CAST(c_custkey AS VARCHAR) AS token FROM customer WHERE c_custkey IS NOT NULL), s AS ({_SIG.format(c='col_id', t='cols')}),
q AS (SELECT sig AS q_sig, size AS q_size FROM ({_SIG.format(c="'query'", t='tok')})),
f AS (SELECT col_id, size, q_size, len(list_filter(range(1, 33), lambda i: sig[i] = q_sig[i])) / 32.0::DOUBLE AS j,
             len(list_filter(range(0, 16), lambda b: sig[2 * b + 1] = q_sig[2 * b + 1] AND sig[2 * b + 2] = q_sig[2 * b + 2])) AS bands FROM s, q)
SELECT col_id, round(least(1.0::DOUBLE, j * (q_size + size) / (1 + j) / q_size), 6) AS est FROM f WHERE bands > 0 AND least(1.0::DOUBLE, j * (q_size + size) / (1 + j) / q_size) >= 0.3""")
def baseline_minhash_containment(spark, sf_dir):
    c = _columns(spark, sf_dir)
    sig = retrieval.minhash_signatures(c, 32)
    q = load(spark, sf_dir, "customer").select(profile.to_token("c_custkey").alias("token"))
    return retrieval.minhash_query(retrieval.minhash_index(c, 32, 2), sig, q, 0.3, 32, 2).select("col_id", R6("est").alias("est"))


@query("baseline_embed_topk", f"""{COL_SQL}, both_ AS (SELECT col_id, token FROM cols UNION ALL SELECT DISTINCT '?', CAST(c_custkey AS VARCHAR) FROM customer WHERE c_custkey IS NOT NULL),
g AS (SELECT col_id, substr(' ' || token || ' ', CAST(unnest(range(1, greatest(length(token), 1) + 1)) AS INTEGER), 3) AS g FROM both_),
v AS (SELECT col_id, CAST(('0x' || substr(md5('0:' || g), 1, 8)) AS BIGINT) % 64 AS d, ln(1 + count(*)) AS v FROM g GROUP BY 1, 2),
u AS (SELECT col_id, d, v / sqrt(sum(v * v) OVER (PARTITION BY col_id)) AS v FROM v)
SELECT a.col_id, round(sum(a.v * b.v), 6) AS cosine FROM u a JOIN u b ON a.d = b.d AND b.col_id = '?' WHERE a.col_id <> '?' GROUP BY 1 ORDER BY sum(a.v * b.v) DESC, a.col_id LIMIT 4""")
def baseline_embed_topk(spark, sf_dir):
    v = retrieval.embed_columns(_columns(spark, sf_dir))
    q = retrieval.embed_columns(load(spark, sf_dir, "customer").select(F.lit("q").alias("col_id"), profile.to_token("c_custkey").alias("token")).distinct())
    return retrieval.embed_topk(v, q, 4).select("col_id", R6("cosine").alias("cosine"))


@query("path_join_region", """SELECT r_name, count(*) AS lines, count(DISTINCT o_orderkey) AS orders FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1""")
def path_join_region(spark, sf_dir):
    t = lambda n, *c: load(spark, sf_dir, n).select(*c)
    p = relational.path_join([t("lineitem", "l_orderkey"), t("orders", "o_orderkey", "o_custkey"), t("customer", "c_custkey", "c_nationkey"), t("nation", "n_nationkey", "n_regionkey"), t("region", "r_regionkey", "r_name")],
                             [("l_orderkey", "o_orderkey"), ("o_custkey", "c_custkey"), ("c_nationkey", "n_nationkey"), ("n_regionkey", "r_regionkey")], "inner")
    return p.groupBy("r_name").agg(F.count(F.lit(1)).alias("lines"), F.count_distinct("o_orderkey").alias("orders"))


@query("regime_binned_orders", """WITH b AS (SELECT o_orderkey, ntile(4) OVER (ORDER BY o_totalprice, o_orderkey) AS bin FROM orders)
SELECT o_orderkey, CAST(bin = 2 AS INTEGER) AS bin_2, CAST(bin = 3 AS INTEGER) AS bin_3, CAST(bin = 4 AS INTEGER) AS bin_4 FROM b""")
def regime_binned_orders(spark, sf_dir):
    b = relational.equi_height_bins(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), "o_totalprice", ["o_orderkey"])
    return relational.dummies(b, "bin", [1, 2, 3, 4]).select("o_orderkey", "bin_2", "bin_3", "bin_4")


@query("regime_categorical", """SELECT o_orderkey, CAST(o_orderstatus = lv[2] AS INTEGER) AS s1, CAST(o_orderstatus = lv[3] AS INTEGER) AS s2
FROM orders, (SELECT list(DISTINCT o_orderstatus ORDER BY o_orderstatus) AS lv FROM orders)""")
def regime_categorical(spark, sf_dir):
    q, cols = relational.apply_regime(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice", "o_orderstatus"), "o_orderkey", "o_totalprice", [], ["o_orderstatus"], "categorical")
    return q.select("o_orderkey", F.col(f"`{cols[0]}`").alias("s1"), F.col(f"`{cols[1]}`").alias("s2"))


@query("impute_mode", """WITH d AS (SELECT o_orderkey, CASE WHEN o_orderkey % 7 <> 0 THEN o_orderpriority END AS p FROM orders),
m AS (SELECT p FROM d WHERE p IS NOT NULL GROUP BY p ORDER BY count(*) DESC, p LIMIT 1) SELECT o_orderkey, coalesce(d.p, m.p) AS p FROM d, m""")
def impute_mode(spark, sf_dir):
    d = load(spark, sf_dir, "orders").select("o_orderkey", F.when(F.col("o_orderkey") % 7 != 0, F.col("o_orderpriority")).alias("p"))
    return relational.impute_mode(d, ["p"])


#: Evaluation records from the order lines: two models of a line's price on every supplier's lines, against a constant. Errors are means in whole
#: thousands, so ties occur; no clock is in the tables, so seconds are a cost of the lines scored.
RECORDS_SQL = """WITH p AS (SELECT l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents, CAST(l_quantity AS BIGINT) * 200000 AS by_quantity,
  CASE l_returnflag WHEN 'A' THEN 5400000 WHEN 'R' THEN 4600000 ELSE 5000000 END AS by_flag FROM lineitem),
e AS (SELECT CAST(l_suppkey AS VARCHAR) AS query, count(cents) AS n, sum(abs(cents - 5000000)) AS base, sum(abs(cents - by_quantity)) AS quantity, sum(abs(cents - by_flag)) AS flag FROM p GROUP BY l_suppkey),
m AS (SELECT 'QUANTITY' AS method, query, base // (n * 100000) AS base, quantity // (n * 100000) AS augmented, n / 128.0::DOUBLE AS seconds FROM e
  UNION ALL SELECT 'FLAG', query, base // (n * 100000), flag // (n * 100000), n * 27 / 2048.0::DOUBLE FROM e),
ev AS (SELECT method, query, CAST(base - augmented AS DOUBLE) / nullif(CAST(base AS DOUBLE), 0) * 100 AS delta_pct, seconds FROM m)"""


def _records(spark, sf_dir):
    """(method, query, regime, model, metric, base, augmented, delta_pct, seconds): a record per supplier and model."""
    cents, flag = F.round(F.col("l_extendedprice") * 100).cast("long"), F.col("l_returnflag")
    by_flag = F.when(flag == "A", 5400000).when(flag == "R", 4600000).otherwise(5000000)
    off = lambda c: F.sum(F.abs(cents - c))
    e = load(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(
        F.count(cents).alias("n"), off(F.lit(5000000)).alias("base"), off(F.col("l_quantity").cast("long") * 200000).alias("quantity"), off(by_flag).alias("flag"))
    mean = lambda c: F.expr(f"cast({c} div (n * 100000) as double)")
    row = lambda m, c, cost: F.struct(F.lit(m).alias("method"), mean("base").alias("base"), mean(c).alias("augmented"), cost.alias("seconds"))
    both = e.select(F.col("l_suppkey").cast("string").alias("query"), F.inline(F.array(row("QUANTITY", "quantity", F.col("n") / 128.0), row("FLAG", "flag", F.col("n") * 27 / 2048.0))))
    return both.select("method", "query", F.lit("key").alias("regime"), F.lit("fixed").alias("model"), F.lit("mae").alias("metric"), "base", "augmented",
                       evaluate.delta_pct(F.col("base"), F.col("augmented")).alias("delta_pct"), "seconds")


@query("winloss_summary", f"{RECORDS_SQL} SELECT method, avg(CASE WHEN delta_pct > 0 THEN 1.0::DOUBLE ELSE 0 END) AS win, avg(CASE WHEN delta_pct = 0 THEN 1.0::DOUBLE ELSE 0 END) AS tie, avg(CASE WHEN delta_pct < 0 THEN 1.0::DOUBLE ELSE 0 END) AS loss FROM ev GROUP BY 1")
def winloss_summary(spark, sf_dir):
    return evaluate.win_tie_loss(_records(spark, sf_dir))


@query("engaged_summary", f"{RECORDS_SQL} SELECT method, round(quantile_cont(delta_pct, 0.1), 6) AS p10, round(quantile_cont(delta_pct, 0.5), 6) AS p50, round(avg(delta_pct), 6) AS mean FROM ev WHERE delta_pct <> 0 GROUP BY 1")
def engaged_summary(spark, sf_dir):
    return evaluate.engaged_summary(_records(spark, sf_dir)).select("method", *[R6(c).alias(c) for c in ("p10", "p50", "mean")])


@query("runtime_summary", f"{RECORDS_SQL} SELECT method, sum(seconds) AS total, quantile_cont(seconds, 0.25) AS q1, quantile_cont(seconds, 0.5) AS median, quantile_cont(seconds, 0.75) AS q3, round(exp(avg(ln(seconds))), 6) AS geo_mean FROM ev GROUP BY 1")
def runtime_summary(spark, sf_dir):
    r = evaluate.runtime_summary(_records(spark, sf_dir))
    return r.withColumn("geo_mean", R6("geo_mean"))


@query("completion", f"{RECORDS_SQL} SELECT method, avg(CASE WHEN seconds <= 8 THEN 1.0::DOUBLE ELSE 0 END) AS completed FROM ev GROUP BY 1")
def completion(spark, sf_dir):
    return evaluate.completion(_records(spark, sf_dir), 8.0)


@query("anytime_curve", f"{RECORDS_SQL} SELECT method, query, sum(seconds) OVER w AS elapsed, round(avg(delta_pct) OVER w, 6) AS mean_delta FROM ev WINDOW w AS (PARTITION BY method ORDER BY seconds, query ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)")
def anytime_curve(spark, sf_dir):
    return evaluate.anytime_curve(_records(spark, sf_dir)).withColumn("mean_delta", R6("mean_delta"))


PRED_SQL = "p AS (SELECT quality AS label, CASE WHEN doc_id % 5 = 0 THEN 1 - quality ELSE quality END AS prediction FROM labels)"


def _pred(spark, sf_dir):
    return load(spark, sf_dir, "labels").select(F.col("quality").alias("label"), F.when(F.col("doc_id") % 5 == 0, 1 - F.col("quality")).otherwise(F.col("quality")).alias("prediction"))


@query("measure_f1", f"""WITH {PRED_SQL}, k AS (SELECT l.label, count(*) FILTER (WHERE p.label = l.label AND p.prediction = l.label) AS tp, count(*) FILTER (WHERE p.label = l.label) AS a, count(*) FILTER (WHERE p.prediction = l.label) AS s
  FROM p, (SELECT DISTINCT label FROM p) l GROUP BY 1)
SELECT round(sum(2 * tp / (a + s)::DOUBLE * a) / sum(a), 6) AS weighted, round(avg(2 * tp / (a + s)::DOUBLE), 6) AS macro, (SELECT round(avg(CASE WHEN label = prediction THEN 1.0::DOUBLE ELSE 0 END), 6) FROM p) AS accuracy FROM k""")
def measure_f1(spark, sf_dir):
    p = _pred(spark, sf_dir)
    w, m, a = evaluate.f1(p), evaluate.f1(p, "macro"), evaluate.accuracy(p)
    return w.select(R6("f1").alias("weighted")).crossJoin(m.select(R6("f1").alias("macro"))).crossJoin(a.select(R6("accuracy").alias("accuracy")))


@query("measure_rmse", "SELECT round(sqrt(avg(power(value - 50, 2))), 6) AS rmse FROM events")
def measure_rmse(spark, sf_dir):
    e = load(spark, sf_dir, "events").select(F.col("value").alias("label"), F.lit(50.0).alias("prediction"))
    return evaluate.rmse(e).select(R6("rmse").alias("rmse"))
