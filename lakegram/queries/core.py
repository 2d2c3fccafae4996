"""Profiles, sketches, retrieval, Gram algebra, scores and selection on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakegram.operators import aggregate, augment, gram, profile, prune, relational, retrieve, scratch, sketch
from lakegram.plans import discover, selection, sweep
from lakegram.queries.registry import query
from lakegram.sources.lake import doc_stats, load, q_revenue

R6 = lambda c: F.round(c, 6)


# ---- profiles


def _profile(spark, sf_dir, table, cols):
    p = profile.profile_columns(load(spark, sf_dir, table).select(*cols))
    return p.select("col", "dtype_class", "n", "n_distinct", R6("null_frac").alias("null_frac"), R6("avg_len").alias("avg_len"))


def _profile_sql(table, cols):
    part = "SELECT '{c}' AS col, '{k}' AS dtype_class, count(*) AS n, count(DISTINCT {c}) AS n_distinct, round(1 - count({c}) / count(*)::DOUBLE, 6) AS null_frac, {l} AS avg_len FROM {t}"
    return " UNION ALL ".join(part.format(c=c, k=k, t=table, l=f"round(avg(length({c})), 6)" if k == "categorical" else "CAST(NULL AS DOUBLE)") for c, k in cols)


LINE = [("l_orderkey", "numeric"), ("l_partkey", "numeric"), ("l_suppkey", "numeric"), ("l_linenumber", "numeric"), ("l_quantity", "numeric"), ("l_extendedprice", "numeric"),
        ("l_discount", "numeric"), ("l_tax", "numeric"), ("l_returnflag", "categorical"), ("l_linestatus", "categorical"), ("l_shipdate", "temporal")]
ORD = [("o_orderkey", "numeric"), ("o_custkey", "numeric"), ("o_orderstatus", "categorical"), ("o_totalprice", "numeric"), ("o_orderdate", "temporal"), ("o_orderpriority", "categorical")]
PROFILE_LINE, PROFILE_ORD = _profile_sql("lineitem", LINE), _profile_sql("orders", ORD)


@query("profile_lineitem", PROFILE_LINE)
def profile_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _profile(spark, sf_dir, "lineitem", [c for c, _ in LINE])


@query("profile_orders", PROFILE_ORD)
def profile_orders(spark, sf_dir):
    return _profile(spark, sf_dir, "orders", [c for c, _ in ORD])


VERDICT_SQL = """
SELECT col, null_frac <= 0.8 AND coalesce(avg_len, 0) <= 100 AND n_distinct >= 2 AND n_distinct >= n * 0.01 AND dtype_class <> 'temporal' AS is_key,
       null_frac <= 0.8 AND coalesce(avg_len, 0) <= 100 AND n_distinct >= 2 AND dtype_class <> 'temporal' {strict} AS is_feature
FROM ({p})"""


def _verdicts(spark, sf_dir, strict):
    p = profile.profile_columns(load(spark, sf_dir, "lineitem").select(*[c for c, _ in LINE])).unionByName(profile.profile_columns(load(spark, sf_dir, "orders").select(*[c for c, _ in ORD])))
    return profile.judge_columns(p, strict=strict).select("col", "is_key", "is_feature")


BOTH = f"{PROFILE_LINE} UNION ALL {PROFILE_ORD}"


@query("key_verdicts", VERDICT_SQL.format(p=BOTH, strict=""))
def key_verdicts(spark, sf_dir):
    return _verdicts(spark, sf_dir, False)


@query("key_verdicts_strict", VERDICT_SQL.format(p=BOTH, strict="AND n_distinct >= n * 0.01"))
def key_verdicts_strict(spark, sf_dir):
    return _verdicts(spark, sf_dir, True)


# ---- aggregates and sketches


@query("agg_numeric_lineitem_orderkey", """
SELECT CAST(l_orderkey AS VARCHAR) AS token, count(*) AS n, max(l_extendedprice) AS max_price, min(l_extendedprice) AS min_price,
       round(avg(l_extendedprice), 5) AS mean_price, round(median(l_extendedprice), 5) AS median_price
FROM lineitem GROUP BY 1""")
def agg_numeric_lineitem_orderkey(spark, sf_dir):
    a = aggregate.aggregate_numeric(load(spark, sf_dir, "lineitem"), "l_orderkey", ["l_extendedprice"])
    return a.select("token", "n", F.col("max_l_extendedprice").alias("max_price"), F.col("min_l_extendedprice").alias("min_price"),
                    F.round("mean_l_extendedprice", 5).alias("mean_price"), F.round("median_l_extendedprice", 5).alias("median_price"))


@query("agg_all_keys_orders", """
SELECT CASE WHEN grouping(o_custkey) = 0 THEN 'o_custkey' WHEN grouping(o_orderstatus) = 0 THEN 'o_orderstatus' ELSE 'o_orderpriority' END AS key_col,
       coalesce(CAST(o_custkey AS VARCHAR), o_orderstatus, o_orderpriority) AS token, count(*) AS n, max(o_totalprice) AS max_price, min(o_totalprice) AS min_price
FROM orders GROUP BY GROUPING SETS ((o_custkey), (o_orderstatus), (o_orderpriority))""")
def agg_all_keys_orders(spark, sf_dir):
    a = aggregate.aggregate_all_keys(load(spark, sf_dir, "orders"), ["o_custkey", "o_orderstatus", "o_orderpriority"], ["o_totalprice"], aggs=("max", "min"))
    return a.select("key_col", "token", "n", F.col("max_o_totalprice").alias("max_price"), F.col("min_o_totalprice").alias("min_price"))


FREQ_REL = """
SELECT CAST(k AS VARCHAR) AS token, round(max(c) / sum(c)::DOUBLE, 6) AS max_share, CAST(count(*) AS DOUBLE) AS nonzero,
       round(1.0 / (SELECT count(DISTINCT l_returnflag) FROM lineitem), 6) AS mean_share
FROM (SELECT l_orderkey AS k, l_returnflag, count(*) AS c FROM lineitem GROUP BY 1, 2) GROUP BY k"""


@query("freq_relative_returnflag", FREQ_REL)
def freq_relative_returnflag(spark, sf_dir):
    a = aggregate.aggregate_categorical(load(spark, sf_dir, "lineitem"), "l_orderkey", ["l_returnflag"])
    return a.select("token", R6("max_l_returnflag").alias("max_share"), F.col("nonzero_l_returnflag").alias("nonzero"), R6("mean_l_returnflag").alias("mean_share"))


@query("freq_count_priority", """
SELECT CAST(k AS VARCHAR) AS token, CAST(max(c) AS DOUBLE) AS max_count, CAST(count(*) AS DOUBLE) AS nonzero,
       round(sum(c) / (SELECT count(DISTINCT o_orderpriority) FROM orders)::DOUBLE, 6) AS mean_count
FROM (SELECT o_custkey AS k, o_orderpriority, count(*) AS c FROM orders GROUP BY 1, 2) GROUP BY k""")
def freq_count_priority(spark, sf_dir):
    a = aggregate.aggregate_categorical(load(spark, sf_dir, "orders"), "o_custkey", ["o_orderpriority"], "count")
    return a.select("token", F.col("max_o_orderpriority").alias("max_count"), F.col("nonzero_o_orderpriority").alias("nonzero"), R6("mean_o_orderpriority").alias("mean_count"))


#: Features of an order from its lines, by their short names.
FEATURES = {"max_price": "max_l_extendedprice", "min_price": "min_l_extendedprice", "mean_price": "mean_l_extendedprice", "median_price": "median_l_extendedprice",
            "max_qty": "max_l_quantity", "max_disc": "max_l_discount", "min_disc": "min_l_discount", "max_flag": "max_l_returnflag", "nz_flag": "nonzero_l_returnflag"}
NAMES = list(FEATURES)
FEATURE_SQL = """
num AS (SELECT l_orderkey AS k, count(*) AS n, max(l_extendedprice) AS max_price, min(l_extendedprice) AS min_price, avg(l_extendedprice) AS mean_price,
               median(l_extendedprice) AS median_price, CAST(max(l_quantity) AS DOUBLE) AS max_qty, max(l_discount) AS max_disc, min(l_discount) AS min_disc FROM lineitem GROUP BY 1),
cat AS (SELECT k, max(c) / sum(c)::DOUBLE AS max_flag, CAST(count(*) AS DOUBLE) AS nz_flag
        FROM (SELECT l_orderkey AS k, l_returnflag, count(*) AS c FROM lineitem GROUP BY 1, 2) GROUP BY k),
feats AS (SELECT num.*, max_flag, nz_flag FROM num JOIN cat USING (k))"""
REVENUE_SQL = """
rev AS (SELECT o_orderkey AS k, y FROM orders JOIN (
        SELECT l_orderkey, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT))) AS DOUBLE) / 10000 AS y
        FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey)"""
LONG_SQL = "long AS (UNPIVOT (SELECT k, " + ", ".join(NAMES) + " FROM feats) ON " + ", ".join(NAMES) + " INTO NAME cand_id VALUE x)"


def line_features(spark, sf_dir, median="exact") -> DataFrame:
    li = load(spark, sf_dir, "lineitem")
    wide = aggregate.feature_table(li, "l_orderkey", ["l_extendedprice", "l_quantity", "l_discount"], ["l_returnflag"], median=median)
    return wide.select("token", "n", *[F.col(c).cast("double").alias(n) for n, c in FEATURES.items()])


def line_pool(spark, sf_dir) -> DataFrame:
    """(cand_id, token, x). A generator, unlike unpivot, leaves the rows partitioned by token, so the long pool is not exchanged."""
    cells = F.array(*[F.struct(F.lit(c).alias("cand_id"), F.col(c).alias("x")) for c in NAMES])
    return line_features(spark, sf_dir).select("token", F.inline(cells)).where("x is not null").select("cand_id", "token", "x")


def revenue(spark, sf_dir) -> DataFrame:
    return q_revenue(load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem"))


@query("feature_table_lineitem", f"WITH {FEATURE_SQL} SELECT CAST(k AS VARCHAR) AS token, n, " + ", ".join(f"round({c}, 5) AS {c}" for c in NAMES) + " FROM feats")
def feature_table_lineitem(spark, sf_dir):
    return line_features(spark, sf_dir).select("token", "n", *[F.round(c, 5).alias(c) for c in NAMES])


SKETCH3 = ["max_qty", "nz_flag", "max_disc"]


@query("moment_sketch_rows", f"""WITH {FEATURE_SQL} SELECT CAST(k AS VARCHAR) AS token, n, max_qty, nz_flag, round(max_disc, 4) AS max_disc,
       round(max_qty * max_qty, 4) AS sq0, round(nz_flag * nz_flag, 4) AS sq1, round(max_disc * max_disc, 6) AS sq2 FROM feats""")
def moment_sketch_rows(spark, sf_dir):
    s = sketch.moment_sketch(line_features(spark, sf_dir), SKETCH3)
    f, q = F.col("feat"), F.col("sq")
    return s.select("token", "n", f[0].alias("max_qty"), f[1].alias("nz_flag"), F.round(f[2], 4).alias("max_disc"), F.round(q[0], 4).alias("sq0"), F.round(q[1], 4).alias("sq1"), R6(q[2]).alias("sq2"))


@query("sketch_triangle_long", f"""WITH {FEATURE_SQL} SELECT token, pos, round(v, 6) AS v FROM (
  SELECT CAST(k AS VARCHAR) AS token, unnest([0, 1, 2]) AS pos, unnest([max_qty * nz_flag, max_qty * max_disc, nz_flag * max_disc]) AS v FROM feats)""")
def sketch_triangle_long(spark, sf_dir):
    s = sketch.moment_sketch(line_features(spark, sf_dir), SKETCH3, store_cross=True)
    return s.select("token", F.posexplode("cross").alias("pos", "v")).select("token", "pos", R6("v").alias("v"))


@query("power_terms_d3", f"WITH {FEATURE_SQL} SELECT CAST(k AS VARCHAR) AS token, max_qty AS p1, max_qty * max_qty AS p2, max_qty * max_qty * max_qty AS p3 FROM feats")
def power_terms_d3(spark, sf_dir):
    w, names, _ = sketch.add_powers(line_features(spark, sf_dir), ["max_qty"], 3)
    return w.select("token", *[F.col(f"`{c}`").alias(f"p{i + 1}") for i, c in enumerate(names)])


# ---- postings and retrieval: key columns of the lake by number

KEYS = [(0, 0, "orders", "o_orderkey"), (0, 1, "orders", "o_custkey"), (1, 0, "lineitem", "l_orderkey"), (1, 1, "lineitem", "l_partkey"), (2, 0, "events", "user_id"),
        (3, 0, "customer", "c_custkey"), (4, 0, "part", "p_partkey"), (5, 0, "pages", "page_id"), (6, 0, "conversations", "conv_id"), (7, 0, "documents", "doc_id")]
POST_SQL = "post AS (" + " UNION ALL ".join(f"SELECT DISTINCT {t} AS table_id, {k} AS key_col_id, CAST({c} AS VARCHAR) AS token FROM {n} WHERE {c} IS NOT NULL" for t, k, n, c in KEYS) + ")"


def lake_postings(spark, sf_dir) -> DataFrame:
    parts = [load(spark, sf_dir, n).select(profile.to_token(c).alias("token")).where("token is not null").distinct().select(F.lit(t).alias("table_id"), F.lit(k).alias("key_col_id"), "token") for t, k, n, c in KEYS]
    return relational.union_parts(parts)


@query("postings", f"WITH {POST_SQL} SELECT table_id, key_col_id, count(*) AS tokens, min(token) AS first_token, max(token) AS last_token FROM post GROUP BY 1, 2")
def postings(spark, sf_dir):
    return lake_postings(spark, sf_dir).groupBy("table_id", "key_col_id").agg(F.count(F.lit(1)).alias("tokens"), F.min("token").alias("first_token"), F.max("token").alias("last_token"))


def _overlap_sql(table, key, k, own):
    return f"""WITH {POST_SQL}, tok AS (SELECT DISTINCT CAST({key} AS VARCHAR) AS token FROM {table} WHERE {key} IS NOT NULL)
SELECT table_id, key_col_id, count(*) AS overlap, round(count(*) / (SELECT count(*) FROM tok)::DOUBLE, 6) AS coverage FROM post JOIN tok USING (token)
WHERE table_id <> {own} GROUP BY 1, 2 ORDER BY overlap DESC, table_id, key_col_id LIMIT {k}"""


def _overlap(spark, sf_dir, table, key, k, own):
    t = retrieve.query_tokens(load(spark, sf_dir, table), key)
    return retrieve.overlap_topk(lake_postings(spark, sf_dir), t, k, exclude=[own]).select("table_id", "key_col_id", "overlap", R6("coverage").alias("coverage"))


@query("overlap_topk_customer", _overlap_sql("customer", "c_custkey", 5, 3))
def overlap_topk_customer(spark, sf_dir):
    return _overlap(spark, sf_dir, "customer", "c_custkey", 5, 3)


@query("overlap_topk_doc", _overlap_sql("documents", "doc_id", 4, 7))
def overlap_topk_doc(spark, sf_dir):
    return _overlap(spark, sf_dir, "documents", "doc_id", 4, 7)


@query("overlap_sql_text", f"""WITH {POST_SQL}, tok AS (SELECT DISTINCT CAST(user_id AS VARCHAR) AS token FROM events)
SELECT table_id, key_col_id, count(*) AS overlap FROM post JOIN tok USING (token) GROUP BY 1, 2 ORDER BY overlap DESC, table_id, key_col_id LIMIT 6""")
def overlap_sql_text(spark, sf_dir):
    return retrieve.sql_overlap(spark, lake_postings(spark, sf_dir), retrieve.query_tokens(load(spark, sf_dir, "events"), "user_id"), 6)


@query("overlap_by_table", f"""WITH {POST_SQL}, tok AS (SELECT DISTINCT CAST(user_id AS VARCHAR) AS token FROM events),
o AS (SELECT table_id, key_col_id, count(*) AS overlap, string_agg(token, ',' ORDER BY token) AS tokens FROM post JOIN tok USING (token) GROUP BY 1, 2)
SELECT table_id, key_col_id, overlap, md5(tokens) AS matched FROM o
QUALIFY row_number() OVER (PARTITION BY table_id ORDER BY overlap DESC, key_col_id) = 1""")
def overlap_by_table(spark, sf_dir):
    t = retrieve.query_tokens(load(spark, sf_dir, "events"), "user_id")
    h = retrieve.overlap_topk(lake_postings(spark, sf_dir), t, None, unit="table", with_rows=True)
    return h.select("table_id", "key_col_id", "overlap", F.md5(F.array_join("tokens", ",")).alias("matched"))


@query("coverage_filter", f"""WITH {POST_SQL}, tok AS (SELECT DISTINCT CAST(c_custkey AS VARCHAR) AS token FROM customer)
SELECT table_id, key_col_id, count(*) AS overlap FROM post JOIN tok USING (token) GROUP BY 1, 2 HAVING count(*) >= 0.5 * (SELECT count(*) FROM tok)""")
def coverage_filter(spark, sf_dir):
    t = retrieve.query_tokens(load(spark, sf_dir, "customer"), "c_custkey")
    return retrieve.overlap_topk(lake_postings(spark, sf_dir), t, None, min_coverage=0.5).select("table_id", "key_col_id", "overlap")


@query("feature_space_long", f"WITH {FEATURE_SQL}, {LONG_SQL} SELECT cand_id, count(*) AS n, round(avg(x), 4) AS mean, round(min(x), 4) AS low, round(max(x), 4) AS high FROM long GROUP BY 1")
def feature_space_long(spark, sf_dir):
    return line_pool(spark, sf_dir).groupBy("cand_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("x"), 4).alias("mean"), F.round(F.min("x"), 4).alias("low"), F.round(F.max("x"), 4).alias("high"))


# ---- Gram algebra


@query("query_sketch_orders", """SELECT CAST(o_custkey AS VARCHAR) AS token, count(*) AS n, round(sum(o_totalprice), 2) AS total, CAST(sum(year(o_orderdate)) AS DOUBLE) AS years FROM orders GROUP BY 1""")
def query_sketch_orders(spark, sf_dir):
    o = load(spark, sf_dir, "orders").withColumn("yr", F.year("o_orderdate"))
    return sketch.query_sketch(o, "o_custkey", ["o_totalprice", "yr"]).select("token", "n", F.round(F.col("v")[0], 2).alias("total"), F.col("v")[1].alias("years"))


QB = {"q": "l_quantity", "d": "l_discount", "t": "l_tax"}


@query("query_block_lineitem", "WITH p AS (SELECT 1.0::DOUBLE AS one, l_quantity::DOUBLE AS q, l_discount AS d, l_tax AS t FROM lineitem) " + " UNION ALL ".join(
    f"SELECT '{a}' AS i, '{b}' AS j, round(avg({x} * {y}), 8) AS v FROM p" for i, (a, x) in enumerate((("1", "one"), ("q", "q"), ("d", "d"), ("t", "t"))) for b, y in (("1", "one"), ("q", "q"), ("d", "d"), ("t", "t"))[i:]))
def query_block_lineitem(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem").select(*[F.col(c).cast("double").alias(n) for n, c in QB.items()])
    b = sketch.query_block(li, list(QB))
    n = li.count()
    return b.select("i", "j", F.round(F.col("v") / n, 8).alias("v"))


JOINED_SQL = f"WITH {FEATURE_SQL}, {LONG_SQL}, {REVENUE_SQL}, j AS (SELECT cand_id, x, y FROM long JOIN rev USING (k))"


@query("cross_terms_orders", f"{JOINED_SQL} SELECT cand_id, round(avg(x * y) / 1000000, 5) AS xy FROM j GROUP BY 1")
def cross_terms_orders(spark, sf_dir):
    qs = sketch.query_sketch(revenue(spark, sf_dir), "o_orderkey", ["y"])
    m = gram.candidate_moments(line_pool(spark, sf_dir), qs, ["y"])
    return m.select("cand_id", F.round(F.col("x_y") / F.col("n_matched") / 1e6, 5).alias("xy"))


@query("within_table_gram", f"""WITH {FEATURE_SQL}, w AS (SELECT CAST(o_orderkey AS BIGINT) AS k, count(*) AS w FROM orders GROUP BY 1)
SELECT unnest([0, 0, 0, 1, 1, 2]) AS i, unnest([0, 1, 2, 1, 2, 2]) AS j, round(unnest([avg(max_qty * max_qty), avg(max_qty * nz_flag), avg(max_qty * max_disc), avg(nz_flag * nz_flag), avg(nz_flag * max_disc), avg(max_disc * max_disc)]), 6) AS v
FROM feats JOIN w USING (k)""")
def within_table_gram(spark, sf_dir):
    s = sketch.moment_sketch(line_features(spark, sf_dir), SKETCH3).withColumn("table_id", F.lit(1)).withColumn("key_col_id", F.lit(0))
    qs = sketch.query_sketch(load(spark, sf_dir, "orders"), "o_orderkey", [])
    n = load(spark, sf_dir, "lineitem").select("l_orderkey").distinct().join(load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey").count()
    return gram.within_table_gram(s, qs).select("i", "j", R6(F.col("v") / n).alias("v"))


Z_SQL = f"""{JOINED_SQL}, mom AS (SELECT cand_id, count(*) AS n, avg(x) AS mx, stddev_pop(x) AS sx FROM j GROUP BY 1)"""


@query("standardized_moments", f"{Z_SQL} SELECT cand_id, n, round(mx, 4) AS mean, round(sx, 4) AS sd FROM mom")
def standardized_moments(spark, sf_dir):
    qs = sketch.query_sketch(revenue(spark, sf_dir), "o_orderkey", [])
    m = gram.standardized_moments(gram.candidate_moments(line_pool(spark, sf_dir), qs, []))
    return m.select("cand_id", F.col("n_matched").alias("n"), F.round("mean", 4).alias("mean"), F.round("sd", 4).alias("sd"))


ZL_SQL = f"""WITH {FEATURE_SQL}, {LONG_SQL}, {REVENUE_SQL}, q AS (SELECT k FROM rev),
m AS (SELECT cand_id, avg(x) AS mx, stddev_pop(x) AS sx FROM long JOIN q USING (k) GROUP BY 1),
z AS (SELECT cand_id, k, (x - mx) / sx AS z FROM long JOIN q USING (k) JOIN m USING (cand_id) WHERE sx > 0)"""


@query("between_table_gram", f"{ZL_SQL} SELECT a.cand_id, round(avg(a.z * b.z), 5) AS r FROM z a JOIN z b ON a.k = b.k AND b.cand_id = 'max_price' GROUP BY 1")
def between_table_gram(spark, sf_dir):
    q = revenue(spark, sf_dir)
    qs = sketch.query_sketch(q, "o_orderkey", [])
    pool = line_pool(spark, sf_dir)
    z = gram.standardize_long(pool, gram.candidate_moments(pool, qs, []))
    n = q.count()
    return gram.between_gram(z, qs, "max_price").select("cand_id", F.round(F.col("v") / n, 5).alias("r"))


def _z_wide(spark, sf_dir):
    q = revenue(spark, sf_dir)
    qs = sketch.query_sketch(q, "o_orderkey", [])
    pool = line_pool(spark, sf_dir)
    return q, qs, gram.standardize_long(pool, gram.candidate_moments(pool, qs, []))


@query("mapinarrow_gram", f"{ZL_SQL} SELECT a.cand_id AS i, b.cand_id AS j, round(avg(a.z * b.z), 5) AS r FROM z a JOIN z b ON a.k = b.k AND a.cand_id <= b.cand_id GROUP BY 1, 2")
def mapinarrow_gram(spark, sf_dir):
    q, qs, z = _z_wide(spark, sf_dir)
    order = sorted(NAMES)
    ids = spark.createDataFrame([(c, i) for i, c in enumerate(order)], "cand_id string, i int")
    G = gram.pool_gram(gram.token_major(z.join(F.broadcast(ids), "cand_id"), qs), len(order)) / q.count()
    return spark.createDataFrame([(order[i], order[j], float(G[i, j])) for i in range(len(order)) for j in range(i, len(order))], "i string, j string, r double").withColumn("r", F.round("r", 5))


@query("gram_by_join_check", f"""WITH {FEATURE_SQL}, j AS (SELECT o.o_orderkey, f.* FROM orders o LEFT JOIN feats f ON f.k = o.o_orderkey),
mu AS (SELECT avg(max_qty) AS a, avg(nz_flag) AS b, avg(max_disc) AS c FROM j),
z AS (SELECT coalesce(max_qty - a, 0) AS x, coalesce(nz_flag - b, 0) AS y, coalesce(max_disc - c, 0) AS w FROM j, mu)
SELECT unnest(['max_qty', 'max_qty', 'max_qty', 'nz_flag', 'nz_flag', 'max_disc']) AS i, unnest(['max_qty', 'nz_flag', 'max_disc', 'nz_flag', 'max_disc', 'max_disc']) AS j,
       round(unnest([avg(x * x), avg(x * y), avg(x * w), avg(y * y), avg(y * w), avg(w * w)]), 6) AS v FROM z""")
def gram_by_join_check(spark, sf_dir):
    o = load(spark, sf_dir, "orders")
    g = gram.gram_by_join(o, "o_orderkey", line_features(spark, sf_dir), SKETCH3)
    n = o.count()
    return g.select("i", "j", R6(F.col("v") / n).alias("v"))


# ---- scores


@query("pearson_moments_orders", f"{JOINED_SQL} SELECT cand_id, round(corr(x, y), 6) AS r FROM j GROUP BY 1")
def pearson_moments_orders(spark, sf_dir):
    q = revenue(spark, sf_dir).withColumn("yy", F.col("y") * F.col("y"))
    m = gram.candidate_moments(line_pool(spark, sf_dir), sketch.query_sketch(q, "o_orderkey", ["y", "yy"]), ["y", "yy"]).withColumnRenamed("m_yy", "yy_y")
    return prune.pearson_from_moments(m).select("cand_id", R6("r").alias("r"))


QCR_SQL = f"{JOINED_SQL}, mu AS (SELECT cand_id, avg(x) AS mx, avg(y) AS my FROM j GROUP BY 1), qcr AS (SELECT cand_id, count(*) AS n, sum(sign(x - mx) * sign(y - my)) / count(*)::DOUBLE AS q FROM j JOIN mu USING (cand_id) GROUP BY 1)"


@query("qcr_exact_orders", f"{QCR_SQL} SELECT cand_id, n, round(q, 6) AS qcr, round(sin(pi() / 2 * q), 6) AS r FROM qcr")
def qcr_exact_orders(spark, sf_dir):
    y = revenue(spark, sf_dir).select(profile.to_token("o_orderkey").alias("token"), "y")
    return prune.qcr_exact(line_pool(spark, sf_dir).join(y, "token")).select("cand_id", "n", R6("qcr").alias("qcr"), R6(sketch.qcr_to_r(F.col("qcr"))).alias("r"))


@query("qcr_sketch_orders", f"""WITH {FEATURE_SQL}, {LONG_SQL}, {REVENUE_SQL},
t AS (SELECT l.cand_id, md5(CAST(k AS VARCHAR)) AS h, x >= mx AS up FROM long l JOIN (SELECT cand_id, avg(x) AS mx FROM long GROUP BY 1) USING (cand_id)
      QUALIFY row_number() OVER (PARTITION BY l.cand_id ORDER BY md5(CAST(k AS VARCHAR))) <= 1024),
q AS (SELECT md5(CAST(k AS VARCHAR)) AS h, y >= (SELECT avg(y) FROM rev) AS up FROM rev QUALIFY row_number() OVER (ORDER BY h) <= 1024)
SELECT cand_id, count(*) AS matches, round(sum(CASE WHEN t.up = q.up THEN 1 ELSE -1 END) / count(*)::DOUBLE, 6) AS qcr FROM t JOIN q USING (h) GROUP BY 1""")
def qcr_sketch_orders(spark, sf_dir):
    y = revenue(spark, sf_dir).select(F.lit("y").alias("cand_id"), profile.to_token("o_orderkey").alias("token"), F.col("y").alias("x"))
    s = sketch.qcr_sketch(sketch.concordance_terms(line_pool(spark, sf_dir)), sketch.concordance_terms(y))
    return s.select("cand_id", "matches", R6("qcr").alias("qcr"))


@query("prune_regression", f"{JOINED_SQL} SELECT cand_id, round(corr(x, y), 6) AS r FROM j GROUP BY 1 HAVING abs(corr(x, y)) >= 0.4")
def prune_regression(spark, sf_dir):
    return prune.prune(pearson_moments_orders(spark, sf_dir), "r", 0.4)


@query("leak_guard", f"{JOINED_SQL}, two AS (SELECT cand_id, x, y FROM j UNION ALL SELECT 'leak', 3 * y + 1, y FROM rev) SELECT cand_id FROM two GROUP BY 1 HAVING abs(corr(x, y)) <= 0.99")
def leak_guard(spark, sf_dir):
    q = revenue(spark, sf_dir)
    leak = q.select(F.lit("leak").alias("cand_id"), profile.to_token("o_orderkey").alias("token"), (3 * F.col("y") + 1).alias("x"))
    qs = sketch.query_sketch(q.withColumn("yy", F.col("y") * F.col("y")), "o_orderkey", ["y", "yy"])
    m = gram.candidate_moments(line_pool(spark, sf_dir).unionByName(leak), qs, ["y", "yy"]).withColumnRenamed("m_yy", "yy_y")
    return prune.leak_guard(prune.pearson_from_moments(m)).select("cand_id")


DOC_COLS = ["excl", "pipe_share", "uniq_word_ratio", "n_words"]
DOC_SQL = r"""docs AS (SELECT doc_id, len(string_split_regex(text, '\s+')) AS n_words, length(text) - length(replace(text, '!', '')) AS excl,
  round(1 - length(replace(text, '|', '')) / greatest(length(text), 1)::DOUBLE, 6) AS pipe_share,
  round(len(list_distinct(string_split_regex(text, '\s+'))) / len(string_split_regex(text, '\s+'))::DOUBLE, 6) AS uniq_word_ratio FROM documents),
dl AS (UNPIVOT (SELECT doc_id, excl::DOUBLE AS excl, pipe_share, uniq_word_ratio, n_words::DOUBLE AS n_words FROM docs) ON excl, pipe_share, uniq_word_ratio, n_words INTO NAME cand_id VALUE x),
cb AS (SELECT cand_id, quality AS cls, count(*) AS n, sum(x) AS s1, sum(x * x) AS s2 FROM dl JOIN labels USING (doc_id) GROUP BY 1, 2),
eta AS (SELECT cand_id, sum(n) AS n, (sum(s1 * s1 / n) - sum(s1) * sum(s1) / sum(n)) / (sum(s2) - sum(s1) * sum(s1) / sum(n)) AS eta2 FROM cb GROUP BY 1)"""


def _doc_pool(spark, sf_dir):
    d = doc_stats(load(spark, sf_dir, "documents")).select(profile.to_token("doc_id").alias("token"), *[F.col(c).cast("double").alias(c) for c in DOC_COLS])
    return d.unpivot(["token"], DOC_COLS, "cand_id", "x").select("cand_id", "token", "x")


def _doc_blocks(spark, sf_dir):
    return gram.class_blocks(_doc_pool(spark, sf_dir), sketch.query_sketch(load(spark, sf_dir, "labels"), "doc_id", [], "quality"))


@query("doc_stats", f"WITH {DOC_SQL} SELECT doc_id, n_words, excl, pipe_share, uniq_word_ratio FROM docs")
def doc_stats_query(spark, sf_dir):
    return doc_stats(load(spark, sf_dir, "documents")).select("doc_id", *[F.col(c) for c in ("n_words", "excl", "pipe_share", "uniq_word_ratio")])


@query("class_blocks_quality", f"WITH {DOC_SQL} SELECT cand_id, cls, n, round(s1 / n, 4) AS mean, round(s2 / n, 2) AS square FROM cb")
def class_blocks_quality(spark, sf_dir):
    return _doc_blocks(spark, sf_dir).select("cand_id", "cls", "n", F.round(F.col("s1") / F.col("n"), 4).alias("mean"), F.round(F.col("s2") / F.col("n"), 2).alias("square"))


@query("eta_quality", f"WITH {DOC_SQL} SELECT cand_id, CAST(n AS BIGINT) AS n, round(eta2, 6) AS eta2 FROM eta")
def eta_quality(spark, sf_dir):
    return prune.eta_squared(_doc_blocks(spark, sf_dir)).select("cand_id", "n", R6("eta2").alias("eta2"))


@query("prune_classification", f"WITH {DOC_SQL} SELECT cand_id FROM eta WHERE eta2 >= 0.01")
def prune_classification(spark, sf_dir):
    return prune.prune(prune.eta_squared(_doc_blocks(spark, sf_dir)), "eta2", 0.01).select("cand_id")


@query("fisher_round1", f"WITH {DOC_SQL} SELECT cand_id, round(eta2 / (1 - eta2), 5) AS j FROM eta ORDER BY j DESC LIMIT 1")
def fisher_round1(spark, sf_dir):
    labels = load(spark, sf_dir, "labels").select("doc_id", "quality")
    spec = discover.QuerySpec("doc_id", "quality", "classification")
    stats = discover.assemble(_doc_pool(spark, sf_dir), labels, spec, labels.count())
    t = selection.forward_select(stats, budget=1, ridge=0.0)
    return spark.createDataFrame([(r[1], round(float(r[3]), 5)) for r in t.rows], "cand_id string, j double")


# ---- selection by the library and by unrolled relational sweeps


def _sweep_sql(rounds: int) -> str:
    return sweep_rounds(ZL_SQL, rounds)


def sweep_rounds(z_sql: str, rounds: int) -> str:
    """Rounds of sweeps over triples of z (cand_id, k, z) and rev (k, y), unrolled; the ridge is a share of the features' own scatter."""
    out = f"""{z_sql}, tot AS (SELECT count(*)::DOUBLE AS n, avg(y) AS my, stddev_pop(y) AS sy FROM rev),
zz AS (SELECT cand_id AS i, k, z FROM z UNION ALL SELECT 'y', k, (y - my) / sy FROM rev, tot),
g0 AS (SELECT a.i AS i, b.i AS j, sum(a.z * b.z) * CASE WHEN a.i = b.i AND a.i <> 'y' THEN 1 + 1e-6 ELSE 1 END AS v FROM zz a JOIN zz b USING (k) GROUP BY a.i, b.i)"""
    for r in range(1, rounds + 1):
        g = f"g{r - 1}"
        out += f""", b{r} AS (SELECT s.i AS p, ((SELECT v FROM {g} WHERE i = 'y' AND j = 'y') - s.v * s.v / d.v) / n / power(1 - {r + 1} / n, 2) AS loss
 FROM {g} s JOIN {g} d ON d.i = s.i AND d.j = s.i, tot WHERE s.j = 'y' AND s.i <> 'y' ORDER BY loss, p LIMIT 1),
g{r} AS (SELECT c.i, c.j, c.v - a.v * b.v / pp.v AS v FROM {g} c, b{r} JOIN {g} a ON a.j = b{r}.p JOIN {g} b ON b.i = b{r}.p JOIN {g} pp ON pp.i = b{r}.p AND pp.j = b{r}.p
 WHERE a.i = c.i AND b.j = c.j AND c.i <> b{r}.p AND c.j <> b{r}.p)"""
    return out


def _stats(spark, sf_dir, strategy="auto", degree=1):
    spec = discover.QuerySpec("o_orderkey", "y")
    q, n = discover.standardise_query(revenue(spark, sf_dir), spec)
    return discover.assemble(line_pool(spark, sf_dir), q, spec, n, strategy=strategy, degree=degree)


def _trace(spark, t, cols="round, cand_id, loss"):
    df = spark.createDataFrame([(r[0], r[1], float(r[2]), float(r[3]), float(r[4])) for r in t.rows], "round int, cand_id string, loss double, gain double, df double")
    return df.select("round", "cand_id", F.round("loss", 5).alias("loss"))


@query("gcv_round1", f"{_sweep_sql(1)} SELECT p AS cand_id, round(loss, 5) AS loss FROM b1")
def gcv_round1(spark, sf_dir):
    t = selection.forward_select(_stats(spark, sf_dir), budget=1)
    return _trace(spark, t).select("cand_id", "loss")


@query("gcv_round2", f"{_sweep_sql(2)} SELECT p AS cand_id, round(loss, 5) AS loss FROM b2")
def gcv_round2(spark, sf_dir):
    """Two rounds of the relational sweep. The triples are sums over the orders' rows, so no row is paired with its own columns by a join."""
    q = revenue(spark, sf_dir).select(profile.to_token("o_orderkey").alias("token"), F.col("y").cast("double").alias("y"))
    wide = scratch.cut(q.join(line_features(spark, sf_dir).select("token", *NAMES), "token", "left").select("y", *NAMES), "gram-rows")
    triples, n = gram.wide_triples(wide, NAMES, "y")
    got = sweep.forward(scratch.cut(triples, "gram-triples"), n, 2)
    return spark.createDataFrame([(got[1][1], float(got[1][2]))], "cand_id string, loss double").withColumn("loss", F.round("loss", 5))


@query("forward_select_orders", _sweep_sql(3) + " " + " UNION ALL ".join(f"SELECT {r} AS round, p AS cand_id, round(loss, 5) AS loss FROM b{r}" for r in (1, 2, 3)))
def forward_select_orders(spark, sf_dir):
    return _trace(spark, selection.forward_select(_stats(spark, sf_dir), budget=3))


@query("forward_per_round_orders", _sweep_sql(3) + " " + " UNION ALL ".join(f"SELECT {r} AS round, p AS cand_id, round(loss, 5) AS loss FROM b{r}" for r in (1, 2, 3)))
def forward_per_round_orders(spark, sf_dir):
    """The same picks with one vector of products per round instead of the pool's whole Gram."""
    stats = _stats(spark, sf_dir, "per_round")
    trace = selection.forward_select(stats, budget=3)
    stats.release()
    return _trace(spark, trace)


@query("forward_refit_orders", _sweep_sql(3) + " " + " UNION ALL ".join(f"SELECT {r} AS round, p AS cand_id, round(loss, 5) AS loss FROM b{r}" for r in (1, 2, 3)))
def forward_refit_orders(spark, sf_dir):
    """The same picks with a fresh factorisation for every trial."""
    stats = _stats(spark, sf_dir)
    trace = selection.forward_refit(stats, budget=3)
    stats.release()
    return _trace(spark, trace)


def _steps_sql(rounds: int) -> str:
    """Within-class scatter of the document columns (ridge on the diagonal) beside the classes' scaled sums, pivoted pick by pick; a round's gain is a
    column's squared sums over its own scatter."""
    out = f"""WITH {DOC_SQL}, lab AS (SELECT doc_id, quality AS cls FROM labels), sz AS (SELECT cls, count(*)::DOUBLE AS nc FROM lab GROUP BY 1),
dm AS (SELECT cand_id, avg(x) AS mx, stddev_pop(x) AS sx FROM dl JOIN lab USING (doc_id) GROUP BY 1),
dz AS MATERIALIZED (SELECT cand_id, doc_id, cls, (x - mx) / sx AS z FROM dl JOIN lab USING (doc_id) JOIN dm USING (cand_id) WHERE sx > 1e-12),
h0 AS MATERIALIZED (SELECT cand_id AS i, 'class ' || cls AS c, sum(z) / sqrt(any_value(nc)) AS s FROM dz JOIN sz USING (cls) GROUP BY cand_id, cls),
w0 AS MATERIALIZED (SELECT t.i, t.j, (t.v - b.v) * CASE WHEN t.i = t.j THEN 1 + 1e-6 ELSE 1 END AS v
  FROM (SELECT a.cand_id AS i, b.cand_id AS j, sum(a.z * b.z) AS v FROM dz a JOIN dz b USING (doc_id) GROUP BY 1, 2) t
  JOIN (SELECT a.i, b.i AS j, sum(a.s * b.s) AS v FROM h0 a JOIN h0 b USING (c) GROUP BY 1, 2) b ON t.i = b.i AND t.j = b.j)"""
    for r in range(1, rounds + 1):
        w, h = f"w{r - 1}", f"h{r - 1}"
        out += f""", p{r} AS MATERIALIZED (SELECT {h}.i AS p, sum(s * s) / any_value(v) AS gain FROM {h} JOIN {w} ON {w}.i = {h}.i AND {w}.j = {h}.i GROUP BY 1 ORDER BY gain DESC, p LIMIT 1),
d{r} AS MATERIALIZED (SELECT v AS d FROM {w}, p{r} WHERE i = p AND j = p),
h{r} AS MATERIALIZED (SELECT x.i, x.c, x.s - g.v * y.s / d AS s FROM {h} x, p{r}, d{r}, {h} y, {w} g WHERE y.i = p AND y.c = x.c AND g.i = x.i AND g.j = p AND x.i <> p),
w{r} AS MATERIALIZED (SELECT x.i, x.j, x.v - a.v * b.v / d AS v FROM {w} x, p{r}, d{r}, {w} a, {w} b WHERE a.i = x.i AND a.j = p AND b.i = p AND b.j = x.j AND x.i <> p AND x.j <> p)"""
    return out


def fisher_trace_sql(rounds: int, name: str = "p") -> str:
    """The picks while a round gains at least 0.001, with the negative of what they explain together."""
    all_rounds = " UNION ALL ".join(f"SELECT {r} AS round, {name} AS cand_id, gain FROM p{r}" for r in range(1, rounds + 1))
    return f"""{_steps_sql(rounds)}, tr AS ({all_rounds}) SELECT round, cand_id, round(-sum(gain) OVER (ORDER BY round), 5) AS loss FROM tr
QUALIFY min(gain) OVER (ORDER BY round) >= 1e-3"""


@query("forward_select_quality", fisher_trace_sql(4))
def forward_select_quality(spark, sf_dir):
    labels = load(spark, sf_dir, "labels").select("doc_id", "quality")
    stats = discover.assemble(_doc_pool(spark, sf_dir), labels, discover.QuerySpec("doc_id", "quality", "classification"), labels.count())
    return _trace(spark, selection.forward_select(stats, budget=4))


def _backward_sql(budget: int) -> str:
    """All features swept in, which leaves minus the inverse scatter beside the weights, then the least useful one swept out again, round by round.

    Assumes, as holds on these tables, that no feature is collinear with those before it.
    """
    m, names = len(NAMES), sorted(NAMES)
    out = f"""{_sweep_sql(0).replace("g0 AS (", "g0 AS MATERIALIZED (")}, s0 AS MATERIALIZED (SELECT i, j, v FROM g0)"""
    for r, p in enumerate(names, 1):
        g = f"s{r - 1}"
        out += f""", s{r} AS MATERIALIZED (SELECT x.i, x.j, CASE WHEN x.i = '{p}' AND x.j = '{p}' THEN -1 / d.v WHEN x.i = '{p}' OR x.j = '{p}' THEN x.v / d.v ELSE x.v - a.v * b.v / d.v END AS v
 FROM {g} x JOIN {g} a ON a.i = x.i AND a.j = '{p}' JOIN {g} b ON b.i = '{p}' AND b.j = x.j, (SELECT v FROM {g} WHERE i = '{p}' AND j = '{p}') d)"""
    for r in range(1, m + 1):
        g = f"s{m + r - 1}"
        out += f""", o{r} AS MATERIALIZED (SELECT w.i AS p, w.v * w.v / -d.v AS rise FROM {g} w JOIN {g} d ON d.i = w.i AND d.j = w.i WHERE w.j = 'y' AND w.i <> 'y' ORDER BY rise, p LIMIT 1),
s{m + r} AS MATERIALIZED (SELECT x.i, x.j, x.v - a.v * b.v / d.v AS v FROM {g} x, o{r}, {g} a, {g} b, {g} d
 WHERE a.i = x.i AND a.j = p AND b.i = p AND b.j = x.j AND d.i = p AND d.j = p AND x.i <> p AND x.j <> p)"""
    rows = f"SELECT 0 AS round, '' AS cand_id, v / n / power(1 - {m + 1} / n, 2) AS loss FROM s{m}, tot WHERE i = 'y' AND j = 'y'"
    for r in range(1, m + 1):
        rows += f" UNION ALL SELECT {r}, p, v / n / power(1 - {m + 1 - r} / n, 2) FROM o{r}, s{m + r}, tot WHERE i = 'y' AND j = 'y'"
    return f"""{out}, tr AS (SELECT round, cand_id, loss, loss - lag(loss) OVER (ORDER BY round) AS rise FROM ({rows}))
SELECT round, cand_id, round(loss, 5) AS loss FROM tr WHERE round > 0 QUALIFY max(CASE WHEN round > {m - budget} THEN rise ELSE 0 END) OVER (ORDER BY round) <= 1e-3"""


@query("backward_orders", _backward_sql(4))
def backward_orders(spark, sf_dir):
    t = selection.backward_eliminate(_stats(spark, sf_dir), budget=4)
    return _trace(spark, t)


def _powers_sql(rounds: int) -> str:
    """Powers 1 to 3 of every standardised feature, standardised again; a round takes the three that explain most together, by elimination."""
    zp = f"""{ZL_SQL}, tot AS (SELECT count(*)::DOUBLE AS n, avg(y) AS my, stddev_pop(y) AS sy FROM rev),
pw AS (SELECT cand_id, e AS p, k, power(z, e) AS x FROM z, (SELECT unnest([1, 2, 3]) AS e)),
pm AS (SELECT cand_id, p, avg(x) AS mx, stddev_pop(x) AS sx FROM pw GROUP BY 1, 2),
zz AS MATERIALIZED (SELECT cand_id || '^' || p AS i, k, (x - mx) / sx AS z FROM pw JOIN pm USING (cand_id, p) WHERE sx > 1e-12 UNION ALL SELECT 'y', k, (y - my) / sy FROM rev, tot),
g0 AS MATERIALIZED (SELECT a.i AS i, b.i AS j, sum(a.z * b.z) * CASE WHEN a.i = b.i AND a.i <> 'y' THEN 1 + 1e-6 ELSE 1 END AS v FROM zz a JOIN zz b USING (k) GROUP BY a.i, b.i)"""
    cell = lambda a, b: f"max(v) FILTER (WHERE i[-1] = '{a}' AND j[-1] = '{b}')"
    for r in range(1, rounds + 1):
        g, cells = f"g{3 * (r - 1)}", ", ".join(f"{cell(a, b)} AS {n}" for a, b, n in (("1", "1", "a"), ("1", "2", "b"), ("1", "3", "c"), ("2", "2", "d"), ("2", "3", "e"), ("3", "3", "f"), ("1", "y", "s"), ("2", "y", "t"), ("3", "y", "u")))
        zp += f""", c{r} AS MATERIALIZED (SELECT split_part(i, '^', 1) AS p, {cells} FROM {g} WHERE i <> 'y' AND (j = 'y' OR split_part(i, '^', 1) = split_part(j, '^', 1)) GROUP BY 1),
e{r} AS (SELECT p, a, s, d - b * b / a AS d2, e - b * c / a AS e2, f - c * c / a AS f2, t - b * s / a AS t2, u - c * s / a AS u2 FROM c{r}),
b{r} AS MATERIALIZED (SELECT p, ((SELECT v FROM {g} WHERE i = 'y' AND j = 'y') - s * s / a - t2 * t2 / d2 - power(u2 - e2 * t2 / d2, 2) / (f2 - e2 * e2 / d2)) / n / power(1 - {3 * r + 1} / n, 2) AS loss
 FROM e{r}, tot ORDER BY loss, p LIMIT 1)"""
        for e in (1, 2, 3):
            h = f"g{3 * (r - 1) + e - 1}"
            zp += f""", g{3 * (r - 1) + e} AS MATERIALIZED (SELECT x.i, x.j, x.v - l.v * q.v / o.v AS v FROM {h} x, b{r}, {h} l, {h} q, {h} o
 WHERE l.i = x.i AND l.j = p || '^{e}' AND q.i = l.j AND q.j = x.j AND o.i = l.j AND o.j = l.j AND x.i <> l.j AND x.j <> l.j)"""
    return zp + " " + " UNION ALL ".join(f"SELECT {r} AS round, p AS cand_id, round(loss, 5) AS loss FROM b{r}" for r in range(1, rounds + 1))


@query("forward_powers_orders", _powers_sql(3))
def forward_powers_orders(spark, sf_dir):
    return _trace(spark, selection.forward_select(_stats(spark, sf_dir, degree=3), budget=3))


@query("augment_orders", f"WITH {FEATURE_SQL} SELECT o_orderkey, max_price, nz_flag FROM orders LEFT JOIN feats ON k = o_orderkey")
def augment_orders(spark, sf_dir):
    o = load(spark, sf_dir, "orders").select("o_orderkey")
    return augment.augment_wide(o, "o_orderkey", line_features(spark, sf_dir), ["max_price", "nz_flag"])


@query("augment_rowcount", f"WITH {FEATURE_SQL} SELECT count(*) AS rows_before, (SELECT count(*) FROM orders LEFT JOIN feats ON k = o_orderkey) AS rows_after, (SELECT count(*) FROM orders LEFT JOIN feats ON k = o_orderkey WHERE k IS NULL) AS missing FROM orders")
def augment_rowcount(spark, sf_dir):
    o = load(spark, sf_dir, "orders").select("o_orderkey")
    a = augment.augment_wide(o, "o_orderkey", line_features(spark, sf_dir), ["nz_flag"])
    counts = a.agg(F.count(F.lit(1)).alias("rows_after"), F.count_if(F.col("nz_flag").isNull()).alias("missing"))
    return counts.select(F.lit(o.count()).cast("long").alias("rows_before"), "rows_after", "missing")


@query("trial_batches_orders", f"""{_sweep_sql(0)} SELECT s.i AS cand_id, round(((SELECT v FROM g0 WHERE i = 'y' AND j = 'y') - s.v * s.v / d.v) / n / power(1 - 2 / n, 2), 5) AS loss
FROM g0 s JOIN g0 d ON d.i = s.i AND d.j = s.i, tot WHERE s.j = 'y' AND s.i <> 'y'""")
def trial_batches_orders(spark, sf_dir):
    """Every candidate's loss in the first round, scored in batches on the executors."""
    from lakegram.functions import gso
    from lakegram.plans import batches

    p = _stats(spark, sf_dir)
    scored = batches.evaluate_batches(batches.candidate_rows(spark, p, []), gso.empty(), p.n, p.yy)
    return scored.select("cand_id", F.round("loss", 5).alias("loss"))


@query("qr_slope_orders", f"{JOINED_SQL} SELECT round(regr_slope(y, x), 5) AS slope FROM j WHERE cand_id = 'max_price'")
def qr_slope_orders(spark, sf_dir):
    """Least squares by block QR of the rows: intercept and one feature."""
    from lakegram.functions.solvers import qr_rows

    y = revenue(spark, sf_dir)
    j = augment.augment_wide(y, "o_orderkey", line_features(spark, sf_dir), ["max_price"]).withColumn("one", F.lit(1.0))
    _, beta = qr_rows(j, ["one", "max_price"], "y")
    return spark.createDataFrame([(float(beta[1]),)], "slope double").select(F.round("slope", 5).alias("slope"))


@query("udaf_gram_orders", f"{JOINED_SQL} SELECT cand_id, round(avg(x * y) / 1000000, 5) AS xy FROM j GROUP BY 1")
def udaf_gram_orders(spark, sf_dir):
    """Query-candidate products by a grouped pandas aggregate."""
    from lakegram.functions.udfs import udaf_gram

    y = revenue(spark, sf_dir).select(profile.to_token("o_orderkey").alias("token"), (F.col("y") / 1e6).alias("y"))
    j = line_pool(spark, sf_dir).join(y, "token")
    g = j.groupBy("cand_id").agg(udaf_gram()(F.lit(1.0), F.col("x"), F.col("y")).alias("v"))
    return g.join(j.groupBy("cand_id").count(), "cand_id").select("cand_id", F.round(F.col("v") / F.col("count"), 5).alias("xy"))


@query("bucketed_join_tokens", "SELECT count(*) AS matched FROM customer JOIN (SELECT DISTINCT o_custkey FROM orders) ON o_custkey = c_custkey")
def bucketed_join_tokens(spark, sf_dir):
    """Overlap of two bucketed token tables; the join needs no exchange."""
    import uuid

    from lakegram.operators.index import write_bucketed

    tag = uuid.uuid4().hex[:8]
    for name, table, key in (("a", "customer", "c_custkey"), ("b", "orders", "o_custkey")):
        write_bucketed(retrieve.query_tokens(load(spark, sf_dir, table), key), f"lg_tokens_{name}_{tag}", 4)
    return spark.table(f"lg_tokens_a_{tag}").join(spark.table(f"lg_tokens_b_{tag}").hint("merge"), "token").agg(F.count(F.lit(1)).alias("matched"))
