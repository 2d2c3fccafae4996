"""Relational operators around discovery on the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from lakegram.operators import profile, relational
from lakegram.queries.registry import query
from lakegram.sources.lake import load, noise_table, web_like

R6 = lambda c: F.round(c, 6)


@query("asof_last_order", """WITH o AS (SELECT o_custkey, o_orderdate, max(struct_pack(p := o_totalprice, k := o_orderkey)) AS v FROM orders GROUP BY 1, 2)
SELECT event_id, o.v.p AS last_o_totalprice, o.v.k AS last_o_orderkey FROM events ASOF LEFT JOIN o ON user_id = o_custkey AND ts >= o_orderdate""")
def asof_last_order(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", F.col("user_id").alias("key"), F.col("ts").alias("at"))
    o = load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key"), F.col("o_orderdate").alias("at"), "o_totalprice", "o_orderkey")
    return relational.asof_join(e, o, "key", "at", ["o_totalprice", "o_orderkey"]).select("event_id", "last_o_totalprice", "last_o_orderkey")


@query("range_join_events", """SELECT a.event_id, count(*) AS n, round(sum(b.value), 4) AS total FROM events a JOIN events b ON a.user_id = b.user_id
AND epoch(b.ts)::BIGINT BETWEEN epoch(a.ts)::BIGINT - 21600 AND epoch(a.ts)::BIGINT GROUP BY 1""")
def range_join_events(spark, sf_dir):
    """What a user did in the six hours before each event, in whole seconds to the nearest, halves to the even one."""
    at = F.rint(F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).cast("long")
    e = load(spark, sf_dir, "events").select(F.col("user_id").alias("key"), "event_id", at.alias("at"), "value")
    spans = e.select("key", F.col("event_id").alias("anchor"), (F.col("at") - 21600).alias("lo"), F.col("at").alias("hi"))
    j = relational.interval_join(e, spans, ["key"], "at", "lo", "hi", 21600)
    return j.groupBy(F.col("anchor").alias("event_id")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


@query("rollup_geo", "SELECT r_name, n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_geo(spark, sf_dir):
    c = load(spark, sf_dir, "customer").join(F.broadcast(load(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("customers"))


@query("cube_flags", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS DOUBLE) AS qty FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube_flags(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("double").alias("qty"))


@query("grouping_sets_keys", """SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping(o_orderstatus) * 2 + grouping(o_orderpriority) AS g FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())""")
def grouping_sets_keys(spark, sf_dir):
    o = load(spark, sf_dir, "orders")
    s, p = F.col("o_orderstatus"), F.col("o_orderpriority")
    return o.groupingSets([[s], [p], []], s, p).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("g"))


def _tokens(spark, sf_dir):
    return (load(spark, sf_dir, "customer").select(profile.to_token("c_custkey").alias("token")), load(spark, sf_dir, "events").select(profile.to_token("user_id").alias("token")))


_C, _E = "SELECT CAST(c_custkey AS VARCHAR) AS token FROM customer", "SELECT CAST(user_id AS VARCHAR) AS token FROM events"


@query("set_intersect_tokens", f"{_C} INTERSECT {_E}")
def set_intersect_tokens(spark, sf_dir):
    return relational.token_sets(*_tokens(spark, sf_dir), "intersect")


@query("set_except_tokens", f"{_C} EXCEPT {_E}")
def set_except_tokens(spark, sf_dir):
    return relational.token_sets(*_tokens(spark, sf_dir), "except")


@query("anti_unmatched", "SELECT o_orderkey FROM orders ANTI JOIN lineitem ON l_orderkey = o_orderkey")
def anti_unmatched(spark, sf_dir):
    return load(spark, sf_dir, "orders").select("o_orderkey").join(load(spark, sf_dir, "lineitem").select("l_orderkey"), F.col("l_orderkey") == F.col("o_orderkey"), "left_anti")


@query("semi_matched", "SELECT c_custkey FROM customer SEMI JOIN events ON user_id = c_custkey")
def semi_matched(spark, sf_dir):
    return load(spark, sf_dir, "customer").select("c_custkey").join(load(spark, sf_dir, "events").select("user_id"), F.col("user_id") == F.col("c_custkey"), "left_semi")


@query("topk_per_table", "SELECT o_custkey, o_orderkey, o_totalprice FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")
def topk_per_table(spark, sf_dir):
    o = load(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_totalprice")
    return relational.topk_per_group(o, ["o_custkey"], [F.desc("o_totalprice"), F.col("o_orderkey")], 2)


@query("window_ntile_bins", "SELECT CAST(bin AS INTEGER) AS bin, count(*) AS n, min(o_totalprice) AS low, max(o_totalprice) AS high FROM (SELECT o_totalprice, ntile(4) OVER (ORDER BY o_totalprice, o_orderkey) AS bin FROM orders) GROUP BY 1")
def window_ntile_bins(spark, sf_dir):
    b = relational.equi_height_bins(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), "o_totalprice", ["o_orderkey"])
    return b.groupBy("bin").agg(F.count(F.lit(1)).alias("n"), F.min("o_totalprice").alias("low"), F.max("o_totalprice").alias("high"))


@query("running_gain", "SELECT yr, n, CAST(sum(n) OVER (ORDER BY yr) AS BIGINT) AS total FROM (SELECT year(o_orderdate) AS yr, count(*) AS n FROM orders GROUP BY 1)")
def running_gain(spark, sf_dir):
    y = load(spark, sf_dir, "orders").groupBy(F.year("o_orderdate").cast("long").alias("yr")).agg(F.count(F.lit(1)).alias("n"))
    return relational.running_gain(y, "yr", "n")


@query("lag_features", "SELECT o_orderkey, o_totalprice - lag(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS rise FROM orders")
def lag_features(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(spark, sf_dir, "orders").select("o_orderkey", (F.col("o_totalprice") - F.lag("o_totalprice").over(w)).alias("rise"))


@query("json_props_agg", "SELECT event_type, count(*) AS n, min(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS low, max(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS high, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY 1")
def json_props_agg(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_type", F.get_json_object("props", "$.k").cast("long").alias("k"))
    return e.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.min("k").alias("low"), F.max("k").alias("high"), F.sum("k").alias("total"))


@query("array_dot_embeddings", "SELECT a.vec_id, round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 4) AS dot FROM embeddings a, (SELECT embedding FROM embeddings WHERE vec_id = 0) b")
def array_dot_embeddings(spark, sf_dir):
    e = load(spark, sf_dir, "embeddings")
    one = e.where("vec_id = 0").first()["embedding"]
    prod = F.zip_with(F.col("embedding"), F.array(*[F.lit(float(x)) for x in one]), lambda a, b: a.cast("double") * b)
    return e.select("vec_id", F.round(F.aggregate(prod, F.lit(0.0), lambda s, x: s + x), 4).alias("dot"))


@query("dates_features", """SELECT o_orderkey, CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS o_orderdate_days, year(o_orderdate) AS o_orderdate_year,
month(o_orderdate) AS o_orderdate_month, dayofweek(o_orderdate) + 1 AS o_orderdate_dow FROM orders""")
def dates_features(spark, sf_dir):
    return profile.normalise_types(load(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate"))


@query("levenshtein_keys", """WITH b AS (SELECT DISTINCT p_brand AS brand FROM part) SELECT x.brand AS a, y.brand AS b, CAST(levenshtein(x.brand, y.brand) AS INTEGER) AS dist FROM b x, b y
WHERE substr(x.brand, 1, 3) = substr(y.brand, 1, 3) AND x.brand < y.brand AND levenshtein(x.brand, y.brand) <= 1""")
def levenshtein_keys(spark, sf_dir):
    b = load(spark, sf_dir, "part").select("p_brand").distinct()
    return relational.fuzzy_join(b.select(F.col("p_brand").alias("a")), b.select(F.col("p_brand").alias("b")), "a", "b").where("a < b").select("a", "b", "dist")


@query("noise_features", "SELECT c_custkey, (c_custkey * 6029 + 29) % 1000 / 1000.0::DOUBLE AS noise0 FROM customer")
def noise_features(spark, sf_dir):
    return noise_table(load(spark, sf_dir, "customer"), "c_custkey").select("c_custkey", "noise0")


@query("web_like_small_tables", """SELECT table_id, CAST(o_custkey AS VARCHAR) AS token, count(*) AS n, max(o_totalprice) AS max, min(o_totalprice) AS min FROM
(SELECT CAST(o_orderkey // 67 AS BIGINT) AS table_id, o_custkey, o_totalprice FROM orders) GROUP BY 1, 2""")
def web_like_small_tables(spark, sf_dir):
    from lakegram.operators.index import small_tables

    o = load(spark, sf_dir, "orders").select(F.expr("o_orderkey div 67").alias("table_id"), profile.to_token("o_custkey").alias("key"), F.lit("o_totalprice").alias("source_col"), F.col("o_totalprice").alias("x"))
    return small_tables(o, ("max", "min")).drop("source_col")


@query("udtf_triangle", """SELECT s_suppkey, unnest([0, 0, 1]) AS i, unnest([1, 2, 2]) AS j,
round(unnest([s_suppkey::DOUBLE * s_nationkey::DOUBLE, s_suppkey::DOUBLE * s_acctbal, s_nationkey::DOUBLE * s_acctbal]), 4) AS v FROM supplier""")
def udtf_triangle(spark, sf_dir):
    """Pair products of a row's values by a table function."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="i int, j int, v double")
    class Triangle:
        def eval(self, vec: list):
            for i, a in enumerate(vec):
                for j in range(i + 1, len(vec)):
                    yield i, j, None if a is None or vec[j] is None else a * vec[j]

    spark.udtf.register("lg_triangle", Triangle)
    load(spark, sf_dir, "supplier").select("s_suppkey", F.array(F.col("s_suppkey").cast("double"), F.col("s_nationkey").cast("double"), "s_acctbal").alias("vec")).createOrReplaceTempView("lg_vectors")
    return spark.sql("SELECT s_suppkey, t.i, t.j, round(t.v, 4) AS v FROM lg_vectors, LATERAL lg_triangle(vec) t")
