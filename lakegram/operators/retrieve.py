"""Retrieval of joinable tables by key overlap, and of their sketches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lakegram.operators.profile import to_token

#: Distinct query tokens up to this number are broadcast to the postings (about 64 bytes each); more are joined by hash.
BROADCAST_TOKENS = 500_000


def query_tokens(q: DataFrame, key: str) -> DataFrame:
    return q.select(to_token(key).alias("token")).where("token is not null").distinct()


def _matched(postings: DataFrame, tokens: DataFrame, n_tokens: int | None) -> DataFrame:
    small = n_tokens is not None and n_tokens <= BROADCAST_TOKENS
    return postings.join(F.broadcast(tokens) if small else tokens, "token")


def overlap_topk(postings: DataFrame, tokens: DataFrame, k: int | None = 20, unit: str = "key", exclude: list[int] | None = None, min_overlap: int = 1,
                 min_coverage: float = 0.0, with_rows: bool = False, n_tokens: int | None = None) -> DataFrame:
    """(table_id, key_col_id, overlap, coverage, rank): key columns by the number of query tokens that they hold.

    A token is once in a (table, key column), so counting rows counts tokens. Ties go to the smaller ids. ``unit="table"``
    keeps a table's best key only. ``exclude`` leaves out tables, such as the query's own. ``with_rows`` adds the matched tokens.
    """
    n_tokens = tokens.count() if n_tokens is None else n_tokens
    p = postings.where(~F.col("table_id").isin(exclude)) if exclude else postings
    aggs = [F.count(F.lit(1)).alias("overlap")] + ([F.sort_array(F.collect_list("token")).alias("tokens")] if with_rows else [])
    hits = _matched(p, tokens, n_tokens).groupBy("table_id", "key_col_id").agg(*aggs).withColumn("coverage", F.col("overlap") / F.lit(float(max(1, n_tokens))))
    hits = hits.where((F.col("overlap") >= min_overlap) & (F.col("coverage") >= min_coverage))
    order = [F.desc("overlap"), "table_id", "key_col_id"]
    if unit == "table":
        hits = hits.withColumn("__b", F.row_number().over(Window.partitionBy("table_id").orderBy(*order))).where("__b = 1").drop("__b")
    hits = hits.orderBy(*order)
    hits = hits.limit(k) if k else hits
    return hits.withColumn("rank", F.row_number().over(Window.orderBy(*order)))  # at most k rows, or one per key column


def fetch_sketches(entries: DataFrame, hits: list[tuple[int, int]], tokens: DataFrame, n_tokens: int | None = None) -> DataFrame:
    """Entries of the hit key columns whose tokens the query has. Hits are pushed to the scan as partition filters."""
    cond = F.lit(False)
    for t, k in hits:
        cond = cond | ((F.col("table_id") == t) & (F.col("key_col_id") == k))
    return _matched(entries.where(cond), tokens, n_tokens)


def to_long(sketches: DataFrame, catalogue: DataFrame) -> DataFrame:
    """(cand_id, token, x): the feature space; null values are unmatched for their candidate only.

    The catalogue may be that of the hits alone, and Spark decides how to join it.
    """
    cat = catalogue.select(F.col("table_id").alias("c_t"), F.col("key_col_id").alias("c_k"), F.col("pos").alias("c_p"), "cand_id")
    long = sketches.select("token", "table_id", "key_col_id", F.posexplode("feat").alias("pos", "x")).where("x is not null and not isnan(x)")
    return long.join(cat, (F.col("table_id") == F.col("c_t")) & (F.col("key_col_id") == F.col("c_k")) & (F.col("pos") == F.col("c_p"))).select("cand_id", "token", "x")


# ---- the same two queries as SQL text


def sql_overlap(spark: SparkSession, postings: DataFrame, tokens: DataFrame, k: int) -> DataFrame:
    postings.createOrReplaceTempView("lg_postings")
    tokens.createOrReplaceTempView("lg_tokens")
    return spark.sql("""
        SELECT table_id, key_col_id, count(*) AS overlap FROM lg_postings LEFT SEMI JOIN lg_tokens USING (token)
        GROUP BY table_id, key_col_id ORDER BY overlap DESC, table_id, key_col_id LIMIT :k""", args={"k": k})


def sql_fetch(spark: SparkSession, entries: DataFrame, hits: DataFrame, tokens: DataFrame) -> DataFrame:
    entries.createOrReplaceTempView("lg_entries")
    hits.createOrReplaceTempView("lg_hits")
    tokens.createOrReplaceTempView("lg_tokens")
    return spark.sql("""
        SELECT e.* FROM lg_entries e LEFT SEMI JOIN lg_hits h ON e.table_id = h.table_id AND e.key_col_id = h.key_col_id
        LEFT SEMI JOIN lg_tokens t ON e.token = t.token""")
