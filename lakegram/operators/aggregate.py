"""Per-key feature tables: numeric aggregates, category shares, and all keys of a table in one scan."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lakegram.operators.profile import to_token

AGGS = ("max", "min", "mean", "median")


def _agg(name: str, c: Column, median: str) -> Column:
    if name == "median":
        if median == "exact":
            return F.median(c)
        return F.percentile_approx(c, 0.5, 1000).cast("double") if median == "approx" else F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double(c), F.lit(0.5))
    return {"max": F.max, "min": F.min, "mean": F.avg}[name](c)


def aggregate_numeric(df: DataFrame, key: str, cols: list[str], aggs=AGGS, median: str = "exact") -> DataFrame:
    """(token, n, <agg>_<col> ...): one row per key. Empty groups have no row; a group of nulls has null values.

    ``median`` exact sorts each group; approx and kll are mergeable, so a hot key is folded before the shuffle.
    """
    # source columns get names of their own: one may be called token
    d = df.select(to_token(key).alias("token"), *[F.col(c).cast("double").alias(f"__x{i}") for i, c in enumerate(cols)]).where("token is not null")
    return d.groupBy("token").agg(F.count(F.lit(1)).alias("n"), *[_agg(a, F.col(f"__x{i}"), median).cast("double").alias(f"{a}_{c}") for i, c in enumerate(cols) for a in aggs])


def aggregate_categorical(df: DataFrame, key: str, cols: list[str], encoding: str = "relative", keep_mean: bool = True) -> DataFrame:
    """(token, max_<col>, nonzero_<col>, mean_<col>): summary of each key's category shares (or counts).

    Counts per (key, category) come first and are folded before the shuffle; absent categories are never materialised: they
    leave the maximum alone, nonzero counts what is there, and the mean is the total over the dictionary's size.
    """
    parts = []
    # one scan for the dictionary sizes of all columns
    sizes = df.where(to_token(key).isNotNull()).agg(*[F.count_distinct(F.col(c).cast("string")).alias(f"__d{i}") for i, c in enumerate(cols)]).first()
    for i, c in enumerate(cols):
        d = df.select(to_token(key).alias("token"), F.col(c).cast("string").alias("cat")).where("token is not null and cat is not null")
        per = d.groupBy("token", "cat").agg(F.count(F.lit(1)).alias("k"))
        dictionary = sizes[i] or 1
        top, total = F.max("k"), F.sum("k")
        if encoding == "relative":
            aggs = [(top / total).alias(f"max_{c}"), F.count(F.lit(1)).cast("double").alias(f"nonzero_{c}"), F.lit(1.0 / dictionary).alias(f"mean_{c}")]
        else:
            aggs = [top.cast("double").alias(f"max_{c}"), F.count(F.lit(1)).cast("double").alias(f"nonzero_{c}"), (total / F.lit(float(dictionary))).alias(f"mean_{c}")]
        parts.append(per.groupBy("token").agg(*(aggs if keep_mean else aggs[:2])))
    return reduce(lambda a, b: a.join(b, "token", "full"), parts)


def feature_table(df: DataFrame, key: str, numeric: list[str], categorical: list[str], aggs=AGGS, encoding: str = "relative", median: str = "exact") -> DataFrame:
    """All features of a table for one key; both sides are partitioned by the token, so the join moves nothing more."""
    num = aggregate_numeric(df, key, numeric, aggs, median)
    if not categorical:
        return num
    return num.join(aggregate_categorical(df, key, categorical, encoding, keep_mean=encoding != "relative"), "token", "left")


def aggregate_all_keys(df: DataFrame, keys: list[str], cols: list[str], aggs=AGGS, how: str = "sets", median: str = "exact") -> DataFrame:
    """(key_col, token, n, <agg>_<col> ...) for several keys: one scan by GROUPING SETS, or one per key (``how="loop"``).

    A key that is also a feature column is carried twice, so its grouping does not null the values.
    """
    if how == "loop":
        return reduce(DataFrame.unionByName, [aggregate_numeric(df, k, cols, aggs, median).withColumn("key_col", F.lit(k)) for k in keys]).select(
            "key_col", "token", "n", *[f"{a}_{c}" for c in cols for a in aggs])
    named = df.select(*[to_token(k).alias(f"__k{i}") for i, k in enumerate(keys)], *[F.col(c).cast("double").alias(f"__x{i}") for i, c in enumerate(cols)])
    ks = [F.col(f"__k{i}") for i in range(len(keys))]
    grouped = named.groupingSets([[k] for k in ks], *ks).agg(
        F.grouping_id().alias("__g"), F.count(F.lit(1)).alias("n"), *[_agg(a, F.col(f"__x{i}"), median).cast("double").alias(f"{a}_{c}") for i, c in enumerate(cols) for a in aggs])
    # grouping_id has a zero bit, from the left, for the key that is grouped by
    full = (1 << len(keys)) - 1
    which = F.element_at(F.create_map(*[x for i, k in enumerate(keys) for x in (F.lit(full ^ (1 << (len(keys) - 1 - i))).cast("long"), F.lit(k))]), F.col("__g").cast("long"))
    token = F.coalesce(*ks)
    return grouped.select(which.alias("key_col"), token.alias("token"), "n", *[f"{a}_{c}" for c in cols for a in aggs]).where("token is not null")


def category_map(df: DataFrame, key: str, col: str) -> DataFrame:
    """(token, freq map<category, count>): the mergeable state of category shares."""
    per = df.select(to_token(key).alias("token"), F.col(col).cast("string").alias("cat")).where("token is not null and cat is not null").groupBy("token", "cat").count()
    return per.groupBy("token").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("cat", "count")))).alias("freq"))
