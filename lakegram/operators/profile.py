"""Column profiles of lake tables and the verdicts which columns are keys and which are features."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

NUMERIC = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DecimalType)
SCHEMA = "col string, dtype_class string, n long, n_distinct long, null_frac double, avg_len double"


def to_token(col: str | Column, lower: bool = False) -> Column:
    """The text under which key cells join: trimmed, whole floats as integers, dates in ISO form; null stays null."""
    c = F.col(col) if isinstance(col, str) else col
    text = F.trim(c.cast("string"))
    whole = F.regexp_replace(text, r"^(-?[0-9]+)\.0+$", "$1")
    return F.lower(whole) if lower else whole


def dtype_class(kind: T.DataType) -> str:
    if isinstance(kind, NUMERIC):
        return "numeric"
    if isinstance(kind, (T.StringType, T.BooleanType)):
        return "categorical"
    if isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        return "temporal"
    return "nested"


def sample_rows(df: DataFrame, n: int = 10_000, seed_cols: list[str] | None = None, total: int | None = None) -> DataFrame:
    """At most ``n`` rows: the first by md5 of ``seed_cols`` (repeatable anywhere), or a block sample when ``total`` is known.

    The hash order sorts the table and is for tests and small tables; a large table passes its row count.
    """
    if seed_cols:
        return df.orderBy(F.md5(F.concat_ws("|", *[F.col(c).cast("string") for c in seed_cols])), *seed_cols).limit(n)
    if total and total > n:
        return df.sample(fraction=min(1.0, 1.2 * n / total), seed=42).orderBy(F.rand(42)).limit(n)  # a limit alone would leave out the last rows
    return df.limit(n)


def profile_columns(df: DataFrame, exact: bool = True, rsd: float = 0.02) -> DataFrame:
    """One row per column: class, rows, distinct values, share of nulls, mean text length. One aggregation over all columns."""
    distinct = F.count_distinct if exact else (lambda c: F.approx_count_distinct(c, rsd))
    aggs = [F.count(F.lit(1)).alias("__n")]
    for i, f in enumerate(df.schema.fields):
        c = F.col(f"`{f.name}`")
        cell = c if dtype_class(f.dataType) != "nested" else F.to_json(F.struct(c))
        aggs += [distinct(cell).alias(f"__d{i}"), F.count(c).alias(f"__c{i}"),
                 (F.avg(F.length(c)) if isinstance(f.dataType, T.StringType) else F.lit(None).cast("double")).alias(f"__l{i}")]
    one = df.agg(*aggs)
    rows = F.array(*[F.struct(F.lit(f.name).alias("col"), F.lit(dtype_class(f.dataType)).alias("dtype_class"), F.col("__n").alias("n"), F.col(f"__d{i}").alias("n_distinct"),
                              F.when(F.col("__n") > 0, 1 - F.col(f"__c{i}") / F.col("__n")).otherwise(0.0).alias("null_frac"), F.col(f"__l{i}").alias("avg_len"))
                     for i, f in enumerate(df.schema.fields)])
    return one.select(F.inline(rows))


def judge_columns(profile: DataFrame, min_card: float = 0.01, max_null: float = 0.8, max_len: float = 100.0, min_distinct: int = 2, strict: bool = False) -> DataFrame:
    """profile -> is_key, is_feature. Keys need ``min_card`` distinct values a row; features only vary, unless ``strict``.

    Both must not be mostly missing, long text or constant. Numeric cells of fractional keys are allowed as tokens.
    """
    filled = F.col("null_frac") <= max_null
    short = F.coalesce(F.col("avg_len"), F.lit(0.0)) <= max_len
    varied = F.col("n_distinct") >= min_distinct
    dense = F.col("n_distinct") >= F.col("n") * min_card
    scalar = F.col("dtype_class") != "nested"
    usable = filled & short & varied & F.col("dtype_class").isin("numeric", "categorical")
    return profile.withColumn("is_key", filled & short & varied & dense & scalar & (F.col("dtype_class") != "temporal")).withColumn(
        "is_feature", (usable & dense) if strict else usable)


def split_columns(df: DataFrame, verdicts: list, key: str | None = None, max_categories: int = 50) -> tuple[list[str], list[str], list[str]]:
    """(keys, numeric features, categorical features) from collected verdict rows."""
    keys = [r["col"] for r in verdicts if r["is_key"]]
    numeric = [r["col"] for r in verdicts if r["is_feature"] and r["dtype_class"] == "numeric" and r["col"] != key]
    categorical = [r["col"] for r in verdicts if r["is_feature"] and r["dtype_class"] == "categorical" and r["n_distinct"] <= max_categories and r["col"] != key]
    return keys, numeric, categorical


def normalise_types(df: DataFrame) -> DataFrame:
    """Dates as days, year, month and weekday; booleans as text; numeric text as numbers when all of it parses."""
    out = []
    for f in df.schema.fields:
        c = F.col(f"`{f.name}`")
        if dtype_class(f.dataType) == "temporal":
            d = c.cast("date")
            out += [F.datediff(d, F.lit("1970-01-01").cast("date")).cast("long").alias(f"{f.name}_days"), F.year(d).cast("long").alias(f"{f.name}_year"),
                    F.month(d).cast("long").alias(f"{f.name}_month"), F.dayofweek(d).cast("long").alias(f"{f.name}_dow")]
        elif isinstance(f.dataType, T.BooleanType):
            out.append(c.cast("string").alias(f.name))
        else:
            out.append(c)
    texts = [f.name for f in df.schema.fields if isinstance(f.dataType, T.StringType)]
    if texts:
        bad = df.agg(*[F.count_if(F.col(f"`{t}`").isNotNull() & F.expr(f"try_cast(`{t}` as double)").isNull()).alias(t) for t in texts],
                     *[F.count(f"`{t}`").alias(f"__n_{t}") for t in texts]).first()
        df2 = df.select(*out)
        for t in texts:
            if bad[t] == 0 and bad[f"__n_{t}"]:
                df2 = df2.withColumn(t, F.expr(f"try_cast(`{t}` as double)"))
        return df2
    return df.select(*out)
