"""Left joins of selected features; the query keeps its rows, their number and their columns."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakegram.operators.index import Feature
from lakegram.operators.profile import to_token


def augment_wide(q: DataFrame, key: str, features: DataFrame, cols: list[str], names: list[str] | None = None) -> DataFrame:
    """Columns of one feature table (token unique) beside the query's; missing where the token has no row."""
    f = features.select(F.col("token").alias("__t"), *[F.col(c).alias(n) for c, n in zip(cols, names or cols)])
    return q.join(f, to_token(key) == F.col("__t"), "left").drop("__t")


def augment(q: DataFrame, key: str, selected: list[Feature], entries: DataFrame) -> DataFrame:
    """One left join per (table, key column) that won, reading only its partition of the index."""
    out = q
    by: dict[tuple[int, int], list[Feature]] = {}
    for f in selected:
        by.setdefault((f.table_id, f.key_col_id), []).append(f)
    for i, ((t, k), fs) in enumerate(by.items()):
        part = entries.where((F.col("table_id") == t) & (F.col("key_col_id") == k)).select(
            F.col("token").alias(f"__t{i}"), *[F.pow(F.col("feat")[f.pos], f.power).alias(f.cand_id) if f.power > 1 else F.col("feat")[f.pos].alias(f.cand_id) for f in fs])
        out = out.join(part, to_token(key) == F.col(f"__t{i}"), "left").drop(f"__t{i}")
    return out


def score_lda(df: DataFrame, model: dict, cols: list[str], labels: list, name: str = "prediction") -> DataFrame:
    """The label with the largest discriminant, as a column expression; ``model`` is from fit_lda on these centred columns."""
    scores = [sum((F.col(c) * F.lit(float(w)) for c, w in zip(cols, row)), F.lit(float(b))) for row, b in zip(model["weights"], model["offsets"])]
    best = F.array_max(F.array(*[F.struct(s.alias("score"), F.lit(-i).alias("i")) for i, s in enumerate(scores)]))
    return df.withColumn(name, F.element_at(F.array(*[F.lit(x) for x in labels]), 1 - best["i"]))
