"""Exact deduplication by skew-safe combining, in DataFrame functions only.

Equal texts meet in three steps, each of which groups by the full text beside its digest:

1. locally: the map side of the first aggregation folds copies within an input partition;
2. per salt: what is left of a group is spread over ``salts`` reducers, so no reducer gets one row from every
   input partition of a hot group;
3. globally: at most ``salts`` rows of a text meet on its digest.

After step 3 a digest with one text is proven to stand for that text, since every row of it was compared in full;
the rows then learn their group through the digest alone. Digests with several texts (only a weak digest has them)
take a second join that compares texts.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lakegram.llm.common import cut, documents


def sha256(text: Column) -> Column:
    return F.sha2(text, 256)


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = 16,
                digest: Callable[[Column], Column] = sha256) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when identical after no change; null counts as empty. The row with the largest id of a group
    stays. Rows repeated with id and text are one document and give one row, though ``group_size`` counts each; rows
    that share an id but not a text are separate documents; a null id never wins over another and sorts first. An empty
    table gives an empty result. Extra columns are ignored.
    """
    rows = documents(docs, id_col, text_col).withColumn("digest", digest(F.col("text")))
    local = (
        rows.withColumn("salt", F.pmod(F.spark_partition_id(), F.lit(salts)))
        .groupBy("digest", "text", "salt")
        .agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("n"))
    )
    merged = (
        local.repartition("digest")
        .groupBy("digest", "text")
        .agg(F.max("keep_id").alias("keep_id"), F.sum("n").alias("n"))
    )
    by_digest = cut(
        merged.groupBy("digest").agg(F.count(F.lit(1)).alias("n_texts"), F.max("keep_id").alias("keep_id"),
                                     F.max("n").alias("n"))
        .where("n > 1 or n_texts > 1"),
        "dedup-groups",
    )
    members = rows.select("doc_id", "digest").distinct()
    weak = by_digest.where("n_texts > 1")
    if weak.isEmpty():
        return _members(members, by_digest, salts, rows)
    sure = members.join(weak.select("digest"), "digest", "left_anti")
    texts = rows.join(weak.select("digest"), "digest", "left_semi").distinct()
    exact = (
        texts.join(merged.withColumnRenamed("digest", "g_digest").withColumnRenamed("text", "g_text"),
                   (F.col("digest") == F.col("g_digest")) & (F.col("text") == F.col("g_text")))
        .select("doc_id", "keep_id", F.col("n").alias("group_size"), F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"),
                F.sha2("text", 256).alias("text_sha256"))
    )
    if digest is not sha256:
        sure = rows.join(weak.select("digest"), "digest", "left_anti").select("doc_id", "digest", F.sha2("text", 256).alias("sha")).distinct()
    return _members(sure, by_digest.where("n_texts = 1"), salts, rows).unionByName(exact)


def _members(members: DataFrame, groups: DataFrame, salts: int, rows: DataFrame) -> DataFrame:
    """Rows to their group's winner: groups of several rows are copied once per salt, so a hot digest is spread out."""
    spread = groups.select(F.col("digest").alias("g_digest"), "keep_id", "n",
                           F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("g_salt"))
    sha = F.col("sha") if "sha" in members.columns else F.col("digest")
    return (
        members.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int"))
        .join(spread, (F.col("digest") == F.col("g_digest")) & (F.col("salt") == F.col("g_salt")), "left")
        .select(
            "doc_id",
            F.coalesce(F.col("keep_id"), F.col("doc_id")).alias("keep_id"),
            F.coalesce(F.col("n"), F.lit(1)).cast("long").alias("group_size"),
            F.col("doc_id").eqNullSafe(F.coalesce(F.col("keep_id"), F.col("doc_id"))).alias("kept"),
            sha.alias("text_sha256"),
        )
    )


SQL = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, count(*) AS c FROM documents GROUP BY 1, 2)
SELECT doc_id,
       max(doc_id) OVER w AS keep_id,
       CAST(sum(c) OVER w AS BIGINT) AS group_size,
       doc_id = max(doc_id) OVER w AS kept,
       sha256(t) AS text_sha256
FROM d WINDOW w AS (PARTITION BY t)
"""
