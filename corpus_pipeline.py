"""A training corpus from raw documents: five operators one after another, each on all that the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakegram.llm import exact_dedup, mixing, near_copies, packing, toxicity
from lakegram.llm.common import WORD, crc_mod, cut, fresh, load


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is below 0.5. The scorer learns from labelled rows of ``docs`` only."""
    model = toxicity.train(docs, load(spark, sf_dir, "labels"), crc_mod("doc_id", 5) != 0)
    return docs.where(toxicity.scorer(model)(F.col("text")) < 0.5)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts: the one with the largest id; repeated rows go too."""
    id_, sha_ = fresh(docs, "id", "sha")
    groups = exact_dedup.exact_dedup(docs).where("kept").select(F.col("doc_id").alias(id_), F.col("text_sha256").alias(sha_))
    sha = F.sha2(F.coalesce(docs["text"], F.lit("")), 256)
    kept = docs.join(groups, docs["doc_id"].eqNullSafe(F.col(id_)) & (sha == F.col(sha_)), "left_semi")
    if docs.groupBy("doc_id").count().where("count > 1").isEmpty():
        return kept
    return kept.withColumn(sha_, sha).dropDuplicates(["doc_id", sha_]).drop(sha_)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of texts whose five-word shingles have a Jaccard similarity of 0.8 or more: the smallest id.

    Wide SimHash fingerprints over vantage-point trees find the candidates, and whole shingle sets decide.
    """
    return near_copies.drop_near_copies(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The words that the mix takes, with the white space before them: a row per document, and another for words taken twice.

    Blocks end inside documents, so a row may hold a part of its document; its n_chars is that of the part.
    """
    id_, source, size_, spans, words, copy = fresh(docs, "id", "source", "size", "spans", "words", "copy")
    taken = mixing.mix(docs).where("taken > 0").select(
        F.col("doc_id").alias(id_), F.col("source").alias(source), F.col("size").alias(size_), F.col("spans").alias(spans))
    size = mixing.n_words(docs["text"])
    rows = docs.join(taken, docs["doc_id"].eqNullSafe(F.col(id_)) & docs["source"].eqNullSafe(F.col(source)) & (size == F.col(size_)))
    pieces = F.regexp_extract_all(F.col("text"), F.lit(rf"[\x20\x09-\x0D]*{WORD}"), F.lit(0))
    # the words are split before the rows are copied: the generator keeps Spark from splitting again for every span
    rows = rows.withColumn(words, pieces).withColumn(copy, F.explode(F.expr(f"sequence(1, cast(array_max(transform({spans}, s -> s.times)) as int))")))
    rows = rows.withColumn("text", F.expr(
        f"array_join(transform(filter({spans}, s -> s.times >= {copy}), s -> array_join(slice({words}, cast(s.from_word + 1 as int), cast(s.to_word - s.from_word as int)), '')), '')"))
    if "n_chars" in docs.columns:
        rows = rows.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return rows.select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Places of all pieces in sequences of 2,048 tokens."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("exact dedup", drop_copies),
    ("simhash near-dedup", drop_near_copies),
    ("mixing", mix_sources),
    ("best-fit packing", pack_sequences),
]

#: Neither the compression scores nor the tokenizer can be written in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``; each result is written to the shared folder and read again."""
    docs = load(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = cut(docs, "pipeline")
    return docs
