import os
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from lakegram.llm import exact_dedup, mixing, packing, simhash

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    r = random.Random(8)
    words = [f"term{i}" for i in range(400)]
    rows, labels = [], []
    for i in range(160):
        t = [r.choice(words) for _ in range(r.randint(30, 80))]
        toxic = i % 5 == 0
        if toxic:
            for w in r.sample(["snarkwit", "grumblefool", "doltish"], 2) * 2:
                t.insert(r.randrange(len(t)), w)
        rows.append((i, "\n".join([" ".join(t[:20]), " ".join(t[20:])]), "en", f"s{i % 3}", 0))
        labels.append((i, 1, int(toxic)))
    rows += [(500 + i, rows[7][1], "en", "s1", 0) for i in range(5)] + [(600, rows[8][1], "en", "s2", 0)] + [(600, rows[8][1], "en", "s2", 0)]
    rows += [(700, None, None, None, None), (701, "", "en", None, 0)]
    path = str(tmp_path_factory.mktemp("corpus"))
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


def test_stages_against_brute_force(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    columns = docs.columns
    stages = dict(corpus_pipeline.STAGES)
    clean = stages["toxicity"](spark, docs, folder).cache()
    assert clean.columns == columns
    toxic = {r[0] for r in spark.read.parquet(f"{folder}/labels.parquet").where("toxic = 1").collect()}
    left = {r["doc_id"] for r in clean.collect()}
    assert len(left & toxic) <= 2 and len({r["doc_id"] for r in docs.collect()} - toxic - left) <= 3
    once = stages["exact dedup"](spark, clean, folder).cache()
    texts = [r["text"] or "" for r in once.collect()]
    assert len(texts) == len(set(texts)) and set(texts) == {r["text"] or "" for r in clean.collect()} and once.columns == columns
    near = stages["simhash near-dedup"](spark, once, folder).cache()
    comp = simhash.near_duplicates(once).collect()
    assert {r["doc_id"] for r in near.collect()} == {r["component_id"] for r in comp}
    mixed = stages["mixing"](spark, near, folder).cache()
    assert mixed.columns == columns
    want = Counter()
    for r in mixing.mix(near).collect():
        want[r["doc_id"]] += r["taken"]
    got = Counter()
    originals = {r["doc_id"]: (r["text"] or "").split() for r in near.collect()}
    for r in mixed.collect():
        w = r["text"].split()
        got[r["doc_id"]] += len(w)
        assert set(w) <= set(originals[r["doc_id"]]) and r["n_chars"] == len(r["text"])
    assert +got == +want
    packed = stages["best-fit packing"](spark, mixed, folder).collect()
    assert len(packed) == packing.pieces(mixed).count()


def test_run_and_empty_tables(spark, folder, tmp_path):
    assert corpus_pipeline.run(spark, folder).count() > 0
    for t in ("documents", "labels"):
        spark.read.parquet(f"{folder}/{t}.parquet").limit(0).write.parquet(f"{tmp_path}/{t}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


@pytest.mark.skipif(not os.path.exists(SF), reason="the given tables are not here")
def test_queries_on_the_smallest_tables(spark):
    from lakegram.llm.queries import QUERIES

    n = spark.read.parquet(f"{SF}/documents.parquet").count()
    for name in ("op4_attention_quality", "op8_compression_toxicity", "op10_brown_class_lm", "op5_source_mixing"):
        assert QUERIES[name](spark, SF).count() == n
    keep = exact_dedup.exact_dedup(spark.read.parquet(f"{SF}/documents.parquet"))
    assert keep.where("kept").select(F.count_distinct("text_sha256")).first()[0] == keep.where("kept").count()


@pytest.mark.parametrize("toxic", [0, 3])
def test_few_labels_reject_nothing(spark, toxic, tmp_path):
    """Without a calibrated model no document is toxic: with under four rows of a label all of them stay."""
    from lakegram.llm.queries import QUERIES

    docs = spark.createDataFrame([(i, f"text number {i} of a few", "en", "s", 0) for i in range(30)], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 1, int(i < toxic)) for i in range(30)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert dict(corpus_pipeline.STAGES)["toxicity"](spark, docs, str(tmp_path)).count() == 30
    assert {r["predicted"] for r in QUERIES["op8_compression_toxicity"](spark, str(tmp_path)).collect()} == {0}


def test_stages_keep_columns_whose_names_they_would_use(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet").withColumnsRenamed({"lang": "_id"}).withColumns({n: F.lit(n) for n in ("_sha", "_words", "_out_h", "__id", "_SIZE")})
    for name, stage in corpus_pipeline.STAGES[:4]:
        got = stage(spark, docs, folder)
        assert got.columns == docs.columns and {r["_sha"] for r in got.collect()} == {"_sha"}, name
