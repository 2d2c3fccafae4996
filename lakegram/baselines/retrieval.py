"""Retrieval engines to compare with: size-partitioned MinHash containment, exact top-k, and column embeddings."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def hash32(c: Column, seed: int = 0) -> Column:
    """32 bits of the md5 of seed and token, the same in any engine."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), c)), 1, 8), 16, 10).cast("long")


def minhash_signatures(cols: DataFrame, p: int = 16) -> DataFrame:
    """(col_id, token) -> (col_id, size, sig): for each seed the smallest token hash; one aggregation."""
    agg = cols.groupBy("col_id").agg(F.count_distinct("token").alias("size"), *[F.min(hash32(F.col("token"), i)).alias(f"h{i}") for i in range(p)])
    return agg.select("col_id", "size", F.array(*[F.col(f"h{i}") for i in range(p)]).alias("sig"))


def minhash_index(cols: DataFrame, p: int = 16, rows: int = 2) -> DataFrame:
    """(part, band, key, col_id, size): bands of ``rows`` hashes; columns are partitioned by the power of two of their size."""
    s = minhash_signatures(cols, p)
    bands = F.array(*[F.struct(F.lit(b).alias("band"), F.concat_ws("-", *[F.col("sig")[b * rows + i].cast("string") for i in range(rows)]).alias("key")) for b in range(p // rows)])
    return s.select("col_id", "size", F.floor(F.log2(F.greatest(F.col("size"), F.lit(1)).cast("double"))).alias("part"), F.explode(bands).alias("b")).select("part", "b.band", "b.key", "col_id", "size")


def minhash_query(index: DataFrame, signatures: DataFrame, query: DataFrame, threshold: float = 0.5, p: int = 16, rows: int = 2) -> DataFrame:
    """(col_id, est): columns that share a band with the query, with the containment that agreeing hashes estimate.

    Jaccard j and sizes q, x give containment j (q + x) / (1 + j) / q.
    """
    qs = minhash_signatures(query.withColumn("col_id", F.lit("query")), p)
    qi = minhash_index(query.withColumn("col_id", F.lit("query")), p, rows).select("band", "key").distinct()
    found = index.join(qi, ["band", "key"]).select("col_id").distinct()
    q = qs.select(F.col("sig").alias("q_sig"), F.col("size").alias("q_size")).first()
    agree = sum((F.col("sig")[i] == F.lit(h)).cast("int") for i, h in enumerate(q["q_sig"]))
    j = agree / F.lit(float(p))
    est = F.least(F.lit(1.0), j * (F.lit(q["q_size"]) + F.col("size")) / (1 + j) / F.lit(q["q_size"]))
    return signatures.join(found, "col_id").withColumn("est", est).where(F.col("est") >= threshold).select("col_id", "est")


def band_rows(threshold: float, query_size: int, part: int, p: int = 16, options: tuple[int, ...] = (1, 2, 4)) -> int:
    """Rows a band for one size partition: those with the least area of missed and of false matches around the Jaccard similarity that
    ``threshold`` containment means for columns of up to the partition's largest size."""
    top = float(2 ** (part + 1))
    curve = lambda c, r: 1 - (1 - (c * query_size / (query_size + top - c * query_size) if query_size + top > c * query_size else 1.0) ** r) ** (p // r)
    steps = [i / 50 for i in range(51) if i / 50 <= min(1.0, top / query_size)]
    loss = lambda r: sum(1 - curve(c, r) if c >= threshold else curve(c, r) for c in steps)
    return min(options, key=lambda r: (loss(r), r))


def minhash_partitioned(cols: DataFrame, query: DataFrame, threshold: float = 0.5, p: int = 16, options: tuple[int, ...] = (1, 2, 4)) -> DataFrame:
    """(col_id, est) as ``minhash_query``, with bands tuned to the threshold in each size partition.

    A partition is a power of two of sizes, so there are at most 64; partitions too small for the threshold are not looked at.
    """
    sig = minhash_signatures(cols, p)
    one = query.withColumn("col_id", F.lit("query"))
    q = minhash_signatures(one, p).first()
    if q is None:
        return sig.limit(0).select("col_id", F.lit(0.0).alias("est"))
    size = F.greatest(F.col("size"), F.lit(1)).cast("double")
    rows = {part: band_rows(threshold, q["size"], part, p, options) for part in range(64) if 2 ** (part + 1) > threshold * q["size"]}
    found = F.lit(False)
    for r in sorted(set(rows.values())):
        same = F.lit(False)
        for b in range(p // r):
            band = F.lit(True)
            for i in range(b * r, b * r + r):
                band = band & (F.col("sig")[i] == F.lit(q["sig"][i]))
            same = same | band
        found = found | (F.floor(F.log2(size)).isin([part for part, w in rows.items() if w == r]) & same)
    j = sum((F.col("sig")[i] == F.lit(h)).cast("int") for i, h in enumerate(q["sig"])) / F.lit(float(p))
    est = F.least(F.lit(1.0), j * (F.lit(q["size"]) + F.col("size")) / (1 + j) / F.lit(q["size"]))
    return sig.where(found).withColumn("est", est).where(F.col("est") >= threshold).select("col_id", "est")


def exact_topk(cols: DataFrame, query: DataFrame, k: int = 10) -> DataFrame:
    """(col_id, overlap): exact overlap. Rare query tokens are counted first; frequent ones only for columns that can still win.

    With the k-th best count on rare tokens as a bound, a column that lacks more than all frequent tokens could give is out.
    """
    q = query.select("token").distinct()
    post = cols.select("col_id", "token").distinct()
    df = post.join(q, "token").groupBy("token").agg(F.count(F.lit(1)).alias("df")).persist()
    mid = df.approxQuantile("df", [0.8], 0.01)
    cut = mid[0] if mid else 0
    often = df.where(F.col("df") > cut).select("token")
    n_often = often.count()
    first = post.join(df.where(F.col("df") <= cut).select("token"), "token").groupBy("col_id").agg(F.count(F.lit(1)).alias("low")).persist()
    best = first.orderBy(F.desc("low"), "col_id").limit(k).agg(F.min("low").alias("m"), F.count(F.lit(1)).alias("c")).first()
    bound = best["m"] if best["c"] >= k else 0
    if n_often >= bound:  # a column without any rare token may still win, so frequent lists are read for all columns
        high = post.join(often, "token")
    else:
        high = post.join(often, "token").join(first.where(F.col("low") + n_often >= bound).select("col_id"), "col_id", "left_semi")
    counts = high.groupBy("col_id").agg(F.count(F.lit(1)).alias("high")).join(first, "col_id", "full")
    counts = counts.select("col_id", (F.coalesce("low", F.lit(0)) + F.coalesce("high", F.lit(0))).alias("overlap"))
    out = counts.orderBy(F.desc("overlap"), "col_id").limit(k).collect()  # k rows
    df.unpersist()
    first.unpersist()
    return cols.sparkSession.createDataFrame(out, counts.schema)


def embed_columns(cols: DataFrame, dim: int = 64, gram: int = 3) -> DataFrame:
    """(col_id, vec): unit vectors of hashed character n-grams of a column's tokens."""
    padded = F.concat(F.lit(" "), F.col("token"), F.lit(" "))
    grams = F.transform(F.sequence(F.lit(1), F.greatest(F.length(padded) - (gram - 1), F.lit(1))), lambda i: F.substring(padded, i, gram))
    g = cols.select("col_id", F.explode(grams).alias("g")).groupBy("col_id", F.pmod(hash32(F.col("g")), F.lit(dim)).alias("d")).agg(F.count(F.lit(1)).cast("double").alias("v"))
    g = g.withColumn("v", F.log1p("v"))
    norm = Window.partitionBy("col_id")
    return g.withColumn("v", F.col("v") / F.sqrt(F.sum(F.col("v") * F.col("v")).over(norm)))


def embed_topk(vectors: DataFrame, query: DataFrame, k: int = 10) -> DataFrame:
    """(col_id, cosine) of the columns closest to the query's vector; the query has at most ``dim`` rows."""
    q = query.select(F.col("d").alias("qd"), F.col("v").alias("qv"))
    return vectors.join(F.broadcast(q), F.col("d") == F.col("qd")).groupBy("col_id").agg(F.sum(F.col("v") * F.col("qv")).alias("cosine")).orderBy(F.desc("cosine"), "col_id").limit(k)


def recall_at_k(exact: DataFrame, approx: DataFrame) -> DataFrame:
    e = exact.select("col_id").distinct()
    n = F.count(F.lit(1))
    return e.join(approx.select("col_id", F.lit(1).alias("hit")).distinct(), "col_id", "left").agg((F.sum(F.coalesce("hit", F.lit(0))) / n).alias("recall"))
