"""Mixing sources to target weights: Sainte-Lague apportionment of word blocks, in DataFrame functions only.

Targets: every source asks for its weight's share of ``epochs`` times all words; no source may give more than
``cap`` times what it has, and what is above is shared again by weight. That fixed point is a water level: with
sources ordered by cap*size/weight the first ones are full and the rest share what is left by weight.

Blocks: a source is split into shards of about ``shard_words`` words by a hash of the id, so a hot source is many
shards and no window ever sees more than one of them. A shard is a stream of its documents, cut into nearly equal
blocks of about ``block_words`` words. Seats (blocks, repeats counted) go to shards by the highest quotients
votes/(2s+1), where a shard's votes are its target measured in its own blocks. Only the last few seats are
contested: every shard starts with its votes rounded, which is what the method gives up to a small surplus or
deficit, and the quotients of the next seats decide about that. In a shard the seats go to the blocks in a seeded
order; all blocks are taken once before any is taken twice.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lakegram.llm.common import WORD, cut, documents

WEIGHTS = (5, 2, 1)


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def seeded(seed: int, *cols: Column) -> Column:
    """A 32-bit number from the md5 of seed and columns; DuckDB gives the same."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), *cols)), 1, 8), 16, 10).cast("long")


def targets(sizes: DataFrame, weights=WEIGHTS, epochs: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, source_size) -> with target. One row per source, so the ordering windows see only that many rows."""
    order = Window.orderBy(F.col("source").asc_nulls_last())
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int"))
    s = sizes.withColumn("w", w).withColumn("full", F.col("source_size") * F.lit(cap))
    by_fill = Window.orderBy("fill", F.col("source").asc_nulls_last())
    before = by_fill.rowsBetween(Window.unboundedPreceding, -1)
    rest = by_fill.rowsBetween(0, Window.unboundedFollowing)
    total = Window.partitionBy()
    s = (
        s.withColumn("fill", F.col("full") / F.col("w"))
        .withColumn("level", (F.sum("source_size").over(total) * F.lit(epochs) - F.coalesce(F.sum("full").over(before), F.lit(0.0))) / F.sum("w").over(rest))
        .withColumn("open", F.col("level") < F.col("fill"))
        .withColumn("water", F.min(F.when(F.col("open"), F.struct("fill", F.col("level").alias("level")))).over(total))
    )
    return s.select("source", "source_size", F.least(F.col("full"), F.coalesce(F.col("w") * F.col("water.level"), F.col("full"))).alias("target"))


def apportion(votes: DataFrame, keys: list[str]) -> DataFrame:
    """Sainte-Lague seats for rows (keys, votes double, most long): sum of seats = rounded sum of votes.

    Votes are in seats already, so rounding gives the start. The surplus or deficit is below half the number of rows;
    each row offers the quotients of the next seats it could win (or lose), and the best ones are taken.
    """
    start = votes.withColumn("seats", F.least(F.floor(F.col("votes") + 0.5), F.col("most")))
    tot = start.agg(F.round(F.sum("votes")).cast("long").alias("aim"), F.sum("seats").alias("have"), F.count(F.lit(1)).alias("rows"),
                    F.sum("votes").alias("all_votes")).first()
    gap = (tot["aim"] or 0) - (tot["have"] or 0)
    if gap == 0:
        return start.select(*keys, F.col("seats").cast("long").alias("seats"))
    share = F.ceil(F.lit(tot["rows"]) * F.col("votes") / F.lit(tot["all_votes"])).cast("long") + 2
    seat = F.col("seats") + F.col("k") if gap > 0 else F.col("seats") - F.col("k") + 1
    quotient = F.col("votes") / (2 * F.col("seat") - 1)
    won = (
        start.where("votes > 0")
        .withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), share)))
        .withColumn("seat", seat)
        .where("seat >= 1 and seat <= most")
        .withColumn("merit", -quotient if gap > 0 else quotient)
        .orderBy("merit", *[F.col(k).asc_nulls_last() for k in keys], "k")
        .limit(abs(gap))
        .groupBy(*[F.col(k).alias(f"o_{k}") for k in keys])
        .agg((F.count(F.lit(1)) * (1 if gap > 0 else -1)).alias("change"))
    )
    same = [F.col(k).eqNullSafe(F.col(f"o_{k}")) for k in keys]
    return start.join(won, same, "left").select(*keys, (F.col("seats") + F.coalesce(F.col("change"), F.lit(0))).cast("long").alias("seats"))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=WEIGHTS,
        epochs: float = 1.5, cap: float = 2.0, block_words: int = 64, shard_words: int = 1_000_000, seed: int = 7) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, taken, spans.

    ``spans`` lists (from_word, to_word, times) of the document that the mix takes, in order. Null texts have size 0,
    null sources form one source, ordered last. Repeated rows are streams of their own words each (ids tie, so copies
    of a row are interchangeable); rows without an id are dealt to shards by size. Sources without words get target 0. An empty table gives an empty result.
    """
    d = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), n_words(F.col(text_col)).alias("size"))
    return mix_sizes(cut(d, "mix-sizes"), weights, epochs, cap, block_words, shard_words, seed)


def mix_sizes(d: DataFrame, weights=WEIGHTS, epochs: float = 1.5, cap: float = 2.0, block_words: int = 64,
              shard_words: int = 1_000_000, seed: int = 7) -> DataFrame:
    """``mix`` for (doc_id, source, size)."""
    sizes = d.groupBy("source").agg(F.sum("size").alias("source_size"))
    t = cut(targets(sizes, weights, epochs, cap).withColumn("shards", F.ceil(F.col("source_size") / F.lit(shard_words)).cast("long")), "mix-targets")
    t = t.withColumn("key", F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n"))).withColumn("shards", F.greatest(F.col("shards"), F.lit(1)))
    facts = t.select(F.col("key").alias("t_key"), "source_size", "target", "shards")
    # the number of sources is small against the documents, but not bounded: Spark broadcasts it only below its own limit
    placed = (
        d.withColumn("key", F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n")))
        .join(facts, F.col("key") == F.col("t_key"))
        .withColumn("shard", F.pmod(seeded(seed, F.lit("shard"), F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("n"), F.col("size")))), F.col("shards")))
    )
    stream = Window.partitionBy("key", "shard").orderBy("doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = cut(placed.withColumn("from", F.coalesce(F.sum("size").over(stream), F.lit(0)))
                 .select("doc_id", "source", "size", "source_size", "target", "key", "shard", "from"), "mix-placed")
    shard = (
        placed.groupBy("key", "shard").agg(F.sum("size").alias("words"), F.first("target").alias("target"), F.first("source_size").alias("source_size"))
        .where("words > 0")
        .withColumn("blocks", F.greatest(F.lit(1), F.round(F.col("words") / F.lit(block_words)).cast("long")))
        .withColumn("votes", F.col("target") * F.col("words") / F.col("source_size") * F.col("blocks") / F.col("words"))
        .withColumn("most", (F.col("blocks") * F.lit(cap)).cast("long"))
    )
    shard = cut(shard.select("key", "shard", "words", "blocks", "votes", "most"), "mix-shards")
    seats = apportion(shard.select("key", "shard", "votes", "most"), ["key", "shard"])
    shard = shard.join(seats, ["key", "shard"])
    blocks = (
        shard.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
        .withColumn("draw", seeded(seed, F.col("key"), F.col("shard").cast("string"), F.col("block").cast("string")))
        .withColumn("times", F.expr("seats div blocks + if(row_number() over (partition by key, shard order by draw, block) <= seats % blocks, 1, 0)"))
        .where("times > 0")
        .select(F.col("key").alias("b_key"), F.col("shard").alias("b_shard"), F.col("block").alias("b_block"), "times",
                F.expr("block * words div blocks").alias("b_from"), F.expr("(block + 1) * words div blocks").alias("b_to"))
    )
    lens = shard.select(F.col("key").alias("l_key"), F.col("shard").alias("l_shard"), "words", "blocks")
    # block b covers words [b*words div blocks, (b+1)*words div blocks); the first block of word x is found by division and one step
    parts = (
        placed.where("size > 0")
        .join(lens, (F.col("key") == F.col("l_key")) & (F.col("shard") == F.col("l_shard")))
        .withColumn("block", F.explode(F.expr("sequence(((from + 1) * blocks - 1) div words, ((from + size) * blocks - 1) div words)")))
        .join(blocks, (F.col("key") == F.col("b_key")) & (F.col("shard") == F.col("b_shard")) & (F.col("block") == F.col("b_block")))
        .withColumn("lo", F.greatest(F.col("b_from"), F.col("from")) - F.col("from"))
        .withColumn("hi", F.least(F.col("b_to"), F.col("from") + F.col("size")) - F.col("from"))
        .where("hi > lo")
        .groupBy(F.col("doc_id").alias("p_doc"), F.col("key").alias("p_key"), F.col("shard").alias("p_shard"), F.col("from").alias("p_from"), F.col("size").alias("p_size"))
        .agg(F.sum((F.col("hi") - F.col("lo")) * F.col("times")).alias("taken"),
             F.sort_array(F.collect_list(F.struct(F.col("lo").alias("from_word"), F.col("hi").alias("to_word"), "times"))).alias("spans"))
    )
    return placed.join(
        parts, F.col("doc_id").eqNullSafe(F.col("p_doc")) & (F.col("key") == F.col("p_key")) & (F.col("shard") == F.col("p_shard"))
        & (F.col("from") == F.col("p_from")) & (F.col("size") == F.col("p_size")), "left",
    ).select("doc_id", "source", "size", "source_size", "target", F.coalesce(F.col("taken"), F.lit(0)).cast("long").alias("taken"), "spans")


#: The whole mix in DuckDB: the same water level, shards, seats and seeded blocks.
SQL = r"""
WITH d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         coalesce('s' || source, 'n') AS key
  FROM documents),
sized AS (SELECT key, any_value(source) AS source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY key),
weighed AS (
  SELECT *, source_size * 2.0::DOUBLE AS full_,
         CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS w
  FROM sized),
filled AS (SELECT *, full_ / w AS fill FROM weighed),
levelled AS (
  SELECT *, (sum(source_size) OVER () * 1.5::DOUBLE - coalesce(sum(full_) OVER (ORDER BY fill, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
            / sum(w) OVER (ORDER BY fill, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS lev
  FROM filled),
water AS (SELECT arg_min(lev, fill) AS lev FROM levelled WHERE lev < fill),
t AS (
  SELECT key, source_size, least(full_, coalesce(w * water.lev, full_)) AS target,
         greatest(1, CAST(ceil(source_size / 1000000.0) AS BIGINT)) AS shards
  FROM levelled LEFT JOIN water ON true),
placed AS (
  SELECT d.*, source_size, target,
         CAST(('0x' || substr(md5('7:shard:' || doc_id), 1, 8)) AS BIGINT) % shards AS shard
  FROM d JOIN t USING (key)),
stream AS (
  SELECT *, CAST(coalesce(sum(size) OVER (PARTITION BY key, shard ORDER BY doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS from_
  FROM placed),
shard AS (
  SELECT key, shard, CAST(sum(size) AS BIGINT) AS words, any_value(target) AS target, any_value(source_size) AS source_size
  FROM stream GROUP BY key, shard HAVING sum(size) > 0),
voted AS (
  SELECT *, target * words / source_size * blocks / words AS votes, blocks * 2 AS most
  FROM (SELECT *, greatest(1, CAST(round(words / 64.0) AS BIGINT)) AS blocks FROM shard)),
start AS (SELECT *, least(CAST(floor(votes + 0.5) AS BIGINT), most) AS seats0 FROM voted),
gap AS (SELECT CAST(round(sum(votes)) AS BIGINT) - CAST(sum(seats0) AS BIGINT) AS gap, count(*) AS n, sum(votes) AS av FROM start),
offers AS (
  SELECT key, shard, gap, votes / (2 * seat - 1) AS q, k
  FROM (SELECT start.*, gap.*, k, CASE WHEN gap > 0 THEN seats0 + k ELSE seats0 - k + 1 END AS seat
        FROM start, gap, LATERAL (SELECT unnest(range(1, CAST(ceil(n * votes / av) AS BIGINT) + 3)) AS k))
  WHERE gap <> 0 AND seat >= 1 AND seat <= most),
won AS (
  SELECT key, shard, sum(sign(gap)) AS change
  FROM (SELECT *, row_number() OVER (ORDER BY CASE WHEN gap > 0 THEN -q ELSE q END, key, shard, k) AS place FROM offers)
  WHERE place <= abs(gap) GROUP BY key, shard),
seated AS (SELECT start.*, seats0 + CAST(coalesce(change, 0) AS BIGINT) AS seats FROM start LEFT JOIN won USING (key, shard)),
drawn AS (
  SELECT seated.*, block, CAST(('0x' || substr(md5('7:' || key || ':' || shard || ':' || block), 1, 8)) AS BIGINT) AS draw
  FROM seated, LATERAL (SELECT unnest(range(0, blocks)) AS block)),
blocks AS (
  SELECT key, shard, block * words // blocks AS b_from, (block + 1) * words // blocks AS b_to, block,
         seats // blocks + CASE WHEN row_number() OVER (PARTITION BY key, shard ORDER BY draw, block) <= seats % blocks THEN 1 ELSE 0 END AS times
  FROM drawn),
parts AS (
  SELECT s.doc_id, s.key, s.shard, s.from_, CAST(sum((least(b_to, s.from_ + size) - greatest(b_from, s.from_)) * times) AS BIGINT) AS taken
  FROM stream s JOIN blocks b ON s.key = b.key AND s.shard = b.shard AND b_from < s.from_ + size AND b_to > s.from_
  WHERE size > 0 GROUP BY 1, 2, 3, 4)
SELECT s.doc_id, size, source_size, target, coalesce(taken, 0) AS taken
FROM stream s LEFT JOIN parts USING (doc_id, key, shard, from_)
"""
