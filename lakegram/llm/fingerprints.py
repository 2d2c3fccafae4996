"""Document fingerprints by consistent weighted sampling, in DataFrame functions only.

A text is a weighted set: its words with their counts. For sample j every word draws r and c from Gamma(2, 1) and b
from U(0, 1), all fixed by hash(word, j). With t = floor(ln w / r + b), the word bids c exp(-r (t - b + 1)), and
the lowest bid is the text's sample, identified by (word, t). Two texts agree in a sample with the probability of their
generalised Jaccard similarity, sum of minima over sum of maxima of the weights, so the share of samples that
agree estimates it.

The draws are arranged so that the common case is cheap. With x, y, e1 and e2 exponential, c = x + y and r = e1 + e2 are Gamma draws, and x / c
and e2 / r are uniform and independent of the sums; so b = e2 / r, and u = x / c serves as the uniform draw behind e1 = -ln u. With v behind e2,
r = ln((1 + y / x) / v), t = floor(ln(w / v) / r), and the bid is c exp(-e1 - r t) = x exp(-r t). A word that comes once has t = 0 and bids x.
Bids are compared as 1 - exp(-bid), so for such a word that is the hash itself, without any logarithm. Bid and identity are packed into one long,
which keeps all samples in one hash aggregation with long buffers. A text's rows stay in the task that its key is dealt to: counting
words and taking minima need no further exchange.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lakegram.llm.common import WORD, cut

SAMPLES = 64
NULL_KEY = -(2**63)
ID = 2**24 - 1


def _uniform(h: Column, shift: int, bits: int) -> Column:
    """Bits of a hash as a number in (0, 1)."""
    part = F.shiftrightunsigned(h, shift) if shift else h
    return (part.bitwiseAND(F.lit(2**bits - 1)).cast("double") + F.lit(0.5)) * F.lit(2.0**-bits)


def bid(term: Column, n: Column, once: Column, j: Column) -> Column:
    """A term's bid in sample j, packed: 39 bits of its uniform value, which differs with t, above 24 bits of the term."""
    h, more = F.xxhash64(term, j), F.xxhash64(term, j, F.lit(1))
    x, y, v = -F.ln(F.lit(1.0) - _uniform(h, 25, 39)), -F.ln(_uniform(more, 0, 32)), _uniform(more, 32, 32)
    r = F.ln((F.lit(1.0) + y / x) / v)
    t = F.floor(F.ln(n / v) / r)
    many = ((F.lit(1.0) - F.exp(-x * F.exp(-r * t))) * F.lit(2.0**39)).cast("long")
    return F.shiftleft(F.when(n == 1, F.shiftrightunsigned(h, 25)).otherwise(many), 24).bitwiseOR(once)


#: Samples that one row of the aggregation computes: more would make its generated method too long for the JIT compiler.
WIDTH = 8


def fingerprints(texts: DataFrame, keys: list[str], text_col: str, name: str, samples: int = SAMPLES) -> DataFrame:
    """(keys, ``name``): the fingerprint of each text as hex, four digits a sample.

    ``keys`` identify a row and should be what ``texts`` is partitioned by already. Texts without words have no row.
    """
    words = texts.select(*keys, F.explode(F.split(F.col(text_col), r"[\x20\x09-\x0D]+")).alias("word"))
    counts = words.where("word != ''").select(*keys, F.xxhash64("word").alias("term")).groupBy(*keys, "term").agg(F.count(F.lit(1)).alias("n"))
    blocks = range(samples // WIDTH)
    weighted = counts.select(*keys, "term", "n", F.xxhash64("term").bitwiseAND(F.lit(ID)).alias("once"))
    spread = weighted.withColumn("block", F.explode(F.array(*[F.lit(b) for b in blocks])))
    sampled = spread.groupBy(*keys, "block").agg(
        *[F.min(bid(F.col("term"), F.col("n"), F.col("once"), F.col("block") * WIDTH + i)).alias(f"m{i}") for i in range(WIDTH)])

    def packed(four: list[int]) -> Column:
        out = F.lit(0).cast("long")
        for i in four:
            out = F.shiftleft(out, 16).bitwiseOR(F.xxhash64(f"m{i}").bitwiseAND(F.lit(0xFFFF)))
        return out

    halves = sampled.select(*keys, "block", packed([0, 1, 2, 3]).alias("p0"), packed([4, 5, 6, 7]).alias("p1"))
    wide = halves.groupBy(*keys).agg(*[F.max(F.when(F.col("block") == b, F.col(p))).alias(f"{p}_{b}") for b in blocks for p in ("p0", "p1")])
    digits = [F.lpad(F.lower(F.hex(f"{p}_{b}")), 16, "0") for b in blocks for p in ("p0", "p1")]
    return wide.select(*keys, F.concat(*digits).alias(name))


def empty_fingerprint(samples: int = SAMPLES) -> str:
    return "0000" * samples


def likeness(a: Column, b: Column, samples: int = SAMPLES) -> Column:
    """The share of samples in which two fingerprints agree: an estimate of generalised Jaccard similarity."""
    same = lambda j: F.substr(a, j * 4 + 1, F.lit(4)) == F.substr(b, j * 4 + 1, F.lit(4))
    agree = F.aggregate(F.sequence(F.lit(0), F.lit(samples - 1)), F.lit(0), lambda n, j: n + same(j).cast("int"))
    return agree / F.lit(float(samples))


def following(ids: DataFrame) -> DataFrame:
    """(key, h, n) -> (t_key, t_h, t_n, s_key, s_h): each row's next one by descending (key, h), the first after the last.

    Rows are range-partitioned; inside a partition the next row is one step on, and the last row of a partition takes the
    first of the next partition from a table with one row per partition.
    """
    placed = cut(ids.repartitionByRange(F.col("key").desc(), F.col("h").desc()).withColumn("part", F.spark_partition_id()), "cws-order")
    order = Window.partitionBy("part").orderBy(F.col("key").desc(), F.col("h").desc())
    first = placed.groupBy("part").agg(F.max(F.struct("key", "h")).alias("first"))
    by_part = Window.orderBy("part")  # one row per partition
    jump = first.select(F.col("part").alias("j_part"), F.coalesce(F.lead("first").over(by_part), F.first("first").over(by_part)).alias("jump"))
    stepped = placed.withColumn("step", F.lead(F.struct("key", "h")).over(order))
    inner = stepped.where("step is not null").withColumn("to", F.col("step")).drop("step")
    ends = stepped.where("step is null").join(jump, F.col("part") == F.col("j_part")).withColumn("to", F.col("jump")).drop("step", "j_part", "jump")
    return inner.unionByName(ends).select(F.col("key").alias("t_key"), F.col("h").alias("t_h"), F.col("n").alias("t_n"), F.col("to.key").alias("s_key"), F.col("to.h").alias("s_h"))


def edited_likeness(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", samples: int = SAMPLES) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next for every document.

    The edited text replaces the last floor(n/3) code points by the first as many (or all) of the next document. Null
    texts count as empty; a text without words has the all-zero fingerprint, so two such texts are alike and none
    is like a text with words. Rows that repeat an id and a text give one row; rows that share only the id are ordered
    by a hash of the text. Ids must be integers; a null id comes last. A single document is its own next one.
    An empty table gives an empty result.
    """
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_KEY)).alias("key"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    rows = rows.select("key", F.xxhash64("text").alias("h"), "text")
    ids = cut(rows.select("key", "h", F.char_length("text").alias("n")).groupBy("key", "h", "n").agg(F.count(F.lit(1)).alias("times")), "cws-ids")
    if not ids.where("times > 1").isEmpty():
        rows = rows.dropDuplicates(["key", "h"])
    nxt = cut(following(ids.drop("times")), "cws-next")
    heads = rows.join(nxt, (F.col("key") == F.col("s_key")) & (F.col("h") == F.col("s_h"))).select(
        "t_key", "t_h", "s_key", "s_h", F.substr(F.col("text"), F.lit(1), F.floor(F.col("t_n") / 3).cast("int")).alias("head"))
    n = F.char_length("text")
    main = rows.join(heads, (F.col("key") == F.col("t_key")) & (F.col("h") == F.col("t_h"))).select(
        "key", "h", "s_key", "s_h", n.cast("long").alias("n_chars"),
        F.concat(F.substr(F.col("text"), F.lit(1), (n - F.floor(n / 3)).cast("int")), F.col("head")).alias("edited"))
    facts = main.select("key", "h", "s_key", "s_h", "n_chars", F.sha2("edited", 256).alias("edited_sha256"))
    empty = F.lit(empty_fingerprint(samples))
    own = fingerprints(rows.join(ids.select("key", "h"), ["key", "h"], "left_semi"), ["key", "h"], "text", "fingerprint", samples)
    edit = fingerprints(main.select("key", "h", "edited"), ["key", "h"], "edited", "edited_fingerprint", samples)
    both = cut(
        facts.join(own, ["key", "h"], "left").join(edit, ["key", "h"], "left")
        .withColumn("fingerprint", F.coalesce("fingerprint", empty)).withColumn("edited_fingerprint", F.coalesce("edited_fingerprint", empty)),
        "cws-both")
    later = both.select(F.col("key").alias("n_key"), F.col("h").alias("n_h"), F.col("fingerprint").alias("next_fingerprint"))
    out = both.join(later, (F.col("s_key") == F.col("n_key")) & (F.col("s_h") == F.col("n_h")))
    return out.select(
        F.when(F.col("key") != NULL_KEY, F.col("key")).alias("doc_id"), "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint",
        likeness(F.col("fingerprint"), F.col("edited_fingerprint"), samples).alias("near_edited"),
        likeness(F.col("fingerprint"), F.col("next_fingerprint"), samples).alias("near_next"))
