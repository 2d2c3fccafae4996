"""Near copies by five-word shingles: wide SimHash fingerprints propose, and the Jaccard similarity of whole shingle sets decides.

A text is the set of its shingles. Its fingerprint has ``LANES`` times 64 bits, each the majority of one hash bit over all shingles. Two
sets of Jaccard similarity s differ in a share acos(2s / (1 + s)) / pi of the bits, 0.15 at 0.8, give or take 0.02 at 256 bits; unrelated texts
differ in 0.5, give or take 0.03. Vantage-point trees (``simhash.likely_trees``) find pairs that differ in up to ``WITHIN`` bits; what such
links reach is a cluster. Only texts in clusters are compared by their whole shingle sets.

Clusters of up to ``DIRECT`` times ``CHUNK`` texts are compared whole inside tasks: small ones many to a task, larger ones as pairs of
chunks. In a larger cluster every chunk first finds stars, a leader and texts near it. Stars and texts in none are then compared by their
leaders, pair by pair inside tasks. The Jaccard distance obeys the triangle inequality, so only stars whose leaders are at most three
times as far apart as near texts can hold a link between their members. Stars are put in bins, and a star's texts are compared with those
of each bin that holds such a star which nothing links to it yet: once a bin, not once a star. So components are those of all near
pairs in a cluster, whatever its size: stars, chunks and bins decide the cost alone. Every shuffle of shingle sets is as large as the sets
of all clusters, but for the chunks and bins of large clusters.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lakegram.llm.common import cut, documents, fresh, small_side
from lakegram.llm.simhash import LEAF_ROWS, components, likely_trees, links, majority, sampled

WORDS = 5
NEAR = 0.8
LANES = 4
#: Bits of 256 by which candidates may differ: 39 are expected at a similarity of 0.8, with a deviation of 6; unrelated texts have 128.
WITHIN = 64
STAR_ROUNDS = 2
#: Texts of a chunk; a task compares at most two chunks of one cluster.
CHUNK = 512
#: Chunks up to which a cluster is compared whole.
DIRECT = 4
#: Texts of small clusters that a task has on average.
BUCKET = 256
_SPREAD = np.random.default_rng(5).integers(1, 2**63, LANES, dtype=np.uint64)


def shingles(data: bytes, width: int = WORDS) -> np.ndarray:
    """Sorted distinct hashes of the shingles of UTF-8 text: lower-cased A-Z, white-space words; a short text is one shingle."""
    words = data.lower().split()
    digest = xxhash.xxh64_intdigest
    n = len(words) - width + 1
    if n <= 1:
        return np.array([digest(b" ".join(words))], np.uint64)
    w = np.fromiter(map(digest, words), np.uint64, len(words))
    h = np.zeros(n, np.uint64)
    for i in range(width):  # mixed after each word, so order counts
        h = (h ^ w[i : i + n]) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(32)
    return np.unique(h)


def fingerprint(h: np.ndarray) -> bytes:
    """The bits that most shingles have, of ``LANES`` hashes made of each shingle's."""
    out = []
    for at in range(0, len(h), 65_536):
        x = h[at : at + 65_536, None] ^ _SPREAD
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
        x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        out.append(x ^ (x >> np.uint64(32)))
    return majority(np.concatenate(out), LANES).astype(">u8").tobytes()


def differing(least: float) -> float:
    """The share of bits in which the fingerprints of sets of that similarity are expected to differ."""
    return math.acos(2 * least / (1 + least)) / math.pi


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both)


class Sets:
    """Shingle sets that are compared with one another: one pass over all their shingles compares one with all."""

    def __init__(self, held: Iterable[bytes]):
        sets = [np.frombuffer(x, "<u8") for x in held]
        self.size = np.array([len(x) for x in sets], np.int64)
        self.starts = np.cumsum(self.size) - self.size
        self.known, self.ids = np.unique(np.concatenate(sets), return_inverse=True)
        self.mark = np.zeros(len(self.known), np.int32)

    def likeness(self, i: int) -> np.ndarray:
        """Jaccard similarity of set i to every set."""
        own = self.ids[self.starts[i] : self.starts[i] + self.size[i]]
        self.mark[own] = 1
        both = np.add.reduceat(self.mark[self.ids], self.starts)
        self.mark[own] = 0
        return both / (self.size + self.size[i] - both)

    def central(self) -> np.ndarray:
        """All sets, those first whose shingles most sets have."""
        often = np.bincount(self.ids)
        return np.argsort(-np.add.reduceat(often[self.ids], self.starts) / self.size, kind="stable")


def forest(sets: Sets, least: float) -> list[tuple[int, int]]:
    """(i, root) of a spanning forest of all near pairs; a reached set is never compared again."""
    left, out = np.ones(len(sets.size), bool), []
    for root in range(len(left)):
        if not left[root]:
            continue
        left[root], queue = False, [root]
        while queue and left.any():
            hit = np.flatnonzero(left & (sets.likeness(queue.pop()) >= least)).tolist()
            left[hit] = False
            queue += hit
            out += [(i, root) for i in hit]
    return out


def _links(pairs: list[tuple[int, int]]) -> pd.DataFrame:
    return pd.DataFrame(pairs, columns=["u", "v"]).astype("int64")


def _sized(groups: DataFrame, chunk: int) -> DataFrame:
    """(key, node) of clusters of two or more, with the number of chunks of their cluster."""
    sizes = groups.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("key", F.ceil(F.col("n") / chunk).cast("long").alias("pieces"))
    return groups.join(sizes, "key")


def _pieces(rows: DataFrame) -> DataFrame:
    """Rows with ``pieces`` -> their rows in every pair (a, b) of chunks; one chunk is a pair with itself."""
    rows = rows.withColumn("c", F.pmod(F.xxhash64("node"), F.col("pieces"))).withColumn("other", F.explode(F.expr("sequence(0L, pieces - 1)")))
    return rows.withColumn("a", F.least("c", "other")).withColumn("b", F.greatest("c", "other")).drop("c", "other")


def whole_links(rows: DataFrame, sets: DataFrame, least: float = NEAR) -> DataFrame:
    """(key, node, pieces) -> (u, v): links that span all near pairs of each cluster."""
    buckets = max(1, math.ceil(rows.count() / BUCKET))
    small = F.col("pieces") == 1  # many clusters to a group, else each has its own
    dealt = _pieces(rows).select("key", "node", "a", "b", F.when(small, F.pmod(F.xxhash64("key"), F.lit(buckets))).otherwise(F.col("key")).alias("at"), small.alias("small"))
    dealt = cut(dealt, "near-dealt")

    def search(g: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, x in g.groupby("key"):
            node = x["node"].tolist()
            out += [(node[i], node[j]) for i, j in forest(Sets(x["shingles"]), least)]
        return _links(out)

    found = sets.join(small_side(dealt), "node").groupBy("small", "at", "a", "b").applyInPandas(search, "u long, v long")
    return cut(found, "near-links")


def star_links(groups: DataFrame, sets: DataFrame, seed: int, least: float = NEAR, chunk: int = CHUNK) -> DataFrame:
    """(key, node) -> links (u, v): v is near u, a leader of a chunk of its cluster. Stars share no text."""
    rows = _sized(groups, chunk).select("key", "node", F.pmod(F.xxhash64("node", F.lit(seed)), F.col("pieces")).alias("c"))

    def search(g: pd.DataFrame) -> pd.DataFrame:
        node, held, out = g["node"].tolist(), Sets(g["shingles"]), []
        left = np.ones(len(node), bool)
        for i in held.central().tolist():
            if not left[i]:
                continue
            left[i] = False
            hit = np.flatnonzero(left & (held.likeness(i) >= least)).tolist()
            left[hit] = False
            out += [(node[i], node[j]) for j in hit]
        return _links(out)

    return cut(sets.join(small_side(cut(rows, "near-members")), "node").groupBy("key", "c").applyInPandas(search, "u long, v long"), "near-stars")


def pair_links(groups: DataFrame, sets: DataFrame, least: float = NEAR, chunk: int = CHUNK) -> DataFrame:
    """(key, node) -> (u, v): links that span all near pairs of each cluster's rows, compared as pairs of chunks."""
    dealt = cut(_pieces(_sized(groups, chunk)).select("key", "node", "a", "b"), "near-dealt")

    def search(g: pd.DataFrame) -> pd.DataFrame:
        node = g["node"].tolist()
        return _links([(node[i], node[j]) for i, j in forest(Sets(g["shingles"]), least)])

    return cut(sets.join(small_side(dealt), "node").groupBy("key", "a", "b").applyInPandas(search, "u long, v long"), "near-pairs")


def binned(tops: DataFrame, members: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """(key, node, root) of leaders and (star, node) of their members -> the leaders with a bin of their cluster.

    A star is in one bin. A bin has at most half a chunk of texts before its last star. Leaders are numbered in parts of a
    cluster, so that no task numbers all of a large one.
    """
    sizes = members.groupBy(F.col("star").alias("s_star")).agg((F.count(F.lit(1)) + 1).alias("texts"))
    spread = tops.groupBy(F.col("key").alias("s_key")).agg(F.ceil(F.count(F.lit(1)) / (16 * chunk)).cast("long").alias("spread"))
    rows = tops.join(sizes, F.col("node") == F.col("s_star"), "left").join(spread, F.col("key") == F.col("s_key")).withColumn("texts", F.coalesce("texts", F.lit(1)))
    rows = rows.withColumn("deal", F.pmod(F.xxhash64("node"), F.col("spread")))
    before = F.sum("texts").over(Window.partitionBy("key", "deal").orderBy("root", "node")) - F.col("texts")
    return rows.withColumn("bin", F.xxhash64("key", "deal", F.floor(before / max(1, chunk // 2)))).select(*tops.columns, "bin")


def reached(tops: DataFrame, sets: DataFrame, least: float = NEAR, chunk: int = CHUNK) -> DataFrame:
    """(key, node, star, root, bin) -> (star, bin): stars and the bins with a star of another root in which a member may be near one of theirs."""
    dealt = cut(_pieces(_sized(tops, chunk)).select("key", "node", "star", "root", "bin", "a", "b"), "near-dealt")

    def search(g: pd.DataFrame) -> pd.DataFrame:
        node, star, root, bins, held = g["node"].to_numpy(np.int64), g["star"].to_numpy(bool), g["root"].to_numpy(np.int64), g["bin"].to_numpy(np.int64), Sets(g["shingles"])
        out = set()
        for i in np.flatnonzero(star).tolist():
            far = np.flatnonzero((root != root[i]) & (held.likeness(i) >= 1 - (1 - least) * (2 + star) - 1e-9))
            out |= {(node[i], x) for x in bins[far].tolist()} | {(x, bins[i]) for x in node[far].tolist()}
        return pd.DataFrame(list(out), columns=["star", "bin"]).astype("int64")

    return sets.join(small_side(dealt), "node").groupBy("key", "a", "b").applyInPandas(search, "star long, bin long").distinct()


def bridges(asks: DataFrame, tops: DataFrame, members: DataFrame, sets: DataFrame, least: float = NEAR) -> DataFrame:
    """Stars and the bins they reach -> (u, v): links that span all near pairs of their members.

    A star's texts meet a bin once, however many of its stars they reach: rows are at most the texts times the bins of their cluster.
    """
    both = members.select("star", "node").unionByName(tops.select(F.col("node").alias("star"), "node"))
    own = tops.select(F.col("node").alias("star"), "root", F.col("bin").alias("own"))
    rows = asks.join(own, "star").join(both, "star").select("node", "root", "own", F.least("own", "bin").alias("a"), F.greatest("own", "bin").alias("b"))

    def search(g: pd.DataFrame) -> pd.DataFrame:
        node, part, held, out = g["node"].tolist(), g["root"].to_numpy(np.int64).copy(), Sets(g["shingles"]), []
        first = (g["own"] == g["a"]).to_numpy(bool)
        second = ~first if not first.all() else first  # a bin that meets itself
        for i in np.flatnonzero(first).tolist():
            if (other := second & (part != part[i])).any():
                for j in np.flatnonzero(other & (held.likeness(i) >= least)).tolist():
                    if part[i] != part[j]:
                        out.append((node[i], node[j]))
                        part[part == part[j]] = part[i]
        return _links(out)

    return cut(sets.join(small_side(cut(rows, "near-asked")), "node").groupBy("a", "b").applyInPandas(search, "u long, v long"), "near-bridges")


def _whole(comp: DataFrame) -> DataFrame:
    """Components with a row for the root itself."""
    return cut(comp.unionByName(comp.select(F.col("root").alias("node"), "root").distinct()), "near-comp")


def large_links(groups: DataFrame, sets: DataFrame, least: float = NEAR, rounds: int = STAR_ROUNDS, chunk: int = CHUNK) -> DataFrame:
    """(key, node) -> (u, v): links that span all near pairs of each cluster, by stars of its chunks."""
    stars, rest = groups.select(F.col("key").alias("u"), F.col("node").alias("v")).limit(0), groups
    for seed in range(rounds):
        found = star_links(rest, sets, seed, least, chunk)
        if found.isEmpty():
            break
        stars = stars.unionByName(found)
        used = found.select(F.col("v").alias("node")).unionByName(found.select(F.col("u").alias("node")))
        rest = cut(rest.join(used, "node", "left_anti"), "near-rest")
    leads = stars.select(F.col("u").alias("node")).distinct().withColumn("star", F.lit(True))
    tops = groups.join(stars.select(F.col("v").alias("node")), "node", "left_anti").join(leads, "node", "left").select("key", "node", F.coalesce("star", F.lit(False)).alias("star"))
    tops = cut(tops, "near-tops")
    found = cut(stars.unionByName(pair_links(tops.select("key", "node"), sets, least, chunk)), "near-found")
    if stars.isEmpty():
        return found
    comp = _whole(components(found))
    tops = tops.join(comp, "node", "left").withColumn("root", F.coalesce("root", "node"))
    several = tops.groupBy("key").agg((F.max("star") & (F.min("root") != F.max("root"))).alias("several")).where("several").select("key")
    members = stars.select(F.col("u").alias("star"), F.col("v").alias("node"))
    tops = cut(binned(tops.join(several, "key", "left_semi"), members, chunk), "near-bins")
    if tops.isEmpty():
        return found
    asks = cut(reached(tops, sets, least, chunk), "near-reached")
    if asks.isEmpty():
        return found
    return found.unionByName(bridges(asks, tops, members, sets, least))


def candidates(nodes: DataFrame, least: float = NEAR, leaf_rows: int = LEAF_ROWS) -> DataFrame:
    """(node, fp) -> (key, node): clusters of two or more that links of up to ``WITHIN`` bits reach."""
    trees = likely_trees(sampled(nodes, LANES), nodes.count(), differing(least), leaf_rows=leaf_rows)
    comp = components(links(nodes, trees, WITHIN, LANES))
    return cut(comp.select(F.col("root").alias("key"), "node").unionByName(comp.select(F.col("root").alias("key"), F.col("root").alias("node")).distinct()), "near-clusters")


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = NEAR, leaf_rows: int = LEAF_ROWS) -> DataFrame:
    """Rows of ``docs`` but for near copies: of each component the row with the smallest id stays; null ids come last.

    Wordless texts are alike. Rows that repeat an id and a text stay or go together. Texts of equal shingle sets are one node, named by
    a number that the written table fixes.
    """
    d = documents(docs, id_col, text_col).select("doc_id", F.xxhash64("text").alias("h"), "text")
    kind = d.schema["doc_id"].dataType.simpleString()

    def marked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sums, fps = [], []
            for t in b.column(2).cast(pa.large_binary()):
                x = shingles(t.as_py())
                sums.append(xxhash.xxh3_128_digest(x.tobytes()))
                fps.append(fingerprint(x))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(sums, pa.binary()), pa.array(fps, pa.binary())], ["doc_id", "h", "sum", "fp"])

    def set_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made = [shingles(t.as_py()).astype("<u8").tobytes() for t in b.column(1).cast(pa.large_binary())]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(made, pa.binary())], ["node", "shingles"])

    signed = cut(d.mapInArrow(marked, f"doc_id {kind}, h long, sum binary, fp binary"), "near-signed")
    rank = F.struct(F.col("doc_id").isNull().alias("missing"), "doc_id", "h")
    nodes = signed.groupBy("sum", "fp").agg(F.min(rank).alias("best"), F.max(rank).alias("last"))
    nodes = cut(nodes.select(F.monotonically_increasing_id().alias("node"), "sum", "fp", F.col("best.doc_id").alias("doc_id"), F.col("best.h").alias("h"), (F.col("best") != F.col("last")).alias("more")), "near-nodes")
    groups = candidates(nodes, least, leaf_rows)
    some = nodes.join(groups.select("node"), "node", "left_semi").select("node", "doc_id", "h")
    named = cut(some.select("node", F.col("doc_id").alias("b_id"), F.col("h").alias("b_h")), "near-named")
    sets = d.join(small_side(named), d["doc_id"].eqNullSafe(F.col("b_id")) & (d["h"] == F.col("b_h"))).select("node", "text").dropDuplicates(["node"])
    sets = cut(sets.mapInArrow(set_rows, "node long, shingles binary"), "near-sets")
    order = F.struct(F.col("b_id").isNull().alias("missing"), "b_id", "node")

    sized = cut(_sized(groups, CHUNK), "near-sized")
    found = whole_links(sized.where(F.col("pieces") <= DIRECT), sets, least)
    large = cut(sized.where(F.col("pieces") > DIRECT).select("key", "node"), "near-large")
    if not large.isEmpty():
        found = found.unionByName(large_links(large, sets, least, STAR_ROUNDS, CHUNK))
    gone = None
    if not found.isEmpty():
        comp = _whole(components(found))
        # all rows of a component but the first go
        best = comp.join(named, "node").groupBy("root").agg(F.min(order)["node"].alias("best")).select("best")
        gone = cut(comp.join(best, F.col("node") == F.col("best"), "left_anti").select("node"), "near-gone")
    # rows to drop: those of dropped nodes, and those that only share the shingles of the row that names their node
    dropped = gone.withColumn("out", F.lit(True)) if gone is not None else None
    marks = nodes.where("more") if dropped is None else nodes.join(dropped, "node", "left").where("more or out")
    out = F.coalesce(F.col("out"), F.lit(False)) if dropped is not None else F.lit(False)
    marks = cut(marks.select(F.col("sum").alias("m_sum"), F.col("fp").alias("m_fp"), F.col("doc_id").alias("m_id"), F.col("h").alias("m_h"), out.alias("out"),
                             F.explode(F.sequence(F.lit(0), F.lit(15))).alias("m_salt")), "near-marks")
    at = (F.col("sum") == F.col("m_sum")) & (F.col("fp") == F.col("m_fp")) & (F.pmod(F.xxhash64("doc_id", "h"), F.lit(16)) == F.col("m_salt"))
    rows = signed.join(marks, at).where(F.col("out") | ~(F.col("doc_id").eqNullSafe(F.col("m_id")) & (F.col("h") == F.col("m_h"))))
    out_id, out_h = fresh(docs, "out_id", "out_h")
    rows = cut(rows.select(F.col("doc_id").alias(out_id), F.col("h").alias(out_h)).distinct(), "near-rows")
    h = F.xxhash64(F.coalesce(docs[text_col], F.lit("")))
    return docs.join(small_side(rows), docs[id_col].eqNullSafe(F.col(out_id)) & (h == F.col(out_h)), "left_anti")
