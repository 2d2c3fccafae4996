"""SimHash near-deduplication over vantage-point trees.

Two fingerprints are linked when at most ``radius`` bits differ, and a component is all that links reach.

Trees. Every node parts fingerprints by their Hamming distance to a vantage point: at distance d a fingerprint goes inside when d
<= bound and outside otherwise. On all 64 bits of well-mixed fingerprints distances crowd around 32 with a deviation of 4, so a
ball of radius 4 crosses nearly every bound and a tree prunes little (the README has figures). Two things make the bounds prune:

* A node measures distance on bits of its own: the masks of a path's nodes are disjoint. By the triangle inequality on each mask,
  a partner on the other side of a bound differs in at least d - bound (or bound + 1 - d) of that node's bits; as the masks are
  disjoint, these lower bounds add up along the path, and a branch is pruned once their sum exceeds the radius.
* The bits are dealt to ``parts`` trees. Of ``radius`` differing bits at most ``radius // parts`` fall on the bits of the best tree, so
  searching every tree with that radius finds every link. The plan takes the smallest radius of 1 or more whose trees have
  bits enough for the depth that the corpus needs: three trees of radius 1 up to 2^21 shards each.

The nodes of a level share vantage point, mask and bound, so a shard is a number with one bit a level, and the tree on the driver is
one small row a level, however many shards it has.

Shards. Every fingerprint is at home in one shard of each tree and visits the shards that its ball reaches, only those of
smaller numbers, as both ends of a link reach each other's home. A shard's task compares homes with homes and visitors on all bits
and reports a spanning forest, not all pairs. Shards with over ``chunk`` rows are dealt as pairs of chunks. Vantage points and bounds
come from a bounded sample, which changes the shards' sizes, never the links.

``likely_trees`` is for wider balls, whose exact search would be quadratic: one bit a node, radius 1, and as many trees as find a
pair with the given share of differing bits with the given probability.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakegram.llm.common import cut, documents

SEED = 42
LEAF_ROWS = 1024
CHUNK = 100_000


# ---- fingerprints


def majority(hashes: np.ndarray, lanes: int = 1) -> np.ndarray:
    """Bits that are set in over half of the hashes (n x lanes), as ``lanes`` 64-bit numbers."""
    hashes = hashes.reshape(len(hashes), lanes)
    ones = np.zeros(64 * lanes, np.int64)
    for at in range(0, len(hashes), 255):  # sums of 255 bits fit a byte, and a long text needs no matrix of all its bits
        bits = np.unpackbits(hashes[at : at + 255].astype(">u8").view(np.uint8).reshape(-1, 8 * lanes), axis=1)
        ones += bits.sum(axis=0, dtype=np.uint8)
    return np.packbits(ones * 2 > len(hashes)).view(">u8").astype(np.uint64)


def simhash(data: bytes, words_per_shingle: int = 4) -> int:
    """Fingerprint of UTF-8 text: lower-cased A-Z, white-space words, shingles with repeats; 0 without words."""
    words = data.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    n = max(1, len(words) - words_per_shingle + 1)
    digest = xxhash.xxh64_intdigest
    if n == 1:
        return digest(joined, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = [0, *ends[: n - 1].tolist()]
    stops = (ends[words_per_shingle - 1 :] - 1).tolist()
    return int(majority(np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts, stops)), np.uint64, n))[0])


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprint(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words_per_shingle: int = 4) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed long."""
    d = documents(docs, id_col, text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column(1).cast(pa.large_binary())
            fps = [_signed(simhash(t.as_py(), words_per_shingle)) for t in texts]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps, pa.int64())], ["doc_id", "fp"])

    return d.mapInArrow(run, f"doc_id {d.schema['doc_id'].dataType.simpleString()}, fp long")


# ---- trees


class Trees:
    """Vantage-point trees: per tree its levels, each of a vantage point, a mask and a bound; and the radius of the search."""

    def __init__(self, sample: np.ndarray, masks: list[np.ndarray], radius: int):
        """``sample``: fingerprints (n x lanes); ``masks``: per tree one mask a level (levels x lanes), disjoint within a tree."""
        rng = np.random.default_rng(SEED)
        self.radius, self.levels = radius, []
        for tree in masks:
            points = sample[rng.integers(0, len(sample), len(tree))] if len(sample) else np.zeros_like(tree)
            self.levels.append([(p, m, self._bound(sample, p, m)) for p, m in zip(points, tree)])

    @staticmethod
    def _bound(sample: np.ndarray, point: np.ndarray, mask: np.ndarray) -> int:
        """The bound that parts the sample most evenly."""
        if not len(sample):
            return 0
        inside = np.bincount(np.bitwise_count((sample ^ point) & mask).sum(axis=1)).cumsum()
        return int(np.abs(2 * inside - len(sample)).argmin())

    def place(self, fps: np.ndarray, tree: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, shard, home) of every home and every visit; the first rows are the homes."""
        n = len(fps)
        rows, shard, left, visit = np.arange(n), np.zeros(n, np.int64), np.full(n, self.radius), np.zeros(n, bool)
        for level, (point, mask, bound) in reversed(list(enumerate(self.levels[tree]))):
            d = np.bitwise_count((fps ^ point) & mask).sum(axis=1, dtype=np.int64)
            outside = d > bound
            least = np.where(outside, d - bound, bound + 1 - d)  # bits in which a partner beyond the bound must differ
            side, cost = outside[rows], least[rows]
            over = np.flatnonzero((cost <= left) & (visit | side))  # the first bound is crossed inwards: to a smaller number
            rows = np.concatenate([rows, rows[over]])
            shard = np.concatenate([shard | side.astype(np.int64) << level, shard[over] | (~side[over]).astype(np.int64) << level])
            left = np.concatenate([left, left[over] - cost[over]])
            visit = np.concatenate([visit, np.ones(len(over), bool)])
        return rows, shard, ~visit


def _mask(bits: np.ndarray, lanes: int) -> np.ndarray:
    out = np.zeros(lanes, np.uint64)
    for b in bits.tolist():
        out[b // 64] |= np.uint64(1 << b % 64)
    return out


def _depth(n: int, leaf_rows: int) -> int:
    return max(0, math.ceil(math.log2(max(1, n / leaf_rows))))


def plan(n: int, radius: int, lanes: int = 1, leaf_rows: int = LEAF_ROWS) -> tuple[int, int, int]:
    """(trees, search radius, levels) of an exact search: the smallest radius of 1 or more with a bit for every level."""
    levels = _depth(n, leaf_rows)
    for r in range(min(1, radius), radius + 1):
        parts = radius // (r + 1) + 1
        if 64 * lanes // parts >= levels:
            return parts, r, levels
    return 1, radius, 64 * lanes


def exact_trees(sample: np.ndarray, n: int, radius: int, leaf_rows: int = LEAF_ROWS, parts: int | None = None) -> Trees:
    """Trees that find every link of up to ``radius`` bits among ``n`` fingerprints; levels get odd numbers of bits."""
    lanes = sample.shape[1]
    trees, r, levels = plan(n, radius, lanes, leaf_rows)
    if parts is not None:
        trees, r = parts, radius // parts
        levels = min(levels, 64 * lanes // parts)
    masks = []
    for bits in np.array_split(np.random.default_rng(SEED).permutation(64 * lanes), trees):
        pairs = (len(bits) - levels) // 2  # each level takes one bit, and pairs as far as they go
        widths = [1 + 2 * (pairs // levels + (i < pairs % levels)) for i in range(levels)] if levels else []
        cuts = np.cumsum([0, *widths])
        masks.append(np.array([_mask(bits[a:b], lanes) for a, b in zip(cuts, cuts[1:])], np.uint64).reshape(-1, lanes))
    return Trees(sample, masks, r)


def likely_trees(sample: np.ndarray, n: int, differ: float, recall: float = 0.99, leaf_rows: int = LEAF_ROWS) -> Trees:
    """Trees that find a pair differing in a share ``differ`` of its bits with probability ``recall``, or a nearer one likelier.

    A node measures one bit. A tree finds a pair when at most one of its levels parts it.
    """
    lanes = sample.shape[1]
    levels = min(_depth(n, leaf_rows), 64 * lanes)
    once = (1 - differ) ** levels + levels * differ * (1 - differ) ** max(0, levels - 1)
    count = 1 if once >= recall else math.ceil(math.log(1 - recall) / math.log(1 - once))
    rng, bits, masks = np.random.default_rng(SEED), np.array([], int), []
    for _ in range(count):
        if len(bits) < levels:
            bits = rng.permutation(64 * lanes)
        masks.append(np.array([_mask(b, lanes) for b in bits[:levels, None]], np.uint64).reshape(-1, lanes))
        bits = bits[levels:]
    return Trees(sample, masks, 1)


# ---- the search in shards


def spanning_links(fps: np.ndarray, home: np.ndarray, radius: int) -> np.ndarray:
    """Row pairs (i, root) of a spanning forest of the links that have a home row on at least one end.

    Groups are walked breadth first from home rows: a reached row is never compared again, so a dense group costs few
    passes instead of all its pairs.
    """
    left = np.argsort(~home, kind="stable")
    homes, held, found = int(home.sum()), fps[left], []
    while homes and len(left) > 1:
        root, queue, left, held = left[0], held[:1], left[1:], held[1:]
        homes -= 1
        while len(queue) and len(left):
            now, queue = queue[:16], queue[16:]
            hit = np.zeros(len(left), bool)
            for x in now:
                d = np.bitwise_count(held[:, 0] ^ x[0])
                for lane in range(1, fps.shape[1]):
                    d = d + np.bitwise_count(held[:, lane] ^ x[lane]).astype(np.uint16)
                hit |= d <= radius
            if hit.any():
                found.append(np.stack([left[hit], np.full(hit.sum(), root)], axis=1))
                queue = np.concatenate([queue, held[hit]])
                homes -= int(home[left[hit]].sum())
                left, held = left[~hit], held[~hit]
    return np.concatenate(found) if found else np.zeros((0, 2), np.int64)


def _array(column, lanes: int) -> np.ndarray:
    return np.frombuffer(b"".join(column), ">u8").astype(np.uint64).reshape(-1, lanes)


def sampled(nodes: DataFrame, lanes: int, rows: int = 4096) -> np.ndarray:
    """A repeatable sample of at most ``rows`` fingerprints, from which vantage points and bounds come."""
    return _array([r["fp"] for r in nodes.select("fp").orderBy(F.xxhash64("fp")).limit(rows).collect()], lanes)


def placements(nodes: DataFrame, trees: Trees, lanes: int) -> DataFrame:
    """(node, fp) -> (tree, shard, home, node, fp): homes and visits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = _array(b.column(1).to_pylist(), lanes)
            for t in range(len(trees.levels)):
                rows, shard, home = trees.place(fps, t)
                at = pa.array(rows)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(rows), t, np.int32)), pa.array(shard), pa.array(home), b.column(0).take(at), b.column(1).take(at)], ["tree", "shard", "home", "node", "fp"])

    return nodes.select("node", "fp").mapInArrow(run, "tree int, shard long, home boolean, node long, fp binary")


def links(nodes: DataFrame, trees: Trees, radius: int, lanes: int = 1, chunk: int = CHUNK) -> DataFrame:
    """Distinct (node, fp) -> (u, v): a spanning forest of the links per shard, so components are those of all links found."""
    placed = cut(placements(nodes, trees, lanes), "simhash-placed")
    sizes = cut(placed.groupBy("tree", "shard").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("home").cast("long")).alias("homes")).where("n > 1 and homes > 0")
                .select(F.col("tree").alias("s_tree"), F.col("shard").alias("s_shard"), F.ceil(F.col("n") / chunk).cast("long").alias("pieces")), "simhash-shards")
    large = sizes.where("pieces > 1")  # at most a row per ``chunk`` placements

    def search(g: pd.DataFrame) -> pd.DataFrame:
        x = g["node"].to_numpy(np.int64)
        pairs = spanning_links(_array(g["fp"], lanes), g["home"].to_numpy(bool), radius)
        return pd.DataFrame({"u": x[pairs[:, 0]], "v": x[pairs[:, 1]]})

    if large.isEmpty():
        dealt = placed.withColumn("a", F.lit(0).cast("long")).withColumn("b", F.lit(0).cast("long"))
    else:  # a large shard is dealt as all pairs of its chunks
        at = (F.col("tree") == F.col("s_tree")) & (F.col("shard") == F.col("s_shard"))
        dealt = (
            placed.join(large, at, "left")
            .withColumn("pieces", F.coalesce("pieces", F.lit(1).cast("long")))
            .withColumn("c", F.pmod(F.xxhash64("node"), F.col("pieces")))
            .withColumn("other", F.explode(F.expr("sequence(0L, pieces - 1)")))
            .select("tree", "shard", "home", "node", "fp", F.least("c", "other").alias("a"), F.greatest("c", "other").alias("b"))
        )
    return dealt.groupBy("tree", "shard", "a", "b").applyInPandas(search, "u long, v long").where("u != v").distinct()


# ---- components


def _beside(edges: DataFrame, low: DataFrame, salts: int = 8) -> DataFrame:
    """Edges (u, v) with the least neighbour m of u from (w, m). A hub's edges are spread over salts, which Spark may split on."""
    spread = low.select("w", "m", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("w_salt"))
    return edges.join(spread, (F.col("u") == F.col("w")) & (F.pmod(F.xxhash64("v"), F.lit(salts)) == F.col("w_salt")))


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(u, v) -> (node, root): every node's smallest reachable node, by alternating large-star and small-star rounds.

    Each round is two aggregations and two joins over the edges, written to the shared folder; rounds grow with the
    logarithm of the graph, and edges never grow beyond their first number by more than the nodes.
    """
    e = cut(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u != v").distinct(), "cc")
    mark = None
    for _ in range(max_rounds):
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")).withColumnRenamed("u", "w")
        large = _beside(both.where("v > u"), low).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        low2 = large.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "w")
        small = _beside(large, low2).select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("x")).select("x.u", "x.v").where("u != v").distinct()
        e = cut(small, "cc")
        now = tuple(e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == mark:
            return e.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("root"))
        mark = now
    raise RuntimeError("components did not settle")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = 4, words_per_shingle: int = 4,
                    parts: int | None = None, leaf_rows: int = LEAF_ROWS, salts: int = 16, chunk: int = CHUNK) -> DataFrame:
    """One row per document: doc_id, fingerprint (16 hex digits), component_id (smallest id reachable over links).

    Null and wordless texts have fingerprint zero and link like any other. Rows that repeat an id and a text give one
    row; ids that repeat with other texts give one row per fingerprint. Null ids are allowed but name a component
    only when it has no other id. An empty table gives an empty result. Extra columns are ignored.
    """
    d = cut(fingerprint(docs, id_col, text_col, words_per_shingle), "simhash")
    per = cut(d.groupBy("fp").agg(F.min("doc_id").alias("low"), F.count(F.lit(1)).alias("n")), "simhash-distinct")
    nodes = per.select(F.col("fp").alias("node"), F.unhex(F.lpad(F.hex("fp"), 16, "0")).alias("fp"))
    comp = components(links(nodes, exact_trees(sampled(nodes, 1), per.count(), radius, leaf_rows, parts), radius, chunk=chunk))
    # roots need their own row, so that a component's every fingerprint finds its name; unlinked single ones name themselves
    whole = comp.unionByName(comp.select(F.col("root").alias("node"), "root").distinct())
    named = cut(per.join(whole, F.col("fp") == F.col("node"), "left").where("n > 1 or node is not null")
                .select("fp", "low", F.coalesce("root", "fp").alias("root")), "simhash-named")
    tops = named.groupBy(F.col("root").alias("t_root")).agg(F.min("low").alias("component_id"))
    mapped = named.join(tops, F.col("root") == F.col("t_root")).select(
        F.col("fp").alias("m_fp"), "component_id", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("m_salt"))
    return (
        d.distinct()
        .withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int"))
        .join(mapped, (F.col("fp") == F.col("m_fp")) & (F.col("salt") == F.col("m_salt")), "left")
        .select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), F.coalesce("component_id", "doc_id").alias("component_id"))
    )
