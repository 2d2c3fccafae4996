"""Toxicity by compression distance.

Two zstandard dictionaries are trained by the library's own trainer, one on text of toxic documents and one on text of ordinary
ones. A document is cut into windows of its words; each window is compressed with both dictionaries, and the difference of the two
lengths is its evidence. How many windows reach each threshold, and the largest difference, go into a logistic calibration.
Dictionaries trained without a fold of the documents are calibrated on that fold, and the mean of the folds' scores counts.

Samples. Most of a toxic document is ordinary text, so the trainer, which keeps the most common text, makes two nearly equal
dictionaries of whole documents (the README has figures). A document's sample is therefore what sets its label apart: the spans
of its words that are covered by character n-grams over-represented under its label. Every labelled document gives its sample,
copies included: near copies share one vote when n-grams are counted.

Words are lower-cased once, for training and scoring alike, lose outer punctuation, and count once a document, in the order in which
they first come; so a text's words, which is all that training needs, are bounded by its vocabulary, not by its length.

Training takes at most ``max_rows`` labelled rows of each label, in the order of a hash of the id.
"""

from __future__ import annotations

import zlib
from array import array
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from lakegram.llm.common import documents

WINDOW = 40
GAPS = (4, 6)
GRAMS = (5, 7, 9)
#: Weight of all ordinary documents in the calibration, for a weight of 1 of all toxic ones: they are that much more frequent.
ORDINARY_WEIGHT = 5.0
FOLDS = 2
#: Bytes of a trained dictionary, and the trainer's segment and match lengths.
SIZE, SEGMENT, MATCH = 16_000, 32, 6
#: zstandard's matcher: matches of under seven bytes would be chance in both dictionaries.
MATCHER = {"window_log": 17, "chain_log": 16, "hash_log": 17, "search_log": 1, "min_match": 7, "target_length": 1, "strategy": 1}
GAP = b"  "
#: Every window starts with bytes that both dictionaries hold, so none falls below what zstandard would rather store raw,
#: and ends with bytes that neither needs: zstandard starts no match in the last eight.
MARK = bytes(range(1, 9)) + bytes(range(14, 30)) + GAP
TAIL = bytes(range(14, 22))


def words(text: str) -> list[str]:
    """Distinct lower-cased words without outer punctuation, in the order in which they first come."""
    return [w for w in dict.fromkeys(x.strip(".,;:!?") for x in text.lower().split()) if w]


def windows(of: list[str], size: int = WINDOW) -> list[bytes]:
    """Runs of whole words of at least ``size`` bytes; every word is in one.

    Words are ``GAP`` apart, so that a match at a word's start is longer than one inside a word.
    """
    joined = GAP.join(w.encode() for w in of)
    out, at, n = [], 0, len(joined)
    while at < n:
        stop = joined.find(GAP, at + size)
        if stop < 0:
            stop = n
        out.append(MARK + joined[at:stop] + GAP + TAIL)
        at = stop + len(GAP)
    return out


def _pieces(padded: str) -> list[tuple[int, str]]:
    """(start, n-gram) of a padded word, for every length in ``GRAMS`` and the word as a whole."""
    n = len(padded)
    return [(i, padded[i : i + k]) for k in GRAMS if k < n for i in range(n - k + 1)] + [(0, padded)]


def _grams(doc: list[str]) -> set[str]:
    return {g for w in doc for _, g in _pieces(f" {w} ")}


def votes(docs: list[list[str]], least: int = 4, kept: int = 8) -> np.ndarray:
    """A weight per document: near copies, which share ``least`` of the ``kept`` smallest hashes of word triples, share one vote."""
    parent = list(range(len(docs)))

    def top(i: int) -> int:
        while parent[i] != i:
            parent[i] = i = parent[parent[i]]
        return i

    low = [sorted({zlib.crc32(" ".join(d[i : i + 3]).encode()) for i in range(max(1, len(d) - 2))})[:kept] for d in docs]
    first: dict[int, list[int]] = {}
    for i, hashes in enumerate(low):
        shared = Counter(j for h in hashes for j in first.get(h, ()))
        for j, n in shared.items():
            if n >= min(least, len(hashes)):
                parent[top(i)] = top(j)
        for h in hashes:
            first.setdefault(h, []).append(i)
    size = Counter(top(i) for i in range(len(docs)))
    return np.array([1 / size[top(i)] for i in range(len(docs))])


def samples(own: list[list[str]], other: list[list[str]], share: float = 0.012, ratio: float = 30.0) -> list[bytes]:
    """Per document of ``own``: the spans of its words that n-grams cover which mark this label against the other.

    An n-gram marks when at least ``share`` of the votes (and three) have it and its share among them is ``ratio`` times
    that among the other label's (with half a vote added there).
    """
    mine, theirs = votes(own), votes(other)
    least, scale = max(3.0, share * mine.sum()), theirs.sum() / max(1.0, mine.sum())
    # most n-grams come once: votes by hash first, and exact ones only where they can reach ``least``
    few, at = least - 1e-9, (1 << 21) - 1
    rough = array("d", bytes(8 * (at + 1)))
    for d, v in zip(own, mine):
        for g in _grams(d):
            rough[hash(g) & at] += v
    a: Counter[str] = Counter()
    for d, v in zip(own, mine):
        for g in _grams(d):
            if rough[hash(g) & at] >= few:
                a[g] += v
    a = Counter({g: n for g, n in a.items() if n >= few})
    b: Counter[str] = Counter()
    for d, v in zip(other, theirs):
        for g in _grams(d) & a.keys():
            b[g] += v
    marked = {g for g, n in a.items() if n * scale >= ratio * (b[g] + 0.5) - b[g]}
    out = []
    for d in own:
        spans = []
        for w in d:
            padded = f" {w} "
            *parts, whole = _pieces(padded)
            hits = [(i, i + len(g)) for i, g in parts if g in marked] or [(0, len(padded))] * (whole[1] in marked)
            if hits:
                spans.append(padded[min(h[0] for h in hits) : max(h[1] for h in hits)])
        if spans:
            out.append("".join(spans).replace(" ", GAP.decode()).encode())
    return out


def trained(of: list[bytes], size: int = SIZE) -> bytes:
    """The content of the dictionary that zstandard's trainer makes of the samples.

    The trainer refuses sets of a few bytes; they are then the dictionary themselves.
    """
    import zstandard

    try:
        return zstandard.train_dictionary(size, of, k=SEGMENT, d=MATCH).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b"".join(of)[-size:]


class Distance:
    """A pair of dictionaries trained on some documents (as lists of words) and a calibration fitted on others."""

    def __init__(self, toxic: list[list[str]], ordinary: list[list[str]]):
        self.toxic, self.ordinary = (GAP.join([MARK, trained(samples(a, b)), MARK]) for a, b in ((toxic, ordinary), (ordinary, toxic)))
        self.weights = np.zeros(len(GAPS) + 3)
        self._open()

    def calibrate(self, toxic: list[list[str]], ordinary: list[list[str]]) -> Distance:
        x = np.array([self.features(d) for d in toxic + ordinary])
        y = np.array([1.0] * len(toxic) + [0.0] * len(ordinary))
        self.weights = _logistic(x, y, np.where(y == 1, 1.0, ORDINARY_WEIGHT * len(toxic) / len(ordinary)))
        return self

    def _open(self) -> None:
        import zstandard

        def tool(content: bytes):
            how = zstandard.ZstdCompressionParameters(**MATCHER, write_content_size=False, write_checksum=False, write_dict_id=False)
            d = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(compression_params=how)
            return zstandard.ZstdCompressor(dict_data=d, compression_params=how)

        self.tools = (tool(self.ordinary), tool(self.toxic))

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "tools"}

    def gaps(self, of: list[bytes]) -> np.ndarray:
        """Per window: bytes with the ordinary dictionary less bytes with the toxic one."""
        if "tools" not in self.__dict__:
            self._open()
        o, t = (tool.compress for tool in self.tools)
        return np.fromiter((len(o(x)) - len(t(x)) for x in of), np.int32, len(of))

    def features(self, doc: list[str], of: list[bytes] | None = None) -> np.ndarray:
        g = self.gaps(windows(doc) if of is None else of)
        if not len(g):
            return np.array([1.0] + [0.0] * (len(GAPS) + 2))
        hits = np.array([(g >= k).sum() for k in GAPS], float)
        return np.array([1.0, *np.log1p(hits), min(12, max(0, g.max())) / 4, min(0.2, hits[0] / len(g)) * 20])

    def logit(self, doc: list[str], of: list[bytes]) -> float:
        return float(self.features(doc, of) @ self.weights)


class CompressionDistance:
    """Distances that are trained without one fold of the documents and calibrated on it; their mean decides."""

    def __init__(self, toxic: list[list[str]], ordinary: list[list[str]]):
        self.parts = []
        k = FOLDS
        if len(toxic) >= 2 * k and len(ordinary) >= 2 * k:
            for i in range(k):
                rest = [[d for j, d in enumerate(docs) if j % k != i] for docs in (toxic, ordinary)]
                self.parts.append(Distance(*rest).calibrate(toxic[i::k], ordinary[i::k]))

    def score(self, text: str) -> float:
        """Probability of the toxic label; 0 when too few rows of a label left nothing to calibrate, so no text is judged toxic."""
        doc = words(text)
        of = windows(doc)
        z = [np.clip(p.logit(doc, of), -30, 30) for p in self.parts]
        return float(1 / (1 + np.exp(-np.mean(z)))) if z else 0.0


def _logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 0.3, rounds: int = 60) -> np.ndarray:
    """Newton steps for ridge logistic regression; the first column is the intercept and is not penalised."""
    w = np.zeros(x.shape[1])
    penalty = ridge * np.eye(x.shape[1])
    penalty[0, 0] = 1e-9
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + penalty
        step = np.linalg.solve(h, x.T @ (weight * (y - p)) - penalty @ w)
        w += np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return w


def train(docs: DataFrame, labels: DataFrame, keep: Column, label_col: str = "toxic", max_rows: int = 1500, id_col: str = "doc_id",
          text_col: str = "text") -> CompressionDistance:
    """Fit on labelled rows where ``keep`` holds (a condition on doc_id), at most ``max_rows`` of each label.

    The ids are chosen on the labels table first, so only their texts are read in full; executors reduce each whole text to its
    distinct words, and those reach the driver. Rows with a null label or id are not used, nor ids labelled both ways;
    with fewer than 2 * FOLDS rows of either label every text scores 0.
    """
    lab = labels.select(F.col(id_col).alias("doc_id"), F.col(label_col).alias("label")).where(keep & F.col("label").isin(0, 1) & F.col("doc_id").isNotNull())
    lab = lab.groupBy("doc_id").agg(F.min("label").alias("label"), F.max("label").alias("most")).where("label = most").drop("most")
    order = F.xxhash64("doc_id")
    chosen = lab.where("label = 1").orderBy(order, "doc_id").limit(max_rows).unionByName(lab.where("label = 0").orderBy(order, "doc_id").limit(max_rows))
    picked = documents(docs, id_col, text_col).join(F.broadcast(chosen), "doc_id").distinct()  # at most 2 * max_rows ids

    def reduce(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "label": b["label"], "words": [" ".join(words(t)) for t in b["text"]]})

    kinds = {f.name: f.dataType.simpleString() for f in picked.schema}
    rows = picked.mapInPandas(reduce, f"doc_id {kinds['doc_id']}, label {kinds['label']}, words string").toPandas().sort_values(["doc_id", "label", "words"])
    parts = [[x.split() for x in rows[rows["label"] == k]["words"]] for k in (1, 0)]
    return CompressionDistance(*parts)


def scorer(model: CompressionDistance):
    """A column function text -> score; null counts as empty."""

    @pandas_udf("double")
    def score(text: pd.Series) -> pd.Series:
        return pd.Series([model.score(t or "") for t in text], dtype=float)

    return score


def score_documents(docs: DataFrame, model: CompressionDistance, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, score, predicted. Empty texts get the calibration's score for no evidence."""
    out = documents(docs, id_col, text_col).select("doc_id", scorer(model)("text").alias("score"))
    return out.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
