"""Quality by attention-based multiple-instance learning.

A document is a bag of passages of ``PASSAGE`` words. Each passage is encoded by what it is made of: shares of letters, capitals,
digits, each ASCII punctuation mark and non-ASCII bytes, word lengths, repeated words and lines, and words that carry symbols. A
hidden layer encodes the passage, gated attention weighs it among the passages of its document, and a logistic layer
scores the weighted sum. Labels are known for documents only; attention is learned from them.

Training reads at most ``max_rows`` labelled rows of each label; it and the scores read every passage of every text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from lakegram.llm.common import documents

PASSAGE = 128
_MARKS = [ord(c) for c in "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"]


def _byte_classes() -> np.ndarray:
    """Byte -> class: lower, capital, digit, space, newline, non-ASCII, control, then each mark."""
    c = np.full(256, 6, np.int64)
    c[97:123], c[65:91], c[48:58], c[128:] = 0, 1, 2, 5
    c[[32, 9, 11, 12, 13]], c[10] = 3, 4
    c[_MARKS] = 7 + np.arange(len(_MARKS))
    return c


CLASSES = 7 + len(_MARKS)
WIDTH = CLASSES + 9


def passages(text: str) -> np.ndarray:
    """One row of features per passage; a text without words is one passage of zeros."""
    words = text.encode().split()
    if not words:
        return np.zeros((1, WIDTH))
    lut = _byte_classes()
    lines = text.encode().split(b"\n")
    repeats = 1 - len(set(lines)) / len(lines)
    rows = []
    for at in range(0, len(words), PASSAGE):
        w = words[at : at + PASSAGE]
        data = b" ".join(w)
        n = len(data)
        share = np.bincount(lut[np.frombuffer(data, np.uint8)], minlength=CLASSES) / n
        sizes = np.fromiter(map(len, w), np.int64, len(w))
        low = data.lower().split()
        marked = sum(1 for x in w if not (x[-1:].isalnum() or x[-1] >= 128 or x[-1] in b".,;:!?"))
        loud = sum(1 for x in w if x.isupper() or x[-2:] == b"!!")
        rows.append([*np.sqrt(share), len(set(low)) / len(low), sizes.mean() / 10, sizes.std() / 10, sizes.max() / 40, marked / len(w), loud / len(w),
                     len(w) / PASSAGE, repeats, np.log1p(len(words)) / 10])
    return np.array(rows)


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class AttentionBags:
    """Encoder tanh(xE), attention a ~ exp(w.(tanh(hV) * sigmoid(hU))), score sigmoid(c.(sum a h) + b)."""

    def __init__(self, hidden: int = 24, gate: int = 12, seed: int = 11):
        r = np.random.default_rng(seed)
        init = lambda *s: r.normal(0, 1 / np.sqrt(s[0]), s)
        self.p = {"E": init(WIDTH, hidden), "e": np.zeros(hidden), "V": init(hidden, gate), "U": init(hidden, gate), "w": init(gate), "c": init(hidden), "b": np.zeros(1)}
        self.mean, self.std = np.zeros(WIDTH), np.ones(WIDTH)

    def _forward(self, x: np.ndarray, bag: np.ndarray, bags: int) -> dict:
        p = self.p
        h = np.tanh(x @ p["E"] + p["e"])
        t, g = np.tanh(h @ p["V"]), _sigmoid(h @ p["U"])
        s = (t * g) @ p["w"]
        top = np.full(bags, -np.inf)
        np.maximum.at(top, bag, s)
        a = np.exp(s - top[bag])
        a /= np.bincount(bag, a, bags)[bag]
        z = np.zeros((bags, h.shape[1]))
        np.add.at(z, bag, a[:, None] * h)
        return {"h": h, "t": t, "g": g, "a": a, "z": z, "y": _sigmoid(z @ p["c"] + p["b"])}

    def gradients(self, x: np.ndarray, bag: np.ndarray, n: int, labels: np.ndarray, weight: np.ndarray) -> dict:
        """Of the weighted log loss of ``n`` bags, by parameter."""
        f, p = self._forward(x, bag, n), self.p
        dy = weight * (f["y"] - labels)
        dz = dy[:, None] * p["c"]
        h, a = f["h"], f["a"]
        da = (dz[bag] * h).sum(1)
        ds = a * (da - np.bincount(bag, a * da, n)[bag])
        dt, dg = ds[:, None] * p["w"] * f["g"] * (1 - f["t"] ** 2), ds[:, None] * p["w"] * f["t"] * f["g"] * (1 - f["g"])
        dh = (a[:, None] * dz[bag] + dt @ p["V"].T + dg @ p["U"].T) * (1 - h**2)
        return {"E": x.T @ dh, "e": dh.sum(0), "V": h.T @ dt, "U": h.T @ dg, "w": (f["t"] * f["g"]).T @ ds, "c": f["z"].T @ dy, "b": np.array([dy.sum()])}

    def fit(self, bags: list[np.ndarray], labels: np.ndarray, rounds: int = 400, rate: float = 0.01, decay: float = 1e-4) -> AttentionBags:
        """Full-batch Adam on the balanced log loss."""
        x = np.concatenate(bags)
        self.mean, self.std = x.mean(0), x.std(0) + 1e-3
        x = np.clip((x - self.mean) / self.std, -8, 8)
        bag, n = np.repeat(np.arange(len(bags)), [len(b) for b in bags]), len(bags)
        weight = np.where(labels == 1, 0.5 / max(1, labels.sum()), 0.5 / max(1, (1 - labels).sum()))
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v2 = {k: np.zeros_like(v) for k, v in self.p.items()}
        for i in range(1, rounds + 1):
            p = self.p
            for k, g in self.gradients(x, bag, n, labels, weight).items():
                g = g + decay * p[k]
                m[k] = 0.9 * m[k] + 0.1 * g
                v2[k] = 0.999 * v2[k] + 0.001 * g * g
                p[k] -= rate * (m[k] / (1 - 0.9**i)) / (np.sqrt(v2[k] / (1 - 0.999**i)) + 1e-8)
        return self

    def score(self, bags: list[np.ndarray]) -> np.ndarray:
        if not bags:
            return np.array([])
        x = np.clip((np.concatenate(bags) - self.mean) / self.std, -8, 8)
        return self._forward(x, np.repeat(np.arange(len(bags)), [len(b) for b in bags]), len(bags))["y"]


def train(docs: DataFrame, labels: DataFrame, keep: Column, label_col: str = "quality", max_rows: int = 1500, id_col: str = "doc_id",
          text_col: str = "text") -> AttentionBags | None:
    """Fit on labelled rows where ``keep`` (a condition on doc_id) holds: at most ``max_rows`` of each label, by a hash of the id.

    Executors encode every passage of these rows, so the driver gets features only, as 4-byte numbers. Null labels and
    ids are not used, nor ids labelled both ways; without rows of both labels there is no model, and every text scores 0.5.
    """
    lab = labels.select(F.col(id_col).alias("doc_id"), F.col(label_col).alias("label")).where(keep & F.col("label").isin(0, 1) & F.col("doc_id").isNotNull())
    lab = lab.groupBy("doc_id").agg(F.min("label").alias("label"), F.max("label").alias("most")).where("label = most").drop("most")
    order = F.xxhash64("doc_id")
    chosen = lab.where("label = 1").orderBy(order, "doc_id").limit(max_rows).unionByName(lab.where("label = 0").orderBy(order, "doc_id").limit(max_rows))
    picked = documents(docs, id_col, text_col).join(F.broadcast(chosen), "doc_id")  # at most 2 * max_rows rows

    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            made = [passages(t).astype("<f4").tobytes() for t in b["text"]]
            yield pd.DataFrame({"doc_id": b["doc_id"], "label": b["label"], "x": made})

    kinds = {f.name: f.dataType.simpleString() for f in picked.schema}
    rows = picked.mapInPandas(encode, f"doc_id {kinds['doc_id']}, label {kinds['label']}, x binary").toPandas()
    rows = rows.sort_values(["doc_id", "label", "x"])
    y = rows["label"].to_numpy(float)
    if not 0 < y.sum() < len(y):
        return None
    return AttentionBags().fit([np.frombuffer(x, "<f4").reshape(-1, WIDTH).astype(float) for x in rows["x"]], y)


def scorer(model: AttentionBags | None):
    """A column function text -> score; null counts as empty. Without a model every score is 0.5."""
    if model is None:
        return lambda text: F.lit(0.5)

    @pandas_udf("double")
    def score(text: pd.Series) -> pd.Series:
        out, bags, held = [], [], 0
        for t in text:
            bags.append(passages(t or ""))
            held += len(bags[-1])
            if held > 50_000:  # bounded memory for batches of long texts
                out.append(model.score(bags))
                bags, held = [], 0
        out.append(model.score(bags))
        return pd.Series(np.concatenate(out), dtype=float)

    return score


def score_documents(docs: DataFrame, model: AttentionBags | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, score, predicted. An empty text is one passage of zeros."""
    out = documents(docs, id_col, text_col).select("doc_id", scorer(model)("text").alias("score"))
    return out.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
