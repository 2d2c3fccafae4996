"""Language-model scoring with Brown class bigrams.

Tokens are lower-cased white-space words and one end per document. The model is P(class | previous class) * P(word | class).

1. Words are counted over all training documents.
2. Units: the ``TOP`` most frequent words, the end, and endings (last three characters) that stand for all rarer words. Each
   document is encoded once as unit numbers, and its rarer words are kept beside them.
3. The ``core`` most frequent units are clustered by exchange: each moves to the class that raises the class bigram likelihood
   most, until a pass moves few. Their bigrams come from all training documents; their number is bounded by core squared.
4. Every other unit goes to the class that fits best what is before and after it in all training documents.
5. All units, the core included, are exchanged once more, all at a time against the classes so far: executors count what is before and
   after each unit and choose its class. The new classes are taken if they raise the likelihood.
6. Class transitions are counted over all training documents and smoothed by class frequencies; a class's words are
   smoothed by half a count each, and half a count for words it has not seen.

The vocabulary grows with the corpus and stays distributed: a document's score needs the counts of its rarer words only
as a sum, which a join supplies. What the driver and the tasks hold grows too, but slower (``model_sizes``): units with the square root of
the vocabulary beyond a million words, core and classes with its fourth root.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakegram.llm.common import cut, documents

TOP = 32_768
ENDINGS = 4096
CORE = 1500
CLASSES = 64
VOCABULARY = 1_000_000
END = " "  # never a word
FLUSH = 300_000


def model_sizes(distinct: int) -> tuple[int, int, int, int]:
    """(words, endings, core units, classes) for a vocabulary: the constants up to ``VOCABULARY`` words, growing from there on."""
    over = max(1.0, distinct / VOCABULARY)
    return int(TOP * over**0.5), int(ENDINGS * over**0.5), int(CORE * over**0.25), int(CLASSES * over**0.25)


def word_counts(texts: DataFrame) -> DataFrame:
    """(text) -> (word, n) over all rows, the end token included; folded within tasks before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[bytes] = Counter()

        def out():
            rows = pa.RecordBatch.from_arrays([pa.array([w.decode() for w in seen], pa.string()), pa.array(list(seen.values()), pa.int64())], ["word", "n"])
            seen.clear()
            return rows

        for b in batches:
            for t in b.column(0).cast(pa.large_binary()):
                seen.update(t.as_py().lower().split())
                if len(seen) > FLUSH:
                    yield out()
            seen[END.encode()] += b.num_rows
        yield out()

    return texts.select("text").mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))


class Units:
    """Word -> unit number: 0 is the end, then words, then endings; the last unit is any other ending."""

    def __init__(self, words: list[str], counts: list[int], endings: list[str], ending_counts: list[int], ending_types: list[int], other: tuple[int, int]):
        self.words = {w.encode(): i for i, w in enumerate(words)}
        self.endings = {e: len(words) + i for i, e in enumerate(endings)}
        self.other = len(words) + len(endings)
        self.first_ending = len(words)
        self.n = np.array([*counts, *ending_counts, other[0]], np.int64)
        self.types = np.array([1] * len(counts) + [*ending_types, other[1]], np.int64)

    def encode(self, data: bytes) -> tuple[np.ndarray, list[str]]:
        words = data.lower().split()
        ids = np.zeros(len(words) + 1, np.int32)
        ids[:-1] = np.fromiter(map(self.words.get, words, repeat(-1)), np.int32, len(words))
        rare = []
        for i in np.flatnonzero(ids < 0).tolist():
            w = words[i].decode()
            ids[i] = self.endings.get(w[-3:], self.other)
            rare.append(w)
        return ids, rare


def choose_units(vocab: DataFrame, top: int, endings: int) -> Units:
    """At most ``top`` words and ``endings`` endings reach the driver."""
    head = vocab.where(F.col("word") != END).orderBy(F.desc("n"), "word").limit(top)
    rows = head.collect()
    end_n = sum(r["n"] for r in vocab.where(F.col("word") == END).collect())
    last = (-rows[-1]["n"], rows[-1]["word"]) if len(rows) == top else None
    rest = vocab.where(F.col("word") != END)
    rest = rest.where((F.col("n") < -last[0]) | ((F.col("n") == -last[0]) & (F.col("word") > last[1]))) if last else rest.limit(0)
    by_end = rest.groupBy(F.expr("substring(word, -3)").alias("ending")).agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("types"))
    most = by_end.orderBy(F.desc("n"), "ending").limit(endings).collect()
    total = by_end.agg(F.sum("n").alias("n"), F.sum("types").alias("types")).first()
    other = ((total["n"] or 0) - sum(r["n"] for r in most), (total["types"] or 0) - sum(r["types"] for r in most))
    return Units([END] + [r["word"] for r in rows], [end_n] + [r["n"] for r in rows], [r["ending"] for r in most], [r["n"] for r in most], [r["types"] for r in most], other)


# ---- exchange clustering


def _xlogx(x):
    return x * np.log(np.maximum(x, 1))


def exchange(pairs: np.ndarray, classes: int, passes: int = 8, least_moves: float = 0.005) -> np.ndarray:
    """Class per unit that (locally) maximises the class bigram likelihood of the counts ``pairs`` (units x units).

    Each pass tries every unit in every class and makes the best move. The likelihood is sum n(c,d) ln n(c,d)
    less the same of both margins; a move changes two rows and two columns.
    """
    m = len(pairs)
    k = min(classes, m)
    freq = pairs.sum(1) + pairs.sum(0)
    cls = np.empty(m, np.int64)
    cls[np.argsort(-freq, kind="stable")] = np.arange(m) % k
    one = np.zeros((m, k))
    one[np.arange(m), cls] = 1
    succ, pred = pairs @ one, pairs.T @ one  # unit -> next class, unit -> previous class
    n = one.T @ succ
    for _ in range(passes):
        moved = 0
        for w in np.argsort(-freq, kind="stable"):
            a, self_n = cls[w], pairs[w, w]
            s, p = succ[w].copy(), pred[w].copy()
            s[a] -= self_n
            p[a] -= self_n
            n[a] -= s
            n[:, a] -= p
            n[a, a] -= self_n
            rows, cols = n + s, n + p[:, None]
            gain = _xlogx(rows).sum(1) - _xlogx(n).sum(1) + _xlogx(cols).sum(0) - _xlogx(n).sum(0)
            d = np.arange(k)
            gain += _xlogx(n[d, d] + s + p + self_n) - _xlogx(n[d, d] + s) - _xlogx(n[d, d] + p) + _xlogx(n[d, d])
            left, right = n.sum(1), n.sum(0)
            gain -= _xlogx(left + s.sum() + p[d] * 0 + self_n) - _xlogx(left) + _xlogx(right + p.sum() + self_n) - _xlogx(right)
            b = int(np.argmax(gain))
            n[b] += s
            n[:, b] += p
            n[b, b] += self_n
            if b != a:
                moved += 1
                cls[w] = b
                succ[:, a] -= pairs[:, w]
                succ[:, b] += pairs[:, w]
                pred[:, a] -= pairs[w]
                pred[:, b] += pairs[w]
        if moved <= least_moves * m:
            break
    return cls


def _summed(encoded: DataFrame, code, name: str) -> DataFrame:
    """Sum of counts per code over the training rows; ``code(ids)`` gives a document's codes. Folded within tasks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, total = [], Counter()

        def fold():
            if held:
                c, n = np.unique(np.concatenate(held), return_counts=True)
                total.update(dict(zip(c.tolist(), n.tolist())))
                held.clear()

        def out():
            rows = pa.RecordBatch.from_arrays([pa.array(list(total), pa.int64()), pa.array(list(total.values()), pa.int64())], ["code", "n"])
            total.clear()
            return rows

        size = 0
        for b in batches:
            for ids in b.column(0):
                c = code(np.frombuffer(ids.as_py(), "<i4").astype(np.int64))
                held.append(c)
                size += len(c)
                if size > 2_000_000:
                    fold()
                    size = 0
                    if len(total) > FLUSH:
                        yield out()
        fold()
        yield out()

    train = encoded.where(~F.col("held_out")).select("ids")
    return train.mapInArrow(run, "code long, n long").groupBy("code").agg(F.sum("n").alias(name))


def learn(encoded: DataFrame, units: Units, classes: int, core: int) -> tuple[np.ndarray, np.ndarray]:
    """(class per unit, class transition counts) from all training rows."""
    m = len(units.n)
    core_ids = np.argsort(-units.n, kind="stable")[:core]
    rank = np.full(m, len(core_ids), np.int64)
    rank[core_ids] = np.arange(len(core_ids))
    wide = len(core_ids) + 1

    def core_pairs(ids):
        r = rank[ids]
        return np.concatenate([[rank[0]], r[:-1]]) * wide + r

    def packed(g: pd.DataFrame) -> pd.DataFrame:
        code = g["code"].to_numpy()
        return pd.DataFrame({"first": [code[0] // wide], "second": [(code % wide).astype("<i4").tobytes()], "n": [g["n"].to_numpy("<i8").tobytes()]})

    # a row of the matrix at a time: the driver never holds the counts twice
    got = _summed(encoded, core_pairs, "n").groupBy((F.col("code") / F.lit(wide)).cast("long").alias("r")).applyInPandas(packed, "first long, second binary, n binary")
    pairs = np.zeros((wide, wide))
    for r in got.toLocalIterator():
        pairs[r["first"], np.frombuffer(r["second"], "<i4")] = np.frombuffer(r["n"], "<i8")
    pairs = pairs[:-1, :-1]
    core_cls = exchange(pairs, classes)
    k = classes
    known = np.full(m, k, np.int64)  # class k: not assigned yet
    known[core_ids] = core_cls
    one = np.zeros((len(core_ids), k))
    one[np.arange(len(core_ids)), core_cls] = 1
    n = one.T @ pairs @ one + 0.1
    after = np.log(n / n.sum(1, keepdims=True))  # [class, next]
    before = np.log(n / n.sum(1, keepdims=True) / n.sum(0, keepdims=True))  # [previous, class], its words' share included

    cls = _best_classes(encoded, known, known == k, before, after)
    cls[cls == k] = int(np.bincount(core_cls).argmax()) if len(core_cls) else 0
    trans = _transitions(encoded, cls, k)
    n = trans + 0.1
    again = _best_classes(encoded, cls, np.ones(m, bool), np.log(n / n.sum(1, keepdims=True) / n.sum(0, keepdims=True)), np.log(n / n.sum(1, keepdims=True)))
    moved = _transitions(encoded, again, k)
    return (again, moved) if likelihood(moved) > likelihood(trans) else (cls, trans)


def likelihood(trans: np.ndarray) -> float:
    """Of class bigram counts, up to what no choice of classes changes."""
    return float(_xlogx(trans).sum() - _xlogx(trans.sum(1)).sum() - _xlogx(trans.sum(0)).sum())


def _transitions(encoded: DataFrame, cls: np.ndarray, k: int) -> np.ndarray:
    """Class bigram counts of all training rows."""

    def moves(ids):
        c = cls[ids]
        return np.concatenate([[cls[0]], c[:-1]]) * k + c

    got = _summed(encoded, moves, "n").toPandas()
    trans = np.zeros(k * k)
    trans[got["code"].to_numpy()] = got["n"].to_numpy()
    return trans.reshape(k, k)


def _best_classes(encoded: DataFrame, cls: np.ndarray, open_: np.ndarray, before: np.ndarray, after: np.ndarray) -> np.ndarray:
    """``cls`` with every unit that is ``open_`` and has a neighbour of known class (below k) in the class that fits these best.

    Executors count the classes before and after each such unit over all training rows and choose; a row per unit returns.
    """
    k = len(before)

    def contexts(ids):
        c = cls[ids]
        prev, nxt = np.concatenate([[cls[0]], c[:-1]]), np.concatenate([c[1:], [k]])
        left, right = open_[ids] & (prev < k), open_[ids] & (nxt < k)
        return np.concatenate([ids[left] * (2 * k) + prev[left], ids[right] * (2 * k) + k + nxt[right]])

    def assign(g: pd.DataFrame) -> pd.DataFrame:
        unit, at = np.unique(g["code"].to_numpy() // (2 * k), return_inverse=True)
        x = np.zeros((len(unit), 2 * k))
        x[at, g["code"].to_numpy() % (2 * k)] = g["n"].to_numpy()
        fit = x[:, :k] @ before + x[:, k:] @ after.T
        return pd.DataFrame({"unit": unit, "cls": fit.argmax(1)})

    ctx = _summed(encoded, contexts, "n")
    placed = ctx.groupBy((F.col("code") / F.lit(2 * k * 1024)).cast("long").alias("slice")).applyInPandas(assign, "unit long, cls long").toPandas()
    out = cls.copy()
    out[placed["unit"].to_numpy(np.int64)] = placed["cls"].to_numpy(np.int64)
    return out


class Model:
    """log10 probabilities: ``move`` of a class after another, ``log_n - spread`` of a unit's count within its class's mass."""

    def __init__(self, units: Units, cls: np.ndarray, trans: np.ndarray, smooth: float):
        k = len(trans)
        self.units, self.cls = units, cls
        mass, types = np.bincount(cls, units.n, k), np.bincount(cls, units.types, k)
        share = (mass + 0.5) / (mass.sum() + 0.5 * k)
        self.move = np.log10((trans + smooth * share) / (trans.sum(1, keepdims=True) + smooth))
        self.spread = np.log10(mass + 0.5 * (types + 1))

    def path(self, ids: np.ndarray) -> float:
        """The score of a document's units without its words' own counts."""
        c = self.cls[ids]
        return float(self.move[np.concatenate([[self.cls[0]], c[:-1]]), c].sum() - self.spread[c].sum())


def fit(docs: DataFrame, held_out, id_col: str = "doc_id", text_col: str = "text", top: int | None = None, core: int | None = None,
        classes: int | None = None, smooth: float = 20.0) -> tuple[Model, DataFrame, DataFrame, int, int]:
    """(model, vocabulary (word, n), encoded documents, training tokens, distinct training tokens)."""
    d = documents(docs, id_col, text_col).withColumn("held_out", F.coalesce(held_out, F.lit(False)))
    vocab = cut(word_counts(d.where(~F.col("held_out"))), "lm-vocab")
    size = vocab.agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).first()
    total, distinct = size["n"] or 0, size["v"]
    sizes = model_sizes(distinct)
    units = choose_units(vocab, top or sizes[0], sizes[1])

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made = [units.encode(t.as_py()) for t in b.column(3).cast(pa.large_binary())]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array([m[0].tobytes() for m in made], pa.binary()), pa.array([m[1] for m in made], pa.list_(pa.string()))],
                                             ["doc_id", "h", "held_out", "ids", "rare"])

    kind = d.schema["doc_id"].dataType.simpleString()
    encoded = cut(d.select("doc_id", F.xxhash64("text").alias("h"), "held_out", "text").mapInArrow(encode, f"doc_id {kind}, h long, held_out boolean, ids binary, rare array<string>"), "lm-encoded")
    cls, trans = learn(encoded, units, classes or sizes[3], core or sizes[2])
    return Model(units, cls, trans, smooth), vocab, encoded, total, distinct


def score_documents(docs: DataFrame, held_out, id_col: str = "doc_id", text_col: str = "text", top: int | None = None, core: int | None = None,
                    classes: int | None = None, smooth: float = 20.0) -> DataFrame:
    """One row per document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    ``held_out`` is a condition on doc_id; rows where it holds are scored and not learned from. Null texts are empty and
    consist of the end token. Rows that repeat an id and a text give one row (each is learned from). An empty table
    gives an empty result. ``base_score`` is the unigram score, ``score`` the class model's, both log10.
    """
    model, vocab, encoded, total, distinct = fit(docs, held_out, id_col, text_col, top, core, classes, smooth)
    units, kind = model.units, encoded.schema["doc_id"].dataType.simpleString()
    count_log, first_rare = np.log10(units.n + 0.5), units.first_ending
    norm = float(np.log10(total + 0.5 * (distinct + 1)))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for raw in b.column(3):
                ids = np.frombuffer(raw.as_py(), "<i4")
                often = ids < first_rare
                words = float(count_log[ids[often]].sum())
                out.append((len(ids), int((units.n[ids[often]] > 0).sum()), words, model.path(ids)))
            cols = [pa.array([o[i] for o in out], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.float64(), pa.float64()))]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), *cols], ["doc_id", "h", "held_out", "n_tokens", "often_known", "often_log", "path"])

    base = encoded.select("doc_id", "h", "held_out", "ids").mapInArrow(score, f"doc_id {kind}, h long, held_out boolean, n_tokens long, often_known long, often_log double, path double")
    base = base.groupBy("doc_id", "h", "held_out", "n_tokens", "often_known", "often_log", "path").agg(F.count(F.lit(1)).alias("copies"))
    # a word may be unseen in training and frequent elsewhere: nothing above the join needs its key, so Spark may split it
    rare = encoded.select(F.col("doc_id").alias("r_id"), F.col("h").alias("r_h"), F.explode("rare").alias("r_word"))
    found = rare.join(vocab, F.col("r_word") == F.col("word"), "left").groupBy("r_id", "r_h").agg(
        F.sum(F.log10(F.coalesce("n", F.lit(0)) + 0.5)).alias("rare_log"), F.count("n").alias("rare_known"))
    out = base.join(found, F.col("doc_id").eqNullSafe(F.col("r_id")) & (F.col("h") == F.col("r_h")), "left")
    words = F.col("often_log") + F.coalesce(F.col("rare_log") / F.col("copies"), F.lit(0.0))
    return out.select(
        "doc_id", "held_out", "n_tokens", (F.col("often_known") + F.coalesce(F.expr("rare_known div copies"), F.lit(0))).cast("long").alias("n_known"), F.lit(total).cast("long").alias("train_tokens"),
        (words - F.col("n_tokens") * F.lit(norm)).alias("base_score"), (words + F.col("path")).alias("score"))
