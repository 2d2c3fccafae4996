import math
import random
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from lakegram.llm import class_lm, quality, toxicity


def corpus(n=240, seed=2):
    r = random.Random(seed)
    plain = [f"word{i}" for i in range(200)]
    out = []
    for i in range(n):
        w = r.choices(plain, k=r.randint(20, 120))
        toxic, poor = i % 4 == 0, i % 5 == 0
        if toxic:
            for _ in range(3):
                w.insert(r.randrange(len(w)), r.choice(["grumblefool", "snarkwit", "doltish"]))
        if poor:
            w = [x.upper() + "!!" for x in w]
        out.append((i, " ".join(w), int(not poor), int(toxic)))
    return out


def frames(spark):
    rows = corpus()
    return (spark.createDataFrame([(i, t) for i, t, _, _ in rows], "doc_id long, text string"), spark.createDataFrame([(i, q, x) for i, _, q, x in rows], "doc_id long, quality int, toxic int"))


def test_toxicity_on_held_out_rows(spark):
    docs, labels = frames(spark)
    model = toxicity.train(docs, labels, F.col("doc_id") % 3 != 0)
    got = toxicity.score_documents(docs.where("doc_id % 3 = 0"), model).join(labels, "doc_id").collect()
    assert np.mean([r["predicted"] == r["toxic"] for r in got]) > 0.95
    assert all(0 <= r["score"] <= 1 for r in got)


def test_quality_on_held_out_rows(spark):
    docs, labels = frames(spark)
    model = quality.train(docs, labels, F.col("doc_id") % 3 != 0)
    got = quality.score_documents(docs.where("doc_id % 3 = 0"), model).join(labels, "doc_id").collect()
    assert np.mean([r["predicted"] == r["quality"] for r in got]) > 0.95


def test_scores_of_odd_rows(spark, docs, empty):
    d, labels = frames(spark)
    for op, mod in ((toxicity, "toxic"), (quality, "quality")):
        model = op.train(d, labels, F.lit(True))
        got = op.score_documents(docs, model).collect()
        assert len(got) == docs.count() and all(0 <= r["score"] <= 1 for r in got)
        assert op.score_documents(empty, model).count() == 0
        untrained = op.train(empty, labels.limit(0), F.lit(True))
        assert all(0 <= r["score"] <= 1 for r in op.score_documents(docs, untrained).collect())


def test_attention_gradients_equal_differences():
    r = np.random.default_rng(1)
    x, bag, y = r.normal(size=(9, quality.WIDTH)), np.array([0, 0, 0, 1, 2, 2, 2, 2, 3]), np.array([1.0, 0, 1, 0])
    m, weight = quality.AttentionBags(hidden=5, gate=3), np.array([0.3, 0.2, 0.4, 0.1])

    def loss():
        p = m._forward(x, bag, 4)["y"]
        return -(weight * (y * np.log(p) + (1 - y) * np.log(1 - p))).sum()

    for k, g in m.gradients(x, bag, 4, y, weight).items():
        for at in [tuple(r.integers(0, n) for n in g.shape) for _ in range(5)]:
            keep = m.p[k][at]
            m.p[k][at] = keep + 1e-5
            up = loss()
            m.p[k][at] = keep - 1e-5
            down = loss()
            m.p[k][at] = keep
            assert math.isclose(g[at], (up - down) / 2e-5, rel_tol=1e-4, abs_tol=1e-8), k


def test_attention_separates_bags():
    """Bags that differ by one marked passage are told apart."""
    r = np.random.default_rng(0)
    bags, y = [], []
    for i in range(80):
        b = r.normal(size=(r.integers(1, 9), quality.WIDTH))
        if i % 2:
            b[r.integers(len(b)), 0] += 6
        bags.append(b)
        y.append(i % 2)
    m = quality.AttentionBags().fit(bags, np.array(y, float))
    assert np.mean((m.score(bags) >= 0.5) == np.array(y)) > 0.95


def test_windows_keep_every_word():
    t = " ".join(random.Random(1).choices(["ab", "cdefg", "h" * 90, "x", "Ä,"], k=400))
    kept = toxicity.words(t)
    assert kept == list(dict.fromkeys(w.strip(",").lower() for w in t.split()))
    w = toxicity.windows(kept)
    assert b" ".join(x.removeprefix(toxicity.MARK).removesuffix(toxicity.TAIL) for x in w).split() == " ".join(kept).encode().split()


def test_window_lengths_against_plain_compression():
    """The two dictionaries are zstandard's own: lengths equal those of compressors built here from their content."""
    import zstandard

    rows = corpus()
    docs = [[toxicity.words(t) for _, t, _, x in rows if x == k] for k in (1, 0)]
    d = toxicity.Distance(*docs)
    assert b"grumblefool" in d.toxic and b"grumblefool" not in d.ordinary
    how = zstandard.ZstdCompressionParameters(**toxicity.MATCHER, write_content_size=False, write_checksum=False, write_dict_id=False)
    sizes = []
    for content in (d.ordinary, d.toxic):
        c = zstandard.ZstdCompressor(dict_data=zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT), compression_params=how)
        sizes.append([len(c.compress(w)) for w in toxicity.windows(docs[0][0])])
    assert [a - b for a, b in zip(*sizes)] == d.gaps(toxicity.windows(docs[0][0])).tolist()


def test_trainer_makes_the_dictionary():
    import zstandard

    r = random.Random(5)
    samples = [b"  ".join(r.choices([f"mark{i:03d}".encode() for i in range(200)], k=30)) for _ in range(200)]
    assert toxicity.trained(samples, 2000) == zstandard.train_dictionary(2000, samples, k=toxicity.SEGMENT, d=toxicity.MATCH).as_bytes()
    assert toxicity.trained([b"few"]) == b"few" and toxicity.trained([]) == b""


def test_near_copies_share_a_vote_and_none_is_lost():
    base = [[f"w{i}x{k}" for k in range(60)] for i in range(5)]
    docs = base + [[*base[0][:-1], f"end{k}"] for k in range(9)]
    v = toxicity.votes(docs)
    assert math.isclose(v.sum(), 5) and math.isclose(v[0], 0.1) and (v[1:5] == 1).all()


def test_labels_that_are_null_or_conflict_are_not_learned_from(spark):
    docs, labels = frames(spark)
    odd = labels.unionByName(spark.createDataFrame([(None, 1, 1), (1, None, None), (2, 0, 1), (2, 1, 0)], labels.schema))
    plain = labels.where("doc_id not in (2)")
    for op in (toxicity, quality):
        a, b = (op.train(docs, x, F.lit(True)) for x in (odd, plain))
        text = docs.first()["text"]
        score = (lambda m: m.score(text)) if op is toxicity else (lambda m: m.score([quality.passages(text)])[0])
        assert math.isclose(score(a), score(b))


def test_very_long_texts_are_scored_whole(spark):
    docs, labels = frames(spark)
    model = toxicity.train(docs, labels, F.lit(True))
    plain = " ".join(f"word{i % 200}" for i in range(200_000))
    got = toxicity.score_documents(spark.createDataFrame([(0, plain), (1, plain + " grumblefool snarkwit doltish")], "doc_id long, text string"), model).collect()
    assert [r["predicted"] for r in sorted(got)] == [0, 1]


def test_base_score_and_counts_equal_definition(docs):
    rows = {r["doc_id"]: (r["text"] or "") for r in docs.where("doc_id is not null").collect()}
    repeats = Counter(r["doc_id"] for r in docs.where("doc_id is not null").collect())
    held = lambda i: i % 5 == 1
    c = Counter()
    for i, t in rows.items():
        if not held(i):
            for _ in range(repeats[i]):
                c.update([*t.lower().split(), " "])
    n, v = sum(c.values()), len(c)
    got = class_lm.score_documents(docs.where("doc_id is not null"), F.col("doc_id") % 5 == 1, top=50, core=30, classes=4).collect()
    assert len(got) == len(rows)
    for r in got:
        tokens = [*rows[r["doc_id"]].lower().split(), " "]
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (held(r["doc_id"]), len(tokens), sum(c[w] > 0 for w in tokens), n)
        assert math.isclose(r["base_score"], sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in tokens), rel_tol=1e-9)
        assert r["score"] < 0


def test_class_model_beats_unigrams_on_structured_text(spark):
    r = random.Random(4)
    a, b = [f"a{i}" for i in range(40)], [f"b{i}" for i in range(40)]
    rows = [(i, " ".join(r.choice(a if k % 2 else b) for k in range(40))) for i in range(300)]
    got = class_lm.score_documents(spark.createDataFrame(rows, "doc_id long, text string"), F.col("doc_id") % 5 == 1, classes=8).where("held_out").collect()
    gain = np.mean([(r["score"] - r["base_score"]) / r["n_tokens"] for r in got])
    assert gain > 0.25  # two alternating classes are worth log10(2) a word


def test_exchange_never_lowers_likelihood():
    r = np.random.default_rng(3)
    P = np.zeros((30, 30))
    for i in range(30):
        for j in range(30):
            P[i, j] = r.poisson(9 if (i + j) % 3 == 0 else 0.3)

    def likelihood(cls, k=3):
        o = np.eye(k)[cls]
        n = o.T @ P @ o
        f = lambda x: (x * np.log(np.maximum(x, 1))).sum()
        return f(n) - f(n.sum(1)) - f(n.sum(0))

    start = likelihood(np.arange(30) % 3 * 0 + np.argsort(np.argsort(-(P.sum(0) + P.sum(1)), kind="stable"), kind="stable") % 3)
    assert likelihood(class_lm.exchange(P, 3)) >= start


def test_lm_of_nothing(empty):
    assert class_lm.score_documents(empty, F.lit(False)).count() == 0


def test_sizes_grow_with_the_vocabulary():
    assert class_lm.model_sizes(1000) == (class_lm.TOP, class_lm.ENDINGS, class_lm.CORE, class_lm.CLASSES) and class_lm.CORE >= 1500
    grown = class_lm.model_sizes(16 * class_lm.VOCABULARY)
    assert grown == (4 * class_lm.TOP, 4 * class_lm.ENDINGS, 2 * class_lm.CORE, 2 * class_lm.CLASSES)


def test_score_equals_definition(docs):
    """Every word's class and class counts are taken from the model; probabilities and their products are recomputed here."""
    held = F.col("doc_id") % 5 == 1
    some = docs.where("doc_id is not null").dropDuplicates(["doc_id"])
    args = {"top": 40, "core": 25, "classes": 4}
    model, vocab, encoded, total, _ = class_lm.fit(some, held, **args)
    n = {r["word"]: r["n"] for r in vocab.collect()}
    u = model.units
    rows = [(r["doc_id"], (r["text"] or "").lower().split()) for r in some.collect()]

    def unit(w):
        return u.words.get(w.encode(), u.endings.get(w[-3:], u.other))

    cls = {w: int(model.cls[unit(w)]) for _, t in rows for w in t} | {" ": int(model.cls[0])} | {w: int(model.cls[unit(w)]) for w in n}
    mass, types = Counter(), Counter()
    for w, c in n.items():
        mass[cls[w]] += c
        types[cls[w]] += 1
    pairs = Counter()
    for i, t in rows:
        if i % 5 != 1:
            path = [cls[" "], *[cls[w] for w in t], cls[" "]]
            pairs.update(zip(path, path[1:]))
    assert sum(pairs.values()) == total == sum(n.values())

    def logp(prev, w):
        c = cls[w]
        share = (mass[c] + 0.5) / (sum(mass.values()) + 0.5 * 4)
        seen = sum(v for (a, _), v in pairs.items() if a == prev)
        return math.log10((pairs[prev, c] + 20 * share) / (seen + 20)) + math.log10((n.get(w, 0) + 0.5) / (mass[c] + 0.5 * (types[c] + 1)))

    for c in range(4):  # the words of a class and one unseen share its probability
        assert math.isclose(sum((x + 0.5) / (mass[c] + 0.5 * (types[c] + 1)) for w, x in n.items() if cls[w] == c) + 0.5 / (mass[c] + 0.5 * (types[c] + 1)), 1)
    got = {r["doc_id"]: r["score"] for r in class_lm.score_documents(some, held, **args).collect()}
    for i, t in rows:
        words, prev, want = [*t, " "], cls[" "], 0.0
        for w in words:
            want += logp(prev, w)
            prev = cls[w]
        assert math.isclose(got[i], want, rel_tol=1e-9, abs_tol=1e-9), i


def test_last_exchange_never_lowers_likelihood(spark):
    r = random.Random(4)
    a, b = [f"a{i}" for i in range(60)], [f"b{i}" for i in range(60)]
    docs = spark.createDataFrame([(i, " ".join(r.choice(a if k % 2 else b) for k in range(30))) for i in range(200)], "doc_id long, text string")
    first, _, encoded, *_ = class_lm.fit(docs, F.lit(False), top=100, core=12, classes=4)
    worse = first.cls.copy()
    r.shuffle(worse)
    t = class_lm.likelihood(class_lm._transitions(encoded, first.cls, 4))
    assert t > class_lm.likelihood(class_lm._transitions(encoded, np.array(worse), 4))


def test_rows_without_id_and_repeats(spark):
    rows = [(None, "a b"), (None, "a b"), (None, "c"), (1, "a b"), (1, "a b"), (2, None)]
    got = class_lm.score_documents(spark.createDataFrame(rows, "doc_id long, text string"), F.lit(False)).collect()
    assert sorted((str(r["doc_id"]), r["n_tokens"], r["train_tokens"]) for r in got) == [("1", 3, 15), ("2", 1, 15), ("None", 2, 15), ("None", 3, 15)]
