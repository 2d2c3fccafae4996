import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from lakegram.llm import fingerprints, simhash


def slow_simhash(text):
    w = (text or "").encode().lower().split()
    if not w:
        return 0
    shingles = [b" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))]
    ones = [0] * 64
    for s in shingles:
        h = xxhash.xxh64_intdigest(s, 42)
        for b in range(64):
            ones[b] += h >> b & 1
    return sum(1 << b for b in range(64) if 2 * ones[b] > len(shingles))


def brute_components(items, radius=4):
    """(key, fingerprint) pairs -> set of key -> frozenset of keys reachable."""
    left, out = dict(items), {}
    while left:
        k, f = left.popitem()
        comp, queue = {k}, [f]
        while queue:
            x = queue.pop()
            near = [j for j, y in left.items() if (x ^ y).bit_count() <= radius]
            queue += [left.pop(j) for j in near]
            comp |= set(near)
        out |= {j: frozenset(comp) for j in comp}
    return out


def test_simhash_equals_definition():
    for t in ["", "one", "a b c", "a b c d", "A b C d e a b c d e", "é ü ÄB c d\x0be f", "x " * 9000]:
        assert simhash.simhash(t.encode()) == slow_simhash(t)


def test_near_duplicates_match_brute_force(docs):
    rows = [r for r in docs.collect() if r["doc_id"] is not None]
    fps = {r["doc_id"]: slow_simhash(r["text"]) for r in rows}
    comp = brute_components(fps.items())
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash.near_duplicates(docs.where("doc_id is not null")).collect()}
    assert got == {i: (f"{f:016x}", min(comp[i])) for i, f in fps.items()}


def clustered(n=600, seed=5):
    """Random fingerprints, chains of neighbours, and a dense ball."""
    r = random.Random(seed)
    out = {r.getrandbits(64) for _ in range(n)}
    x = r.getrandbits(64)
    for _ in range(60):
        for b in r.sample(range(64), 4):
            x ^= 1 << b
        out.add(x)
    c = r.getrandbits(64)
    for _ in range(300):
        out.add(c ^ sum(1 << b for b in r.sample(range(64), r.randint(0, 5))))
    return sorted(out)


def as_nodes(spark, fps):
    return spark.createDataFrame([(simhash._signed(f), f.to_bytes(8, "big")) for f in fps], "node long, fp binary")


def groups_of(links, fps):
    root = {r["node"]: r["root"] for r in simhash.components(links).collect()}
    groups = {}
    for f in fps:
        groups.setdefault(root.get(simhash._signed(f), simhash._signed(f)), set()).add(f)
    return {frozenset(g) for g in groups.values()}


def test_trees_find_all_links(spark):
    fps = clustered()
    want = set(brute_components([(f, f) for f in fps]).values())
    df = as_nodes(spark, fps)
    sample = simhash.sampled(df, 1)
    for parts, leaf, chunk in ((None, 32, 10**6), (None, 4, 10**6), (1, 32, 10**6), (2, 16, 10**6), (4, 16, 10**6), (5, 32, 10**6), (None, 32, 100)):
        trees = simhash.exact_trees(sample, len(fps), 4, leaf, parts)
        assert groups_of(simhash.links(df, trees, 4, chunk=chunk), fps) == want, (parts, leaf, chunk)


def test_balls_cross_bounds_and_visits_are_needed(spark):
    """The search radius is positive, rows visit shards beyond their home, and without the visits links are lost."""
    fps = clustered()
    want = set(brute_components([(f, f) for f in fps]).values())
    df = as_nodes(spark, fps)
    trees = simhash.exact_trees(simhash.sampled(df, 1), len(fps), 4, 32)
    assert trees.radius >= 1 and len(trees.levels) == 3
    x = np.array(fps, np.uint64)[:, None]
    placed = [trees.place(x, t) for t in range(3)]
    assert all(len(rows) > 2 * len(fps) and home.sum() == len(fps) for rows, _, home in placed)
    assert all(len(np.unique(shard[home])) > 16 for _, shard, home in placed)
    assert all(len(rows) < 0.5 * len(fps) * 2 ** len(trees.levels[0]) for rows, _, _ in placed)  # bounds prune most shards
    homes_only = [trees.place(x, t) for t in range(3)]
    lost = set()
    for t, (rows, shard, home) in enumerate(homes_only):
        code = shard[home]
        for i in range(len(fps)):
            for j in range(i):
                if (fps[i] ^ fps[j]).bit_count() <= 4:
                    (lost.discard if code[i] == code[j] else lambda p: lost.add(p) if t == 0 else None)((i, j))
    assert lost
    assert groups_of(simhash.links(df, trees, 4), fps) == want


def test_plan_deepens_with_the_corpus():
    assert simhash.plan(10**3, 4) == (3, 1, 0)
    assert simhash.plan(10**6, 4) == (3, 1, 10)
    assert simhash.plan(2 * 10**9, 4) == (3, 1, 21)
    assert simhash.plan(10**11, 4) == (2, 2, 27)


def test_near_duplicates_of_nothing(empty):
    assert simhash.near_duplicates(empty).count() == 0


def jaccard(a, b):
    from collections import Counter

    x, y = Counter(a.split()), Counter(b.split())
    return sum((x & y).values()) / sum((x | y).values())


def test_agreement_estimates_generalised_jaccard(spark):
    r = random.Random(1)
    vocab = [f"v{i}" for i in range(80)]
    texts = [" ".join(r.choices(vocab, k=120)) for _ in range(20)]
    texts += [" ".join(t.split()[: 120 - 6 * i] + r.choices(vocab, k=6 * i)) for i, t in enumerate(texts)]
    df = spark.createDataFrame(list(enumerate(texts)), "key long, text string")
    fp = {x["key"]: x["f"] for x in fingerprints.fingerprints(df, ["key"], "text", "f", 256).collect()}
    cut = lambda f: [f[i : i + 4] for i in range(0, len(f), 4)]
    err = [np.mean([x == y for x, y in zip(cut(fp[i]), cut(fp[20 + i]))]) - jaccard(texts[i], texts[20 + i]) for i in range(20)]
    assert abs(np.mean(err)) < 0.03 and max(map(abs, err)) < 0.14


def test_edited_likeness(docs):
    import hashlib

    d = docs.where("doc_id is not null").dropDuplicates(["doc_id"])
    rows = sorted(d.collect(), key=lambda r: -r["doc_id"])
    got = {r["doc_id"]: r for r in fingerprints.edited_likeness(docs.where("doc_id is not null")).collect()}
    assert len(got) == len(rows)
    for i, r in enumerate(rows):
        t, nxt = r["text"] or "", rows[(i + 1) % len(rows)]["text"] or ""
        k = len(t) // 3
        edited = t[: len(t) - k] + nxt[:k]
        g = got[r["doc_id"]]
        assert (g["n_chars"], g["edited_sha256"]) == (len(t), hashlib.sha256(edited.encode()).hexdigest())
        assert 0 <= g["near_edited"] <= 1 and 0 <= g["near_next"] <= 1
        if edited == t:
            assert g["near_edited"] == 1
    same = {got[i]["fingerprint"] for i in range(200, 230)}
    assert len(same) == 1 and got[229]["near_next"] == 1


def test_edited_likeness_of_nothing_and_of_one(spark, empty):
    assert fingerprints.edited_likeness(empty).count() == 0
    one = fingerprints.edited_likeness(spark.createDataFrame([(1, "a b c d e f")], "doc_id long, text string")).first()
    assert one["near_next"] == 1


def test_rows_without_id_are_kept(docs):
    n = docs.distinct().count()
    assert simhash.near_duplicates(docs).count() == n
    assert fingerprints.edited_likeness(docs).count() == n


@pytest.mark.parametrize("leaf_rows", [1024, 8])
def test_near_copies_against_brute_force(spark, leaf_rows):
    """Pairs between 0.8 and 0.95, which four bits of a fingerprint seldom link, are found; those below 0.8 stay."""
    from lakegram.llm import near_copies

    def jaccard(a, b):
        a, b = ({tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (a.lower().split(), b.lower().split()))
        return len(a & b) / len(a | b)

    r = random.Random(11)
    vocab = [f"w{i}" for i in range(5000)]
    rows, near, far = [], 0, 0
    for i in range(150):
        text = [r.choice(vocab) for _ in range(r.randint(100, 400))]
        edited = list(text)
        for at in range(r.randrange(20), len(text), r.choice([25, 60, 90])):
            edited[at] = r.choice(vocab)
        rows += [(2 * i, " ".join(text)), (2 * i + 1, " ".join(edited).upper())]
    rows += [(1000 + i, " ".join([*rows[0][1].split(), f"end{i}"])) for i in range(120)] + [(2000, "one two"), (2001, "One  two"), (2002, " "), (2003, None), (None, "nobody knows")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    left = {x["doc_id"] for x in near_copies.drop_near_copies(docs, leaf_rows=leaf_rows).collect()}
    found = 0
    for i in range(150):
        if jaccard(rows[2 * i][1], rows[2 * i + 1][1]) >= 0.8:
            near += 1
            found += 2 * i + 1 not in left
        else:
            far += 1
            assert 2 * i + 1 in left
        assert 2 * i in left
    assert near > 40 and far > 20 and found >= 0.97 * near
    assert not left & set(range(1000, 1120)) and {2000, 2002, None} <= left and not left & {2001, 2003}


def test_likeness_has_64_samples(spark):
    """Half as many samples would raise the standard deviation of a likeness from 0.06 to 0.09."""
    row = fingerprints.edited_likeness(spark.createDataFrame([(1, "a b c d e f"), (2, "c d e f g h")], "doc_id long, text string")).first()
    assert len(row["fingerprint"]) == len(row["edited_fingerprint"]) == 4 * 64 and (row["near_next"] * 64).is_integer()


def test_likely_trees_find_what_they_promise():
    """Pairs that differ in 15 % of 256 bits share a home or a visited shard with a probability of 0.99."""
    r = np.random.default_rng(3)
    a = r.integers(0, 2**64, (4000, 4), dtype=np.uint64)
    flips = np.packbits(r.random((4000, 256)) < 0.152, axis=1).view(np.uint64)
    trees = simhash.likely_trees(a, 4000, 0.152, leaf_rows=8)
    assert len(trees.levels) > 3 and all(len(t) == 9 for t in trees.levels)
    found = np.zeros(4000, bool)
    for t in range(len(trees.levels)):
        for x, y in ((a, a ^ flips), (a ^ flips, a)):
            rows, shard, _ = trees.place(x, t)
            home = trees.place(y, t)[1][:4000]
            np.logical_or.at(found, rows, shard == home[rows])
    assert found.mean() > 0.98


def test_bids_are_consistent_over_weights(spark):
    """A word's sample is the same for all weights with the same t, and lower bids never come from lower weights."""
    rows = spark.range(3000).selectExpr("id as term").crossJoin(spark.createDataFrame([(w,) for w in (1, 2, 3, 7, 40)], "n long"))
    once = F.xxhash64("term").bitwiseAND(F.lit(fingerprints.ID))
    got = {}
    for r in rows.select("term", "n", fingerprints.bid(F.col("term"), F.col("n"), once, F.lit(5)).alias("bid"), once.alias("once")).collect():
        assert r["bid"] >= 0 and r["bid"] & fingerprints.ID == r["once"]
        got.setdefault(r["term"], []).append((r["n"], r["bid"]))
    same = 0
    for bids in got.values():
        in_order = [b for _, b in sorted(bids)]
        assert in_order == sorted(in_order, reverse=True)
        same += in_order[0] == in_order[1]
    # t stays 0 for a weight of 2 when ln 2 < r - e2 = e1: half of all words
    assert abs(same / 3000 - 0.5) < 0.05
    first = np.array([b[0][1] >> 24 for b in map(sorted, got.values())]) / 2.0**39
    assert abs(first.mean() - 0.5) < 0.03  # uniform: the bid of weight 1 is exponential
    fifth = -np.log1p(-np.array([sorted(b)[3][1] >> 24 for b in got.values()]) / 2.0**39)
    assert abs(fifth.mean() * 7 - 1) < 0.08  # the bid of weight w is exponential with mean 1 / w


def test_chains_of_near_copies_are_one_component_at_every_size(spark, monkeypatch):
    """Of a chain whose ends are far apart one text stays, and star rounds, chunks and deals change nothing."""
    from lakegram.llm import near_copies

    r = random.Random(5)
    vocab = [f"w{i}" for i in range(5000)]
    rows = []
    for c in range(4):
        text = [r.choice(vocab) for _ in range(220)]
        for step in range(14):
            rows.append((100 * c + step, " ".join(text)))
            at = (17 * step) % 200
            text = [*text[:at], *(r.choice(vocab) for _ in range(12)), *text[at + 12 :]]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    sets = {i: near_copies.shingles(t.encode()) for i, t in rows}
    assert all(near_copies.similarity(sets[100 * c + i], sets[100 * c + i + 1]) >= 0.8 for c in range(4) for i in range(13))
    assert near_copies.similarity(sets[0], sets[13]) < 0.4
    # candidates are whole chains here: what is tested is how a cluster is taken apart
    whole = lambda nodes, *a: near_copies.cut(nodes.select(F.floor(F.col("doc_id") / 100).alias("key"), "node"), "test-clusters")
    monkeypatch.setattr(near_copies, "candidates", whole)
    for rounds, chunk in ((2, 512), (0, 512), (1, 3)):
        monkeypatch.setattr(near_copies, "STAR_ROUNDS", rounds)
        monkeypatch.setattr(near_copies, "CHUNK", chunk)
        assert sorted(x["doc_id"] for x in near_copies.drop_near_copies(docs).collect()) == [0, 100, 200, 300]


def test_clusters_are_compared_whole_or_by_stars_alike(spark, monkeypatch):
    """Links span all near pairs of a cluster, at whatever size it is taken apart, and no round over all sets is made per star."""
    from lakegram.llm import near_copies

    r = random.Random(8)
    vocab = [f"w{i}" for i in range(4000)]
    texts = []
    for _ in range(3):  # copies of a text with a share of their own: near the text, and partly near one another
        base = [r.choice(vocab) for _ in range(150)]
        for i in range(40):
            at = r.randrange(130)
            texts.append(" ".join([*base[:at], *(r.choice(vocab) for _ in range(i % 20)), *base[at + i % 20 :]]))
    held = [near_copies.shingles(t.encode()) for t in texts]
    near = [[near_copies.similarity(a, b) >= near_copies.NEAR for b in held] for a in held]
    x = near_copies.Sets([h.astype("<u8").tobytes() for h in held])
    assert all((x.likeness(i) >= near_copies.NEAR).tolist() == near[i] for i in range(len(held)))
    want, root = set(), {}
    for i in range(len(held)):
        if i not in root:
            queue = [i]
            while queue:
                j = queue.pop()
                if root.setdefault(j, i) == i:
                    queue += [k for k in range(len(held)) if near[j][k] and k not in root]
            want.add(i)
    assert 3 <= len(want) < 60
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    whole = lambda nodes, *a: near_copies.cut(nodes.select(F.lit(0).cast("long").alias("key"), "node"), "test-clusters")
    monkeypatch.setattr(near_copies, "candidates", whole)
    put = near_copies.cut
    for direct, chunk in ((4, 512), (8, 16), (0, 16)):
        tags = []
        monkeypatch.setattr(near_copies, "DIRECT", direct, raising=False)
        monkeypatch.setattr(near_copies, "CHUNK", chunk)
        monkeypatch.setattr(near_copies, "cut", lambda df, tag: (tags.append(tag), put(df, tag))[1])
        assert {d["doc_id"] for d in near_copies.drop_near_copies(docs).collect()} == want
        assert tags.count("near-members") <= near_copies.STAR_ROUNDS


def test_stars_meet_bins_not_every_star(spark, monkeypatch):
    """Many texts within reach of a few stars: links between members are found, and rows do not grow with pairs of stars times their members."""
    from lakegram.llm import near_copies

    r = random.Random(12)
    vocab = [f"w{i}" for i in range(4000)]
    base = [r.choice(vocab) for _ in range(200)]

    def edited(text, words, before=200):
        at = r.randrange(before - words)
        return [*text[:at], *(r.choice(vocab) for _ in range(words)), *text[at + words :]]

    close = [edited(base, 12) for _ in range(50)]  # near the base
    wide = [edited(edited(base, 35, 100), 35) for _ in range(100)]  # within reach of stars, near few
    beyond = [edited(x, 13) for x in close[:12]]  # near a member of a star, mostly not near its leader
    texts = [" ".join(x) for x in (*close, *wide, *beyond)]
    held = [near_copies.shingles(t.encode()) for t in texts]
    near = [[near_copies.similarity(a, b) >= near_copies.NEAR for b in held] for a in held]
    want, seen = set(), set()
    for i in range(len(held)):
        if i not in seen:
            want.add(i)
            queue = [i]
            while queue:
                j = queue.pop()
                seen.add(j)
                queue += [k for k in range(len(held)) if near[j][k] and k not in seen and k not in queue]
    assert 60 < len(want) < 120
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    whole = lambda nodes, *a: near_copies.cut(nodes.select(F.lit(0).cast("long").alias("key"), "node"), "test-clusters")
    monkeypatch.setattr(near_copies, "candidates", whole)
    monkeypatch.setattr(near_copies, "DIRECT", 0)
    put, made = near_copies.cut, []

    def counted(df, tag):
        out = put(df, tag)
        made.append((tag, out.count()))
        return out

    monkeypatch.setattr(near_copies, "cut", counted)
    for chunk in (16, 48):
        monkeypatch.setattr(near_copies, "CHUNK", chunk)
        made.clear()
        assert {d["doc_id"] for d in near_copies.drop_near_copies(docs).collect()} == want
        asked = [n for tag, n in made if tag == "near-asked"]
        assert asked and sum(n > 0 for tag, n in made if tag == "near-bridges") == 1
        assert asked[0] <= len(texts) * (2 * len(texts) / chunk + 1), made
