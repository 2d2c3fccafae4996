import hashlib
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from lakegram.llm import exact_dedup, mixing


def brute_dedup(rows):
    groups = defaultdict(list)
    for r in rows:
        groups[r["text"] or ""].append(r["doc_id"])
    out = set()
    for text, ids in groups.items():
        known = [i for i in ids if i is not None]
        keep = max(known) if known else None
        for i in set(ids):
            out.add((i, keep, len(ids), i == keep, hashlib.sha256(text.encode()).hexdigest()))
    return out


def test_exact_dedup_matches_brute_force(docs):
    got = exact_dedup.exact_dedup(docs)
    assert got.columns == ["doc_id", "keep_id", "group_size", "kept", "text_sha256"]
    rows = [tuple(r) for r in got.collect()]
    assert len(rows) == len(set(rows)) and set(rows) == brute_dedup(docs.collect())


def test_colliding_digests_are_told_apart_by_content(docs):
    weak = exact_dedup.exact_dedup(docs, digest=lambda t: F.length(t).cast("string"))
    assert {tuple(r) for r in weak.where("doc_id is not null").collect()} == {r for r in brute_dedup(docs.collect()) if r[0] is not None}


def test_exact_dedup_of_nothing(empty):
    assert exact_dedup.exact_dedup(empty).count() == 0


def brute_targets(sizes, weights=(5, 2, 1), epochs=1.5, cap=2.0):
    """Give by weight, cut at the cap, and share the excess again until none is above."""
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: weights[i % 3] for i, s in enumerate(names)}
    total, fixed = epochs * sum(sizes.values()), {}
    while True:
        rest = [s for s in names if s not in fixed]
        left = total - sum(fixed.values())
        over = [s for s in rest if left * w[s] / sum(w[x] for x in rest) > cap * sizes[s]]
        if not over:
            return fixed | {s: left * w[s] / sum(w[x] for x in rest) for s in rest}
        fixed |= {s: cap * sizes[s] for s in over}


def test_targets_are_the_fixed_point_of_resharing(spark):
    sizes = {"a": 100, "b": 1000, "c": 7, "d": 50, None: 300, "e": 0}
    got = mixing.targets(spark.createDataFrame(list(sizes.items()), "source string, source_size long"))
    want = brute_targets(sizes)
    for r in got.collect():
        assert r["target"] == pytest.approx(want[r["source"]])


def sainte_lague(votes, seats):
    won = Counter()
    for _ in range(seats):
        k = min(votes, key=lambda v: (-votes[v] / (2 * won[v] + 1), v))
        won[k] += 1
    return won


def test_apportionment_equals_seat_by_seat(spark):
    votes = {f"k{i:02d}": 0.37 * i * i + 0.21 for i in range(25)}
    df = spark.createDataFrame([(k, v, 10_000) for k, v in votes.items()], "key string, votes double, most long")
    got = {r["key"]: r["seats"] for r in mixing.apportion(df, ["key"]).collect()}
    want = sainte_lague(votes, round(sum(votes.values())))
    assert got == {k: want[k] for k in votes}


def test_mix_takes_near_targets_and_repeats_itself(docs):
    a = mixing.mix(docs, block_words=8, shard_words=500).collect()
    assert len(a) == docs.count()
    taken, target = Counter(), {}
    for r in a:
        assert 0 <= r["taken"] <= 2 * r["size"]
        assert sum((s["to_word"] - s["from_word"]) * s["times"] for s in r["spans"] or []) == r["taken"]
        taken[r["source"]] += r["taken"]
        target[r["source"]] = r["target"]
    shards = 20
    for s, t in target.items():
        assert abs(taken[s] - t) <= 8 * shards / 2 + 8
    key = lambda r: (str(r["doc_id"]), r["size"], r["taken"])
    assert sorted(map(key, a)) == sorted(map(key, mixing.mix(docs, block_words=8, shard_words=500).collect()))


def test_mix_of_nothing(empty):
    assert mixing.mix(empty).count() == 0
