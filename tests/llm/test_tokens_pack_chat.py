import random
import zlib

import duckdb
import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from lakegram.llm import chat, packing, tokens

ODD = ["<|endoftext|>a <|ENDOFTEXT|>", "ẍy ́  \x1c\x85 it's 12ab Don'T'S", "İİ ΣΣ. ΟΔΟΣ", "a​b c <|start of", "ＡＢＣ café é ﬁ", "'''s' 'll'LL'", "<|startoftext|><|endoftext|>x<|", "", " \n ", "Größe, ÀÉ×÷ß¿¡«x»", "naïve—text…"]


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(tokens.default_path())


def test_counts_equal_the_library(docs, library):
    rows = docs.collect()
    got = sorted((str(r["doc_id"]), r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in tokens.count_tokens(docs, limit=50).collect())
    want = []
    for r in rows:
        n = len(library.encode(r["text"] or "", add_special_tokens=False).ids)
        want.append((str(r["doc_id"]), len((r["text"] or "").encode()), n, n > 50))
    assert got == sorted(want)


@settings(max_examples=120, deadline=None)
@given(st.text(alphabet=st.one_of(st.sampled_from("aeéßÖs'’ \n\t<|>1.,\x1ćİ"), st.characters(exclude_categories=["Cs"])), max_size=40))
def test_any_text_counts_like_the_library(text):
    lib = Tokenizer.from_file(tokens.default_path()) if not hasattr(tokens, "_lib") else tokens._lib
    tokens._lib = lib
    for ids in (False, True):
        got = list(tokens.ChunkTokens(tokens.default_path(), frozenset(["a", "it"]), ids).batch([text.encode()]))[0]
        want = lib.encode(text, add_special_tokens=False).ids
        assert np.frombuffer(b"".join(got), "<u4").tolist() == want if ids else sum(got) == len(want)


def test_odd_texts_and_small_memory(library, monkeypatch):
    monkeypatch.setattr(tokens, "REMEMBER", 8)
    c = tokens.ChunkTokens(tokens.default_path(), tokens.prove_whole_tokens(tokens.default_path()))
    assert [sum(x) for x in c.batch([t.encode() for t in ODD], at_once=3)] == [len(library.encode(t, add_special_tokens=False).ids) for t in ODD]


def test_whole_tokens_are_proven(library):
    some = sorted(tokens.prove_whole_tokens(tokens.default_path()))[::97]
    assert len(some) > 50 and all(len(library.encode(w, add_special_tokens=False).ids) == 1 for w in some)


def check_packing(rows, capacity):
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for off, n in sorted(parts):
            assert off == at
            at += n
        assert at <= capacity
    return len(by)


def test_packing_round_trip(docs, library):
    rows = packing.pack(docs, capacity=64, chunk_rows=20).collect()
    n = check_packing(rows, 64)
    assert n >= -(-sum(r["length"] for r in rows) // 64)
    want = []
    for r in docs.collect():
        ids = [*library.encode(r["text"] or "", add_special_tokens=False).ids, 0]
        for p, at in enumerate(range(0, len(ids), 64)):
            part = np.array(ids[at : at + 64], "<u4")
            want.append((str(r["doc_id"]), p, at, len(part), zlib.crc32(part.tobytes())))
    assert sorted((str(r["doc_id"]), r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == sorted(want)


def optimal(items, capacity):
    """Fewest bins by depth-first search."""
    items = sorted(items, reverse=True)
    best = [len(items)]

    def go(i, bins):
        if len(bins) >= best[0]:
            return
        if i == len(items):
            best[0] = len(bins)
            return
        for b in sorted({x for x in bins if x >= items[i]}):
            j = bins.index(b)
            go(i + 1, bins[:j] + [b - items[i]] + bins[j + 1 :])
        go(i + 1, [*bins, capacity - items[i]])

    go(0, [])
    return best[0]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 20), min_size=1, max_size=9))
def test_dominance_reduction_keeps_the_optimum(items):
    counts = np.bincount(items, minlength=21)
    fixed, left = packing.dominance_reduce(counts, 20)
    rest = [i for i, n in enumerate(left) for _ in range(n)]
    placed = [length for runs, n in fixed for length, c in runs for _ in range(c * n)]
    assert sorted(placed + rest) == sorted(items)
    assert all(sum(length * c for length, c in runs) <= 20 for runs, _ in fixed)
    assert sum(n for _, n in fixed) + (optimal(rest, 20) if rest else 0) == optimal(items, 20)


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.integers(1, 64), st.integers(1, 500), min_size=1, max_size=30))
def test_plan_places_every_rank_once(counts):
    t = packing.plan(counts, 64)
    rows = []
    for length, n in counts.items():
        at = 0
        for r in t[t["length"] == length].sort_values("lo").itertuples():
            assert r.lo == at
            at = r.hi
            rows += [{"sequence_id": r.seq + k // r.copies, "offset": r.offset + length * (k % r.copies), "length": length} for k in range(r.hi - r.lo)]
        assert at == n
    check_packing(rows, 64)


def test_packing_of_nothing(empty):
    assert packing.pack(empty).count() == 0
    assert tokens.count_tokens(empty).count() == 0


@settings(max_examples=150, deadline=None)
@given(st.lists(st.tuples(st.sampled_from(["user", "assistant", "sys\ntem", "<|x"]), st.text(alphabet="a<|>\\n\nim_end start", max_size=25)), max_size=6))
def test_template_round_trip(turns):
    text, spans = chat.format_turns(turns)
    assert chat.parse(text) == turns
    assert [chat.unescape(text[a:b]) for a, b in spans] == [t for r, t in turns if r == "assistant"]


def brute_best(nodes):
    """tree -> texts of the branch with the highest score (ties: smaller leaf)."""
    by = {}
    for t, n, p, _, text, s in nodes:
        by.setdefault(t, {})[n] = (p, text or "", s or 0.0)
    out = {}
    for t, ns in by.items():
        parents = {p for p, _, _ in ns.values()}
        best = None
        for leaf in ns:
            if leaf in parents:
                continue
            path, total, n = [], 0.0, leaf
            while n in ns:
                path.append(ns[n][1])
                total += ns[n][2]
                n = ns[n][0]
            if best is None or (-total, leaf) < best[0]:
                best = ((-total, leaf), path[::-1])
        out[t] = best[1]
    return out


def test_best_branches_match_brute_force(spark):
    r = random.Random(9)
    nodes = []
    for t in range(12):
        for n in range(r.randint(1, 40)):
            nodes.append((f"t{t}", n, r.randrange(n) if n else None, "user", f"m{t}.{n}", round(r.random(), 3)))
    nodes += [("deep", n, n - 1 if n else None, "user", f"d{n}", 1.0) for n in range(150)]
    nodes += [("orphan", 5, 99, "user", "o", 1.0)]
    df = spark.createDataFrame(nodes, "tree string, node long, parent long, role string, text string, score double")
    got = {}
    for x in chat.best_paths(df).collect():
        got.setdefault(x["tree"], {})[x["place"]] = x["text"]
    assert {t: [p[i] for i in range(len(p))] for t, p in got.items()} == brute_best(nodes)


def test_conversations_read_back(spark):
    rows = [(1, 0, "user", "hi", 1), (1, 1, "assistant", None, 2), (2, 0, "user", "x<|im_end|>", 3), (None, 0, "user", "lost", 4), (1, 1, "assistant", "twice", 5)]
    d = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, node int")
    f = chat.format_paths(chat.best_paths(chat.linear_nodes(d))).collect()
    turns = {r["tree"]: chat.parse(r["formatted"]) for r in f}
    assert turns == {"c1": [("user", "hi"), ("assistant", ""), ("assistant", "twice")], "c2": [("user", "x<|im_end|>")], "n": [("user", "lost")]}
    assert chat.format_paths(chat.best_paths(chat.linear_nodes(d.limit(0)))).count() == 0


def test_cycles_and_ties(spark):
    nodes = [("t", 1, 2, "user", "a", 0.0), ("t", 2, 1, "user", "b", 0.0), ("t", 3, None, "user", "c", 0.0), ("t", 4, 3, "user", "d", 0.0), ("t", 5, 3, "user", "e", 0.0)]
    df = spark.createDataFrame(nodes, "tree string, node long, parent long, role string, text string, score double")
    got = {}
    for x in chat.best_paths(df, per_tree=9).collect():
        got.setdefault(x["leaf"], {})[x["place"]] = x["text"]
    assert got == {1: {0: "a"}, 2: {0: "b"}, 4: {0: "c", 1: "d"}, 5: {0: "c", 1: "e"}}


def test_dominance_goes_on_after_a_length_without_a_rule():
    """16 leaves room for 1, 1 and 2, so no rule fixes it; 15 and 5 fill a sequence exactly all the same."""
    counts = np.bincount([16, 15, 5, 1, 1, 2], minlength=21)
    fixed, left = packing.dominance_reduce(counts, 20)
    assert (((15, 1), (5, 1)), 1) in fixed and left[16] == 1 and left[15] == left[5] == 0


def test_other_vocabularies_are_refused(tmp_path):
    import json

    with open(tokens.default_path(), encoding="utf-8") as f:
        rule = json.load(f)
    rule["pre_tokenizer"] = None
    path = tmp_path / "other.json"
    path.write_text(json.dumps(rule))
    with pytest.raises(ValueError):
        tokens.require_rule(str(path))


def test_equal_rows_are_dealt_to_many_chunks(spark):
    """Rows equal in id and text: each has a place of its own, and no window holds more than a chunk's share."""
    docs = spark.createDataFrame([(1, "one two three")] * 500, "doc_id long, text string")
    got = packing.pack(docs, chunk_rows=20).collect()
    assert len(got) == 500 and len({(r["sequence_id"], r["offset"]) for r in got}) == 500


def test_the_sql_of_conversations_counts_escapes(spark, tmp_path):
    """The query's digests and its SQL agree on texts with backslashes, control strings, nulls and repeated turns."""
    from lakegram.llm import queries

    rows = [(1, 0, "user", "a\\b <|im_end|> c"), (1, 1, "assistant", "\\<| \\n\n"), (2, 0, "sys\ntem", None), (2, 0, "assistant", "tie"), (2, 0, "assistant", "tie"), (3, 5, None, "")]
    spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    got = queries.op2_chat_formatting(spark, str(tmp_path))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW conversations AS SELECT * FROM '{tmp_path}/conversations.parquet/*.parquet'")
    want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({queries.ORACLES['op2_chat_formatting']})").fetchall()
    assert sorted(map(tuple, got.collect())) == sorted(want)
