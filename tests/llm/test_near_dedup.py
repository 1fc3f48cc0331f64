import builtins
import random
import re

import numpy as np

from ebbgraph.llm import near_dedup, scratch, wordhash
from ebbgraph.llm.components import components
from ebbgraph.llm.scratch import Scratch

WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def plain_sets(rows, size):
    out = {}
    for key, text in rows:
        w = WORDS.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
        out[key] = {tuple(w[i : i + size]) for i in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())
    return out


def plain_classes(sets, percent):
    parent = {k: k for k in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    keys = sorted(sets)
    for i, a in enumerate(keys):
        for b in keys[i + 1 :]:
            n = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * n >= percent * (len(sets[a]) + len(sets[b]) - n):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {k: find(k) for k in keys}


def near_copies(seed=5, n=120):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(400)] + ["Ünïcode", "A B", "x\x1fy"]
    base = [rng.choice(vocabulary) for _ in range(80)]
    rows = []
    for i in range(n):
        w = list(base) if i % 2 else [rng.choice(vocabulary) for _ in range(60)]
        for _ in range(rng.choice([0, 1, 2, 3, 5])):
            w[rng.randrange(len(w))] = rng.choice(vocabulary)
        rows.append((i, rng.choice([" ", "\n", "\t "]).join(w)))
    rows += [(1000, None), (1001, ""), (1002, " \n"), (1003, "one two"), (1004, "One  two"), (1005, "two one"), (1006, "one")]
    rows += [(2000 + i, rows[3][1]) for i in range(30)]
    return rows


def test_equals_brute_force(spark):
    rows = near_copies()
    df = spark.createDataFrame([(k, t, "x", 0.5) for k, t in rows], "doc_id bigint, text string, bands string, component double")
    got = {r.doc_id: r for r in near_dedup.near_duplicates(df, shingle=3, percent=85, bands=32).collect()}
    sets = plain_sets(rows, 3)
    classes = plain_classes(sets, 85)
    assert {k: r.component_id for k, r in got.items()} == classes
    assert {k: r.n_shingles for k, r in got.items()} == {k: len(s) for k, s in sets.items()}
    assert all(r.kept == (k == r.component_id) for k, r in got.items())


def test_defaults_and_odd_rows(spark):
    rows = [(None, "a b c d e f"), (1, "a b c d e f g h"), (1, "a b c d e f g h"), (2, "A B C D E F G H"), (3, "z " * 50_000), (4, "z " * 50_001)]
    got = near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got) == [(1, 4, 1), (1, 4, 1), (2, 4, 1), (3, 1, 3), (4, 1, 3)]
    assert near_dedup.near_duplicates(spark.createDataFrame([], "doc_id bigint, text string")).collect() == []


def test_an_id_with_several_texts_is_one_document(spark):
    rng = random.Random(3)
    a, b = ([f"{k}{rng.randrange(10**6)}" for _ in range(60)] for k in "ab")
    like_a, like_b = " ".join([*a[:-1], "end"]), " ".join([*b[:-1], "end"])
    a, b = " ".join(a), " ".join(b)
    rows = [(1, a, "x"), (1, b, "x"), (2, like_b, "x"), (3, like_a, "x"), (4, a + " c d", None), (5, b, None), (6, "other words", None), (6, None, None), (7, None, None), (-3, "other  words", None)]
    got = near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string, component_id string")).collect()
    assert sorted((r.doc_id, r.component_id) for r in got) == [(-3, -3), (1, 1), (1, 1), (2, 1), (3, 1), (4, 1), (5, 1), (6, -3), (6, -3), (7, 7)]


def test_hot_keys_are_split(spark):
    from ebbgraph.llm.components import join_skewed

    rows = spark.range(5000).selectExpr("if(id < 3000, 1, id) as k", "id as x")
    told = rows.groupBy("k").count().selectExpr("k", "count as n", "k * 2 as y")
    got = join_skewed(rows, told, "k", 5000).collect()
    assert len(got) == 5000 and all(r.y == 2 * r.k for r in got)


def test_odd_sketch_is_precise_for_high_similarity():
    rng = np.random.default_rng(2)
    times, plus = near_dedup._multipliers(192, 1234)
    for similarity in (0.8, 0.9, 0.97):
        common = rng.integers(1 << 62, size=int(1000 * similarity), dtype=np.uint64)
        rest = rng.integers(1 << 62, size=2 * (1000 - len(common)), dtype=np.uint64)
        half = len(rest) // 2
        a, b = (near_dedup.odd_sketch(near_dedup.minhashes(np.concatenate([common, r]), times, plus)) for r in (rest[:half], rest[half:]))
        differ = int(np.unpackbits((a ^ b).view(np.uint8)).sum())
        estimate = 1 + 512 / (4 * 192) * np.log(1 - 2 * differ / 512)
        assert abs(estimate - similarity) < 0.2 - 0.1 * (similarity > 0.85)
    assert near_dedup.miss_probability(0.85, 32, 6) < 3e-7 and near_dedup.miss_probability(0.8, 48, 6) < 1e-6


def test_word_hashes_follow_words():
    texts = [b"", b" a  b\tc\n", "é ü\x0b x".encode(), b"a b c", b"long " * 200_000]
    h, first = wordhash.word_hashes(texts)
    assert np.diff(first).tolist() == [len(t.split()) for t in texts]
    seen = {}
    for i, t in enumerate(texts):
        for w, x in zip(t.split(), h[first[i] : first[i + 1]].tolist()):
            assert seen.setdefault(w, x) == x
    assert len(set(seen.values())) == len(seen)


def test_components_of_a_chain_and_a_star(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, k) for k in range(101, 150)] + [(7, 7), (None, 3)]
    df = spark.createDataFrame([(b, a) for a, b in edges], "a bigint, b bigint")
    got = dict(map(tuple, components(df, Scratch(spark, "test")).collect()))
    assert got == {**{i: 0 for i in range(41)}, **{k: 100 for k in range(100, 150)}}


def test_workers_keep_nothing_after_their_tasks(spark, monkeypatch):
    ends = []
    monkeypatch.setattr(scratch, "release", lambda: ends.append(scratch.KEPT in builtins.__dict__))
    monkeypatch.setitem(builtins.__dict__, scratch.KEPT, {"an encoder": 1})
    assert list(scratch.tidy(lambda parts: (x + 1 for x in parts))([1, 2])) == [2, 3] and ends == [False]
    passed = []
    monkeypatch.setattr(near_dedup, "tidy", lambda run: passed.append(run) or run)
    docs = spark.createDataFrame([(1, "a b c d e f"), (2, "a b c d e f"), (3, "x y z")], "doc_id bigint, text string")
    assert sorted(r.component_id for r in near_dedup.near_duplicates(docs).collect()) == [1, 1, 3]
    assert len(passed) == 2
