import numpy as np
import pyarrow as pa
import pytest

import __spark_entry__
from ebbgraph.llm import mixing, vector_dedup
from ebbgraph.llm.scratch import Scratch


def plain_links(rows, threshold):
    good = {k: np.array(v, dtype=float) for k, v in rows if v is not None and None not in v and len(v) == 8 and np.isfinite(v).all() and np.linalg.norm(v) > 0}
    keys = list(good)
    x = np.stack([good[k] / np.linalg.norm(good[k]) for k in keys])
    s = x @ x.T >= threshold
    for i in range(len(keys)):
        s[i] |= np.array([np.array_equal(good[keys[i]], good[k]) for k in keys])
    parent = {k: k for k, _ in rows}

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for i, j in zip(*np.nonzero(s)):
        a, b = find(keys[i]), find(keys[j])
        parent[max(a, b)] = min(a, b)
    links = {k: 0 for k, _ in rows} | {keys[i]: int(s[i].sum()) - 1 for i in range(len(keys))}
    return {k: (links[k], find(k)) for k, _ in rows}


def test_vectors_equal_brute_force(spark):
    rng = np.random.default_rng(6)
    rows, key = [], 0
    for size in [1] * 120 + [2] * 20 + [5] * 6 + [60]:
        centre = rng.standard_normal(8)
        for _ in range(size):
            rows.append((key, [float(np.float32(x)) for x in centre + 0.08 * rng.standard_normal(8)]))
            key += 3
    rows += [(900_000 + i, rows[5][1]) for i in range(25)]
    rows += [(1_000_001, None), (1_000_002, []), (1_000_003, [0.0] * 8), (1_000_004, [None] + [1.0] * 7), (1_000_005, [float("nan")] * 8), (1_000_006, [float("inf")] * 8), (1_000_007, [1.0] * 5)]
    df = spark.createDataFrame([(k, v, 1) for k, v in rows] + [(None, rows[0][1], 1)], "vec_id bigint, embedding array<float>, id int")
    got = {r.vec_id: (r.n_links, r.component_id) for r in vector_dedup.near_vectors(df, length=6, orders=6, reach=6, block=16).collect()}
    assert got == plain_links(rows, 0.95)
    assert vector_dedup.near_vectors(df.limit(0)).collect() == []


def test_every_length_and_size_of_vectors_is_compared(spark):
    rows = [(1, [-1.0, 2.0]), (2, [-1.0, 2.0]), (3, [5.0, -1.0]), (4, [1.0, 1.0, 1.0]), (5, [1.0, 1.0, 1.0]), (6, [1e200, 1e200]), (7, [2e200, 2.1e200]), (8, [1e-300, 1.2e-300]), (9, [1.0]), (10, [3.0]), (11, [-3.0])]
    report = []
    got = {r.vec_id: (r.n_links, r.component_id) for r in vector_dedup.near_vectors(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>"), report=report).collect()}
    assert got == {1: (1, 1), 2: (1, 1), 3: (0, 3), 4: (1, 4), 5: (1, 4), 6: (2, 6), 7: (2, 6), 8: (2, 6), 9: (1, 9), 10: (1, 9), 11: (0, 11)}
    assert [r["dims"] for r in report] == [2, 1, 3]


@pytest.mark.parametrize("n", [1500, 6000])
def test_the_audit_tells_the_recall(spark, n):
    rng = np.random.default_rng(n)
    centres = rng.standard_normal((n // 3, 16))
    x = np.repeat(centres, 3, axis=0) + 0.12 * rng.standard_normal((n // 3 * 3, 16))
    report = []
    got = {r.vec_id: r.n_links for r in vector_dedup.near_vectors(as_table(spark, x), report=report).collect()}
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    want = (unit @ unit.T >= 0.95).sum(axis=1) - 1
    found = sum(got.values()) / want.sum()
    assert report[0]["links"] >= 200 and report[0]["inside"] >= 0.98 and report[0]["nodes"] == len(x)
    assert found >= 0.98 and all(got[k] <= want[k] for k in got)


def near_groups(rng, groups=5, each=60, dims=64, across=0.965, inside=0.0006):
    """Tight groups around directions that have the cosine ``across`` with each other, in random directions."""
    base = np.linalg.qr(rng.standard_normal((dims, groups + 1)))[0].T
    centres = np.sqrt(across) * base[0] + np.sqrt(1 - across) * base[1:]
    x = np.repeat(centres, each, axis=0)
    return x + np.sqrt(inside / dims) * rng.standard_normal(x.shape)


def as_table(spark, x):
    return spark.createDataFrame([(k, [float(y) for y in v]) for k, v in enumerate(x)], "vec_id bigint, embedding array<double>")


def test_links_between_tight_groups_count(spark):
    rng = np.random.default_rng(3)
    x = np.concatenate([near_groups(rng), rng.standard_normal((900, 64))])
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    s = unit[:300] @ unit[:300].T
    links = (s >= 0.95).sum(axis=1) - 1
    assert s[:60, :60].min() > 0.99 and links.min() > 200
    got = {r.vec_id: (r.n_links, r.component_id) for r in vector_dedup.near_vectors(as_table(spark, x)).collect()}
    assert got == {k: (int(links[k]), 0) if k < 300 else (0, k) for k in range(len(x))}


def test_other_classes_are_compared_exactly():
    rng = np.random.default_rng(4)
    x = near_groups(rng, groups=8, each=20, dims=12, across=0.94, inside=0.004)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    own = np.repeat(np.arange(8) * 20, 20)
    want = {(int(own[i]), int(own[j])) for i, j in zip(*np.nonzero(x @ x.T >= 0.95)) if own[i] != own[j]}
    part = pa.RecordBatch.from_arrays([pa.array(np.arange(160)), pa.array(x.tolist()), pa.array(own)], names=["id", "vec", "component"])
    got = [e for b in vector_dedup._other_classes(own, np.arange(160) % 20 // 10, x, 0.95)([part]) for e in zip(b.column(0).to_pylist(), b.column(1).to_pylist())]
    assert 0 < len(want) and set(got) == want and len(got) == len(want)


def test_a_short_search_falls_back_to_exact_comparison(spark):
    # a single short random order finds few of the links
    rng = np.random.default_rng(8)
    centres = rng.standard_normal((60, 8))
    x = np.concatenate([np.repeat(centres, 3, axis=0) + 0.1 * rng.standard_normal((180, 8)), rng.standard_normal((900, 8))])
    df = as_table(spark, x)
    want = plain_links([(r.vec_id, r.embedding) for r in df.collect()], 0.95)
    assert sum(n > 0 for n, _ in want.values()) > 150
    for extra in (0, 1):
        got = vector_dedup.near_vectors(df, length=1, orders=1, reach=1, rounds=0, audited=16, extra=extra)
        assert {r.vec_id: (r.n_links, r.component_id) for r in got.collect()} == want


@pytest.fixture(scope="module")
def corpus(spark):
    rows = [(i, "good fine nice " * (5 + i % 7) if i % 3 else "bad poor vile " * (4 + i % 5)) for i in range(300)]
    docs = spark.createDataFrame([(i, t, "x") for i, t in rows] + [(None, None, "x"), (9999, "", None), (5, rows[5][1], "again")], "doc_id bigint, text string, tokens string")
    labels = spark.createDataFrame([(i, int(bool(i % 3)), 0) for i in range(0, 300, 2)] + [(None, 1, 0), (4, None, None)], "doc_id bigint, quality int, toxic int")
    return docs, labels


def test_rates_meet_the_targets(spark, corpus):
    docs, labels = corpus
    mixed = mixing.mix(docs, labels, weights={"high": 0.4, "low": 0.6}).collect()
    assert len(mixed) == 303 and all(r.mix_rate >= 0 and abs(sum(r.mix_posterior.values()) - 1) < 1e-9 for r in mixed)
    whole = sum(r.mix_tokens for r in mixed)
    for name, share in (("high", 0.4), ("low", 0.6)):
        assert sum(r.mix_tokens * r.mix_posterior[name] * r.mix_rate for r in mixed) == pytest.approx(share * whole, abs=0.01 * whole)
    assert all((r.mix_posterior["high"] > 0.5) == bool(r.doc_id % 3) for r in mixed if r.doc_id is not None and r.doc_id < 300)
    assert mixing.mix(docs, labels).select("tokens").distinct().count() == 3


def test_clipped_rates_follow_plain_descent(spark):
    rng = np.random.default_rng(1)
    p = rng.dirichlet([0.3, 0.3, 0.3], 200)
    n = rng.integers(1, 50, 200)
    targets = [float((n @ p)[0]) * 3, 0.0, float((n @ p)[2])]
    members = spark.createDataFrame([(int(a), [float(x) for x in b]) for a, b in zip(n, p)], "tokens bigint, posterior array<double>")
    steps, natural, reached = mixing.fit_rates(members, targets, scratch=Scratch(spark, "t"), most_steps=12, held=5)
    assert natural == pytest.approx(list(n @ p))
    r = q = np.ones(200)
    for g, b in steps:
        r, q = np.maximum(0, r + b * (r - q) - p @ np.array(g)), r
    assert reached == pytest.approx(list((n * r) @ p), rel=1e-6) and (r == 0).any()
    got = [x[0] for x in members.select(mixing.rate_state(steps, mixing.natural_state())["r"]).collect()]
    assert got == pytest.approx(list(r))
    before = sum((a - t) ** 2 for a, t in zip(natural, targets))
    assert sum((a - t) ** 2 for a, t in zip(reached, targets)) < 0.2 * before


def test_no_labels_no_documents(spark, corpus):
    docs, labels = corpus
    assert {r.mix_rate for r in mixing.mix(docs, labels.limit(0)).collect()} == {1.0}
    assert mixing.mix(docs.limit(0), labels).collect() == []


def test_draw(spark):
    df = spark.createDataFrame([(i, 2.25) for i in range(4000)] + [(5000, 0.7), (5001, 0.0), (5002, 1.0)], "doc_id bigint, mix_rate double")
    got = {r[0]: r[1] for r in mixing.draw(df).groupBy("doc_id").count().collect()}
    assert got[5000] == 1 and 5001 not in got and got[5002] == 1
    assert 8800 < sum(v for k, v in got.items() if k < 4000) < 9200 and set(got.values()) == {1, 2, 3}


def test_rates_below_one_take_effect(spark):
    df = spark.createDataFrame([(i, 0.6) for i in range(4000)], "doc_id bigint, mix_rate double")
    assert 2300 < mixing.draw(df).count() < 2500


def test_report_says_whether_targets_are_met(spark, corpus):
    docs, labels = corpus
    report = {}
    mixing.mix(docs, labels, weights={"high": 0.4, "low": 0.6}, report=report)
    assert report["met"] and set(report["reached"]) == {"high", "low"}
    for name in ("high", "low"):
        assert abs(report["reached"][name] - report["targets"][name]) <= mixing.TOLERANCE * sum(report["targets"].values())
    same = spark.createDataFrame([(i, "same words here") for i in range(50)], "doc_id bigint, text string")
    halves = spark.createDataFrame([(i, i % 2, 0) for i in range(50)], "doc_id bigint, quality int, toxic int")
    mixing.mix(same, halves, weights={"high": 0.9, "low": 0.1}, report=report)
    assert not report["met"]


def test_posteriors_equal_a_plain_classifier(spark, corpus):
    import math
    from collections import Counter

    docs, labels = corpus
    buckets = 64
    model = mixing.fit_domains(docs, labels, mixing.domain_of_labels(), buckets=buckets)
    slot = {r.w: r.s for r in spark.createDataFrame([("good",), ("fine",), ("nice",), ("bad",), ("poor",), ("vile",)], "w string").selectExpr("w", f"pmod(xxhash64(w), {buckets}) as s").collect()}
    side = {r.doc_id: r.quality for r in labels.collect() if r.doc_id is not None and r.quality is not None}
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    counts = {q: Counter(slot[w] for k, t in rows if side.get(k) == q for w in (t or "").split()) for q in (0, 1)}
    prior = {q: math.log(sum(v == q for v in side.values()) / len(side)) for q in (0, 1)}
    for name, q in (("low", 0), ("high", 1)):
        mass = sum(counts[q].values()) + 0.5 * buckets
        assert model[name][0] == pytest.approx(prior[q])
        assert model[name][1] == pytest.approx([math.log((counts[q][k] + 0.5) / mass) for k in range(buckets)])
    for r in mixing.posteriors(docs, model, buckets).collect():
        words = (r.text or "").split()
        s = {n: model[n][0] + sum(model[n][1][slot[w]] for w in words) / math.sqrt(max(1, len(words))) for n in ("high", "low")}
        assert r.posterior[0] == pytest.approx(1 / (1 + math.exp(s["low"] - s["high"])))


def test_drawn_tokens_meet_the_pipelines_targets(spark, tmp_path):
    import corpus_pipeline

    kinds = {"high": "good fine nice ", "low": "bad poor dull ", "toxic": "vile foul nasty "}
    names = ["high"] * 7 + ["low"] * 2 + ["toxic"]
    docs = spark.createDataFrame([(i, kinds[names[i % 10]] * (5 + i % 7)) for i in range(6000)], "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, int(names[i % 10] == "high"), int(names[i % 10] == "toxic")) for i in range(0, 6000, 3)], "doc_id bigint, quality int, toxic int")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    member = {r.doc_id: (r.mix_tokens, r.mix_posterior) for r in mixing.mix(docs, labels).collect()}
    drawn = [r.doc_id for r in corpus_pipeline.mix_to_targets(spark, docs, str(tmp_path)).collect()]
    got = {k: sum(member[i][0] * member[i][1][k] for i in drawn) for k in kinds}
    natural = {k: sum(n * p[k] for n, p in member.values()) for k in kinds}
    for name, share in (("high", 0.70), ("low", 0.28), ("toxic", 0.02)):
        assert got[name] / sum(got.values()) == pytest.approx(share, abs=0.015)
    assert got["high"] > 0.98 * natural["high"] and got["low"] > 0.98 * natural["low"] and got["toxic"] < 0.4 * natural["toxic"]


@pytest.fixture(scope="module")
def marked(spark):
    rng = np.random.default_rng(7)
    common, foul = [f"word{i}" for i in range(400)], ["vile", "Foul", "nasty", "rotten"]
    rows, sides = [], []
    for i in range(1500):
        text = list(rng.choice(common, 60))
        side = "toxic" if i % 8 == 0 else "low" if i % 8 == 1 else "high"
        for at in range(3 if side == "toxic" else 0):
            text.insert(7 * at, str(rng.choice(foul)) + (",." + "!")[at])
        if side == "low":
            text = [w + "&&&" for w in text[:40]] + text[40:]
        rows.append((i, " ".join(text)))
        sides.append((i, int(side == "high"), int(side == "toxic")))
    return spark.createDataFrame(rows, "doc_id bigint, text string"), spark.createDataFrame(sides[::2] + sides[1::4], "doc_id bigint, quality int, toxic int")


def test_markers_equal_a_plain_count(spark, marked):
    import math
    import re
    import string

    docs, labels = marked
    side = {r.doc_id: "toxic" if r.toxic else "high" if r.quality else "low" for r in labels.collect()}
    half = {r.doc_id: r.h for r in labels.selectExpr("doc_id", "pmod(xxhash64('markers', doc_id), 2) as h").collect()}
    sample = docs.join(labels.select("doc_id", mixing.domain_of_labels().alias("domain")), "doc_id")
    got = mixing.fit_markers(sample)
    words = {r.doc_id: {x for w in re.findall(r"[^\x09-\x0D ]+", r.text.lower()) for x in (w, w.strip(string.punctuation)) if x} for r in docs.collect() if r.doc_id in side}
    names = ["high", "low", "toxic"]
    n = [[sum(side[k] == d and half[k] == h for k in words) for d in names] for h in (0, 1)]
    want = {d: set() for d in names}
    for w in set().union(*words.values()):
        c = [sum(side[k] == d and half[k] == 0 and w in own for k, own in words.items()) for d in names]
        rate = [a / m for a, m in zip(c, n[0])]
        top = rate.index(max(rate))
        if c[top] < 4 or max(rate) < 0.8 * sum(rate):
            continue
        ratio = sum(2 * x * math.log(x / (m * y / sum(n[0]))) for a, m in zip(c, n[0]) for x, y in ((a, sum(c)), (m - a, sum(n[0]) - sum(c))) if x)
        if ratio >= 20:
            want[names[top]].add(w)
    assert {k: set(v) for k, (v, _) in got.items()} == {k: v for k, v in want.items() if v}
    assert {"vile", "foul", "nasty", "rotten"} <= set(got["toxic"][0])
    for k, (v, shares) in got.items():
        for d, m in zip(names, n[1]):
            x = (sum(side[i] == d and half[i] == 1 and bool(own & set(v)) for i, own in words.items()) + 0.5) / (m + 1)
            assert shares[d] == pytest.approx((math.log(x), math.log(1 - x)))


def test_marked_documents_go_and_clean_ones_stay(spark, marked):
    docs, labels = marked
    odd = spark.createDataFrame([(None, "vile"), (9000, None), (9001, ""), (9002, " \n ")], "doc_id bigint, text string")
    got = mixing.mix(docs.unionByName(odd), labels, weights={"high": 0.70, "low": 0.28, "toxic": 0.02}, whole=("high", "low")).collect()
    assert len(got) == 1504
    rates = {r.doc_id: r.mix_rate for r in got}
    assert all(rates[i] < 0.3 for i in range(0, 1500, 8))
    assert all(rates[i] > 0.9 for i in range(1500) if i % 8)
    prior = next(r for r in got if r.doc_id == 9000).mix_posterior
    assert all(r.mix_posterior == pytest.approx(prior) and r.mix_tokens == 0 for r in got if r.doc_id in (9000, 9001, 9002))


def test_too_little_to_mark(spark):
    none = spark.createDataFrame([], "doc_id bigint, text string, domain string")
    assert mixing.fit_markers(none) == {} and mixing.fit_markers(spark.createDataFrame([(1, "a", "x"), (2, None, "x")], none.schema)) == {}


def test_native_plan(spark, corpus):
    docs, labels = corpus
    plan = mixing.mix(docs, labels)._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("Python", "Arrow", "Pandas"))


def test_pipeline_and_registered_queries(spark):
    import corpus_pipeline

    names = __spark_entry__.queries()
    assert {f"op{n}_" for n in range(1, 11)} <= {x.split("_")[0] + "_" for x in names if x.startswith("op")} and "pipeline" in names
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    ids = {r.doc_id for r in docs.select("doc_id").collect()}
    scratch = Scratch(spark, "pipeline-test")
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        docs = scratch.save(stage(spark, docs, "/root/testdata/sf0.001"), f"s{k}")
        if k < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    left = docs.orderBy("start").collect()
    assert {r.doc_id for r in left} <= ids and len(left) > 0.8 * len(ids)
    assert [r.doc_id for r in left] == sorted(r.doc_id for r in left)
    assert [r.start for r in left] == [sum(x.n_tokens for x in left[:i]) for i in range(len(left))]


def test_scoring_needs_no_pass_for_the_first_domain(spark):
    from ebbgraph.llm import mixing as m

    model = {k: (0.0, [w] * 8) for k, w in (("high", -1.0), ("low", -2.0), ("toxic", -3.0))}
    docs = spark.createDataFrame([(1, "a b"), (2, None)], "doc_id bigint, text string")
    scored = m.posteriors(docs, model, 8)
    got = {r.doc_id: r.posterior for r in scored.collect()}
    whole = sum(2.718281828459045 ** (-k * 2**0.5) for k in range(3))
    assert abs(got[1][0] - 1 / whole) < 1e-12 and abs(got[2][2] - 1 / 3) < 1e-12
    assert scored._jdf.queryExecution().optimizedPlan().toString().count("aggregate(slots") == 2
