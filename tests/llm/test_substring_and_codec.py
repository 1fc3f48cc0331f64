import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

from ebbgraph.llm import decontaminate, substring_dedup, token_codec, tokens
from ebbgraph.llm.scratch import setting, tidy

WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def plain_removal(rows, window):
    first = {}
    for key, text in rows:
        w = WORDS.findall(text or "")
        for i in range(len(w) - window + 1):
            g = tuple(w[i : i + window])
            first[g] = min(first.get(g, key), key)
    out = {}
    for key, text in rows:
        w = WORDS.findall(text or "")
        covered = [False] * len(w)
        for i in range(len(w) - window + 1):
            if first[tuple(w[i : i + window])] < key:
                covered[i : i + window] = [True] * window
        kept = [x for x, c in zip(w, covered) if not c]
        out[key] = (len(w), len(w) - len(kept), hashlib.sha256(" ".join(kept).encode()).hexdigest())
    return out


def test_removal_equals_brute_force(spark):
    rng = random.Random(3)
    vocabulary = [f"w{i}" for i in range(30)]
    passage = [rng.choice(vocabulary) for _ in range(40)]
    rows = []
    for i in range(150):
        w = [rng.choice(vocabulary) for _ in range(rng.randrange(60))]
        if i % 3 == 0:
            a = rng.randrange(20)
            w[5:5] = passage[a : a + rng.choice([12, 13, 14, 26])]
        if i % 7 == 0:
            w += ["same"] * rng.randrange(40)
        rows.append((i * 3, rng.choice([" ", "\n"]).join(w)))
    rows += [(1000, None), (1001, ""), (1002, rows[10][1]), (5000, "x " * 30_000)]
    df = spark.createDataFrame([(k, t, 1) for k, t in rows], "doc_id bigint, text string, found int")
    got = {r.doc_id: r for r in substring_dedup.remove_repeats(df).collect()}
    assert {k: (r.n_words, r.n_removed, r.kept_sha256) for k, r in got.items()} == plain_removal(rows, 13)
    for r in got.values():
        assert sum(b - a for a, b in r.repeats) == r.n_removed and len(r.kept_text.split()) == r.n_words - r.n_removed


def test_removal_of_odd_rows(spark):
    text = " ".join(map(str, range(20)))
    df = spark.createDataFrame([(None, text), (4, text), (4, text), (9, text)], "doc_id bigint, text string")
    got = substring_dedup.remove_repeats(df, keep_text=False)
    assert sorted((r.doc_id, r.n_removed) for r in got.collect()) == [(4, 0), (4, 0), (9, 20)]
    assert substring_dedup.remove_repeats(df.limit(0)).collect() == []


@pytest.mark.parametrize("n", [0, 1, 2, 63, 64, 65, 1000, 9001])
def test_codec_round_trip(n):
    ids = np.random.default_rng(n).zipf(1.3, n).clip(0, 50_256).astype(np.uint32)
    assert (token_codec.decode_ids(token_codec.encode_ids(ids), n) == ids).all()


def test_codec_learns_and_blocks_are_checked():
    ids = np.tile(np.arange(700, dtype=np.uint32) % 331, 90)
    block = token_codec.encode_block(ids, np.array([5]), np.array([len(ids)]))
    assert len(block) < 0.6 * 2 * len(ids)
    two = block + b"\n" + token_codec.encode_block(ids[:10], np.array([6]), np.array([10])) + b"\n"
    assert [len(x) for x, _, _ in token_codec.decode_blocks(two, 1)] == [len(ids), 10]
    broken = bytearray(block)
    broken[-20] ^= 1
    with pytest.raises(ValueError):
        list(token_codec.decode_blocks(bytes(broken)))


def test_codec_takes_few_steps_and_one_word_an_id(monkeypatch):
    rng = np.random.default_rng(5)
    ids = rng.zipf(1.2, 1 << 20).clip(0, 50_256).astype(np.uint32)
    ids[200_000:500_000] = ids[:300_000]
    ids[600_000:700_000] = 7
    calls = []
    for name in ("predict", "renew"):
        monkeypatch.setattr(token_codec._Model, name, lambda self, *a, name=name, run=getattr(token_codec._Model, name): calls.append(name) or run(self, *a))
    payload = token_codec.encode_ids(ids)
    assert calls.count("predict") <= 128 and calls.count("renew") <= 24
    assert len(payload) <= 8 + 8 * token_codec.LANES + 4 * len(ids)
    calls.clear()
    assert (token_codec.decode_ids(payload, len(ids)) == ids).all()
    assert calls.count("predict") <= 128 and calls.count("renew") <= 24


@pytest.mark.parametrize("n", [127, 128, 129, 40_001])
def test_codec_round_trip_of_unlikely_ids(n):
    rng = np.random.default_rng(n)
    often = np.full(n, 3, np.uint32)
    often[rng.integers(0, n, 9)] = (1 << 20) - 1
    for ids in (rng.integers(0, 1 << 20, n).astype(np.uint32), often, np.arange(n, dtype=np.uint32) % 2):
        assert (token_codec.decode_ids(token_codec.encode_ids(ids), n) == ids).all()


def reference_ids(texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokens.default_tokenizer())
    return [e.ids for e in t.encode_batch(list(texts), add_special_tokens=False)]


def test_pieces_give_the_ids_of_whole_texts():
    texts = ["a  b", " lead", "tail ", "a   b \n c\t\td", "it's 12,5%   é　漢字 x", "<|endoftext|> x", "\n \n  a", "a \r\n b", "x" * 300, "  ", " ", "¿qué?  no"]
    rng = random.Random(1)
    texts += ["".join(rng.choice(" \n\tab1.é'") for _ in range(60)) for _ in range(300)]
    e = tokens.Encoder(tokens.default_tokenizer())
    assert [e.encode(t) for t in texts] == reference_ids(texts)


@pytest.mark.parametrize("segment, remembered", [(1 << 21, 300_000), (40, 30), (40, 0)])
def test_columns_give_the_ids_of_whole_texts(segment, remembered):
    rng = random.Random(2)
    letters = [" \n\tab1.é'", " \nabAZé.,9", "ab ", " ab×÷çñ'sdltm9", "漢字 aя \x1f\x85ÿĀſƀ'!? \r\n\0"]
    texts = ["".join(rng.choice(letters[k % 5]) for _ in range(rng.choice([0, 1, 2, 5, 60]))) for k in range(3000)]
    texts[100:100] = [None, "<|endoftext|>", "a <|endoftext|> b", "word " * 100, "x" * 300, "\n", " "]
    e = tokens.Encoder(tokens.default_tokenizer(), remembered)
    e.SEGMENT = segment
    assert not e.whole
    got = []
    for at in range(0, len(texts), 500):
        for row, ids, sizes in e.encode_column(pa.array([*texts[at : at + 500], "not asked"], pa.string()).slice(0, len(texts[at : at + 500]))):
            assert row == len(got) - at and len(ids) == sizes.sum()
            got += [x.tolist() for x in np.split(ids, np.cumsum(sizes)[:-1])]
    assert got == reference_ids(t or "" for t in texts)
    assert len(e.memory[0]) <= max(remembered, 500)


def test_known_pieces_are_searched_by_a_table_of_the_segments_pieces(monkeypatch):
    e, tables, index_in = tokens.Encoder(tokens.default_tokenizer()), [], tokens.pc.index_in
    monkeypatch.setattr(tokens.pc, "index_in", lambda values, value_set: tables.append(len(value_set)) or index_in(values, value_set=value_set))
    many = " ".join(f"word{k:x}" for k in range(5000))
    for text in (many, "word1 and word2", "", "word2 word3", many):
        assert e.encode(text) == reference_ids([text])[0]
    assert len(e.memory[0]) > 1000 and len(tables) == 4 and max(tables[1:3]) < 10


def test_order_0_ids_are_looked_up_for_any_vocabulary():
    for vocabulary in (1, 2, 300, 1 << 20):
        ids = np.array([vocabulary - 1, 0, vocabulary // 2] * 500, np.uint32)
        model = token_codec._Model(vocabulary)
        assert len(model.low0) == vocabulary + 1 and model.low0[-1] == 1 << model.bits0 and model.size0.min() >= 1
        assert (model.at_places(model.low0[ids]) == ids).all() and (model.at_places(model.low0[ids + np.uint32(1)] - 1) == ids).all()
        assert (token_codec.decode_ids(token_codec.encode_ids(ids), len(ids)) == ids).all()


def test_token_files(spark, monkeypatch):
    monkeypatch.setattr(token_codec, "BLOCK_IDS", 500)
    rows = [(7, "some text here"), (-3, None), (2, ""), (11, "word " * 3000), (5, "two  blanks\nand a line"), (None, "lost")]
    got = [tuple(r) for r in tokens.token_files(spark.createDataFrame(rows, "doc_id bigint, text string"), file_mb=1).orderBy("doc_id").collect()]
    start, expected = 0, []
    for key, text in sorted((r for r in rows if r[0] is not None), key=lambda r: r[0]):
        ids = reference_ids([text or ""])[0] + [0]
        expected.append((key, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert got == expected
    assert tokens.token_files(spark.createDataFrame([], "doc_id bigint, text string")).count() == 0


def test_later_stages_take_small_batches_and_hand_memory_back(spark, monkeypatch):
    name, seen, tidied = "spark.sql.execution.arrow.maxBytesPerBatch", [], []

    def noted(session, key, value):
        seen.append((key, int(value)))
        return setting(session, key, value)

    monkeypatch.setattr(tokens, "setting", noted)
    for module in (tokens, decontaminate):
        monkeypatch.setattr(module, "tidy", lambda run, module=module: tidied.append(module) or tidy(run))
    before = spark.conf.get(name)
    docs = spark.range(400).selectExpr("id doc_id", "repeat('word ', 200) text")
    assert tokens.token_files(docs).count() == 400
    assert spark.conf.get(name) == before and seen == [(name, tokens.BATCH_BYTES)]
    decontaminate.leaks(docs, spark.createDataFrame([(1, "an item of the benchmark, long enough")], "item_id bigint, text string"))
    assert tidied == [tokens, decontaminate]


def test_length_histogram(spark):
    lengths = [0, 0, 3, 3, 3, 10, 250]
    h = tokens.length_histogram(spark.createDataFrame([(i, n) for i, n in enumerate(lengths)], "doc_id bigint, n_tokens bigint")).collect()
    for r in h:
        assert r.docs == lengths.count(r.n_tokens) and r.docs_total == 7 and r.tokens_total == sum(lengths)
        assert r.tokens_within == sum(n for n in lengths if n <= r.n_tokens)
        assert r.tokens_truncated == sum(min(n, r.n_tokens) for n in lengths)
        assert abs(r["quantile"] - sum(n <= r.n_tokens for n in lengths) / 7) < 1e-12
    df = spark.createDataFrame(h)
    assert tokens.truncated_total(df, 5).first()[0] == sum(min(n, 5) for n in lengths)
    assert tokens.length_quantile(df, 0.5).first()[0] == 3
    rows = [("some words", None), (None, "x")]
    counted = tokens.token_counts(spark.createDataFrame([(1, None), (None, "a b"), (2, "")], "doc_id bigint, text string")).collect()
    assert [tuple(r) for r in counted] == [(1, 0), (None, 2), (2, 0)] and rows


def test_starts_follow_the_number_of_a_file(spark):
    rows = [(f, 0, k, 0, 10 + k, 0) for k, f in enumerate(["00007", "99999", "100000", "100001"])]
    read = spark.createDataFrame(rows, "file string, number bigint, doc_id bigint, place bigint, n_tokens bigint, ids_crc32 bigint")
    assert {r.doc_id: r.start for r in tokens.with_starts(read).collect()} == {0: 0, 1: 10, 2: 21, 3: 33}
