import gzip
import hashlib
import random

from ebbgraph.llm import decontaminate, warc


def test_archives_round_trip(spark, tmp_path):
    body = "<p>" + "x" * 200 + "\r\n\r\nWARC/1.1 not a record\r\n\r\n</p>"
    rows = [(5, "http://a/", body), (3, "http://b/\r\nx", body), (7, None, None), (8, "u", ""), (9, "u", "short"), (10, "v", "short"), (11, "w", "é" * 49), (12, "w", "é" * 50), (13, "w", "é" * 50), (None, "n", "lost")]
    path = str(tmp_path / "archives")
    warc.write_archives(warc.capture_records(spark.createDataFrame(rows, "page_id bigint, url string, html string")), path, records_per_file=7)
    records = warc.read_archives(spark, path)
    got = {r.capture_id: r for r in warc.assemble(records).collect()}
    assert len(got) == 9 and records.count() == 27
    for key, _, html in rows[:-1]:
        r = got[f"urn:capture:response:{key}"]
        payload = (html or "").encode()
        first = min(k for k, _, h in rows[:-1] if (h or "").encode() == payload) if len(payload) >= 100 else key
        assert len(r.requests) == 1 and len(r.metadata) == 1
        assert r.response.headers["warc-payload-digest"] == f"sha256:{hashlib.sha256(payload).hexdigest()}"
        if first == key:
            assert r.response.record_type == "response" and bytes(r.response.payload) == payload
        else:
            assert r.response.record_type == "revisit" and r.response.refers_to == f"urn:capture:response:{first}" and not r.response.payload
    raw = b"".join(gzip.decompress(p.read_bytes()) for p in sorted((tmp_path / "archives").glob("*.gz")))
    assert len(list(warc.parse_archive(raw))) == 27


def test_repeated_pages_are_captures_of_their_own(spark, tmp_path):
    from ebbgraph.llm.queries import op1_warc_transaction_assembly

    body, other = "x" * 300, "y" * 300
    rows = [(1, "u", body, 7), (1, "u", other, 7), (1, "v", body, 7), (2, "u", body, 7), (2, "u", body, 7), (-4, "u", "short", 7), (None, "u", body, 7)]
    spark.createDataFrame(rows, "page_id bigint, url string, html string, record_type int").write.parquet(f"{tmp_path}/pages.parquet")
    got = sorted((r.page_id, r.payload_bytes, r.record_type, r.refers_to or 0) for r in op1_warc_transaction_assembly(spark, str(tmp_path)).collect())
    assert got == [(-4, 5, "response", 0), (1, 300, "response", 0), (1, 300, "response", 0), (1, 300, "revisit", 1), (2, 300, "revisit", 1)]


def test_files_are_bounded_by_bytes(spark):
    pages = spark.createDataFrame([(k, "z" * 3_000_000) for k in range(3)], "page_id bigint, html string")
    assert warc.records_per_file(pages) < 70 and warc.records_per_file(pages.limit(0)) == 6000


def test_links_in_either_direction_and_over_two_steps(spark):
    rows = [
        ("r1", "response", ["q1"]), ("q1", "request", []), ("m1", "metadata", ["q1"]),
        ("v2", "revisit", []), ("q2", "request", ["v2"]), ("q2", "request", ["v2"]), ("m2", "metadata", ["v2", "q2"]),
        ("lost", "metadata", ["nowhere"]), ("w", "warcinfo", []),
    ]
    df = spark.createDataFrame(rows, "record_id string, record_type string, concurrent_to array<string>")
    got = {r.capture_id: (sorted(x.record_id for x in r.requests), sorted(x.record_id for x in r.metadata)) for r in warc.assemble(df).collect()}
    assert got == {"r1": (["q1"], ["m1"]), "v2": (["q2"], ["m2"])}
    assert warc.assemble(df.limit(0)).collect() == []


def test_truncated_archive_keeps_what_is_whole():
    one = b"WARC/1.1\r\nWARC-Type: response\r\nContent-Length: 3\r\n\r\nabc\r\n\r\n"
    assert [b for _, b in warc.parse_archive(one + one[:-6])] == [b"abc"]
    assert list(warc.parse_archive(b"junk")) == []


def plain_edits(piece, text):
    """Fewest edits of any stretch of ``text``."""
    line = [0] * (len(text) + 1)
    for i, p in enumerate(piece, 1):
        new = [i]
        for j, t in enumerate(text, 1):
            new.append(min(line[j] + 1, new[-1] + 1, line[j - 1] + (p != t)))
        line = new
    return min(line)


def edited(rng, text, edits):
    out = list(text)
    for _ in range(edits):
        k = rng.randrange(len(out))
        out[k : k + 1] = rng.choice([["z"], [out[k], "q"], []])
    return "".join(out)


def test_leaks_equal_brute_force():
    rng = random.Random(4)
    words = ["alpha", "beta", "gamma", "delta", "omega", "tion", "ing", "under", "over", "stone"]
    items = [(i, " ".join(rng.choice(words) + rng.choice("abcdefgh") for _ in range(9))) for i in range(12)]
    index = decontaminate.build_index(items, 96, 0.08, 32)
    texts = []
    for _ in range(60):
        t = " ".join(rng.choice(words) for _ in range(30))
        if rng.random() < 0.7:
            t += " " + edited(rng, rng.choice(items)[1], rng.randrange(9)) + " tail " * rng.randrange(4)
        texts.append(decontaminate.normal(t))
    found = {}
    for i, item, lo, hi, edits in decontaminate.find_leaks(index, texts):
        found[i, item] = min(edits, found.get((i, item), 99))
        assert 0 <= lo < hi <= len(texts[i])
    expected = {}
    for i, t in enumerate(texts):
        for item, piece, k in zip(index.items, index.pieces, index.budget):
            e = plain_edits(piece, t)
            if e <= k:
                expected[i, int(item)] = min(e, expected.get((i, int(item)), 99))
    assert found == expected


def test_short_items_are_found_between_words(spark):
    bench = spark.createDataFrame([(1, "What is 2+2? Four of them"), (2, "red apple"), (3, "seven b")], "item_id bigint, text string")
    texts = ["so, what is 2+2?  Four of them!", "what is 2+2? five of them", "a Red Apple.", "scared apples and red apples", "a b c d red apple red applesauce", "seven b", "x" * 500 + " red apple"]
    got = decontaminate.leaks(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"), bench)
    assert sorted((r.doc_id, r.item_id, r.edits) for r in got.collect()) == [(0, 1, 0), (2, 2, 0), (4, 2, 0), (6, 2, 0)]


def test_leak_query_and_odd_rows(spark):
    item = "the quick brown fox jumps over the lazy dog and runs away from the angry farmer with a stick in hand, at last"
    bench = spark.createDataFrame([(1, item), (1, item), (2, None), (None, item), (3, "tiny")], "item_id bigint, text string")
    docs = spark.createDataFrame(
        [(1, f"start {item.upper()} end", "a"), (2, item[13:].replace("lazy", "crazy"), "b"), (3, "tiny", "c"), (4, None, None), (5, "", None), (None, item, None), (6, "word " * 200_000 + item, "z"), (6, "word " * 200_000 + item, "z")],
        "doc_id bigint, text string, item_id string",
    )
    got = sorted((r.doc_id, r.item_id, r.edits > 0) for r in decontaminate.leaks(docs, bench).collect())
    assert got == [(1, 1, False), (2, 1, True), (6, 1, False)]
    assert decontaminate.leaks(docs, bench, block_bytes=60).count() == 3
    assert decontaminate.leaks(docs, bench.limit(0)).collect() == [] and decontaminate.leaks(docs.limit(0), bench).collect() == []
    kept = decontaminate.clean_documents(docs, bench)
    assert {r.doc_id for r in kept.collect()} == {3, 4, 5, None} and kept.columns == docs.columns
