import math
import os
import random
import subprocess
import sys

import numpy as np
import pytest

from ebbgraph.llm import html_extract, language_id


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet("/root/testdata/sf0.01/documents.parquet")


@pytest.fixture(scope="module")
def model(docs):
    return language_id.fit_documents(docs, per_language=300)


def test_held_out_accuracy(docs, model):
    said = language_id.predict(docs, model).join(docs.select("doc_id", "lang", language_id.held_out().alias("held")), "doc_id").where("held").collect()
    right = sum(r.lang == r.lang_pred for r in said)
    assert len(said) > 150 and right >= 0.97 * len(said)
    assert all(0 <= r.score <= 1 for r in said)


def test_odd_texts(spark, model, docs):
    rows = [(1, None), (2, ""), (3, "12 + 3 = 15 ..."), (None, "the of and"), (5, "²③"), (6, "the " * 200_000), (6, "der und die"), (7, "漢字漢字")]
    got = [(r.doc_id, r.lang_pred) for r in language_id.predict(spark.createDataFrame(rows, "doc_id bigint, text string"), model).collect()]
    assert got[:3] == [(1, "und"), (2, "und"), (3, "und")] and got[4] == (5, "und")
    assert got[5] == (6, "en") and got[7][1] in model.languages
    kept = language_id.accepted(docs.limit(0).union(spark.createDataFrame([(1, None, "en", "s", 0), (2, docs.first().text, None, None, None)], docs.schema)), model)
    assert [r.doc_id for r in kept.collect()] == [2] and kept.schema == docs.schema


def test_without_labels(spark, docs):
    none = language_id.fit(docs.limit(0).selectExpr("doc_id AS key", "text", "lang"))
    assert language_id.predict(docs.limit(2), none).select("lang_pred").distinct().collect() == [("und",)]


def test_unseen_words_back_off(model):
    scorer = language_id.Scorer(model)
    word = next(w for w in ("ungheitverberkeit", "ungverheitschkeit") if w not in model.words)
    assert language_id.predict_text(scorer, f"{word} {word}")[0] == "de"


def plain_prediction(model, text):
    """The same model by loops over words and characters."""
    totals, n = [0.0] * len(model.languages), 0
    for word in language_id._LETTERS.findall(text.lower()):
        if not any(map(str.isalpha, word)):
            continue
        n += 1
        if word in model.words:
            rows = [model.words[word]]
        else:
            framed, at, rows = f"^{word}$", 0, []
            while at < len(framed):
                size = next((k for k in range(model.longest, 0, -1) if at + k <= len(framed) and framed[at : at + k] in model.grams), 0)
                if size:
                    rows.append(model.grams[framed[at : at + size]])
                at += size or 1
        if rows:
            for k in range(len(totals)):
                totals[k] += sum(float(model.scores[r][k]) for r in rows) / len(rows)
    if not n:
        return "und", 0.0
    belief = [t / math.sqrt(n) + p / n for t, p in zip(totals, model.prior)]
    best = max(range(len(belief)), key=lambda k: (belief[k], -k))
    return model.languages[best], 1 / sum(math.exp(b - belief[best]) for b in belief)


def test_predictions_equal_a_plain_version(docs, model):
    own = docs.where("doc_id % 9 = 0").cache()
    said = {r.doc_id: r for r in language_id.predict(own, model).collect()}
    for r in own.collect():
        lang, score = plain_prediction(model, r.text or "")
        assert said[r.doc_id].lang_pred == lang and said[r.doc_id].score == pytest.approx(score, abs=1e-4)


def test_many_tokens_at_once_score_like_single_ones(model):
    tokens = ["Haus,", "the", "x", "²", "don't", "42", "İstanbul", "ungheit-verkeit/zz", "q" * 70, "--", "日本語", "naïve.", "_a_b"]
    scorer = language_id.Scorer(model)
    np.testing.assert_allclose(scorer.tokens(tokens), np.stack([scorer.token(t) for t in tokens]), rtol=1e-5, atol=1e-5)
    text = " ".join(tokens * 3)
    np.testing.assert_allclose(scorer.text(text), 3 * np.sum([scorer.token(t) for t in tokens], axis=0), rtol=1e-5)
    scorer.most = 3
    np.testing.assert_allclose(scorer.text(text), scorer.text(text))


def test_executors_need_not_have_the_package(tmp_path):
    repo = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    code = f"""
import sys
sys.path.insert(0, {repo!r})
from pyspark.sql import SparkSession
from ebbgraph.llm import decontaminate, language_id, near_dedup, vector_dedup, substring_dedup, html_extract, tokens
spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
docs = spark.createDataFrame([(i, "some plain words of a text that is number " + str(i), "en") for i in range(8)], "doc_id bigint, text string, lang string")
model = language_id.fit_documents(docs)
assert language_id.predict(docs, model).count() == 8 and language_id.accepted(docs, model).count() == 8
assert decontaminate.leaks(docs, docs.limit(1).selectExpr("doc_id as item_id", "text")).count() > 0
assert near_dedup.near_duplicates(docs).count() == 8 and substring_dedup.remove_repeats(docs).count() == 8
assert tokens.token_counts(docs).count() == 8
assert vector_dedup.near_vectors(spark.createDataFrame([(1, [1.0, 2.0]), (2, [1.0, 2.0])], "vec_id bigint, embedding array<double>")).count() == 2
print("done")
"""
    path = tmp_path / "run.py"
    path.write_text(code)
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    got = subprocess.run([sys.executable, str(path)], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=300)
    assert got.stdout.strip().endswith("done"), got.stderr[-2000:]


PAGE = """<!DOCTYPE html><html><head><title>t</title><style>p{}</style><script>var t="</p>";</script></head><body class="page">
<header class="site"><h2>Site</h2></header><div id="cookie-notice"><p>We use cookies, a lot of them, and more, really.</p></div><nav><a href=x>a</a></nav>
<div id="wrap" class="content-with-sidebar"><div class="post"><h1>Title   here</h1><p>First paragraph, with some <a href=x>link</a> text &amp; more, long enough to count, we hope it is long.
<p><b>Second</b>   one, too; also long enough to get points, it is
said.</p><!-- no --><p>Third<ul><li>one item</li><li>two</li></ul><form><input><p>Sign up now, please, we beg you to do this.</p></form><div class="ad">buy</div></div>
<aside><p>Other stuff, which is long, and has, many, commas, in, it, so, that, it, scores.</p></aside>
<div id="comments"><p>Great article, I love it, so so much, and more, and more.</p></div></div><footer>&copy; x</footer></body></html>"""


def test_article_without_furniture():
    assert html_extract.extract(PAGE) == "Title here First paragraph, with some link text & more, long enough to count, we hope it is long. Second one, too; also long enough to get points, it is said. Third one item two"


@pytest.mark.parametrize(("source", "text"), [(None, ""), ("", ""), ("plain <b>te</b>xt", "plain text"), ("<p>a<script>x", "a"), ("<p>a<br>b &eacute;&#x41;", "a b éA"), ("<nav>menu</nav>", ""), ("<article><p>x</p></article><p>y</p>", "x")])
def test_small_pages(source, text):
    assert html_extract.extract(source) == text


def test_deep_and_broken_pages():
    assert html_extract.extract("<div>" * 20_000 + "hello") == "hello"
    html_extract.extract('<a href="' * 2000)
    html_extract.extract("</p></div><<<>>" * 500)


def test_pages_of_the_table(spark):
    import re
    from html import unescape

    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    got = {r.page_id: r for r in html_extract.main_text(pages).collect()}
    for r in pages.collect():
        inside = re.search(r"<article>(.*?)</article>", r.html, re.S)
        if inside:
            plain = " ".join(unescape(re.sub(r"<b>", "", re.sub(r"<(p|h1|br)>|</(p|h1)>", " ", inside[1]))).split())
            assert got[r.page_id].text == plain and got[r.page_id].n_chars == len(plain)
    odd = spark.createDataFrame([(None, None, None), (1, "u", "<p>a</p>"), (1, "u", "<p>a</p>")], "page_id bigint, url string, html string")
    assert [tuple(r) for r in html_extract.main_text(odd).collect()] == [(None, None, "", 0), (1, "u", "a", 1), (1, "u", "a", 1)]


def random_page(rng):
    """A page built from parts, and the text of its article."""

    def sentence(low, high):
        words = [rng.choice(["plain", "word", "stone", "river", "über", "naïve", "it&#8217;s", "R&amp;D", "one,", "two,"]) for _ in range(rng.randint(low, high))]
        return " ".join(words) + "."

    def paragraph(low=8, high=60):
        tag = rng.choice(["p", "p", "p", "p class='lead'", "blockquote"])
        return f"<{tag}>{sentence(low, high)}</{tag.split()[0]}>"

    inside, heading = [], f"<h1>{sentence(2, 6)}</h1>"
    for _ in range(rng.randint(2, 12)):
        kind = rng.random()
        if kind < 0.7:
            inside.append(paragraph())
        elif kind < 0.8:
            inside.append(f"<p>{sentence(1, 3)}</p>")
        elif kind < 0.9:
            inside.append(f"<h2>{sentence(1, 4)}</h2>{paragraph()}")
        else:
            inside.append("<ul>" + "".join(f"<li>{sentence(1, 9)}</li>" for _ in range(3)) + "</ul>")
    inside.append(paragraph(30, 60))
    talk = "".join(f"<div class='comment'><p>{sentence(5, 60)}</p></div>" for _ in range(rng.randint(0, 25)))
    furniture = [
        "<nav><ul><li><a href='/'>Home</a></li><li><a href='/x'>More</a></li></ul></nav>",
        f"<div class='cookie-notice'><p>{sentence(10, 40)}</p></div>",
        f"<div id='sidebar'><h3>Else</h3><p>{sentence(10, 90)}</p></div>",
        f"<aside><p>{sentence(10, 60)}</p></aside>",
        f"<section id='comments'>{talk}</section>",
        f"<div class='ad-banner'>{sentence(3, 30)}</div>",
        f"<form><label>Mail</label><p>{sentence(5, 20)}</p><input></form>",
        "<script>var a = '<p>no</p>';</script>",
        f"<footer>{sentence(4, 20)}</footer>",
        f"<!-- {sentence(4, 20)} -->",
    ]
    before, after = (rng.sample(furniture, rng.randint(0, 5)) for _ in range(2))
    shape = rng.choice(["<article>{}</article>", "<main>{}</main>", "<div class='post-content'>{}</div>", "<div id='c7'>{}</div>", "<main><div><article>{}</article></div></main>", "<div><section>{}</section></div>"])
    text = heading + "".join(inside)
    page = "<html><head><title>x</title></head><body>" + "".join(before) + shape.format(text) + "".join(after) + "</body></html>"
    return page, text


@pytest.mark.parametrize("seed", range(60))
def test_random_pages_give_the_article(seed):
    import re
    from html import unescape

    rng = random.Random(seed)
    for _ in range(5):
        page, text = random_page(rng)
        assert html_extract.extract(page) == " ".join(unescape(re.sub(r"<[^>]+>", " ", text)).split())


def test_long_attributes_and_loud_readers():
    p = "<p>This is a paragraph of the article, with some words, and commas, that is long enough to count.</p>"
    talk = "<p>I think that this is wrong, as I said, and others too, many times over and over again.</p>"
    plain = "This is a paragraph of the article, with some words, and commas, that is long enough to count."
    assert html_extract.extract(f"<body><p title=\"{'x>' * 9000}\">{p[3:]}</body>") == plain
    for name in ("comments", "sidebar"):
        assert html_extract.extract(f"<body><div><h1>Title</h1>{p}<p>End.</p></div><div class='{name}'>{talk * 30}</div></body>") == f"Title {plain} End."
    assert html_extract.extract(f"<body><div class='page-with-sidebar'>{p}<p>End.</p></div></body>") == f"{plain} End."
    assert html_extract.extract(f"<article><h1>Title</h1><div>{p}</div></article>") == f"Title {plain}"
    assert html_extract.extract(f"<main><section>{p * 3}</section><section><p>Bye.</p></section></main>").endswith("Bye.")


def uneven_page(open_tag, close_tag):
    long = "".join(f"<p>{'Long clause, with a second one, and a third. ' * 9}{i}</p>" for i in range(20))
    short = "".join(f"<p>{'Short words, and more of them here. ' * 4}{i}</p>" for i in range(3))
    inside = f"<h1>The heading</h1><p>A short lead.</p><section>{long}</section><section>{short}</section><p>Last words.</p>"
    return f"<html><body><nav><a href='/'>Home</a></nav>{open_tag}{inside}{close_tag}<footer>Imprint</footer></body></html>"


@pytest.mark.parametrize("tag", ["article", "main", "div"])
def test_uneven_sections_of_one_text_are_kept(tag):
    text = html_extract.extract(uneven_page(f"<{tag}>", f"</{tag}>"))
    assert text.startswith("The heading A short lead. Long clause") and text.endswith("Last words.")
    assert text.count("Long clause") == 180 and text.count("Short words") == 12
    assert "Home" not in text and "Imprint" not in text


def test_furniture_beside_sections_stays_out():
    text = html_extract.extract(uneven_page("<article><div class='share'>Tell a friend</div>", "<aside>Read also</aside></article>"))
    assert text.startswith("The heading") and text.endswith("Last words.") and "friend" not in text and "also" not in text
