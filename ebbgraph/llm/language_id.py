"""Language identification: known words first, shorter and shorter character n-grams for the rest.

The model holds, for the commonest words of each language, their log relative
frequency in every language, and the same for character n-grams of the words
(``^`` and ``$`` mark their ends). A word of the model counts with its own
frequencies. Any other word is covered from left to right by the longest known
n-grams, from ``longest`` down to single characters, and counts with their mean.
Fitting uses a bounded sample; prediction reads every whole text.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .scratch import tidy

UNDETERMINED = "und"
_LETTERS = re.compile(r"[^\W\d_]+")


@dataclass
class BackoffModel:
    """``words`` and ``grams`` map to a row of ``scores`` (entries x languages)."""

    languages: list[str]
    prior: np.ndarray
    words: dict[str, int]
    grams: dict[str, int]
    scores: np.ndarray
    longest: int


def _sample(labelled: DataFrame, lang_col: str, per_language: int, max_chars: int) -> DataFrame:
    """At most ``per_language`` rows of each language: those with the smallest hashes."""
    usable = labelled.where(F.length("text") <= max_chars)
    counts = {r[0]: r[1] for r in usable.groupBy(lang_col).count().collect()}
    if not counts:
        return usable.limit(0)
    share = F.create_map(*[F.lit(x) for k, n in counts.items() for x in (k, min(1.0, 1.5 * per_language / n))])
    place = (F.shiftrightunsigned(F.xxhash64("key"), 11).cast("double") / float(1 << 53))
    likely = usable.withColumn("place", place).where(F.col("place") <= share[F.col(lang_col)])
    ranked = likely.withColumn("rank", F.row_number().over(Window.partitionBy(lang_col).orderBy("place", "key", F.xxhash64("text"))))
    return ranked.where(F.col("rank") <= per_language).select(lang_col, "text")


def fit(labelled: DataFrame, *, per_language: int = 1000, max_chars: int = 20_000, most_words: int = 20_000, most_grams: int = 60_000, longest: int = 5) -> BackoffModel:
    """Fits on ``labelled(key, text, lang)``.

    Bounds: ``per_language`` sampled rows of at most ``max_chars`` characters,
    the ``most_words`` commonest words per language and the ``most_grams``
    commonest n-grams in all. Rows with a null text or label are ignored. With
    no usable row the model knows no language.
    """
    rows = labelled.where("text is not null and lang is not null")
    sample = _sample(rows, "lang", per_language, max_chars)
    word = F.explode(F.filter(F.split(F.lower(F.regexp_replace("text", r"[^\p{L}]+", " ")), " "), lambda w: w != ""))
    counted = sample.select("lang", word.alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n")).persist()
    try:
        totals = {r[0]: r[1] for r in counted.groupBy("lang").agg(F.sum("n")).collect()}
        languages = sorted(totals)
        if not languages:
            return BackoffModel([], np.zeros(0), {}, {}, np.zeros((0, 0), np.float32), longest)
        ranked = counted.withColumn("rank", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word")))
        chosen = ranked.where((F.col("rank") <= most_words) & (F.col("n") > 1)).select("word").distinct()
        words = counted.join(F.broadcast(chosen), "word").collect()
        framed = F.concat(F.lit("^"), F.col("word"), F.lit("$"))
        sizes = F.array(*[F.lit(k) for k in range(1, longest + 1)])
        pieces = F.flatten(F.transform(sizes, lambda k: F.transform(F.sequence(F.lit(1), F.greatest(F.length(framed) - k + 1, F.lit(1))), lambda at: F.substring(framed, at, k))))
        grams = counted.where(F.length("word") <= 40).select("lang", "n", F.explode(pieces).alias("gram")).where("gram <> '^' and gram <> '$'").groupBy("gram", "lang").agg(F.sum("n").alias("n"))
        best = grams.groupBy("gram").agg(F.sum("n").alias("n")).where("n > 2").orderBy(F.desc("n"), "gram").limit(most_grams).select("gram")
        pairs = grams.join(F.broadcast(best), "gram").select("gram", "lang", "n").collect()
    finally:
        counted.unpersist()
    column = {x: k for k, x in enumerate(languages)}

    def table(found, at: int) -> tuple[dict[str, int], np.ndarray]:
        index: dict[str, int] = {}
        for key in sorted({r[at] for r in found}):
            index[key] = len(index)
        count = np.zeros((len(index), len(languages)))
        for r in found:
            count[index[r[at]], column[r["lang"]]] += r["n"]
        return index, count

    words_at, word_count = table(words, 0)
    grams_at, gram_count = table(pairs, 0)
    by_word = np.array([totals[x] for x in languages], dtype=float)
    length = np.array([len(g) for g in grams_at], dtype=int)
    by_size = np.stack([gram_count[length == k].sum(axis=0) for k in range(1, longest + 1)]) if len(grams_at) else np.zeros((longest, len(languages)))
    word_score = np.log((word_count + 0.5) / (by_word + 0.5 * max(1, len(words_at))))
    seen = by_size[length - 1] if len(grams_at) else np.zeros((0, len(languages)))
    gram_score = np.log((gram_count + 0.5) / (seen + 0.5 * max(1, len(grams_at))))
    scores = np.concatenate([word_score, gram_score]).astype(np.float32)
    prior = np.log(by_word / by_word.sum())
    return BackoffModel(languages, prior, words_at, {g: k + len(words_at) for g, k in grams_at.items()}, scores, longest)


def _shared(spark, model: BackoffModel):
    """The model's fields as a broadcast of plain values, which an executor without this package can read."""
    return spark.sparkContext.broadcast((model.languages, model.prior, model.words, model.grams, model.scores, model.longest))


class Scorer:
    """Adds up the rows of a text's words; remembers words in a bounded table."""

    def __init__(self, model: BackoffModel, remembered: int = 200_000) -> None:
        self.model, self.most = model, remembered
        self.clear()

    def clear(self) -> None:
        self.known: dict[str, int] = {"": 0}
        self.rows = np.zeros((4096, len(self.model.languages) + 1), dtype=np.float32)
        self.used = 1

    def _word(self, word: str) -> np.ndarray:
        m = self.model
        at = m.words.get(word)
        if at is not None:
            return m.scores[at]
        framed, at, found = f"^{word}$", 0, []
        while at < len(framed):
            for n in range(min(m.longest, len(framed) - at), 0, -1):
                row = m.grams.get(framed[at : at + n])
                if row is not None:
                    found.append(row)
                    break
            else:
                n = 1
            at += n
        return m.scores[found].mean(axis=0) if found else np.zeros(len(m.languages), np.float32)

    def token(self, token: str) -> np.ndarray:
        """Scores of the words inside one blank-free token, and how many there are."""
        row = np.zeros(self.rows.shape[1], dtype=np.float32)
        for word in _LETTERS.findall(token.lower()):
            if any(map(str.isalpha, word)):
                row[:-1] += self._word(word)
                row[-1] += 1
        return row

    def _found(self, word: str) -> list[int]:
        """The rows whose mean is the word's."""
        m = self.model
        at = m.words.get(word)
        if at is not None:
            return [at]
        get, longest, framed, at, found = m.grams.get, m.longest, f"^{word}$", 0, []
        end = len(framed)
        while at < end:
            stop = min(at + longest, end)
            while stop > at:
                row = get(framed[at:stop])
                if row is not None:
                    found.append(row)
                    break
                stop -= 1
            else:
                stop = at + 1
            at = stop
        return found

    def tokens(self, tokens: list[str]) -> np.ndarray:
        """``token`` of many tokens, a row each, by few operations on arrays."""
        found: list[int] = []
        sizes: list[int] = []  # rows of each word that has any
        owners: list[int] = []  # its token
        counts = [0] * len(tokens)
        for k, token in enumerate(tokens):
            lower = token.lower()
            for word in [lower] if lower.isalpha() else _LETTERS.findall(lower):
                if word.isalpha() or any(map(str.isalpha, word)):
                    counts[k] += 1
                    rows = self._found(word)
                    if rows:
                        found += rows
                        sizes.append(len(rows))
                        owners.append(k)
        out = np.zeros((len(tokens), self.rows.shape[1]), dtype=np.float32)
        out[:, -1] = counts
        if sizes:
            size = np.array(sizes)
            ends = np.cumsum(size)
            means = np.add.reduceat(self.model.scores[found], ends - size, axis=0) / size[:, None].astype(np.float32)
            owner = np.array(owners)
            first = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
            out[owner[first], :-1] = np.add.reduceat(means, first, axis=0)
        return out

    def text(self, text: str) -> np.ndarray:
        """Summed scores over languages, and the number of words."""
        total = np.zeros(self.rows.shape[1], dtype=np.float64)
        tokens = text.split()
        for at in range(0, len(tokens), 100_000):
            part = tokens[at : at + 100_000]
            new = [t for t in dict.fromkeys(part) if t not in self.known]
            long = [t for t in new if len(t) > 60]
            if long:
                # not remembered, so each occurrence counts here
                times = Counter(t for t in part if len(t) > 60)
                total += self.tokens(long).T.astype(np.float64) @ np.array([times[t] for t in long], np.float64)
                new = [t for t in new if len(t) <= 60]
            if new:
                while self.used + len(new) > len(self.rows):
                    self.rows = np.concatenate([self.rows, np.zeros_like(self.rows)])
                self.rows[self.used : self.used + len(new)] = self.tokens(new)
                self.known.update(zip(new, range(self.used, self.used + len(new))))
                self.used += len(new)
            get = self.known.get
            total += self.rows[[get(t, 0) for t in part]].sum(axis=0, dtype=np.float64)
            if self.used > self.most:
                self.clear()
        return total


def predict_text(scorer: Scorer, text: str | None) -> tuple[str, float]:
    """``(language, score)``; the score is the posterior with the evidence of n words weighed as sqrt(n)."""
    m = scorer.model
    if not text or not m.languages:
        return UNDETERMINED, 0.0
    total = scorer.text(text)
    n = total[-1]
    if not n:
        return UNDETERMINED, 0.0
    belief = total[:-1] / math.sqrt(n) + m.prior / max(1.0, n)
    best = int(np.argmax(belief))
    return m.languages[best], float(1 / np.exp(belief - belief[best]).sum())


def predict(docs: DataFrame, model: BackoffModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, lang_pred, score)`` for every row; ``und`` and 0 where the text is null or has no letter.

    A null id stays null and repeated rows are answered one by one; ties go to
    the language that sorts first.
    """
    held = _shared(docs.sparkSession, model)

    def run(parts):
        scorer = Scorer(BackoffModel(*held.value))
        for part in parts:
            for at in range(0, part.num_rows, 200):
                own = part.slice(at, 200)
                answers = [predict_text(scorer, t) for t in own.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([own.column(0), pa.array([a for a, _ in answers], pa.string()), pa.array([s for _, s in answers], pa.float64())], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(tidy(run), "doc_id bigint, lang_pred string, score double")


def held_out(id_col: str = "doc_id"):
    """Column: whether a row is kept away from fitting."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit_documents(docs: DataFrame, **bounds) -> BackoffModel:
    """Fits on the rows of ``documents`` that are not held out."""
    rows = docs.where(~held_out() & F.col("doc_id").isNotNull()).select(F.col("doc_id").alias("key"), "text", "lang")
    return fit(rows, **bounds)


def accepted(docs: DataFrame, model: BackoffModel, text_col: str = "text", least_score: float = 0.5, languages: list[str] | None = None) -> DataFrame:
    """The rows of ``docs``, unchanged, whose language is known: not ``und``, scored ``least_score`` or more, and one of ``languages`` if given."""
    held = _shared(docs.sparkSession, model)
    at_text = docs.columns.index(text_col)

    def run(parts):
        scorer = Scorer(BackoffModel(*held.value))
        for part in parts:
            for at in range(0, part.num_rows, 200):
                own = part.slice(at, 200)
                said = [predict_text(scorer, t) for t in own.column(at_text).to_pylist()]
                yield own.filter(pa.array([lang != UNDETERMINED and score >= least_score and (languages is None or lang in languages) for lang, score in said], pa.bool_()))

    return docs.mapInArrow(tidy(run), docs.schema)
