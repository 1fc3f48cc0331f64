"""Mixing to target weights with soft domain membership, in DataFrame operations only.

A classifier is fitted on a bounded sample of the labelled rows and gives every
document a posterior over domains: by whether it holds words that mark a domain,
and, with little weight, by the frequencies of all its hashed words. Then document
rates ``r >= 0`` are fitted so that the expected tokens of each domain,
``sum(r * tokens * posterior)``, come as close as possible to the targets in
weighted least squares. The rates start at 1 and take
projected, accelerated gradient steps in the metric of the token counts, so a
step adds the same to documents of the same posterior, whatever their length. Only
the totals of the domains (a handful of numbers) reach the driver in each step;
the rate itself is a fold over the steps so far and is never stored or moved.
"""

from __future__ import annotations

import json
import math
import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch

#: Labelled rows of each domain that the classifier is fitted on, and the most characters of one.
SAMPLE, SAMPLE_CHARS = 1500, 20_000
#: Weight of the evidence of all words beside that of marking words.
BULK = 0.1
#: How far a domain may miss its target, as a share of all tokens.
TOLERANCE = 1e-3
_WORDS = r"[\x09-\x0D\x20]+"


def domain_of_labels() -> Column:
    """The domain of a row of ``labels``: toxic, high or low; null if it says neither."""
    return F.when(F.col("toxic") == 1, F.lit("toxic")).when(F.col("quality") == 1, F.lit("high")).when(F.col("quality") == 0, F.lit("low"))


def _array(values: list[float]) -> Column:
    """A constant array; it reaches the plan as one literal."""
    return F.from_json(F.lit(json.dumps(values)), "array<double>")


def _settled(df: DataFrame, **columns: Column) -> DataFrame:
    """Adds columns that the optimizer never copies into the expressions above them, so each is worked out once a row."""
    for name, value in columns.items():
        df = df.select(*[c for c in df.columns if c != name], F.explode(F.array(value)).alias(name))
    return df


def words(text: Column | str = "text") -> Column:
    return F.array_remove(F.split(F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit("")), _WORDS), "")


def _slots(column: Column, buckets: int) -> Column:
    return F.transform(column, lambda w: F.pmod(F.xxhash64(F.lower(w)), F.lit(buckets)).cast("int"))


def _sample(docs: DataFrame, labels: DataFrame, domain: Column, per_domain: int, max_chars: int) -> tuple[DataFrame | None, dict[str, int]]:
    """``(doc_id, text, domain)`` of about ``per_domain`` labelled rows of each domain, and the labelled rows of each domain."""
    named = labels.select(F.col("doc_id").cast("bigint").alias("doc_id"), domain.alias("domain")).where("doc_id is not null and domain is not null").groupBy("doc_id").agg(F.max("domain").alias("domain"), F.count_distinct("domain").alias("kinds")).where("kinds = 1").drop("kinds")
    sizes = {r[0]: r[1] for r in named.groupBy("domain").count().collect()}
    if not sizes:
        return None, sizes
    share = F.create_map(*[F.lit(x) for k, n in sizes.items() for x in (k, min(1.0, per_domain / n))])
    place = F.shiftrightunsigned(F.xxhash64("doc_id"), 11).cast("double") / float(1 << 53)
    # a share of the hashes: the bound holds up to the spread of a binomial draw, the limit makes it hard
    chosen = named.where(place <= share[F.col("domain")]).limit(2 * per_domain * len(sizes))
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").where((F.length("text") <= max_chars)).join(F.broadcast(chosen), "doc_id"), sizes


def fit_domains(docs: DataFrame, labels: DataFrame, domain: Column, *, per_domain: int = SAMPLE, max_chars: int = SAMPLE_CHARS, buckets: int = 4096) -> dict[str, tuple[float, list[float]]]:
    """Log prior and log weights of each domain, from at most ``per_domain`` rows each of at most ``max_chars`` characters."""
    texts, sizes = _sample(docs, labels, domain, per_domain, max_chars)
    return _weights(texts, sizes, buckets) if sizes else {}


def _weights(texts: DataFrame, sizes: dict[str, int], buckets: int) -> dict[str, tuple[float, list[float]]]:
    counts = texts.select("domain", F.explode(_slots(words(), buckets)).alias("slot")).groupBy("domain", "slot").agg(F.count("*").alias("n")).collect()
    total = sum(sizes.values())
    model = {}
    for name in sorted(sizes):
        own = [0.5] * buckets
        for r in counts:
            if r["domain"] == name:
                own[r["slot"]] += r["n"]
        mass = sum(own)
        model[name] = (math.log(sizes[name] / total), [math.log(x / mass) for x in own])
    return model


def _forms(words_of: Column) -> Column:
    """Lower-case words, as they stand and without ASCII marks around them."""
    lower = F.transform(words_of, lambda w: F.lower(w))
    return F.concat(lower, F.transform(lower, lambda w: F.btrim(w, F.lit(string.punctuation))))


def _edged(word: Column) -> Column:
    """Whether trimming changes the word: far cheaper than to trim it."""
    marks = list(string.punctuation)
    return F.substring(word, -1, 1).isin(marks) | F.substring(word, 1, 1).isin(marks)


def _holds(forms: str, marks: list[str]) -> Column:
    return F.exists(forms, lambda w: w.isin(marks))


def fit_markers(texts: DataFrame, *, least: int = 4, share: float = 0.8, evidence: float = 20.0, most: int = 2048) -> dict[str, tuple[list[str], dict[str, tuple[float, float]]]]:
    """Words that mark a domain, and how often each domain's documents hold any of them.

    ``texts`` is a bounded sample ``(doc_id, text, domain)``. Words come from one
    half of it: those in at least ``least`` documents of the domain, whose rates
    in documents of each domain give the domain at least ``share`` and whose
    log-likelihood ratio is at least ``evidence``; of these the ``most`` with the
    highest ratio. How often documents of each domain hold one is counted on the
    other half, so words marked by chance weigh little. By domain with such
    words: the words, and by domain the logarithms of the share of documents
    with and without any of them.
    """
    halves = texts.withColumn("half", F.pmod(F.xxhash64(F.lit("markers"), F.col("doc_id")), F.lit(2)))
    sizes: dict[str, list[int]] = {}
    for r in halves.groupBy("domain", "half").count().collect():
        sizes.setdefault(r["domain"], [0, 0])[r["half"]] = r["count"]
    names = sorted(k for k, n in sizes.items() if n[0])
    if len(names) < 2:
        return {}
    n = [float(sizes[k][0]) for k in names]
    held = halves.where("half = 0").select("domain", F.explode(F.array_distinct(_forms(words()))).alias("word")).where("word <> ''")
    of = [F.col(f"n{i}") for i in range(len(names))]
    df = held.groupBy("word").agg(*[F.count(F.when(F.col("domain") == k, 1)).cast("double").alias(f"n{i}") for i, k in enumerate(names)])
    every = sum(of[1:], of[0])

    def part(seen: Column, wanted: Column) -> Column:
        return F.when(seen > 0, 2 * seen * F.ln(seen / wanted)).otherwise(0.0)

    ratio = sum((part(c, m * every / sum(n)) + part(m - c, m * (sum(n) - every) / sum(n)) for c, m in zip(of, n)), F.lit(0.0))
    rates = [c / m for c, m in zip(of, n)]
    best = F.greatest(*rates)
    who = F.coalesce(*[F.when(r == best, F.lit(i)) for i, r in enumerate(rates)])
    told = df.where(F.greatest(*of) >= least).select("word", who.alias("who"), F.array(*of).alias("of"), (best / sum(rates[1:], rates[0])).alias("part"), ratio.alias("ratio"))
    rows = told.where((F.get("of", "who") >= least) & (F.col("part") >= share) & (F.col("ratio") >= evidence)).orderBy(F.desc("ratio"), "word").limit(most).collect()
    marks = {k: sorted(r["word"] for r in rows if r["who"] == i) for i, k in enumerate(names)}
    marks = {k: v for k, v in marks.items() if v}
    if not marks:
        return {}
    seen = halves.where("half = 1").withColumn("forms", _forms(words())).groupBy("domain").agg(*[F.sum(_holds("forms", v).cast("int")).alias(f"m{i}") for i, v in enumerate(marks.values())])
    hits = {r["domain"]: [r[f"m{i}"] or 0 for i in range(len(marks))] for r in seen.collect()}
    found = {}
    for i, (k, v) in enumerate(marks.items()):
        rate = {d: (hits.get(d, [0] * len(marks))[i] + 0.5) / (sizes[d][1] + 1) for d in sizes}
        found[k] = v, {d: (math.log(x), math.log(1 - x)) for d, x in rate.items()}
    return found


def posteriors(docs: DataFrame, model: dict[str, tuple[float, list[float]]], buckets: int = 4096, markers: dict | None = None, bulk: float = 1.0) -> DataFrame:
    """Adds ``tokens`` (words) and ``posterior`` (an array in the order of the model's sorted names).

    The evidence of n words is weighed as that of sqrt(n): words of one text are
    not independent, and membership is meant to be soft. A text without words
    has the prior. ``markers`` (of ``fit_markers``) adds the evidence of holding
    or not holding a marking word of each domain; ``bulk`` weighs that of all
    words beside it.
    """
    names = sorted(model)
    parsed = _settled(docs, words=words(F.lower("text")))
    parsed = _settled(parsed, slots=F.transform("words", lambda w: F.pmod(F.xxhash64(w), F.lit(buckets)).cast("int")))
    if markers:
        marks = [x for v, _ in markers.values() for x in v]
        # the few words that mark at all, in either form
        parsed = _settled(parsed, forms=_forms(F.filter("words", lambda w: w.isin(marks) | (_edged(w) & F.btrim(w, F.lit(string.punctuation)).isin(marks)))))
    # only differences between domains count, so the first one's evidence is 0 and needs no pass
    weights = [_array([x - y for x, y in zip(model[k][1], model[names[0]][1])]) for k in names[1:]]
    tokens = F.size("slots")

    def evidence(weight: Column) -> Column:
        return F.aggregate("slots", F.lit(0.0), lambda a, s: a + F.get(weight, s)) / F.sqrt(F.greatest(tokens, F.lit(1)))

    base = [F.lit(model[names[0]][0]), *[F.lit(model[k][0]) + bulk * evidence(w) for k, w in zip(names[1:], weights)]]
    if markers:
        parsed = _settled(parsed, marked=F.array(*[_holds("forms", v) for v, _ in markers.values()]))
        for i, (_, rate) in enumerate(markers.values()):
            base = [b + F.when((tokens > 0) & F.get("marked", F.lit(i)), rate[k][0]).when(tokens > 0, rate[k][1]).otherwise(0.0) for k, b in zip(names, base)]
    scored = _settled(parsed.withColumn("tokens", tokens.cast("bigint")), score=F.array(*base))
    top = _settled(scored, top=F.array_max("score"))
    raised = _settled(top, raised=F.transform("score", lambda x: F.exp(x - F.col("top"))))
    whole = _settled(raised, whole=F.aggregate("raised", F.lit(0.0), lambda a, b: a + b))
    return _settled(whole, posterior=F.transform("raised", lambda x: x / F.col("whole"))).drop("words", "slots", "forms", "marked", "score", "top", "raised", "whole")


def _inverse(m: list[list[float]]) -> list[list[float]]:
    """Inverse of a small symmetric matrix with a positive diagonal, by elimination with pivots."""
    n = len(m)
    rows = [list(map(float, r)) + [float(i == j) for j in range(n)] for i, r in enumerate(m)]
    for c in range(n):
        pivot = max(range(c, n), key=lambda r: abs(rows[r][c]))
        rows[c], rows[pivot] = rows[pivot], rows[c]
        head = rows[c][c]
        rows[c] = [x / head for x in rows[c]]
        for r in range(n):
            if r != c and rows[r][c]:
                f = rows[r][c]
                rows[r] = [x - f * y for x, y in zip(rows[r], rows[c])]
    return [r[n:] for r in rows]


def rate_state(steps: list[tuple[list[float], float]], start: Column) -> Column:
    """``struct(r, q)`` after the steps, each a push per domain and a momentum; rates never fall below 0."""
    if not steps:
        return start
    plan = F.from_json(F.lit(json.dumps([{"g": g, "b": b} for g, b in steps])), "array<struct<g:array<double>,b:double>>")

    def step(state: Column, s: Column) -> Column:
        ahead = state["r"] + s["b"] * (state["r"] - state["q"])
        push = F.aggregate(F.zip_with("posterior", s["g"], lambda p, g: p * g), F.lit(0.0), lambda a, x: a + x)
        return F.struct(F.greatest(F.lit(0.0), ahead - push).alias("r"), state["r"].alias("q"))

    return F.aggregate(plan, start, step)


def natural_state() -> Column:
    return F.struct(F.lit(1.0).alias("r"), F.lit(1.0).alias("q"))


def fit_rates(members: DataFrame, targets: list[float], *, scratch: Scratch, most_steps: int = 100, tolerance: float = TOLERANCE, held: int = 5) -> tuple[list[tuple[list[float], float]], list[float], list[float]]:
    """Steps for ``rate_state``, the natural totals, and the totals reached.

    ``members`` has ``tokens`` and ``posterior``; ``targets`` are tokens wanted of
    each domain. Residuals are measured in the norm of the inverse of the
    domains' co-membership matrix, in which a full step is safe, and one is
    enough if no rate meets 0. Stops when no domain misses by more than
    ``tolerance`` of all tokens, when steps no longer help, or after
    ``most_steps``. Every ``held`` steps the state is written, so that folds stay short.
    """
    k = len(targets)
    p = [F.col("posterior")[i] for i in range(k)]
    first = members.agg(*[F.sum(F.col("tokens") * p[i]) for i in range(k)], *[F.sum(F.col("tokens") * p[i] * p[j]) for i in range(k) for j in range(k)]).first()
    natural = [float(x or 0.0) for x in first[:k]]
    everything = sum(natural)
    if not everything:
        return [], natural, natural
    square = [[float(first[k + i * k + j] or 0.0) + (1e-6 * everything if i == j else 0.0) for j in range(k)] for i in range(k)]
    weigh = _inverse(square)
    steps: list[tuple[list[float], float]] = []
    recent: list[tuple[list[float], float]] = []
    state = members.select("tokens", "posterior", natural_state().alias("state"))
    now, before = natural, natural
    for n in range(most_steps):
        if max(abs(a - t) for a, t in zip(now, targets)) <= tolerance * everything:
            break
        momentum = max(0, n - 1) / (n + 2.0)
        miss = [a + momentum * (a - b) - t for a, b, t in zip(now, before, targets)]
        steps.append(([sum(w * x for w, x in zip(row, miss)) for row in weigh], momentum))
        recent.append(steps[-1])
        moved = state.select("tokens", "posterior", rate_state(recent, F.col("state")).alias("state"))
        if len(recent) == held:
            moved = state = scratch.save(moved, f"rates-{n}")
            scratch.drop(f"rates-{n - held}")
            recent = []
        reached = moved.agg(*[F.sum(F.col("tokens") * p[i] * F.col("state.r")) for i in range(k)]).first()
        before, now = now, [float(x or 0.0) for x in reached]
        if n > 4 and max(abs(a - b) for a, b in zip(now, before)) <= 0.05 * tolerance * everything:
            break
    return steps, natural, now


def mix(docs: DataFrame, labels: DataFrame, weights: dict[str, float] | None = None, *, domain: Column | None = None, scale: dict[str, float] | None = None, whole: tuple[str, ...] = (), buckets: int = 4096, keep_text: bool = True, report: dict | None = None, **options) -> DataFrame:
    """All columns of ``docs`` plus ``mix_tokens``, ``mix_posterior`` (by domain name) and ``mix_rate``.

    ``weights`` are the wanted shares of all tokens by domain (missing: 0);
    their total is the natural one, or the least more at which no domain of
    ``whole`` is aimed at less than its natural tokens.
    ``scale`` gives the targets as multiples of each domain's natural total
    instead (missing: 1). A null text has no tokens and the prior; without
    labels, domains or tokens all rates are 1. ``keep_text`` off leaves the text out. Rows are handed through one by
    one, repeats and null ids included. A document that ``labels`` puts into two
    domains teaches neither, as it says nothing of the difference between them.
    ``report`` takes, by domain, the ``targets``, the ``natural`` totals and the
    totals ``reached``, and whether all lie within the tolerance (``met``);
    targets that no rates can meet, as when two domains share all their
    documents, are come as close to as least squares do, and ``met`` is false.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "mixing")
    named = domain_of_labels() if domain is None else domain
    sample, sizes = _sample(docs, labels, named, SAMPLE, SAMPLE_CHARS)
    if sizes:
        sample = scratch.save(sample, "sample")
        model, markers = _weights(sample, sizes, buckets), fit_markers(sample)
        scratch.drop("sample")
    if not sizes:
        return docs.withColumns({"mix_tokens": F.size(words()).cast("bigint"), "mix_posterior": F.create_map().cast("map<string,double>"), "mix_rate": F.lit(1.0)})
    names = sorted(model)
    spare = {c: f"own_{i}" for i, c in enumerate(docs.columns) if keep_text or c != "text"}
    members = posteriors(docs.select(*[F.col(c).alias(name) for c, name in spare.items()], F.col("text").alias("text")), model, buckets, markers, BULK if markers else 1.0).drop("text")
    if keep_text:
        # texts are scored again for the result, as a copy of them would cost more disk than that costs time
        small = scratch.save(members.select("tokens", "posterior"), "members")
    else:
        members = scratch.save(members, "members")
        small = members.select("tokens", "posterior")
    told = [float(x or 0.0) for x in small.agg(*[F.sum(F.col("tokens") * F.col("posterior")[i]) for i in range(len(names))]).first()]
    if weights is not None:
        share = {k: w / (sum(weights.values()) or 1.0) for k, w in weights.items()}
        total = max([sum(told), *[t / share[k] for k, t in zip(names, told) if k in whole and share.get(k)]])
        targets = [total * share.get(k, 0.0) for k in names]
    else:
        targets = [t * (scale or {}).get(k, 1.0) for k, t in zip(names, told)]
    steps, natural, reached = fit_rates(small, targets, scratch=scratch, **options)
    if report is not None:
        by_name = {k: dict(zip(names, v)) for k, v in (("targets", targets), ("natural", natural), ("reached", reached))}
        report.update(by_name, met=max(abs(a - t) for a, t in zip(reached, targets)) <= options.get("tolerance", TOLERANCE) * max(sum(told), 1.0))
    rated = _settled(members, mix_state=rate_state(steps, natural_state())).select(
        *[F.col(name).alias(c) for c, name in spare.items()],
        F.col("tokens").alias("mix_tokens"),
        F.map_from_arrays(F.array(*[F.lit(k) for k in names]), "posterior").alias("mix_posterior"),
        F.col("mix_state")["r"].alias("mix_rate"),
    )
    return rated


def draw(mixed: DataFrame, key: str = "doc_id") -> DataFrame:
    """Each row as often as its rate says, with ``mix_copy`` counting from 1.

    The whole part of the rate counts fully, the rest with its probability, by a
    hash of the key, so the expected number of copies is the rate, below 1 as
    well as above. Rows that share a key, or have none, share their luck.
    """
    rate = F.col("mix_rate")
    luck = F.shiftrightunsigned(F.xxhash64(F.lit("mixing"), F.col(key)), 11).cast("double") / float(1 << 53)
    times = (F.floor(rate) + (luck < rate - F.floor(rate)).cast("int")).cast("int")
    return _settled(mixed, mix_copy=times).where("mix_copy > 0").withColumn("mix_copy", F.explode(F.sequence(F.lit(1), F.col("mix_copy"))))
