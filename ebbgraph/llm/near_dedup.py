"""MinHash near-duplicate classes with odd sketches.

1. Every text becomes its set of word shingles (64-bit hashes). Texts with the
   same word sequence are one class from the start and are represented by the
   smallest id, so exact copies never meet in a bucket.
2. MinHash samples give banded bucket keys; the same samples are folded into a
   parity bitmap (odd sketch), whose XOR population count estimates a high
   similarity from a few words of memory.
3. In each bucket the member that shares most buckets is the hub; hub-member
   pairs are confirmed on whole sets. That needs one row per member.
4. Members of a bucket that still lie in different classes meet in a join whose
   condition holds the size ratio, the sketch estimate and the exact test, so
   only confirmed links between different classes leave it, and adaptive
   execution may split a hot bucket.
5. Classes are connected components of the confirmed links.

With the defaults (32 bands of 6) a pair at the limit of 0.85 is missed with a
probability below 3e-7; at 0.8 choose more bands (``bands=48``: below 1e-6).
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components, join_skewed
from .scratch import Scratch, tidy
from .wordhash import batches, gram_hashes, mix, utf8, word_hashes

SKETCH_LONGS = 8


def shingle_set(words: np.ndarray, size: int) -> np.ndarray:
    """Distinct hashes of the ``size``-word shingles; a shorter text is one shingle."""
    if not len(words):
        return words
    if len(words) < size:
        return gram_hashes(words, len(words), seed=3)
    return np.unique(gram_hashes(words, size))


def _multipliers(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    return (rng.integers(1 << 63, size=n, dtype=np.uint64) * 2 + 1).astype(np.uint64), rng.integers(1 << 63, size=n, dtype=np.uint64)


def minhashes(grams: np.ndarray, times: np.ndarray, plus: np.ndarray) -> np.ndarray:
    """The smallest value of each permutation over ``grams``."""
    least = np.full(len(times), np.iinfo(np.uint64).max, dtype=np.uint64)
    for at in range(0, len(grams), 2048):
        x = grams[None, at : at + 2048] * times[:, None]
        x += plus[:, None]
        x ^= x >> np.uint64(32)
        np.minimum(least, x.min(axis=1), out=least)
    return least


def odd_sketch(samples: np.ndarray, longs: int = SKETCH_LONGS) -> np.ndarray:
    """Parity bitmap of the samples: each flips the bit that it hashes to."""
    at = mix(samples + np.arange(len(samples), dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) % np.uint64(64 * longs)
    odd = np.bincount(at.astype(np.int64), minlength=64 * longs) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view(np.int64)


def sketch_similarity(differing_bits, samples: int, longs: int = SKETCH_LONGS):
    """Column: similarity estimated from the population count of the XOR."""
    n = 64 * longs
    return 1 + F.log(F.greatest(F.lit(1e-6), 1 - 2 * differing_bits / n)) * (n / (4 * samples))


def _sketcher(size: int, bands: int, rows: int, longs: int, lower: bool):
    def run(parts):
        times, plus = _multipliers(bands * rows, 1234)
        salt = np.arange(bands, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95)
        weights, _ = _multipliers(rows, 99)
        for part in parts:
            texts = utf8(part.column(1))
            for lo, hi in batches(texts):
                own = [t.lower() if lower else t for t in texts[lo:hi]]
                words, first = word_hashes(own)
                keys, sizes, keyed, sketches = [], [], [], []
                for i in range(len(own)):
                    w = words[first[i] : first[i + 1]]
                    grams = shingle_set(w, size)
                    sizes.append(len(grams))
                    keys.append(xxhash.xxh3_128_digest(w.tobytes()))
                    if not len(grams):
                        keyed.append(None)
                        sketches.append(None)
                        continue
                    mins = minhashes(grams, times, plus)
                    b = mix((mins.reshape(bands, rows) * weights).sum(axis=1, dtype=np.uint64) + salt)
                    keyed.append(b.view(np.int64))
                    sketches.append(odd_sketch(mins, longs))
                yield pa.RecordBatch.from_arrays(
                    [part.column(0).slice(lo, hi - lo), pa.array(keys, pa.binary()), pa.array(sizes, pa.int64()), pa.array(keyed, pa.list_(pa.int64())), pa.array(sketches, pa.list_(pa.int64()))],
                    names=["doc_id", "same", "n_shingles", "bands", "sketch"],
                )

    return run


def _setter(size: int, lower: bool):
    """Rows ``(node, text, same)``: the shingle sets of the texts that are the node's own (null: any text is)."""

    def run(parts):
        for part in parts:
            texts, nodes, wanted = utf8(part.column(1)), part.column(0).to_pylist(), part.column(2).to_pylist()
            for lo, hi in batches(texts):
                own = [t.lower() if lower else t for t in texts[lo:hi]]
                words, first = word_hashes(own)
                whole = [words[first[i] : first[i + 1]] for i in range(len(own))]
                mine = [i for i, w in enumerate(whole) if wanted[lo + i] is None or xxhash.xxh3_128_digest(w.tobytes()) == wanted[lo + i]]
                yield pa.RecordBatch.from_arrays([pa.array([nodes[lo + i] for i in mine], pa.int64()), pa.array([shingle_set(whole[i], size).view(np.int64) for i in mine], pa.list_(pa.int64()))], names=["id", "grams"])

    return run


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, shingle: int = 5, percent: int = 80, bands: int = 48, rows: int = 6, lower: bool = True, slack: float = 0.16) -> DataFrame:
    """Near-duplicate classes: ``(doc_id, n_shingles, component_id, kept)``.

    Two texts are linked if 100 * intersection >= ``percent`` * union of their
    shingle sets. ``component_id`` is the smallest id of the class and ``kept``
    marks it. Null or wordless texts have an empty set and link with nothing; a
    text shorter than a shingle is one shingle. Rows with a null id are left
    out. A row that repeats an id is returned as well: an id with several texts
    is one document, linked with whatever any of its texts is linked with. Other
    columns are ignored, whatever their names. ``slack`` is how far
    below the limit a sketch estimate may fall before a pair is dropped (six
    standard deviations at 192 samples).
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "near-dedup")
    texts = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id is not null")
    samples = bands * rows
    told = scratch.save(
        texts.mapInArrow(tidy(_sketcher(shingle, bands, rows, SKETCH_LONGS, lower)), "doc_id bigint, same binary, n_shingles bigint, bands array<bigint>, sketch array<bigint>"),
        "told",
    )
    n_rows = told.count()
    filled = told.where("n_shingles > 0")
    # one node for each word sequence, named by the smallest id that has it
    first = scratch.save(filled.groupBy("same").agg(F.min("doc_id").alias("rep"), F.count("*").alias("n")).withColumn("node", F.col("rep")), "first")
    repeated = scratch.save(told.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id"), "repeated")
    doubled = not repeated.isEmpty()
    if doubled:
        # an id that names several sequences: all but one get a name from their hash
        clear = first.groupBy("rep").agg(F.min("same").alias("keeps"))
        first = scratch.save(first.join(clear, "rep").select("same", "rep", "n", F.when(F.col("same") == F.col("keeps"), F.col("rep")).otherwise(F.xxhash64("same")).alias("node")), "nodes")
    members = scratch.save(
        join_skewed(filled.select("doc_id", "same", "n_shingles"), first.select("same", "node", "n"), "same", n_rows)
        .select("doc_id", "n_shingles", "node")
        .unionByName(told.where("n_shingles = 0").select("doc_id", "n_shingles", F.lit(None).cast("bigint").alias("node"))),
        "members",
    )
    # the rows that stand for a node; their bands and sketches are not written a second time
    if doubled:
        named = first.select("same", F.col("rep").alias("doc_id"), F.col("node").alias("id"))
        reps = filled.join(named, ["doc_id", "same"]).dropDuplicates(["id"])
    else:
        reps = filled.join(first.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi").withColumn("id", F.col("doc_id"))
    keyed = reps.select("id", F.explode("bands").alias("bucket"))
    full = keyed.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1")
    met = scratch.save(keyed.join(full, "bucket"), "met")
    shared = scratch.save(met.groupBy("id").agg(F.sum("n").alias("weight")), "shared")
    light = shared.join(reps.select("id", "n_shingles", "sketch"), "id")
    if doubled:
        wanted = scratch.save(reps.select("id", "doc_id", "same").join(shared.select("id"), "id", "left_semi"), "wanted")
        chosen = texts.join(wanted, "doc_id").select("id", "text", "same")
    else:
        chosen = texts.join(shared.select(F.col("id").alias("doc_id")), "doc_id", "left_semi").select(F.col("doc_id").alias("id"), "text", F.lit(None).cast("binary").alias("same"))
    sets = chosen.mapInArrow(tidy(_setter(shingle, lower)), "id bigint, grams array<bigint>")
    sets = scratch.save(sets.dropDuplicates(["id"]) if doubled else sets, "sets")
    seats = scratch.save(met.select("bucket", "id").join(light, "id"), "seats")
    scratch.drop("met", "told", "first", "nodes", "wanted")

    def alike(a, b):
        common = F.size(F.array_intersect(a, b))
        return F.lit(100) * common >= F.lit(percent) * (F.size(a) + F.size(b) - common)

    def close(x, y):
        """What must hold for a link: the ratio of sizes exactly, the sketch with slack."""
        n, m = F.col(f"{x}.n_shingles"), F.col(f"{y}.n_shingles")
        differ = sum(F.bit_count(F.col(f"{x}.sketch")[k].bitwiseXOR(F.col(f"{y}.sketch")[k])) for k in range(SKETCH_LONGS))
        return (F.lit(100) * F.least(n, m) >= F.lit(percent) * F.greatest(n, m)) & (sketch_similarity(differ, samples) >= percent / 100 - slack)

    hubs = seats.groupBy("bucket").agg(F.max(F.struct("weight", F.negative("id").alias("nid"), "n_shingles", "sketch")).alias("h")).select("bucket", F.negative("h.nid").alias("hub"), F.col("h.n_shingles").alias("n_shingles"), F.col("h.sketch").alias("sketch"))
    stars = seats.alias("s").join(hubs.alias("h"), (F.col("s.bucket") == F.col("h.bucket")) & (F.col("s.id") != F.col("h.hub")) & close("s", "h")).select(F.col("hub").alias("a"), F.col("s.id").alias("b")).distinct()
    tied = scratch.save(
        stars.join(sets.select(F.col("id").alias("b"), F.col("grams").alias("gb")), "b").join(sets.select(F.col("id").alias("a"), F.col("grams").alias("ga")), "a").where(alike(F.col("ga"), F.col("gb"))).select("a", "b"),
        "tied",
    )
    if doubled:
        own = members.where("node is not null").join(repeated, "doc_id", "left_semi").select("doc_id", "node").distinct()
        least = own.groupBy("doc_id").agg(F.min("node").alias("a"))
        tied = scratch.save(tied.union(own.join(least, "doc_id").select("a", F.col("node").alias("b"))), "tied-by-id")
    part = components(tied, scratch, "part")
    classed = seats.join(part, "id", "left").select("bucket", "id", "n_shingles", "sketch", F.coalesce("component", "id").alias("c")).join(hubs.select("bucket", "hub"), "bucket")
    rest = classed.where("id <> hub")
    open_ = rest.groupBy("bucket").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo < hi").select("bucket")
    loose = scratch.save(rest.join(open_, "bucket").select("bucket", "id", "n_shingles", "sketch", "c").join(sets, "id"), "loose")
    pair = (F.col("x.bucket") == F.col("y.bucket")) & (F.col("x.c") < F.col("y.c")) & close("x", "y") & alike(F.col("x.grams"), F.col("y.grams"))
    across = loose.alias("x").join(loose.alias("y"), pair).select(F.col("x.c").alias("a"), F.col("y.c").alias("b")).distinct()
    labels = components(across, scratch, "merge")
    final = part.withColumnRenamed("component", "c").join(labels.select(F.col("id").alias("c"), "component"), "c", "outer")
    # nodes tied by a star, then nodes that only the second step links (their class is their own name)
    label = final.select(F.coalesce("id", "c").alias("node"), F.coalesce("component", "c").alias("class"))
    placed = members.join(label, "node", "left").select("doc_id", "n_shingles", F.coalesce("class", "node").alias("class"))
    if doubled:
        # names of nodes are no longer ids: a class is named by its smallest id, which rows without words share with their id
        smallest = placed.where("class is not null").groupBy("class").agg(F.min("doc_id").alias("least"))
        by_class = placed.join(smallest, "class", "left").select("doc_id", "n_shingles", "least")
        of_id = by_class.groupBy("doc_id").agg(F.min("least").alias("component_id"), F.count("*").alias("n"))
        out = join_skewed(by_class, of_id, "doc_id", n_rows).select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))
    else:
        out = placed.select("doc_id", "n_shingles", F.coalesce("class", "doc_id").alias("component_id"))
    out = scratch.save(out.select("*", (F.col("doc_id") == F.col("component_id")).alias("kept")), "classes")
    scratch.drop("members", "shared", "sets", "seats", "tied", "tied-by-id", "loose", "repeated")
    scratch.drop_like("part-", "merge-")
    return out


def miss_probability(similarity: float, bands: int, rows: int) -> float:
    """Chance that a pair of that similarity shares no bucket."""
    return math.pow(1 - math.pow(similarity, rows), bands)
