"""Benchmark passages in documents, edits allowed: q-gram lemma, then banded alignment.

Items and texts are lower-cased, their white space collapsed, and compared as
UTF-8 bytes. An item is cut into overlapping pieces, so that a part of it is
found as well. A piece of m bytes with an edit budget of k shares at least
``m + 1 - q - k * q`` q-grams with any text within k edits, all of them on
diagonals within k of each other (q-gram lemma). So shared q-grams are counted
per piece in overlapping bands of diagonals, two budgets wide; bands that reach
the bound are aligned inside the band, and kept if at most k edits are needed.

The items are a stated query set: they go to the executors in blocks of at most
``block_bytes`` each, so memory does not grow with the benchmark.
"""

from __future__ import annotations

from dataclasses import dataclass, fields

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import tidy
from .wordhash import batches

Q = 8


def normal(text: str | None) -> bytes:
    """Lower case, one blank between words, UTF-8."""
    return " ".join(text.lower().split()).encode("utf-8", "replace") if text else b""


def qgrams(data: np.ndarray) -> np.ndarray:
    """Every 8 consecutive bytes as one integer."""
    n = len(data) - Q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    # doubling: 1, 2, 4, 8 bytes
    x = data.astype(np.uint64)
    for k in (1, 2, 4):
        x = x[:-k] | (x[k:] << np.uint64(8 * k))
    return x


@dataclass
class PieceIndex:
    """Pieces of the items and the places of their q-grams."""

    items: np.ndarray
    pieces: list[bytes]
    budget: np.ndarray
    bound: np.ndarray
    grams: np.ndarray
    first: np.ndarray
    piece: np.ndarray
    offset: np.ndarray
    filter: np.ndarray
    short: np.ndarray


_TABLE_BITS = 21


def _slot(grams: np.ndarray) -> np.ndarray:
    return (grams * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - _TABLE_BITS)


def build_index(items: list[tuple[int, str]], piece: int, error: float, least: int) -> PieceIndex:
    owner, pieces, budget, short = [], [], [], []
    for key, text in items:
        b = normal(text)
        if len(b) < Q:
            continue
        starts = [0] if len(b) <= piece else [*range(0, len(b) - piece, piece // 2), len(b) - piece]
        for s in starts:
            p = b[s : s + piece]
            owner.append(key)
            pieces.append(p)
            short.append(len(b) < least)
            budget.append(0 if short[-1] else min(int(error * len(p)), (len(p) - Q) // Q))
    all_grams = [qgrams(np.frombuffer(p, np.uint8)) for p in pieces]
    sizes = np.array([len(g) for g in all_grams], dtype=np.int64)
    grams = np.concatenate(all_grams) if all_grams else np.zeros(0, np.uint64)
    which = np.repeat(np.arange(len(pieces)), sizes)
    offset = np.concatenate([np.arange(n) for n in sizes]) if len(sizes) else np.zeros(0, np.int64)
    order = np.argsort(grams, kind="stable")
    grams, which, offset = grams[order], which[order], offset[order]
    head = np.flatnonzero(np.concatenate([[True], grams[1:] != grams[:-1]])) if len(grams) else np.zeros(0, np.int64)
    table = np.zeros(1 << _TABLE_BITS, dtype=bool)
    table[_slot(grams)] = True
    k = np.array(budget, dtype=np.int64)
    m = np.array([len(p) for p in pieces], dtype=np.int64)
    return PieceIndex(np.array(owner, dtype=np.int64), pieces, k, m + 1 - Q - k * Q, grams[head], np.append(head, len(grams)), which, offset, table, np.array(short, dtype=bool))


def banded_edits(piece: bytes, text: bytes, start: int, half: int, most: int) -> tuple[int, int, int] | None:
    """Fewest edits from ``piece`` to a stretch of ``text`` along the diagonals within ``half`` of ``start``.

    Returns ``(edits, from, to)`` of the stretch, or None above ``most``.
    """
    width = 2 * half + 1
    lo = start - half
    p, t = np.frombuffer(piece, np.uint8), np.frombuffer(text, np.uint8)
    far = np.int64(1 << 20)
    line = np.arange(width)
    # column c of row i is the text place lo + i + c; the stretch may begin anywhere
    cost = np.where((lo + line >= 0) & (lo + line <= len(t)), 0, far)
    origin = lo + line
    for i in range(1, len(p) + 1):
        place = lo + i + line
        inside = (place >= 1) & (place <= len(t))
        same = np.zeros(width, dtype=bool)
        same[inside] = t[place[inside] - 1] == p[i - 1]
        across = np.where(inside, cost + ~same, far)
        down = np.append(cost[1:] + 1, far)
        down = np.where((place >= 0) & (place <= len(t)), down, far)
        new = np.minimum(across, down)
        source = np.where(across <= down, origin, np.append(origin[1:], 0))
        shifted = new - line
        running = np.minimum.accumulate(shifted)
        newest = np.maximum.accumulate(np.where(shifted == running, line, 0))
        cost = running + line
        cost = np.where((place >= 0) & (place <= len(t)), cost, far)
        origin = source[newest]
        if cost.min() > most:
            return None
    c = int(np.argmin(cost))
    return (int(cost[c]), int(origin[c]), int(lo + len(p) + c)) if cost[c] <= most else None


def _words_only(text: bytes, lo: int, hi: int) -> bool:
    """Whether a stretch neither begins nor ends inside a word."""
    inside = (0 < lo and _word_byte(text[lo - 1]) and _word_byte(text[lo]), hi < len(text) and _word_byte(text[hi]) and _word_byte(text[hi - 1]))
    return not any(inside)


def _word_byte(b: int) -> bool:
    return b >= 128 or chr(b).isalnum()


def find_leaks(index: PieceIndex, texts: list[bytes]) -> list[tuple[int, int, int, int, int]]:
    """``(text, item, from, to, edits)`` for each piece found in each text."""
    if not len(index.grams):
        return []
    gap = int(index.budget.max()) + Q + 1
    starts = np.cumsum([0] + [len(t) + gap for t in texts])
    data = np.frombuffer((b"\0" * gap).join(texts) + b"\0" * gap, np.uint8)
    grams = qgrams(data)
    place = np.flatnonzero(index.filter[_slot(grams)])
    if not len(place):
        return []
    # a region within budget holds that many hits inside one piece's length and budget
    need = max(1, int(index.bound.min()))
    if len(place) < need:
        return []
    span = max(map(len, index.pieces)) + 2 * gap
    dense = place[need - 1 :] - place[: len(place) - need + 1] <= span
    step = np.zeros(len(place) + 1, dtype=np.int64)
    step[: len(dense)] += dense
    step[need : need + len(dense)] -= dense
    place = place[np.cumsum(step)[:-1] > 0]
    if not len(place):
        return []
    found = np.minimum(np.searchsorted(index.grams, grams[place]), len(index.grams) - 1)
    real = index.grams[found] == grams[place]
    place, found = place[real], found[real]
    counts = index.first[found + 1] - index.first[found]
    total = int(counts.sum())
    if not total:
        return []
    posting = np.repeat(index.first[found] - np.concatenate([[0], np.cumsum(counts)[:-1]]), counts) + np.arange(total)
    which = index.piece[posting]
    diagonal = np.repeat(place, counts) - index.offset[posting] + (1 << 20)
    step = index.budget[which] + 1
    band = diagonal // step
    key = np.concatenate([(which << 40) | band, (which << 40) | (band - 1)])
    keys, n = np.unique(key, return_counts=True)
    own = keys >> 40
    hot = np.flatnonzero(n >= np.maximum(index.bound[own], 1))
    out = {}
    for h in hot:
        x = int(own[h])
        k = int(index.budget[x])
        first = int(keys[h] & ((1 << 40) - 1)) * (k + 1) - (1 << 20)
        centre = first + k + 1
        i = int(np.searchsorted(starts, max(0, min(centre, len(data) - 1)), side="right")) - 1
        for i in (i, i + 1):
            if i >= len(texts) or starts[i] > first + 2 * (k + 1) + len(index.pieces[x]) or starts[i] + len(texts[i]) < first:
                continue
            base = int(starts[i])
            if (i, x) in out and out[(i, x)][4] == 0:
                continue
            text, p = texts[i], index.pieces[x]
            at, most = text.find(p, max(0, first - base)), first - base + 2 * (k + 1)
            while index.short[x] and 0 <= at <= most and not _words_only(text, at, at + len(p)):
                at = text.find(p, at + 1)
            if 0 <= at <= most:
                out[(i, x)] = (i, int(index.items[x]), at, at + len(p), 0)
                continue
            if index.short[x]:
                continue
            got = banded_edits(p, text, centre - base, 2 * k + 2, k)
            if got and ((i, x) not in out or got[0] < out[(i, x)][4]):
                out[(i, x)] = (i, int(index.items[x]), got[1], got[2], got[0])
    return list(out.values())


def leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", *, piece: int = 96, error: float = 0.08, least: int = 32, block_bytes: int = 4 << 20) -> DataFrame:
    """``(doc_id, item_id, span_from, span_to, edits, n_pieces)``: the documents that hold a benchmark item or a piece of one.

    The span covers all pieces of the item found, in bytes of the normalised
    text; ``edits`` is the fewest of any piece. A quote of at least 1.5 pieces
    (144 bytes by default) of a long item is surely found, within the edit budget.
    Items of fewer than ``least`` bytes are found as they are, without edits, between
    the ends of words; items of fewer than 8 bytes have no q-gram and are not searched. Null or empty texts,
    items and ids match nothing; a repeated document row or item counts once.
    """
    spark = docs.sparkSession
    items = benchmark.select(F.col(item_col).cast("bigint").alias("item_id"), F.col(item_text_col).cast("string").alias("text")).where("item_id is not null and text is not null").distinct()
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-total // block_bytes))
    texts = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id is not null and text is not null")
    found = None
    for k in range(blocks):
        own = items if blocks == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        index = build_index([(r[0], r[1]) for r in own.collect()], piece, error, least)
        # plain values, which an executor without this package can read
        held = spark.sparkContext.broadcast(tuple(getattr(index, f.name) for f in fields(index)))

        def run(parts, held=held):
            index = PieceIndex(*held.value)
            for part in parts:
                ids = part.column(0).to_pylist()
                for at in range(0, len(ids), 256):
                    raw = [normal(x) for x in part.column(1).slice(at, 256).to_pylist()]
                    for lo, hi in batches(raw, 1 << 20):
                        rows = [(ids[at + lo + i], item, a, b, e) for i, item, a, b, e in find_leaks(index, raw[lo:hi])]
                        if rows:
                            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], names=["doc_id", "item_id", "a", "b", "edits"])

        hits = texts.mapInArrow(tidy(run), "doc_id bigint, item_id bigint, a bigint, b bigint, edits bigint")
        found = hits if found is None else found.unionByName(hits)
    return found.groupBy("doc_id", "item_id").agg(F.min("a").alias("span_from"), F.max("b").alias("span_to"), F.min("edits").alias("edits"), F.count("*").alias("n_pieces"))


def clean_documents(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that hold no benchmark passage; rows without an id stay."""
    found = leaks(docs, benchmark, **options).select("doc_id").distinct()
    return docs.join(found, "doc_id", "left_anti").select(docs.columns)
