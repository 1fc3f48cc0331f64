"""Exact repeats of word windows, found through fixed-block anchors.

A window of ``window`` words always holds one whole block of
``(window + 1) // 2`` words that starts at a multiple of that length. So:

1. Index: the non-overlapping blocks of every document, with the smallest
   document that owns each. Probe: every rolling block of every document.
   Both travel packed, one row per batch of documents and hash range, with
   32-bit fingerprints under the bucket's leading bits. Within a hash range the
   index rows come first and are folded to one entry per fingerprint; probes
   then stream past it. A block that half of all documents hold therefore costs
   one index entry, and no task keeps a group of occurrences.
2. Extension: around each hit the whole windows are hashed (64 bits) and meet
   in the same way; the smallest owner of a window is folded first, and every
   larger document learns the positions at which its windows repeat. Windows
   that follow each other merge into maximal repeats.
3. The words under a repeat are removed from the later documents.

A false hit in step 1 only costs a window in step 2. A 64-bit collision in step
2 has odds of n^2 / 2^65 for n candidate windows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch
from .wordhash import batches, gram_hashes, utf8, word_hashes

_PACKED = "bucket int, kind int, docs binary, counts binary, marks binary, at binary"
_FIELDS = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("docs", pa.binary()), ("counts", pa.binary()), ("marks", pa.binary()), ("at", pa.binary())])


def _pack(bucket: np.ndarray, kind: int, owner: np.ndarray, ids: np.ndarray, marks: np.ndarray, at: np.ndarray | None):
    """Rows of one batch: entries by bucket, and inside it by document."""
    order = np.argsort(bucket, kind="stable")
    present, heads = np.unique(bucket[order], return_index=True)
    rows = []
    for b, lo, hi in zip(present, heads, [*heads[1:], len(order)]):
        own = order[lo:hi]
        who, counts = np.unique(owner[own], return_counts=True)
        rows.append((int(b), kind, ids[who].tobytes(), counts.astype(np.uint32).tobytes(), marks[own].tobytes(), at[own].tobytes() if at is not None else b""))
    return rows


def _batch(rows: list[tuple]):
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _FIELDS)], schema=_FIELDS)


def _layout(first: np.ndarray, n: int, span: int):
    """Per word: its document and place; whether ``span`` words from it stay inside the document."""
    sizes = np.diff(first)
    owner = np.repeat(np.arange(len(sizes)), sizes)
    place = np.arange(n) - first[owner]
    return owner, place, place + span <= sizes[owner]


def _read_texts(part, id_at=0, text_at=1):
    texts = utf8(part.column(text_at))
    ids = part.column(id_at).to_numpy(zero_copy_only=False).astype(np.int64)
    for lo, hi in batches(texts):
        words, first = word_hashes(texts[lo:hi])
        yield lo, hi, ids[lo:hi], texts[lo:hi], words, first


def _anchors(window: int, block: int, bits: int):
    """Step 1, map side."""

    def run(parts):
        for part in parts:
            for _, _, ids, _, words, first in _read_texts(part):
                sizes = np.diff(first)
                owner, place, inside = _layout(first, len(words), block)
                keep = np.flatnonzero(inside & (sizes[owner] >= window)) if len(words) else np.zeros(0, np.int64)
                if not len(keep):
                    continue
                h = gram_hashes(words, block)[keep]
                bucket = (h >> np.uint64(64 - bits)).astype(np.int32)
                mark = (h >> np.uint64(32 - bits)).astype(np.uint32)
                block_at = np.flatnonzero(place[keep] % block == 0)
                rows = _pack(bucket[block_at], 0, owner[keep[block_at]], ids, mark[block_at], None)
                rows += _pack(bucket, 1, owner[keep], ids, mark, None)
                yield _batch(rows)

    return run


class _Least:
    """The smallest document of each mark, folded from packed rows."""

    def __init__(self, dtype) -> None:
        self.marks, self.docs = np.zeros(0, dtype), np.zeros(0, np.int64)
        self.held: list[tuple[np.ndarray, np.ndarray]] = []
        self.size = 0

    def add(self, marks: np.ndarray, docs: np.ndarray) -> None:
        self.held.append((marks, docs))
        self.size += len(marks)
        if self.size > 1 << 20:
            self.fold()

    def fold(self) -> None:
        if not self.held:
            return
        marks = np.concatenate([self.marks, *(m for m, _ in self.held)])
        docs = np.concatenate([self.docs, *(d for _, d in self.held)])
        order = np.lexsort((docs, marks))
        marks, docs = marks[order], docs[order]
        head = np.ones(len(marks), dtype=bool)
        head[1:] = marks[1:] != marks[:-1]
        self.marks, self.docs = marks[head], docs[head]
        self.held, self.size = [], 0

    def find(self, marks: np.ndarray) -> np.ndarray:
        """Index of each mark, or -1."""
        if not len(self.marks):
            return np.full(len(marks), -1)
        at = np.minimum(np.searchsorted(self.marks, marks), len(self.marks) - 1)
        return np.where(self.marks[at] == marks, at, -1)


def _split(docs: np.ndarray, which: np.ndarray, values: np.ndarray):
    """``values`` of the entries ``which``, as one binary per document (entries come by document)."""
    own = docs[which]
    edges = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]])) if len(own) else np.zeros(0, np.int64)
    picked = values[which]
    return own[edges], [x.tobytes() for x in np.split(picked, edges[1:])] if len(own) else []


def _meet(dtype, owners_too: bool):
    """Reduce side of both steps: rows come by bucket, kind 0 first.

    Answers each document with the marks (step 1) or positions (step 2) that a
    smaller document has too; in step 1 the smallest owner of a mark that was
    hit is told as well.
    """

    def run(parts):
        bucket, least, hit = None, None, None

        def owners():
            if owners_too and least is not None and hit is not None and hit.any():
                which = np.flatnonzero(hit)
                which = which[np.argsort(least.docs[which], kind="stable")]
                yield from answer(least.docs, which, least.marks.astype(np.uint64) | (np.uint64(bucket) << np.uint64(32)))

        def answer(docs, which, values):
            ids, blobs = _split(docs, which, values)
            for at in range(0, len(ids), 5000):
                yield pa.RecordBatch.from_arrays([pa.array(ids[at : at + 5000], pa.int64()), pa.array(blobs[at : at + 5000], pa.binary())], names=["doc_id", "found"])

        for part in parts:
            for b, kind, docs, counts, marks, at in zip(*(part.column(k).to_pylist() for k in range(6))):
                if b != bucket:
                    yield from owners()
                    bucket, least, hit = b, _Least(dtype), None
                docs = np.repeat(np.frombuffer(docs, np.int64), np.frombuffer(counts, np.uint32))
                marks = np.frombuffer(marks, dtype)
                if kind == 0:
                    least.add(marks, docs)
                    continue
                if hit is None:
                    least.fold()
                    hit = np.zeros(len(least.marks), dtype=bool)
                found = least.find(marks)
                later = np.flatnonzero(found >= 0)
                later = later[least.docs[found[later]] < docs[later]]
                hit[found[later]] = True
                if len(later):
                    values = marks.astype(np.uint64) | (np.uint64(b) << np.uint64(32)) if owners_too else np.frombuffer(at, np.uint32)
                    yield from answer(docs, later, values)
        yield from owners()

    return run


def _extend(window: int, block: int, bits: int):
    """Step 2, map side: whole windows around the hits of step 1."""

    def run(parts):
        for part in parts:
            found = [np.unique(np.frombuffer(b"".join(x), np.uint64)) for x in part.column(2).to_pylist()]
            for lo, _, ids, _, words, first in _read_texts(part):
                h = gram_hashes(words, block) >> np.uint64(32 - bits)
                whole = gram_hashes(words, window)
                owners, marks, ats = [], [], []
                for i in range(len(ids)):
                    a, n = first[i], first[i + 1] - first[i]
                    if n < window:
                        continue
                    hits = np.isin(h[a : a + n - block + 1], found[lo + i])
                    total = np.concatenate([[0], np.cumsum(hits)])
                    at = np.flatnonzero(total[window - block + 1 :] > total[: n - window + 1])
                    owners.append(np.full(len(at), i))
                    marks.append(whole[a + at])
                    ats.append(at.astype(np.uint32))
                if not owners or not sum(map(len, owners)):
                    continue
                owner, mark, at = np.concatenate(owners), np.concatenate(marks), np.concatenate(ats)
                bucket = (mark >> np.uint64(64 - bits)).astype(np.int32)
                order = np.lexsort((ids[owner], mark))
                head = np.ones(len(mark), dtype=bool)
                head[1:] = mark[order][1:] != mark[order][:-1]
                least = np.sort(order[head])
                rows = _pack(bucket[least], 0, owner[least], ids, mark[least], None)
                rows += _pack(bucket, 1, owner, ids, mark, at)
                yield _batch(rows)

    return run


def _remove(window: int, keep_text: bool):
    def run(parts):
        for part in parts:
            texts = utf8(part.column(1))
            founds = part.column(2).to_pylist()
            sizes, removed, digests, kept_texts, spans = [], [], [], [], []
            for text, found in zip(texts, founds):
                words = text.split()
                sizes.append(len(words))
                own = []
                if found:
                    at = np.unique(np.frombuffer(b"".join(found), np.uint32).astype(np.int64))
                    step = np.zeros(len(words) + 1, dtype=np.int64)
                    np.add.at(step, at, 1)
                    np.add.at(step, at + window, -1)
                    covered = np.cumsum(step)[:-1] > 0
                    edges = np.flatnonzero(np.diff(np.concatenate([[False], covered, [False]]).astype(np.int8)))
                    own = edges.reshape(-1, 2).tolist()
                    words = [w for w, c in zip(words, covered.tolist()) if not c]
                removed.append(sizes[-1] - len(words))
                left = b" ".join(words)
                digests.append(hashlib.sha256(left).hexdigest())
                spans.append(own)
                kept_texts.append(left.decode("utf-8", "replace") if keep_text else None)
            yield pa.RecordBatch.from_arrays(
                [part.column(0), pa.array(sizes, pa.int64()), pa.array(removed, pa.int64()), pa.array(digests), pa.array(spans, pa.list_(pa.list_(pa.int64()))), pa.array(kept_texts, pa.string())],
                names=["doc_id", "n_words", "n_removed", "kept_sha256", "repeats", "kept_text"],
            )

    return run


def _bits(df: DataFrame, bucket_mb: int) -> int:
    """Leading hash bits that name a bucket: from the size that the source states.

    Up to 30 bits, which at 64 MB a bucket is beyond 10^16 bytes of text. The
    number never decides what is found, only how finely it is dealt.
    """
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    want = min(size, 1 << 60) * 1.6 / (bucket_mb << 20)
    return int(np.clip(np.ceil(np.log2(max(want, 1))), 3, 30))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, window: int = 13, bucket_mb: int = 64, keep_text: bool = True) -> DataFrame:
    """Removes every word under a ``window``-word sequence that a smaller id also has.

    Returns ``(doc_id, n_words, n_removed, kept_sha256, repeats, kept_text)``;
    ``repeats`` lists the maximal removed word ranges ``[from, to)``. Null or
    empty texts have no words; rows with a null id are left out; rows that
    share an id hold their windows together and never remove each other's
    words. Other columns are ignored.
    """
    block = (window + 1) // 2
    scratch = Scratch(docs.sparkSession, "repeats")
    texts = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id is not null")
    bits = _bits(docs, bucket_mb)

    def meet(packed: DataFrame, dtype, owners_too: bool, name: str) -> DataFrame:
        dealt = packed.repartition(F.col("bucket")).sortWithinPartitions("bucket", "kind")
        return scratch.save(dealt.mapInArrow(_meet(dtype, owners_too), "doc_id bigint, found binary"), name)

    hits = meet(texts.mapInArrow(_anchors(window, block, bits), _PACKED), np.uint32, True, "hits")
    by_doc = hits.groupBy("doc_id").agg(F.collect_list("found").alias("found"))
    near = texts.join(by_doc, "doc_id")
    repeats = meet(near.mapInArrow(_extend(window, block, bits), _PACKED), np.uint64, False, "repeats")
    scratch.drop("hits")
    places = repeats.groupBy("doc_id").agg(F.collect_list("found").alias("found"))
    kept = texts.join(places, "doc_id", "left").mapInArrow(_remove(window, keep_text), "doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string, repeats array<array<bigint>>, kept_text string")
    if keep_text:
        return kept
    out = scratch.save(kept.drop("kept_text"), "kept")
    scratch.drop("repeats")
    return out
