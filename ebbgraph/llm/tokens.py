"""Token ids of documents: encoding, coded files, and length histograms."""

from __future__ import annotations

import codecs
import gc
import math
import re
import string
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import token_codec
from .scratch import KEPT, Scratch, release, setting, tidy

END_ID = 0
#: Bytes of rows that a worker gets at once; a batch is held by the executor's JVM and by the worker.
BATCH_BYTES = 4 << 20
_GAP = b"\n"
#: Kinds of bytes; all others, also the apostrophe, which begins endings such as "'s", are odd.
_ODD, _LETTER, _DIGIT, _SIGN, _BLANK, _LINE, _EDGE = range(7)
_KINDS = bytes(
    _LETTER if c.isalpha() else _DIGIT if c.isdigit() else _BLANK if c == " " else _LINE if c == "\n" else _SIGN if c in string.punctuation and c != "'" else _ODD
    for c in map(chr, range(128))
) + bytes(128)
_CUT = re.compile(rb"(?<=[^ ])(?= [^ ])")


def default_tokenizer() -> str:
    from ebbgraph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_letters() -> dict[int, str]:
    """The characters by which byte-level vocabularies spell bytes: printable ones as they are, the others from U+0100 on, in order."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    others = [b for b in range(256) if b not in set(plain)]
    return {**{b: chr(b) for b in plain}, **{b: chr(0x100 + k) for k, b in enumerate(others)}}


def quiet(run):
    """``run`` without the collector of cycles, in a worker that hands its memory back at the end."""

    def with_rest(parts):
        gc.disable()
        try:
            yield from run(parts)
        finally:
            gc.enable()
            release()

    return with_rest


def _runs(pool: np.ndarray, begin: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The ``n`` entries of ``pool`` from each ``begin`` on, side by side."""
    ends = np.cumsum(n)
    places = np.repeat(begin - (ends - n), n)
    places += np.arange(len(places))
    return pool[places]


class Encoder:
    """Ids of whole texts, many texts at a time, with a bounded memory of pieces already encoded.

    Texts are cut before each single blank between two other characters. The
    byte-level pattern always starts a new piece there, so the ids of the pieces
    side by side are the ids of the text. A piece of ASCII characters and letters
    below U+0180 only, without apostrophes, and with line ends only between two
    of them, is cut further where letters, digits and signs meet, as the pattern
    does. The distinct pieces of up to ``SEGMENT`` bytes of text are encoded once:
    those cut further straight by the tokenizer's model, many in one call with a
    mark between them that no token holds, the others by the whole tokenizer. Pieces
    are remembered in arrays, with about 60 bytes each; once there are more than
    ``remembered``, only those of the last segment stay. A tokenizer without that
    pattern must set ``whole``; one without such a mark does so by itself.
    """

    SEGMENT = 2 << 20
    #: Pieces handed to the model at once.
    STRIDE = 1000

    def __init__(self, path: str, remembered: int = 300_000, whole: bool = False) -> None:
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = Tokenizer(self.tokenizer.model)
        letters = _byte_letters()
        self.letters = "".join(letters[b] for b in range(256))
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=False)
        inside = set("".join(k for k in vocabulary if len(k) > 1))
        marks = [b for b in (0xC0, 0xC1, *range(0xF5, 0x100)) if letters[b] not in inside]  # bytes that no text holds
        self.whole = whole or not marks or not vocabulary.keys() >= set(self.letters)
        if not self.whole:
            self.mark, self.mark_id = bytes(marks[:1]), vocabulary[letters[marks[0]]]
        #: Pieces, all their ids, where each piece's ids begin, and how many they are; the first piece is empty.
        self.memory = pa.array([b""]), np.zeros(0, np.uint32), np.zeros(1, np.int64), np.zeros(1, np.int64)
        self.most = remembered
        self.added = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]

    def _plain(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        ids = [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        return np.array([i for x in ids for i in x], np.uint32), np.array([len(x) for x in ids], np.int64)

    @staticmethod
    def _cut(data: bytes, firsts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First bytes of the pieces of texts that begin at ``firsts``, and which pieces only the whole tokenizer may take."""
        raw = np.frombuffer(data, np.uint8)
        kind = np.frombuffer(bytearray(data.translate(_KINDS)), np.uint8)
        lead = np.flatnonzero((raw >= 0xC3) & (raw <= 0xC5))
        if len(lead):
            lead = lead[(raw[lead] != 0xC3) | ((raw[lead + 1] != 0x97) & (raw[lead + 1] != 0xB7))]
            kind[lead] = kind[lead + 1] = _LETTER
        before, after = np.empty_like(kind), np.empty_like(kind)
        before[1:], after[:-1] = kind[:-1], kind[1:]
        before[firsts] = after[firsts[1:] - 1] = after[-1] = _EDGE
        blank = kind == _BLANK
        alone = blank & (before != _BLANK) & (after != _BLANK) & (after != _EDGE)
        odd = np.flatnonzero((kind == _ODD) | (blank & ~alone) | ((kind == _LINE) & ((before > _SIGN) | (after > _SIGN))))
        alone[firsts] = True
        at = np.flatnonzero((kind != before) & (before != _BLANK))
        outer = alone[at]
        if not len(odd):
            return at, np.zeros(len(at), bool)
        rough = np.zeros(int(outer.sum()), bool)
        rough[np.searchsorted(at[outer], odd, side="right") - 1] = True
        rough = rough[np.cumsum(outer) - 1]
        kept = outer | ~rough
        return at[kept], rough[kept]

    def _modelled(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids by the model alone, where each piece's ids begin, and how many they are."""
        ids = [np.zeros(0, np.uint32)]
        strides = pa.array(np.append(np.arange(0, len(pieces), self.STRIDE), len(pieces)), pa.int32())
        for joined in pc.binary_join(pa.ListArray.from_arrays(strides, pieces), self.mark).to_pylist():
            ids.append(np.array(self.model.encode_batch_fast([codecs.charmap_decode(joined + self.mark, "strict", self.letters)[0]], add_special_tokens=False)[0].ids, np.uint32))
        pool = np.concatenate(ids)
        ends = np.flatnonzero(pool == self.mark_id)
        if len(ends) != len(pieces):
            raise ValueError("a text is not UTF-8")
        begin = np.concatenate([[0], ends + 1])[:-1]
        return pool, begin, ends - begin

    def _segment(self, data: bytes, firsts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of texts that begin at ``firsts``, none of them empty, and the number of ids of each."""
        at, rough = self._cut(data, firsts)
        offsets = np.append(at, len(data)).astype(np.int32)
        coded = pa.Array.from_buffers(pa.binary(), len(at), [None, pa.py_buffer(offsets), pa.py_buffer(data)]).dictionary_encode()
        which, pieces = coded.indices.to_numpy(), coded.dictionary
        hard = np.empty(len(pieces), bool)
        hard[which] = rough
        known, pool, begins, sizes = self.memory
        # the segment's pieces are mostly far fewer than those known: they make the table to search
        found, place = pc.index_in(known, value_set=pieces), np.full(len(pieces), -1, np.int64)
        place[found.drop_null().to_numpy()] = found.is_valid().to_numpy(zero_copy_only=False).nonzero()[0]
        new = place < 0
        begin, n = begins[place], sizes[place]
        easy = new & ~hard
        more, start, n[easy] = self._modelled(pieces.filter(pa.array(easy)))
        begin[easy] = len(pool) + start
        pool = np.concatenate([pool, more])
        hard &= new
        if hard.any():
            more, n[hard] = self._plain([x.decode() for x in pieces.filter(pa.array(hard)).to_pylist()])
            begin[hard] = len(pool) + np.cumsum(n[hard]) - n[hard]
            pool = np.concatenate([pool, more])
        if len(known) + int(new.sum()) <= self.most and len(pool) <= 8 * self.most:
            self.memory = pa.concat_arrays([known, pieces.filter(pa.array(new))]), pool, np.concatenate([begins, begin[new]]), np.concatenate([sizes, n[new]])
        else:
            self.memory = pieces, _runs(pool, begin, n), np.cumsum(n) - n, n
        n = n[which]
        before = np.cumsum(n) - n
        return _runs(pool, begin[which], n), np.diff(before[np.searchsorted(at, firsts)], append=n.sum())

    def _text(self, data: bytes) -> np.ndarray:
        """Ids of one text of any length."""
        if self.whole or any(x in data for x in self.added):
            return self._plain([data.decode()])[0]
        out, at = [], 0
        while at < len(data):
            cut = _CUT.search(data, at + self.SEGMENT) if len(data) - at > self.SEGMENT else None
            end = cut.start() if cut else len(data)
            out.append(self._segment(data[at:end], np.zeros(1, np.int64))[0])
            at = end
        return np.concatenate(out) if out else np.zeros(0, np.uint32)

    def encode(self, text: str | None) -> list[int]:
        return self._text((text or "").encode()).tolist()

    def encode_column(self, texts: pa.Array):
        """``(first row, ids, numbers of ids)`` of runs of rows that cover ``texts``; a null text has none."""
        if texts.null_count:
            texts = texts.fill_null("")
        texts = texts.cast(pa.string())
        _, offsets, data = texts.buffers()
        if not len(texts) or data is None:
            yield 0, np.zeros(0, np.uint32), np.zeros(len(texts), np.int64)
            return
        ends = np.frombuffer(offsets, np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
        data, row = memoryview(data), 0
        while row < len(texts):
            last = max(row + 1, int(np.searchsorted(ends, ends[row] + self.SEGMENT, side="right")) - 1)
            own = bytes(data[ends[row] : ends[last]])
            size = np.diff(ends[row : last + 1])
            if self.whole or len(own) > self.SEGMENT or any(x in own for x in self.added):
                each = [self._text(bytes(data[a:b])) for a, b in zip(ends[row:last].tolist(), ends[row + 1 : last + 1].tolist())]
                ids, counts = np.concatenate(each), np.array([len(x) for x in each], np.int64)
            else:
                ids, counts = np.zeros(0, np.uint32), np.zeros(last - row, np.int64)
                if own:
                    ids, counts[size > 0] = self._segment(own, (ends[row:last] - ends[row])[size > 0])
            yield row, ids, counts
            row = last


def encoder(path: str) -> Encoder:
    """This worker's encoder; kept on a module of the standard library so that it outlives a task."""
    import builtins

    held = builtins.__dict__.setdefault(KEPT, {})
    if path not in held:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        held[path] = Encoder(path)
    return held[path]


def _files(df: DataFrame, mb: int) -> int:
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(1, min(200_000, math.ceil(min(size, 1 << 60) / (mb << 20))))


def write_token_files(docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, end_id: int = END_ID, file_mb: int = 16) -> None:
    """Writes the ids of every text, each followed by ``end_id``, in ascending order of the document id.

    Files hold ranges of ids, in the order of their names; blocks follow each
    other inside a file and each can be decoded alone. A null text is empty;
    rows with a null id are left out; rows with the same id come in the order of
    their texts' hashes. A long text goes on in the next block.
    """
    name = tokenizer or default_tokenizer()
    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id is not null")
    order = [F.col("doc_id"), F.xxhash64(F.coalesce("text", F.lit("")))]

    def run(parts):
        coder, ending = encoder(name), np.array([end_id], np.uint32)
        ids, docs_in, counts, held = [], [], [], 0

        def block():
            nonlocal ids, docs_in, counts, held
            data = token_codec.encode_block(np.concatenate(ids) if ids else np.zeros(0, np.uint32), np.array(docs_in, np.int64), np.array(counts, np.uint32))
            ids, docs_in, counts, held = [], [], [], 0
            return pa.RecordBatch.from_arrays([pa.array([data], pa.binary())], names=["value"])

        for part in parts:
            keys = part.column(0).to_pylist()
            for row, found, sizes in coder.encode_column(part.column(1)):
                ends = np.cumsum(sizes)
                found = np.insert(found, ends, ending)
                for key, a, b in zip(keys[row : row + len(sizes)], (ends - sizes + np.arange(len(sizes))).tolist(), (ends + np.arange(1, len(sizes) + 1)).tolist()):
                    while a < b:
                        c = min(b, a + token_codec.BLOCK_IDS - held)
                        ids.append(found[a:c])
                        docs_in.append(key)
                        counts.append((c - a) | (1 << 31 if c < b else 0))
                        held += c - a
                        a = c
                        if held == token_codec.BLOCK_IDS:
                            yield block()
        if held:
            yield block()

    dealt = rows.repartitionByRange(_files(docs, file_mb), *order).sortWithinPartitions(*order)
    blocks = dealt.mapInArrow(quiet(run), "value binary")
    with setting(docs.sparkSession, "spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES)):
        blocks.select(F.col("value").cast("string").alias("value")).write.mode("overwrite").option("lineSep", _GAP.decode()).text(path)


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """``(doc_id, start, n_tokens, ids_crc32)`` of every document in the files below ``path``."""

    def run(parts):
        for part in parts:
            for at in range(part.num_rows):
                file = part.column(0)[at].as_py()
                rows, place, seen, crc, number = [], 0, 0, 0, 0
                for ids, doc_ids, counts in token_codec.decode_blocks(part.column(1)[at].as_py(), len(_GAP)):
                    bytes_ = memoryview(ids.astype("<u4").tobytes())
                    used = 0
                    for key, count in zip(doc_ids.tolist(), counts.tolist()):
                        n = count & 0x7FFFFFFF
                        crc = zlib.crc32(bytes_[4 * used : 4 * (used + n)], crc)
                        used += n
                        seen += n
                        if not count >> 31:
                            rows.append((file, number, key, place, seen, crc))
                            place, number = place + seen, number + 1
                            seen = crc = 0
                if rows:
                    kinds = (pa.string(), *[pa.int64()] * 5)
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=["file", "number", "doc_id", "place", "n_tokens", "ids_crc32"])

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select(F.regexp_extract("path", r"part-(\d+)", 1).alias("file"), "content")
    return files.mapInArrow(tidy(run), "file string, number bigint, doc_id bigint, place bigint, n_tokens bigint, ids_crc32 bigint")


def with_starts(read: DataFrame) -> DataFrame:
    """Adds ``start``: the ids of all documents before. The running sum is over one row per file."""
    totals = read.groupBy("file").agg(F.sum("n_tokens").alias("total"))
    before = totals.select("file", (F.sum("total").over(Window.orderBy(F.col("file").cast("bigint")).rowsBetween(Window.unboundedPreceding, -1))).alias("before"))
    return read.join(F.broadcast(before), "file").select("doc_id", (F.col("place") + F.coalesce("before", F.lit(0))).alias("start"), "n_tokens", "ids_crc32")


def token_files(docs: DataFrame, *, name: str = "tokens", **options) -> DataFrame:
    """Writes the ids of ``docs``, reads the files back, and returns what they hold per document."""
    scratch = Scratch(docs.sparkSession, name)
    with scratch.releasing():
        write_token_files(docs, scratch.path("files"), **options)
    told = scratch.save(read_token_files(docs.sparkSession, scratch.path("files")), "told")
    return with_starts(told)


def token_counts(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None) -> DataFrame:
    """``(doc_id, n_tokens)`` of every row by whole texts, without an end id; a null text has none."""
    name = tokenizer or default_tokenizer()

    def run(parts):
        coder = encoder(name)
        for part in parts:
            for row, _, sizes in coder.encode_column(part.column(1)):
                yield pa.RecordBatch.from_arrays([part.column(0).slice(row, len(sizes)), pa.array(sizes, pa.int64())], names=["doc_id", "n_tokens"])

    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(quiet(run), "doc_id bigint, n_tokens bigint")


def length_histogram(counts: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Documents of each exact length, and suffix sums that answer for every context limit.

    ``(n_tokens, docs, docs_above, tokens_above, docs_total, tokens_total,
    tokens_within, tokens_truncated, quantile)``: documents and tokens of
    strictly longer documents; all; tokens of documents up to this length; what
    is left of all tokens when each document is cut to this length; the share
    of documents up to this length. The histogram has a row per distinct length,
    so the suffix sums run over a table that grows with the longest text, not
    with the documents. ``by`` adds grouping columns.
    """
    keys = by or []
    hist = counts.groupBy(*keys, "n_tokens").agg(F.count("*").alias("docs"))
    up = Window.partitionBy(*keys) if keys else Window.partitionBy(F.lit(0))
    above = up.orderBy(F.desc("n_tokens")).rowsBetween(Window.unboundedPreceding, -1)
    mass = F.col("docs") * F.col("n_tokens")
    told = hist.select(
        *keys,
        "n_tokens",
        "docs",
        F.coalesce(F.sum("docs").over(above), F.lit(0)).alias("docs_above"),
        F.coalesce(F.sum(mass).over(above), F.lit(0)).alias("tokens_above"),
        F.sum("docs").over(up).alias("docs_total"),
        F.sum(mass).over(up).alias("tokens_total"),
    )
    within = F.col("tokens_total") - F.col("tokens_above")
    return told.withColumns(
        {
            "tokens_within": within,
            "tokens_truncated": within + F.col("docs_above") * F.col("n_tokens"),
            "quantile": (F.col("docs_total") - F.col("docs_above")) / F.col("docs_total"),
        }
    )


def truncated_total(histogram: DataFrame, limit: int) -> DataFrame:
    """One row ``(tokens)``: all tokens when every document is cut to ``limit``, from any histogram."""
    return histogram.agg(F.coalesce(F.sum(F.col("docs") * F.least(F.col("n_tokens"), F.lit(limit))), F.lit(0)).alias("tokens"))


def length_quantile(histogram: DataFrame, share: float) -> DataFrame:
    """One row ``(n_tokens)``: the smallest length that at least ``share`` of the documents do not exceed."""
    return histogram.where(F.col("quantile") >= share).agg(F.min("n_tokens").alias("n_tokens"))
