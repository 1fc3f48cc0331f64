"""Adaptive context-mixing coder for token ids, in independent blocks.

A block's ids are cut into lanes of consecutive ids; all lanes advance together,
one id each per step, so every operation works on an array of lanes. They share
one model, which starts empty in each block and is updated in the same way by
coder and decoder:

* order 2: the id that followed the last two ids, with a confidence;
* order 1: the id that followed the last id, with a confidence;
* order 0: frequencies of the ids so far.

The probability of an id mixes the three: weights for "as order 2 says", "as
order 1 says" and "by order 0" are learned for every pair of confidences and
for whether the two predictions agree. Predictions are learned after each step,
weights and frequencies at steps that lie ever further apart.

The mixture drives asymmetric numeral systems, a 64-bit state for each lane. The
model runs forward and leaves an interval for each id; the states then run from
the last step to the first, and each id moves at most one word of 32 bits from a
state to the words that all lanes share. The decoder gets them in its order.

Block: ``HEAD`` (magic, ids, documents, table bytes, payload bytes, CRC-32 of
the rest of the block), document table, payload. The table has the document ids
(int64) and their numbers of ids in this block (uint32). The payload has the
vocabulary size, the number of lanes, the lanes' states (uint64) and the words.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np

MAGIC = b"TKB3"
HEAD = "<4sIIIII"
HEAD_SIZE = struct.calcsize(HEAD)
BLOCK_IDS = 1 << 20
LANES = 8192
_BITS2 = 18
#: The steps between two renewals, at most; they begin with one.
_RENEW = 16
_GAIN = 24
#: Bits of a position in the mixture: 19 (more for vocabularies above 2^17) for the ids by order 0, the others for its three parts.
_BITS = 32
_SPREAD2, _SPREAD1, _KEPT2 = np.uint32(0x9E3779B1), np.uint32(0x85EBCA6B), np.uint32(32 - _BITS2)
_U = np.uint64
_WORD, _LEAST = _U(32), _U(1 << 32)
_LOW = _LEAST - _U(1)


class _Model:
    """Shared, adaptive state of one block. A table entry is ``4 * id + confidence``; a kind is ``32 * outcome + context``."""

    def __init__(self, vocabulary: int) -> None:
        self.vocabulary = vocabulary
        self.bits0 = max(19, vocabulary.bit_length() + 2)
        self.parts = _BITS - self.bits0
        self.after2 = np.zeros(1 << _BITS2, np.int32)
        self.after1 = np.zeros(vocabulary, np.int32)
        self.weights = np.tile(np.array([[2], [1], [4]], np.int64), 32)
        self.seen = np.ones(vocabulary, np.int64)
        self.below = np.zeros(vocabulary + 1, np.int64)
        self.every = np.arange(vocabulary + 1)
        self.ids, self.none = np.arange(vocabulary, dtype=np.int32), np.int32(vocabulary)
        #: Since the last renewal: the kinds, and the ids by order 0; ``vocabulary`` stands for an id that a prediction hit.
        self.kinds: list[np.ndarray] = []
        self.fresh: list[np.ndarray] = []
        self.step, self.next = 0, 1
        self.renew()

    def renew(self) -> None:
        """Order 0: the counts so far, scaled to ``bits0`` bits with room for every id; the id of every place once a decoder asks. Parts of the mixture."""
        if self.kinds:
            self.weights += 2 * np.bincount(np.concatenate(self.kinds), minlength=96).reshape(3, 32)
            large = self.weights.sum(axis=0) > 16384
            self.weights[:, large] = (self.weights[:, large] >> 1) + 1
            self.seen += _GAIN * np.bincount(np.concatenate(self.fresh), minlength=self.vocabulary + 1)[:-1]
            self.kinds, self.fresh = [], []
        np.cumsum(self.seen, out=self.below[1:])
        self.low0 = self.below * ((1 << self.bits0) - self.vocabulary) // int(self.below[-1]) + self.every
        self.size0 = np.diff(self.low0)
        self.id0 = None
        w = self.weights
        whole = w.sum(axis=0)
        least = max(1, 1 << self.parts >> 10)
        room = (1 << self.parts) - 3 * least
        one = np.maximum(w[0] * room // whole, least)
        two = np.maximum(w[1] * room // whole, least)
        self.cut1, self.cut2 = one, one + two
        # two numbers in one entry: start and size of an id within its part, start of a part and size of a place in it
        self.inner = np.append(self.low0[:-1] << 32 | self.size0, 1 << self.bits0).view(_U)
        begin, unit = np.concatenate([0 * one, one, one + two]), np.concatenate([one, two, (1 << self.parts) - one - two])
        self.outer = (begin << self.bits0).astype(_U) << _WORD | unit.astype(_U)

    def at_places(self, places: np.ndarray) -> np.ndarray:
        """Ids by order 0."""
        if self.id0 is None:
            self.id0 = np.repeat(self.ids, self.size0)
        return self.id0[places]

    def predict(self, last2: np.ndarray, last1: np.ndarray) -> None:
        """Looks both predictions up."""
        self.at2 = ((last2.view(np.uint32) * _SPREAD2 + last1.view(np.uint32) * _SPREAD1) >> _KEPT2).astype(np.intp)
        self.at1 = last1.astype(np.intp)
        self.e2, self.e1 = self.after2.take(self.at2), self.after1.take(self.at1)
        self.guess2, self.guess1 = self.e2 >> 2, self.e1 >> 2
        self.sure2, self.sure1 = self.e2 & 3, self.e1 & 3
        self.context = (self.sure2 << 3) + (self.sure1 << 1) + (self.guess2 == self.guess1)

    def learn(self, ids: np.ndarray, hit2: np.ndarray, kinds: np.ndarray, fresh: np.ndarray) -> None:
        """Takes a step into both predictions, and into weights and counts where they are due."""
        for table, at, e, sure, hit in ((self.after2, self.at2, self.e2, self.sure2, hit2), (self.after1, self.at1, self.e1, self.sure1, ids == self.guess1)):
            entry = ids << 2
            right = hit.nonzero()[0]
            old = e[right]
            entry[right] = np.minimum(old + 1, old | 3)
            kept = ((sure > 1) > hit).nonzero()[0]
            entry[kept] = e[kept] & -4 | 1
            table[at] = entry
        self.kinds.append(kinds)
        self.fresh.append(fresh)
        self.step += 1
        if self.step == self.next:
            self.next += min(_RENEW, max(1, self.step // 2))
            self.renew()


def _lanes(n: int) -> tuple[np.ndarray, int, int]:
    """First places of the lanes, the number of steps, and how many lanes take part in the last one."""
    lanes = int(np.clip(n // 128, 1, LANES))
    sizes = np.full(lanes, n // lanes, np.int64)
    sizes[: n % lanes] += 1
    return np.concatenate([[0], np.cumsum(sizes)[:-1]]), int(sizes[0]), n % lanes or lanes


def encode_ids(ids: np.ndarray) -> bytes:
    """The payload of one block."""
    n = len(ids)
    if not n:
        return struct.pack("<II", 0, 0)
    vocabulary = int(ids.max()) + 1
    if vocabulary > 1 << 20:
        raise ValueError("ids must be below 2^20")
    first, steps, last = _lanes(n)
    lanes = len(first)
    ids = ids.astype(np.int32)
    model = _Model(vocabulary)
    starts, sizes = np.empty(n, np.uint32), np.empty(n, np.uint32)
    last1 = last2 = np.zeros(lanes, np.int32)
    for t in range(steps):
        live = last if t == steps - 1 else lanes
        x = ids[first[:live] + t]
        model.predict(last2[:live], last1[:live])
        hit2, hit1 = x == model.guess2, x == model.guess1
        late = ~(hit2 | hit1)
        kinds = model.context + (((~hit2).view(np.int8) + late.view(np.int8)) << 5)
        fresh = np.where(late, x, model.none)
        inner, outer = model.inner.take(fresh), model.outer.take(kinds)
        unit, own = outer & _LOW, slice(t * lanes, t * lanes + live)
        starts[own] = (outer >> _WORD) + unit * (inner >> _WORD)
        sizes[own] = unit * (inner & _LOW)
        model.learn(x, hit2, kinds, fresh)
        last2, last1 = last1, x
    state, words, whole = np.full(lanes, _LEAST, _U), [], _U(1 << _BITS)
    for t in reversed(range(steps)):
        size = sizes[t * lanes : (t + 1) * lanes].astype(_U)
        s = state[: len(size)]
        due = (s >= size << _WORD).nonzero()[0]
        full = s[due]
        words.append(full.astype("<u4"))
        s[due] = full >> _WORD
        s += s // size * (whole - size) + starts[t * lanes : (t + 1) * lanes]
    return struct.pack("<II", vocabulary, lanes) + state.astype("<u8").tobytes() + np.concatenate(words[::-1]).tobytes()


def decode_ids(payload: bytes, n: int) -> np.ndarray:
    """The ``n`` ids of a payload, as uint32."""
    vocabulary, lanes = struct.unpack_from("<II", payload)
    if not n:
        return np.zeros(0, np.uint32)
    state = np.frombuffer(payload, "<u8", lanes, 8).astype(_U)
    words = np.frombuffer(payload, "<u4", -1, 8 + 8 * lanes)
    first, steps, last = _lanes(n)
    model = _Model(vocabulary)
    scale = _U(model.bits0)
    ids = np.zeros(n, np.uint32)
    last1 = last2 = np.zeros(lanes, np.int32)
    read = 0
    for t in range(steps):
        live = last if t == steps - 1 else lanes
        model.predict(last2[:live], last1[:live])
        s = state[:live]
        place = s & _LOW
        part = (place >> scale).view(np.int64)
        hit2, late = part < model.cut1.take(model.context), part >= model.cut2.take(model.context)
        kinds = model.context + (((~hit2).view(np.int8) + late.view(np.int8)) << 5)
        outer = model.outer.take(kinds)
        unit = outer & _LOW
        place -= outer >> _WORD
        other = model.at_places((place // unit).view(np.int64))
        fresh = np.where(late, other, model.none)
        x = np.where(late, other, np.where(hit2, model.guess2, model.guess1))
        inner = model.inner.take(fresh)
        s >>= _WORD
        s *= unit * (inner & _LOW)
        s += place - unit * (inner >> _WORD)
        due = (s < _LEAST).nonzero()[0]
        s[due] = s[due] << _WORD | words[read : read + len(due)]
        read += len(due)
        model.learn(x, hit2, kinds, fresh)
        ids[first[:live] + t] = x
        last2, last1 = last1, x
    return ids


def encode_block(ids: np.ndarray, doc_ids: np.ndarray, counts: np.ndarray) -> bytes:
    payload = encode_ids(ids)
    table = doc_ids.astype("<i8").tobytes() + counts.astype("<u4").tobytes()
    check = zlib.crc32(payload, zlib.crc32(table))
    return struct.pack(HEAD, MAGIC, len(ids), len(doc_ids), len(table), len(payload), check) + table + payload


def decode_blocks(data: bytes, gap: int = 0):
    """``(ids, doc_ids, counts)`` of each block; ``gap`` bytes lie between blocks. Raises on damage."""
    at = 0
    while at < len(data):
        magic, n, docs, table_size, size, check = struct.unpack_from(HEAD, data, at)
        at += HEAD_SIZE
        table, payload = data[at : at + table_size], data[at + table_size : at + table_size + size]
        if magic != MAGIC or len(payload) != size or zlib.crc32(payload, zlib.crc32(table)) != check:
            raise ValueError(f"damaged block before byte {at}")
        at += table_size + size + gap
        yield decode_ids(payload, n), np.frombuffer(table, "<i8", docs), np.frombuffer(table, "<u4", docs, 8 * docs)
