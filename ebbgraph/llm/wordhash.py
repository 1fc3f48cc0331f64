"""Vectorised 64-bit hashes of words and word sequences.

Words are maximal runs of bytes outside 0x20 and 0x09-0x0D, which is the same
as ``[^\\x20\\x09-\\x0D]+`` on the decoded text, since UTF-8 never uses those
bytes inside a character. A word's hash is a polynomial over its bytes, read
off a prefix sum, so the cost is a few array passes per byte and no Python
object is made per word. Long texts are cut at white space into segments, so
working memory is bounded by ``SEGMENT`` and the longest word.
"""

from __future__ import annotations

import re

import numpy as np

SEGMENT = 1 << 17
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_GAP = re.compile(rb"[\x20\x09-\x0D]")
_powers: list[np.ndarray] = []


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        size = max(n, SEGMENT * 2)
        pair = []
        for base in (_BASE, _INVERSE):
            p = np.full(size, base, dtype=np.uint64)
            p[0] = 1
            pair.append(np.multiply.accumulate(p))
        _powers[:] = pair
    return _powers[0], _powers[1]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on uint64."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _segment(buf: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and start offsets of the words of one buffer."""
    b = np.frombuffer(buf, dtype=np.uint8)
    inside = np.empty(len(b) + 2, dtype=bool)
    inside[0] = inside[-1] = False
    np.logical_not(_SPACE[b], out=inside[1:-1])
    edges = np.flatnonzero(inside[1:] != inside[:-1])
    starts, ends = edges[0::2], edges[1::2]
    power, inverse = _tables(len(b) + 1)
    prefix = np.zeros(len(b) + 1, dtype=np.uint64)
    np.cumsum((b.astype(np.uint64) + np.uint64(1)) * power[: len(b)], out=prefix[1:])
    h = (prefix[ends] - prefix[starts]) * inverse[starts]
    return mix(h + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)), starts


def _pieces(text: bytes):
    at = 0
    while len(text) - at > SEGMENT:
        gap = _GAP.search(text, at + SEGMENT)
        if not gap:
            break
        yield text[at : gap.start()]
        at = gap.end()
    yield text[at:]


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of ``texts`` in order, and the offset of each text's first."""
    out: list[np.ndarray] = []
    counts = np.zeros(len(texts) + 1, dtype=np.int64)
    held: list[int] = []
    size = 0

    def flush() -> None:
        nonlocal size
        if not held:
            return
        sizes = np.array([len(texts[i]) + 1 for i in held], dtype=np.int64)
        h, starts = _segment(b" ".join(texts[i] for i in held))
        owner = np.searchsorted(np.cumsum(sizes), starts, side="right")
        counts[np.array(held) + 1] += np.bincount(owner, minlength=len(held))
        out.append(h)
        held.clear()
        size = 0

    for i, t in enumerate(texts):
        if len(t) > SEGMENT:
            flush()
            for piece in _pieces(t):
                h, _ = _segment(piece)
                out.append(h)
                counts[i + 1] += len(h)
            continue
        if size + len(t) > SEGMENT:
            flush()
        held.append(i)
        size += len(t) + 1
    flush()
    return (np.concatenate(out) if out else np.zeros(0, np.uint64)), np.cumsum(counts)


def gram_hashes(words: np.ndarray, n: int, seed: int = 0) -> np.ndarray:
    """Hashes of all ``n`` consecutive words, in order; empty if there are fewer."""
    m = len(words) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    rng = np.random.default_rng(7919 * (seed + 1) + n)
    total = np.zeros(m, dtype=np.uint64)
    for k in range(n):
        total += words[k : k + m] * np.uint64(int(rng.integers(1 << 62)) * 2 + 1)
    return mix(total ^ np.uint64(0xA24BAED4963EE407))


def batches(texts: list[bytes], most: int = 1 << 21):
    """Index ranges of ``texts`` with about ``most`` bytes each."""
    at = size = 0
    for i, t in enumerate(texts):
        if size and size + len(t) > most:
            yield at, i
            at, size = i, 0
        size += len(t)
    if at < len(texts):
        yield at, len(texts)


def utf8(column) -> list[bytes]:
    """The values of an Arrow string column as bytes; null becomes empty."""
    import pyarrow as pa

    return [x if x is not None else b"" for x in column.cast(pa.binary()).to_pylist()]
