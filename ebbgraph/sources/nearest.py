"""Exact nearest neighbours by cosine: all pairs, block against block, by matrix products.

Products only choose: a pair that rounding may have kept out of the best is kept
in, and what is kept is scored anew, term after term in double precision, so
order and ties are those of the plain formula.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: What the cosine with any other vector is: a number, NaN (zero vectors, parts that are not finite), or null.
_NUMBER, _NAN, _NULL = 0, 1, 2
_PACKED = "block int, ids binary, kinds binary, x binary, wanted binary"


def _dot(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products of rows, summed from the first column on, as the scalar loop does."""
    total = np.zeros(len(a))
    for c in range(a.shape[1]):
        total += a[:, c] * b[:, c]
    return total


def _first(keys: np.ndarray, n: int) -> np.ndarray:
    """Which places of sorted ``keys`` are among the first ``n`` of their key."""
    starts = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return np.arange(len(keys)) - np.repeat(starts, np.diff(np.append(starts, len(keys)))) < n


def _packer(k: int, width: int):
    """Packs a block's vectors. ``wanted`` are the rows that can be among anyone's ``k`` best: of equal vectors only those with the smallest ids."""

    def pack(block):
        block = block.sort_by("vec_id").combine_chunks()
        ids, lists = block["vec_id"].to_numpy(), block["x"].combine_chunks()
        fits = pc.fill_null(pc.equal(pc.list_value_length(lists), width), False)
        x, kinds = np.zeros((len(ids), width)), np.full(len(ids), _NULL, np.int8)
        flat = lists.filter(fits).flatten()
        own = flat.to_numpy(zero_copy_only=False).reshape(-1, width).astype(float)
        holes = flat.is_null().to_numpy(zero_copy_only=False).reshape(-1, width).any(axis=1)
        with np.errstate(all="ignore"):
            norm = _dot(own, own)
        at = fits.to_numpy(zero_copy_only=False)
        kinds[at] = np.where(holes, _NULL, np.where(np.isfinite(norm) & (norm > 0), _NUMBER, _NAN))
        x[at] = own
        x[kinds != _NUMBER] = 0
        rows = np.ascontiguousarray(x).view(np.dtype((np.void, 8 * width)))[:, 0]
        same = np.unique(rows, return_inverse=True)[1] * 3 + kinds
        order = np.argsort(same, kind="stable")
        wanted = np.sort(order[_first(same[order], k + int(np.unique(ids, return_counts=True)[1].max()))])
        narrow = x.astype(np.float32)
        data = narrow if (narrow == x).all() else x
        cells = (pa.array([block["block"][0].as_py()], pa.int32()), *(pa.array([a.tobytes()], pa.binary()) for a in (ids, kinds, data, wanted.astype(np.int32))))
        return pa.Table.from_arrays(cells, names=["block", "ids", "kinds", "x", "wanted"])

    return pack


class _Block:
    def __init__(self, ids: bytes, kinds: bytes, x: bytes, width: int, wanted: bytes | None = None) -> None:
        self.ids, self.kinds = np.frombuffer(ids, np.int64), np.frombuffer(kinds, np.int8)
        x = np.frombuffer(x, np.float32 if len(x) < 8 * width * len(self.ids) else np.float64).reshape(-1, width)
        if wanted is not None:
            at = np.frombuffer(wanted, np.int32)
            self.ids, self.kinds, x = self.ids[at], self.kinds[at], x[at]
        at = np.flatnonzero(self.kinds == _NUMBER)
        self.x, self.number_ids = x[at].astype(float), self.ids[at]
        self.norm = _dot(self.x, self.x)
        self.unit = self.x / np.sqrt(self.norm)[:, None]


def _by_cosine(a: _Block, b: _Block, k: int, rows: int = 256, pairs: int = 1 << 17):
    """``(src, dst, cosine)`` arrays of each vector's ``k`` best in another block, as far as cosines are numbers."""
    width = a.x.shape[1]
    slack = 1e-15 * (width + 64)
    for at in range(0, len(a.number_ids), rows):
        near = a.unit[at : at + rows] @ b.unit.T
        near[a.number_ids[at : at + rows, None] == b.number_ids[None, :]] = -np.inf
        n = near.shape[1]
        least = np.partition(near, n - k, axis=1)[:, n - k] if n > k else np.full(len(near), -2.0)
        i, j = np.nonzero(near >= np.maximum(least - slack, -2.0)[:, None])
        cosine = np.empty(len(i))
        for p in range(0, len(i), pairs):
            x, y = i[p : p + pairs] + at, j[p : p + pairs]
            cosine[p : p + pairs] = np.clip(_dot(a.x[x], b.x[y]) / np.sqrt(a.norm[x] * b.norm[y]), -1.0, 1.0)
        order = np.lexsort((b.number_ids[j], -cosine, i))
        best = order[_first(i[order], k)] if len(order) else order
        yield a.number_ids[at + i[best]], b.number_ids[j[best]], cosine[best]


def _by_id(a: _Block, b: _Block, k: int):
    """The same, where the cosine is NaN or null: the smallest ids; ``cosine`` is NaN or None for all."""
    for own in (_NUMBER, _NAN, _NULL):
        sources = a.ids[a.kinds == own]
        for value, kinds in ((np.nan, {_NUMBER: [_NAN], _NAN: [_NUMBER, _NAN], _NULL: []}[own]), (None, [_NULL] if own != _NULL else [_NUMBER, _NAN, _NULL])):
            ids = b.ids[np.isin(b.kinds, kinds)]
            if not len(ids):
                continue
            for src in sources.tolist():
                near = ids[: k + np.searchsorted(ids, src, "right") - np.searchsorted(ids, src)]
                near = near[near != src][:k]
                yield np.full(len(near), src), near, value


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """``(src, dst)``: the ``k`` nearest of every row of ``vectors(vec_id, x)`` by cosine, ties to the smaller id.

    NaN is the largest cosine and null the least, as in SQL. Rows without an id
    have no pairs. Vectors of another length than the longest count as null.
    """
    v = vectors.where("vec_id is not null")
    n, width = v.agg(F.count("*"), F.max(F.size("x"))).first()
    width = max(1, width or 1)
    parts = max(1, -(-n // (2048 if n <= 1 << 16 else 8192)))
    blocks = v.select(F.pmod(F.xxhash64("vec_id"), F.lit(parts)).cast("int").alias("block"), F.col("vec_id").cast("bigint"), "x").groupBy("block").applyInArrow(_packer(k, width), _PACKED)
    a = blocks.select("ids", "kinds", "x", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("block"))
    b = blocks.select("block", *[F.col(c).alias(f"{c}_b") for c in ("ids", "kinds", "x", "wanted")])

    def compare(batches):
        for batch in batches:
            for row in batch.to_pylist():
                own, other = _Block(row["ids"], row["kinds"], row["x"], width), _Block(row["ids_b"], row["kinds_b"], row["x_b"], width, row["wanted_b"])
                for src, dst, cosine in (*_by_cosine(own, other, k), *_by_id(own, other, k)):
                    told = pa.nulls(len(src), pa.float64()) if cosine is None else pa.array(np.broadcast_to(cosine, len(src)), pa.float64())
                    yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64()), told], names=["src", "dst", "cosine"])

    pairs = a.join(b, "block").repartition(parts * parts).drop("block")
    scored = pairs.mapInArrow(compare, "src bigint, dst bigint, cosine double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc_nulls_last("cosine"), "dst"))
    return scored.withColumn("rank", rank).where(F.col("rank") <= k).select("src", "dst")
