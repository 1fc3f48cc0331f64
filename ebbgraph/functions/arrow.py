"""Functions that leave the JVM, in Arrow batches only."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructType


@F.pandas_udf(DoubleType())
def degree_entropy(degree: pd.Series) -> float:
    """Entropy in bits of the shares of a group's degrees."""
    share = degree[degree > 0] / max(1, degree.sum())
    return float(-(share * np.log2(share)).sum()) if len(share) else 0.0


@F.pandas_udf(LongType())
def pack_id(key: pd.Series, kind: pd.Series) -> pd.Series:
    """``key * 16 + kind``, as the native expression gives it; kept to compare the two."""
    return key * 16 + kind


@F.udtf(returnType=StructType().add("step", LongType()).add("v", LongType()))
class WalkPath:
    """Expands a map from vertex to parent into the walk from ``v`` back to a root."""

    def eval(self, parents: dict, v: int):
        step, seen = 0, set()
        while v is not None and v not in seen:
            yield step, v
            seen.add(v)
            v = parents.get(v)
            step += 1


def tail_levels(residual: DataFrame, frontier: DataFrame, level: int, most_edges: int = 1_000_000) -> DataFrame:
    """``(v, level)`` of all that follows ``frontier``, in one task: for the last levels of a long chain.

    ``residual`` must have been counted and hold at most ``most_edges`` edges;
    more raise an error.
    """

    def run(parts):
        src, dst, start = [], [], []
        for part in parts:
            kind = part.column(0).to_numpy()
            a, b = part.column(1).to_numpy(), part.column(2).to_numpy()
            start.append(a[kind == 0])
            src.append(a[kind == 1])
            dst.append(b[kind == 1])
        src, dst = np.concatenate(src or [np.zeros(0, np.int64)]), np.concatenate(dst or [np.zeros(0, np.int64)])
        if len(src) > most_edges:
            raise ValueError(f"{len(src)} edges are too many for one task")
        order = np.argsort(src, kind="stable")
        src, dst = src[order], dst[order]
        seen = np.unique(np.concatenate(start or [np.zeros(0, np.int64)]))
        now, at = seen, level
        while len(now):
            lo, hi = np.searchsorted(src, now), np.searchsorted(src, now, side="right")
            n = hi - lo
            reach = dst[np.repeat(lo - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())] if n.sum() else np.zeros(0, np.int64)
            now = np.setdiff1d(reach, seen)
            at += 1
            seen = np.union1d(seen, now)
            if len(now):
                yield pa.RecordBatch.from_arrays([pa.array(now), pa.array(np.full(len(now), at))], names=["v", "level"])

    rows = frontier.select(F.lit(0).alias("kind"), F.col("v").alias("a"), F.col("v").alias("b")).union(residual.select(F.lit(1), "src", "dst"))
    return rows.coalesce(1).mapInArrow(run, "v bigint, level bigint")


def entropy_of(values: list[float]) -> float:
    total = sum(v for v in values if v > 0)
    return -sum(v / total * math.log2(v / total) for v in values if v > 0) if total else 0.0
