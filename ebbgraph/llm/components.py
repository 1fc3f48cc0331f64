"""Connected components of an edge table, by alternating large and small stars.

Each round keeps one row per remaining edge and needs a grouped minimum and a
join, so no node's links are ever gathered. A hub costs partial aggregates; the
few nodes with very many links meet their minimum by a broadcast, so their rows
never lie in one task. Rounds grow with the logarithm of the number of nodes.
Every round is a written table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch

#: No key of more rows than this share of the table (and this many) is joined by an exchange, so at most 100,000 keys are broadcast.
HOT_SHARE, HOT_LEAST = 1e-5, 1000


def join_skewed(rows: DataFrame, told: DataFrame, key: str, n_rows: int, count: str = "n") -> DataFrame:
    """Inner join of ``rows`` with ``told``, which has one row a key and in ``count`` how often ``rows`` holds it.

    Keys that hold more than a ``HOT_SHARE`` of ``n_rows`` are joined by a
    broadcast. There can be no more than ``1 / HOT_SHARE`` of them, whatever the size.
    """
    limit = max(HOT_LEAST, int(n_rows * HOT_SHARE))
    others = [c for c in told.columns if c not in (key, count)]
    hot = told.where(F.col(count) > limit).select(key, F.struct(*others).alias("hot_"))
    tagged = rows.join(F.broadcast(hot), key, "left")
    there = tagged.where("hot_ is not null").select(*rows.columns, *[F.col(f"hot_.{c}").alias(c) for c in others])
    rest = tagged.where("hot_ is null").drop("hot_").join(told.where(F.col(count) <= limit).drop(count), key)
    return there.unionByName(rest.select(*rows.columns, *others))


def components(edges: DataFrame, scratch: Scratch, name: str = "cc", rounds: int = 60) -> DataFrame:
    """``edges(a, b)`` -> ``(id, component)`` for every id that has an edge to another.

    ``component`` is the smallest id that can be reached. Loops, repeated edges
    and either order of the two ends are allowed; nulls are ignored. Raises if
    ``rounds`` do not suffice, which no graph that fits on disk should need.
    """
    e = edges.select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("m")).where("v > m").distinct()
    e = scratch.save(e, f"{name}-0")
    seen = None
    for k in range(1, rounds + 1):
        both = e.union(e.select(F.col("m").alias("v"), F.col("v").alias("m")))
        least = both.groupBy("v").agg(F.min("m").alias("low"), F.count("*").alias("n")).select("v", F.least("v", "low").alias("low"), "n")
        size = e.count()
        # large star: every greater neighbour is tied to the smallest of the neighbourhood
        large = join_skewed(both, least, "v", 2 * size).where("m > v").select(F.col("m").alias("v"), F.col("low").alias("m")).where("v > m").distinct()
        low = large.groupBy("v").agg(F.min("m").alias("low"))
        # small star: each node and its smaller neighbours are tied to the smallest of them
        small = large.join(low, "v").select(F.explode(F.array(F.struct(F.col("m").alias("v"), F.col("low").alias("m")), F.struct("v", F.col("low").alias("m")))).alias("x")).select("x.v", "x.m").where("v > m").distinct()
        e = scratch.save(small, f"{name}-{k}")
        scratch.drop(f"{name}-{k - 1}")
        # the same set of edges twice in a row: a forest of stars
        mark = e.agg(F.count("*"), F.sum(F.xxhash64("v", "m").cast("decimal(20,0)"))).first()
        if mark == seen:
            break
        seen = mark
    else:
        raise RuntimeError(f"components are not final after {rounds} rounds")
    return e.select(F.col("v").alias("id"), F.col("m").alias("component")).union(e.select(F.col("m").alias("id"), F.col("m").alias("component")).distinct())
