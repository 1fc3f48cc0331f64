"""What is built on traversal."""

from __future__ import annotations

import uuid
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.config import RunConfig
from ..plans.store import remove, shared_folder
from ..plans.traverse import trim_bfs


def shortest_path(edges: DataFrame, a: int, b: int, cfg: RunConfig | None = None) -> DataFrame:
    """One shortest path as ``(step, v)``, smallest parents first; empty if there is none. Stops at ``b``'s level.

    The walk back follows one parent a step, so it handles one row at a time;
    each lookup is pruned to one level.
    """
    spark = edges.sparkSession
    known = trim_bfs(edges, [a], replace(cfg or RunConfig(), targets=[b])).vertices
    row = known.where(F.col("v") == b).first()
    path = []
    while row is not None:
        path.append((int(row["level"]), int(row["v"])))
        if row["parent"] is None:
            break
        row = known.where((F.col("level") == row["level"] - 1) & (F.col("v") == row["parent"])).first()
    return spark.createDataFrame(sorted(path), "step bigint, v bigint")


def khop(edges: DataFrame, roots: list[int], k: int, cfg: RunConfig | None = None) -> DataFrame:
    """``(v, level)`` of the vertices at most ``k`` steps away."""
    return trim_bfs(edges, roots, replace(cfg or RunConfig(), max_level=k)).vertices.select("v", "level")


def eccentricity(edges: DataFrame, v: int, cfg: RunConfig | None = None) -> tuple[int, int]:
    """The deepest level from ``v``, and the smallest vertex in it."""
    far = trim_bfs(edges, [v], cfg).vertices.orderBy(F.desc("level"), "v").first()
    return int(far["level"]), int(far["v"])


def double_sweep_diameter(edges: DataFrame, seed: int, sweeps: int = 2, cfg: RunConfig | None = None) -> int:
    """A lower bound of the diameter: each sweep starts at the vertex that was farthest from the last start."""
    best, at = 0, seed
    for _ in range(sweeps):
        depth, at = eccentricity(edges, at, cfg)
        best = max(best, depth)
    return best


def exact_diameter(edges: DataFrame, cfg: RunConfig | None = None) -> int:
    """The largest eccentricity over all vertices; for small graphs."""
    vertices = edges.select(F.col("src").alias("v")).union(edges.select("dst")).distinct()
    return max((eccentricity(edges, r[0], cfg)[0] for r in vertices.toLocalIterator()), default=0)


def multi_bfs(edges: DataFrame, roots: list[int], max_level: int = 1 << 30) -> DataFrame:
    """``(root, v, level)`` for every root, all in one traversal keyed by root."""
    spark = edges.sparkSession
    home = f"{shared_folder(spark)}/multi-{uuid.uuid4().hex}"
    schema = "root bigint, v bigint, level bigint"
    spark.createDataFrame([(int(r), int(r), 0) for r in sorted(set(roots))], schema).write.parquet(f"{home}/0")
    paths, i = [f"{home}/0"], 0
    while i < max_level:
        frontier = spark.read.schema(schema).parquet(paths[-1])
        reached = edges.select("src", "dst").join(frontier.select("root", F.col("v").alias("src")), "src").select("root", F.col("dst").alias("v")).distinct()
        fresh = reached.join(spark.read.schema(schema).parquet(*paths).select("root", "v"), ["root", "v"], "left_anti")
        i += 1
        path = f"{home}/{i}"
        fresh.select("root", "v", F.lit(i).cast("bigint").alias("level")).write.parquet(path)
        if spark.read.schema(schema).parquet(path).isEmpty():
            break
        paths.append(path)
    return spark.read.schema(schema).parquet(*paths)


def components(edges: DataFrame) -> DataFrame:
    """``(v, component)`` of the undirected graph: the smallest id that can be reached.

    Smallest labels flow along the edges and jump to their label's label;
    vertices whose edges all agree are settled, and those edges are trimmed.
    """
    spark = edges.sparkSession
    home = f"{shared_folder(spark)}/components-{uuid.uuid4().hex}"
    turn = 0

    def keep(df: DataFrame, name: str) -> DataFrame:
        path = f"{home}/{name}-{turn}"
        df.write.mode("overwrite").parquet(path)
        return spark.read.schema(df.schema).parquet(path)

    e = edges.where("src is not null and dst is not null")
    both = e.select("src", "dst").union(e.select("dst", "src")).distinct()
    live = keep(both, "edges")
    labels = keep(both.groupBy(F.col("src").alias("v")).agg(F.min("dst").alias("low")).select("v", F.least("v", "low").alias("component")), "labels")
    while True:
        turn += 1
        at_src = live.join(labels.select(F.col("v").alias("src"), F.col("component").alias("a")), "src")
        at_both = at_src.join(labels.select(F.col("v").alias("dst"), F.col("component").alias("b")), "dst")
        open_ = at_both.where("a <> b").select("src", "dst", "a", "b")
        live = keep(open_, "open")
        if live.isEmpty():
            break
        # hook each label to the smallest label beside it, then follow the labels once more
        hooks = live.groupBy(F.col("a").alias("component")).agg(F.min("b").alias("low")).where("low < component")
        moved = labels.join(hooks, "component", "left").select("v", F.coalesce("low", "component").alias("component"))
        jump = moved.select(F.col("v").alias("component"), F.col("component").alias("far"))
        labels = keep(moved.join(jump, "component", "left").select("v", F.least("component", F.coalesce("far", "component")).alias("component")), "labels")
        live = live.select("src", "dst")
        if turn > 1:
            remove(spark, f"{home}/labels-{turn - 2}")
    return labels


def bipartite_conflicts(edges: DataFrame, root: int, cfg: RunConfig | None = None) -> DataFrame:
    """One row ``(conflicts)``: edges inside a level parity among what is reached; none means two colours do."""
    side = trim_bfs(edges, [root], cfg).vertices.select("v", (F.col("level") % 2).alias("side"))
    a = edges.select("src", "dst").join(side.select(F.col("v").alias("src"), F.col("side").alias("p")), "src")
    b = a.join(side.select(F.col("v").alias("dst"), F.col("side").alias("q")), "dst")
    return b.where("p = q").agg(F.count("*").alias("conflicts"))


def level_histogram(vertices: DataFrame) -> DataFrame:
    """``(level, n)``."""
    return vertices.groupBy("level").agg(F.count("*").alias("n"))


def level_degree_profile(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """``(level, n, out_edges)``."""
    degree = edges.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("degree"))
    return vertices.join(degree, "v", "left").groupBy("level").agg(F.count("*").alias("n"), F.sum(F.coalesce("degree", F.lit(0))).alias("out_edges"))
