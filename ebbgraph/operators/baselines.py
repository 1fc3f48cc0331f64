"""The methods that the trimming traversal is compared with."""

from __future__ import annotations

import time
import uuid
from collections import deque
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..plans.config import RunConfig, TrimPolicy
from ..plans.store import shared_folder
from ..plans.traverse import TraversalResult, trim_bfs


def edge_stream_bfs(edges: DataFrame, roots: list[int], cfg: RunConfig | None = None) -> TraversalResult:
    """Scatter and gather over the whole edge list in every iteration: no trimming, no skipping."""
    return trim_bfs(edges, roots, replace(cfg or RunConfig(), policy=TrimPolicy.never(), skip=None, tail_edges=None))


@dataclass
class ShardSet:
    """In-edges by interval of the destination, sorted by source inside each.

    ``blocks[k][j]``: the edges from interval ``j`` into interval ``k``, which lie
    side by side in shard ``k``: the window of ``j``.
    """

    spark: SparkSession
    path: str
    intervals: int
    lowest: int
    width: int
    blocks: list[list[int]]
    build_ms: int

    @property
    def n_edges(self) -> int:
        return sum(map(sum, self.blocks))

    def read(self) -> DataFrame:
        return self.spark.read.schema("src bigint, dst bigint, di int").parquet(self.path)

    def interval(self, v: Column) -> Column:
        """The interval of a vertex; ids outside the range of destinations belong to the first or last one."""
        return F.greatest(F.lit(0), F.least(F.lit(self.intervals - 1), F.floor((v - F.lit(self.lowest)) / self.width))).cast("int")

    def windows(self, of: list[int]) -> DataFrame:
        """The windows of some intervals in all shards; a range of sources each, so other row groups are not read."""
        wanted = F.lit(False)
        for j in of:
            lo = self.lowest + j * self.width
            one = F.lit(True)
            if j:
                one = one & (F.col("src") >= lo)
            if j < self.intervals - 1:
                one = one & (F.col("src") < lo + self.width)
            wanted = wanted | one
        return self.read().where(wanted)


def build_shards(edges: DataFrame, intervals: int, row_group_bytes: int = 1 << 20) -> ShardSet:
    """Preprocessing: intervals of equal width over the ids, shards sorted by source, in small row groups whose minima and maxima give windows."""
    spark = edges.sparkSession
    began = time.time()
    path = f"{shared_folder(spark)}/shards-{uuid.uuid4().hex}"
    known = edges.where("src is not null and dst is not null").select("src", "dst")
    lo, hi = known.agg(F.min("dst"), F.max("dst")).first()
    shards = ShardSet(spark, path, intervals, lo or 0, max(1, -(-((hi or 0) - (lo or 0) + 1) // intervals)), [], 0)
    cut = known.withColumn("di", shards.interval(F.col("dst")))
    cut.repartition(intervals, "di").sortWithinPartitions("di", "src").write.option("parquet.block.size", row_group_bytes).partitionBy("di").parquet(path)
    found = {(r[0], r[1]): r[2] for r in shards.read().groupBy("di", shards.interval(F.col("src")).alias("si")).count().collect()}
    shards.blocks = [[found.get((k, j), 0) for j in range(intervals)] for k in range(intervals)]
    shards.build_ms = int(1000 * (time.time() - began))
    return shards


def interval_shard_bfs(shards: ShardSet, roots: list[int], mode: str = "sync") -> TraversalResult:
    """Levels over intervals and shards, until nothing changes.

    An interval takes the values of its in-edges from its shard. Only windows whose
    interval has changed since are read. ``sync``: a round sees the levels of the
    round before, all intervals in one job. ``in_place``: the intervals go one after
    the other and see what the earlier ones have just found, so fewer rounds reach
    the same levels; each rewrites its own levels only.
    """
    run = _sync_rounds if mode == "sync" else _in_place_rounds
    return run(shards, sorted({int(r) for r in roots}), f"{shards.path}-levels-{uuid.uuid4().hex}")


def _observed(of: Observation, name: str = "n") -> int:
    """A count taken on the way; 0 if nothing was counted."""
    return int(dict(of._jo.getAsJava()).get(name) or 0)


def _round(number: int, shards: ShardSet, active: int, began: float, **told: int) -> dict:
    base = dict.fromkeys(("frontier", "edges_in", "updates_out", "residual_out", "new_visited", "cancelled", "edges_dropped", "vertex_reads", "vertex_writes"), 0)
    return base | {"iteration": number, "residual_committed": False, "parts_active": active, "parts_skipped": shards.intervals - active, "wall_ms": int(1000 * (time.time() - began))} | told


def _sync_rounds(shards: ShardSet, roots: list[int], home: str) -> TraversalResult:
    spark, schema = shards.spark, "v bigint, level bigint, di int"
    spark.createDataFrame([(r, 0) for r in roots], "v bigint, level bigint").withColumn("di", shards.interval(F.col("v"))).write.parquet(f"{home}/0")
    paths, rows, known = [f"{home}/0"], [], len(roots)
    while True:
        began, i = time.time(), len(rows)
        frontier, visited = spark.read.schema(schema).parquet(paths[-1]), spark.read.schema(schema).parquet(*paths)
        census = {r[0]: r[1] for r in frontier.groupBy("di").count().collect()}
        fired = Observation()
        sent = shards.windows(sorted(census)).join(frontier.select(F.col("v").alias("src")), "src")
        fresh = sent.observe(fired, F.count("*").alias("n")).select(F.col("dst").alias("v")).distinct().join(visited.select("v"), "v", "left_anti")
        paths.append(f"{home}/{i + 1}")
        new = Observation()
        fresh.select("v", F.lit(i + 1).cast("bigint").alias("level"), shards.interval(F.col("v")).alias("di")).observe(new, F.count("*").alias("n")).write.parquet(paths[-1])
        n = _observed(new)
        # a plan that turns out to be empty tells no counts
        updates = _observed(fired) if n else sent.count()
        rows.append(_round(i, shards, len(census), began, frontier=sum(census.values()), edges_in=sum(row[j] for row in shards.blocks for j in census), updates_out=updates, new_visited=n, vertex_reads=known, vertex_writes=n))
        known += n
        if not n:
            break
    return TraversalResult(spark.read.schema(schema).parquet(*paths).select("v", "level", F.lit(None).cast("bigint").alias("parent")), rows, [], spark)


def _in_place_rounds(shards: ShardSet, roots: list[int], home: str) -> TraversalResult:
    """``turn`` says in which step a level last fell; an interval pulls what has fallen since its own last step."""
    spark, schema = shards.spark, "v bigint, level bigint, turn bigint"
    start = spark.createDataFrame([(r, 0, 0) for r in roots], schema).withColumn("di", shards.interval(F.col("v")))
    start.write.partitionBy("di").parquet(f"{home}/start")
    own: dict[int, tuple[str, int]] = {r[0]: (f"{home}/start/di={r[0]}", r[1]) for r in start.groupBy("di").count().collect()}
    fell = dict.fromkeys(own, 0)  # the last step in which a level of the interval fell
    looked = dict.fromkeys(range(shards.intervals), -1)
    rows: list[dict] = []
    step = 0
    while True:
        began, told, active, news = time.time(), dict.fromkeys(("edges_in", "updates_out", "vertex_reads", "vertex_writes", "new_visited", "frontier"), 0), 0, False
        for k in range(shards.intervals):
            since = looked[k]
            changed = sorted(j for j, t in fell.items() if t > since)
            step += 1
            looked[k] = step - 1
            edges_in = sum(shards.blocks[k][j] for j in changed)
            if not edges_in:
                continue
            active += 1
            sources = spark.read.schema(schema).parquet(*[own[j][0] for j in changed]).where(F.col("turn") > since)
            fired, kept = Observation(), Observation()
            pulled = shards.windows(changed).where(F.col("di") == k).join(sources.select(F.col("v").alias("src"), "level"), "src").observe(fired, F.count("*").alias("n"))
            found = pulled.groupBy(F.col("dst").alias("v")).agg((F.min("level") + 1).alias("level")).withColumn("turn", F.lit(step).cast("bigint"))
            path, before = own.get(k, (None, 0))
            both = found if path is None else found.unionByName(spark.read.schema(schema).parquet(path))
            best = both.groupBy("v").agg(F.min(F.struct("level", "turn")).alias("x")).select("v", "x.level", "x.turn")
            target = f"{home}/{step}"
            best.observe(kept, F.count("*").alias("n"), F.count_if(F.col("turn") == step).alias("fell")).write.parquet(target)
            n, fallen = _observed(kept), _observed(kept, "fell")
            told["frontier"] += sum(own[j][1] for j in changed)
            told["vertex_reads"] += sum(own[j][1] for j in changed) + before
            own[k] = (target, n)
            told["edges_in"] += edges_in
            told["updates_out"] += _observed(fired)
            told["vertex_writes"] += n
            told["new_visited"] += n - before
            if fallen:
                fell[k], news = step, True
        rows.append(_round(len(rows), shards, active, began, **told))
        if not news:
            break
    levels = spark.read.schema(schema).parquet(*[p for p, _ in own.values()])
    return TraversalResult(levels.select("v", "level", F.lit(None).cast("bigint").alias("parent")), rows, [], spark)


def recursive_sql_bfs(edges: DataFrame, root: int, max_depth: int = 20) -> DataFrame:
    """Levels by a recursive query.

    Each step keeps every vertex once, so rows grow with vertices times depth and
    not with paths. Steps read written edges. Spark's limit on the rows of a
    recursion is lifted in a session of its own, whose result is written, so the
    caller's options stay as they are.
    """
    spark = edges.sparkSession
    home = f"{shared_folder(spark)}/recursive-{uuid.uuid4().hex}"
    edges.select("src", "dst").write.parquet(f"{home}/edges")
    own = SparkSession(spark.sparkContext, spark._jsparkSession.cloneSession())
    own.conf.set("spark.sql.cteRecursionRowLimit", -1)
    own.read.schema("src bigint, dst bigint").parquet(f"{home}/edges").createOrReplaceTempView("walked_edges")
    query = f"""
        WITH RECURSIVE walk(v, level) AS (
          SELECT CAST({int(root)} AS BIGINT), CAST(0 AS BIGINT)
          UNION ALL
          SELECT DISTINCT e.dst, walk.level + 1 FROM walk JOIN walked_edges e ON e.src = walk.v WHERE walk.level < {int(max_depth)}
        )
        SELECT v, min(level) AS level FROM walk GROUP BY v"""
    own.sql(query).write.parquet(f"{home}/levels")
    return spark.read.schema("v bigint, level bigint").parquet(f"{home}/levels")


def local_bfs(rows: list[tuple[int, int]], roots: list[int]) -> dict[int, int]:
    """A queue on the driver, for tests."""
    out: dict[int, list[int]] = {}
    for s, d in rows:
        out.setdefault(s, []).append(d)
    level = {r: 0 for r in roots}
    queue = deque(roots)
    while queue:
        v = queue.popleft()
        for w in out.get(v, ()):
            if w not in level:
                level[w] = level[v] + 1
                queue.append(w)
    return level
