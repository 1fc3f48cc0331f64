"""Level-synchronous traversal over edge lists that shrink while it runs.

Each iteration scatters the frontier over the current lists of the active
partitions and gathers the updates: one job, whose only wide exchange moves the
updates, combined per destination before they move. What the iteration will
read, send and keep is known beforehand, from the out-degrees that every newly
visited vertex takes along; so the policy decides without a scan, and the
ledger is exact without counting edges. A committed residual is a second,
exchange-free job: an anti join of the list with the visited vertices, written
per partition as a new generation while the updates are gathered, if asked for.
Until it is complete, or if it is cancelled, the previous generation stays
current, which is always correct: stale edges start at vertices that no longer
are in any frontier.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..functions.arrow import tail_levels
from .config import RunConfig
from .store import Entry, GenerationStore, ResidualWriter, remove

LEDGER = "iteration bigint, frontier bigint, edges_in bigint, updates_out bigint, residual_out bigint, residual_committed boolean, new_visited bigint, parts_active bigint, parts_skipped bigint, cancelled bigint, edges_dropped bigint, vertex_reads bigint, vertex_writes bigint, wall_ms bigint"


@dataclass
class TraversalResult:
    """``vertices(v, level, parent)``; one ledger row per iteration; the manifest's history."""

    vertices: DataFrame
    rows: list[dict]
    history: list[dict] = field(default_factory=list)
    spark: SparkSession | None = None

    @property
    def ledger(self) -> DataFrame:
        names = [c.split()[0] for c in LEDGER.split(", ")]
        return self.spark.createDataFrame([tuple(r[n] for n in names) for r in self.rows], LEDGER)


class _Levels:
    """Visited vertices, one folder per level; merged into one now and then so that no scan opens many.

    With buckets they are one table, bucketed by vertex, to which each level is appended.
    """

    def __init__(self, store: GenerationStore) -> None:
        self.store, self.spark, self.root, self.paths, self.turn = store, store.spark, f"{store.root(0)}/levels", [], 0
        self.schema = "v bigint, level int, parent bigint, sp int, degree bigint"

    def add(self, df: DataFrame, level: int) -> DataFrame:
        if self.store.buckets:
            self.store.write(df.select("v", "parent", "sp", "degree", "level"), self.root, "v", "level", "append")
            return self.all().where(F.col("level") == level)
        path = f"{self.root}/{self.turn}"
        self.turn += 1
        df.write.mode("overwrite").parquet(path)
        self.paths.append(path)
        return self.spark.read.schema(self.schema).parquet(path)

    def all(self) -> DataFrame:
        if self.store.buckets:
            return self.store.scan(self.root, self.schema)
        return self.spark.read.schema(self.schema).parquet(*self.paths)

    def merge(self, every: int = 32) -> None:
        """The newest level stays by itself: it is the frontier."""
        if len(self.paths) > every:
            *old, newest = self.paths
            path = f"{self.root}/{self.turn}"
            self.turn += 1
            self.spark.read.schema(self.schema).parquet(*old).write.mode("overwrite").parquet(path)
            for p in old:
                remove(self.spark, p)
            self.paths = [path, newest]


def _buckets(edges: DataFrame, cfg: RunConfig) -> int:
    if cfg.buckets is not None:
        return cfg.buckets
    # what the sources hold; estimates of joins multiply, and rows of the driver have no size
    leaves = edges._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(str(leaves.apply(k).stats().sizeInBytes())) for k in range(leaves.size())]
    size = sum(x for x in sizes if x < 1 << 60)
    return int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions")) if size > cfg.bucket_bytes else 0


def lay_out(edges: DataFrame, cfg: RunConfig, store: GenerationStore) -> tuple[DataFrame, dict[int, int]]:
    """Generation 0: each edge with its source's partition, the only time that edges move. Returns out-degrees and edges per partition."""
    laid = edges.select("src", "dst").where("src is not null and dst is not null").withColumn("sp", cfg.layout.of(F.col("src")))
    path, where = f"{store.root(0)}/edges/gen=0", f"{store.root(0)}/degrees"
    # rows of a folder, or of a bucket, come together first, so that files are few; large folders are split
    store.write(laid.repartition(store.buckets, "src") if store.buckets else laid.hint("rebalance", "sp"), path)
    held = store.scan(path)
    sizes = {r[0]: r[1] for r in held.groupBy("sp").count().collect()}
    store.manifest.promote([Entry(p, 0, path, n) for p, n in sizes.items()])
    degrees = held.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("degree"), F.first("sp").alias("sp"))
    store.write(degrees, where, "v")
    return store.scan(where, "v bigint, degree bigint, sp int"), sizes


def scatter(edges: DataFrame, frontier: DataFrame, small: bool) -> DataFrame:
    """An update for each edge whose source is in the frontier: ``(dst, parent)``; in place for a bucketed list."""
    f = frontier.select(F.col("v").alias("src"))
    f = F.broadcast(f) if small else f.hint("shuffle_hash")
    return edges.join(f, "src").select("dst", F.col("src").alias("parent"))


def combine(updates: DataFrame) -> DataFrame:
    """One update per destination, with the smallest parent; combined before and after the exchange."""
    return updates.groupBy(F.col("dst").alias("v")).agg(F.min("parent").alias("parent"))


def gather(updates: DataFrame, visited: DataFrame, level: int, cfg: RunConfig, small: bool) -> DataFrame:
    """The vertices that the updates reach first."""
    seen = visited.select("v")
    fresh = updates.join(F.broadcast(seen) if small else seen, "v", "left_anti")
    return fresh.select("v", F.lit(level).alias("level"), "parent", cfg.layout.of(F.col("v")).alias("sp"))


def residual(edges: DataFrame, frontier: DataFrame, visited: DataFrame, rule: str, small: bool) -> DataFrame:
    """What is worth reading again; no exchange while the side that is dropped is small."""
    gone = (frontier if rule == "frontier" else visited).select(F.col("v").alias("src"))
    kept = edges.join(F.broadcast(gone) if small else gone, "src", "left_anti")
    if rule == "both_ends":
        ends = visited.select(F.col("v").alias("dst"))
        kept = kept.join(F.broadcast(ends) if small else ends, "dst", "left_anti")
    return kept.select("src", "dst", "sp")


def split(edges: DataFrame, visited: DataFrame, level: int, small: bool) -> DataFrame:
    """Both outcomes of one scan, told apart by ``out``: ``update`` for sources of this level, ``keep`` for sources not visited."""
    known = visited.select(F.col("v").alias("src"), "level")
    tagged = edges.join(F.broadcast(known) if small else known, "src", "left").where(F.col("level").isNull() | (F.col("level") == level))
    return tagged.select("src", "dst", "sp", F.when(F.col("level").isNull(), "keep").otherwise("update").alias("out"))


def trim_bfs(edges: DataFrame, roots: list[int], cfg: RunConfig | None = None) -> TraversalResult:
    """Levels of all vertices that can be reached from ``roots``; every combination of options gives the same ones.

    A root without edges is its own only level. Null ends are ignored, loops and
    repeated edges allowed. ``parent`` is the smallest id of the level before
    that has an edge to the vertex, and null for roots. ``cfg`` is only read.
    """
    cfg = cfg or RunConfig()
    spark = edges.sparkSession
    size = "spark.sql.files.maxPartitionBytes"
    usual = spark.conf.get(size)
    if cfg.max_partition_bytes:
        spark.conf.set(size, str(cfg.max_partition_bytes))
    try:
        return _traverse(edges, roots, cfg)
    finally:
        spark.conf.set(size, usual)


def _traverse(edges: DataFrame, roots: list[int], cfg: RunConfig) -> TraversalResult:
    spark = edges.sparkSession
    store = GenerationStore(spark, cfg.volumes, cfg.store == "memory", cfg.rows_per_file, _buckets(edges, cfg))
    degrees, live = lay_out(edges, cfg, store)
    writer = ResidualWriter(store, cfg.max_pending_writes)
    levels = _Levels(store)
    total = dict(live)  # edges of generation 0 by partition
    fired = {p: 0 for p in total}  # edges of visited sources by partition
    root_rows = spark.createDataFrame([(int(r),) for r in sorted(set(roots))], "v bigint").withColumns({"level": F.lit(0), "parent": F.lit(None).cast("bigint")}).withColumn("sp", cfg.layout.of(F.col("v")))

    def enter(df: DataFrame, level: int) -> tuple[DataFrame, dict[int, tuple[int, int]]]:
        """Stores a level with its out-degrees; returns it and (vertices, out-edges) by partition.

        Vertices not visited yet have their out-edges in partitions that still have
        a list, so the degrees of all others are not opened. Few partitions are
        counted while the level is written, more by reading it.
        """
        open_parts = [p for p, n in live.items() if n]
        known = df.join(degrees.where(F.col("sp").isin(open_parts)).select("v", "degree"), "v", "left").select("v", "level", "parent", "sp", F.coalesce("degree", F.lit(0)).alias("degree"))
        if cfg.layout.parts <= 16:
            seen = Observation()
            counts = [(F.count(F.when(F.col("sp") == p, 1)).alias(f"n{p}"), F.sum(F.when(F.col("sp") == p, F.col("degree"))).alias(f"e{p}")) for p in range(cfg.layout.parts)]
            stored = levels.add(known.observe(seen, *[c for pair in counts for c in pair]), level)
            told = seen.get
            return stored, {p: (told[f"n{p}"], told[f"e{p}"]) for p in range(cfg.layout.parts) if told[f"n{p}"]}
        stored = levels.add(known, level)
        return stored, {r[0]: (r[1], r[2]) for r in stored.groupBy("sp").agg(F.count("*"), F.sum("degree")).collect()}

    frontier, census = enter(root_rows, 0)
    visited_rows = sum(n for n, _ in census.values())
    updated = set(census)
    pending: list[tuple[str, int, list[Entry]]] = []
    rows: list[dict] = []
    targets = set(cfg.targets or [])
    i = 0

    def settle(needed: set[int] | None = None) -> int:
        """Takes finished residuals over, and waits for those of the ``needed`` partitions (None: of all).

        Returns how many partitions fell back to their old list.
        """
        lost = 0
        for one in list(pending):
            key, gen, entries = one
            if needed is not None and not needed & {e.sp for e in entries} and not writer.finished(key):
                continue
            pending.remove(one)
            if writer.await_or_cancel(key, cfg.residual_timeout_s):
                store.manifest.promote(entries)
                live.update({e.sp: e.n_edges for e in entries})
            else:
                store.manifest.cancelled(gen, [e.sp for e in entries])
                lost += len(entries)
        return lost

    while True:
        began = time.time()
        if cfg.skip == "no_updates":
            active = sorted(p for p in live if p in updated)
        elif cfg.skip == "no_new":
            active = sorted(p for p in live if p in census)
        else:
            active = sorted(live)
        fallen = settle(set(active))
        if cfg.tail_edges and i and sum(live.values()) <= cfg.tail_edges and cfg.max_level is None and not targets:
            fallen += settle()
            lists, seen = store.read(sorted(live)), levels.all().select(F.col("v").alias("dst"))
            if lists is not None:
                rest = tail_levels(lists.join(seen, "dst", "left_anti").select("src", "dst"), frontier.select("v"), i, cfg.tail_edges)
                known, found = enter(rest.select("v", F.col("level").cast("int").alias("level"), F.lit(None).cast("bigint").alias("parent"), cfg.layout.of(F.col("v")).alias("sp")), i + 1)
                new = sum(n for n, _ in found.values())
                blank = dict.fromkeys(("residual_out", "cancelled", "edges_dropped", "parts_skipped"), 0)
                rows.append(blank | {"iteration": i, "frontier": sum(n for n, _ in census.values()), "edges_in": sum(live.values()), "updates_out": sum(e for _, e in census.values()) + sum(e for _, e in found.values()), "residual_committed": False, "new_visited": new, "parts_active": len(live), "vertex_reads": visited_rows, "vertex_writes": new, "wall_ms": int(1000 * (time.time() - began))})
            break
        read = sum(live[p] for p in active)
        sent = sum(e for _, e in census.values())
        for p, (_, e) in census.items():
            fired[p] = fired.get(p, 0) + e
        rule = cfg.rule
        keeps = {p: (total[p] - fired[p] if rule != "frontier" else live[p] - census.get(p, (0, 0))[1]) for p in active}
        kept = sum(keeps.values())
        commit = bool(active) and cfg.policy.decide(i, read, kept)
        small_f = sum(n for n, _ in census.values()) <= cfg.broadcast_rows
        small_v = visited_rows <= cfg.broadcast_rows
        visited = levels.all()
        lists = store.frames(active)
        split_updates: DataFrame | None = None
        refused: list[int] = []
        if commit and lists:
            refused = [p for p in active if cfg.cancel_plan and cfg.cancel_plan(i, p)]
            wanted = [p for p in active if p not in refused]
            store.manifest.cancelled(i + 1, refused)
            one_pass = cfg.write == "single_pass" and rule == "visited" and not refused and not store.buckets and sent
            if one_pass:
                path = f"{store.root(i + 1)}/edges/gen={i + 1}"
                split(store.read(active), visited, i, small_v).write.mode("overwrite").partitionBy("out", "sp").parquet(path)
                split_updates = spark.read.schema("src bigint, dst bigint, sp int").parquet(f"{path}/out=update").select("dst", F.col("src").alias("parent"))
                for p in active:
                    live[p] = keeps[p]
                    if not keeps[p]:
                        store.manifest.entries.pop(p, None)
                store.manifest.promote([Entry(p, i + 1, f"{path}/out=keep", keeps[p], (i + 1) % len(store.roots)) for p in active if keeps[p]])
            for g in range(0 if one_pass else cfg.write_groups):
                group = wanted[g :: cfg.write_groups]
                sources = store.frames(group)
                if not sources:
                    continue
                path = f"{store.root(i + 1)}/edges/gen={i + 1}/group={g}"
                own = reduce(DataFrame.unionByName, [residual(x, frontier, visited, rule, small_f if rule == "frontier" else small_v) for x in sources])
                if rule == "both_ends":
                    own = own.persist()
                    found = {r[0]: r[1] for r in own.groupBy("sp").count().collect()}
                    keeps.update({p: found.get(p, 0) for p in group})
                    kept = sum(keeps.values())
                entries = [Entry(p, i + 1, path, keeps[p], (i + 1) % len(store.roots)) for p in group]
                key = f"{store.roots[0]}-{i + 1}-{g}"
                if not sum(e.n_edges for e in entries):
                    # nothing stays: the partitions have no list any more
                    for e in entries:
                        store.manifest.entries.pop(e.sp, None)
                        live[e.sp] = 0
                elif cfg.write == "async":
                    writer.submit(key, own, path)
                    pending.append((key, i + 1, entries))
                else:
                    store.write(own, path)
                    store.manifest.promote(entries)
                    live.update({e.sp: e.n_edges for e in entries})
        new_census: dict[int, tuple[int, int]] = {}
        next_updated: set[int] = set()
        if sent and lists:
            updates = combine(split_updates if split_updates is not None else reduce(DataFrame.unionByName, [scatter(x, frontier, small_f) for x in lists]))
            if not cfg.fuse or cfg.skip == "no_updates":
                path = f"{store.root(i + 1)}/updates/{i}"
                updates.withColumn("dp", cfg.layout.of(F.col("v"))).write.mode("overwrite").parquet(path)
                updates = spark.read.schema("v bigint, parent bigint, dp int").parquet(path)
                next_updated = {r[0] for r in updates.select("dp").distinct().collect()}
            frontier, new_census = enter(gather(updates, visited, i + 1, cfg, small_v), i + 1)
        new = sum(n for n, _ in new_census.values())
        rows.append(
            {
                "iteration": i,
                "frontier": sum(n for n, _ in census.values()),
                "edges_in": read,
                "updates_out": sent,
                "residual_out": kept,
                "residual_committed": commit,
                "new_visited": new,
                "parts_active": len(active),
                "parts_skipped": len(live) - len(active),
                "cancelled": len(refused) + fallen,
                "edges_dropped": (read - kept) if commit else 0,
                "vertex_reads": visited_rows * (1 if cfg.fuse else 2),
                "vertex_writes": new,
                "wall_ms": int(1000 * (time.time() - began)),
            }
        )
        visited_rows += new
        census, updated = new_census, next_updated or set(new_census)
        i += 1
        if not new or (cfg.max_level is not None and i >= cfg.max_level):
            break
        if targets and frontier.where(F.col("v").isin(list(targets))).limit(1).count():
            break
        if not pending:
            # a write under way may still read the levels
            levels.merge()
        store.drop_unused(i - 1)
    settle()
    store.drop_unused(1 << 60)
    store.manifest.save()
    return TraversalResult(levels.all().select("v", F.col("level").cast("bigint").alias("level"), "parent"), rows, store.manifest.history, spark)


def reachable(edges: DataFrame, roots: list[int], cfg: RunConfig | None = None) -> DataFrame:
    """``(v)``: just the vertices that can be reached."""
    return trim_bfs(edges, roots, cfg).vertices.select("v")
