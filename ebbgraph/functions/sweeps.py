"""Experiments: one run for each value of a parameter, as rows with what was read, written and spent."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession

from ..operators import baselines
from ..plans.config import Layout, RunConfig, TrimPolicy
from ..plans.traverse import TraversalResult, trim_bfs
from .measures import Cost, edges_per_second, input_data, measured, total_data

#: The columns that depend on the graph alone, not on the machine.
COUNTS = "edges_in bigint, updates_out bigint, residual_written bigint, commits bigint, parts_skipped bigint, cancelled bigint, input_bytes bigint, total_bytes bigint"
SPENT = "seconds double, read_bytes bigint, written_bytes bigint, shuffled_bytes bigint, wait double, teps double"


def counts_of(result: TraversalResult) -> tuple:
    rows = result.rows
    sums = {k: sum(r[k] for r in rows) for k in ("edges_in", "updates_out", "parts_skipped", "cancelled")}
    written = sum(r["residual_out"] for r in rows if r["residual_committed"])
    return sums["edges_in"], sums["updates_out"], written, sum(r["residual_committed"] for r in rows), sums["parts_skipped"], sums["cancelled"], input_data(result), total_data(result)


def _table(spark: SparkSession, label: str, runs: Iterable[tuple[object, TraversalResult, Cost]]) -> DataFrame:
    rows = [(value, *counts_of(r), c.seconds, c.read_bytes, c.written_bytes, c.shuffled_bytes, c.wait, edges_per_second(r)) for value, r, c in runs]
    return spark.createDataFrame(rows, f"{label}, {COUNTS}, {SPENT}")


def compare_methods(edges: DataFrame, root: int, cfg: RunConfig, intervals: int = 8) -> DataFrame:
    """``(method, counts, costs)`` of trimming, edge-stream and interval-shard runs; building the shards is not counted."""
    spark = edges.sparkSession
    shards = baselines.build_shards(edges, intervals)
    methods = {
        "trim": lambda: trim_bfs(edges, [root], cfg),
        "edge_stream": lambda: baselines.edge_stream_bfs(edges, [root], cfg),
        "interval_shard": lambda: baselines.interval_shard_bfs(shards, [root]),
    }
    return _table(spark, "method string", [(name, *measured(spark, run)) for name, run in methods.items()])


def _each(edges: DataFrame, root: int, label: str, configs: Iterable[tuple[object, RunConfig]]) -> DataFrame:
    spark = edges.sparkSession
    return _table(spark, label, [(value, *measured(spark, lambda c=c: trim_bfs(edges, [root], c))) for value, c in configs])


def sweep_policies(edges: DataFrame, root: int, cfg: RunConfig, shares: Iterable[float] = (0.25, 0.5, 0.75, 1.0), starts: Iterable[int] = (0, 1, 2, 4, 8)) -> DataFrame:
    """Delayed starts by kept share and by iteration: reads fall as writing begins earlier, writes rise."""
    policies = [TrimPolicy.when_kept_at_most(x) for x in shares] + [TrimPolicy.after(k) for k in starts]
    return _each(edges, root, "policy string", [(p.name, replace(cfg, policy=p)) for p in policies])


def sweep_skip(edges: DataFrame, root: int, cfg: RunConfig, layouts: Iterable[Layout]) -> DataFrame:
    """Selective scheduling by layout."""
    return _each(edges, root, "choice string", [(f"{x.name}/{skip or 'all'}", replace(cfg, layout=x, skip=skip)) for x in layouts for skip in (None, "no_updates", "no_new")])


def sweep_volumes(edges: DataFrame, root: int, cfg: RunConfig, volumes: list[str]) -> DataFrame:
    """Residuals and updates on the first volume, then in turn on the first two, three, ..."""
    return _each(edges, root, "volumes bigint", [(n, replace(cfg, volumes=volumes[:n])) for n in range(1, len(volumes) + 1)])


def sweep_memory(edges: DataFrame, root: int, cfg: RunConfig, budgets: Iterable[int], n_vertices: int, state_bytes: int = 12, edge_bytes: int = 0) -> DataFrame:
    """As many partitions as each budget asks for; lists are kept in memory once a budget holds all edges."""
    from ..plans.config import choose_parts, layout_mod

    def config(budget: int) -> RunConfig:
        return replace(cfg, layout=layout_mod(choose_parts(n_vertices, state_bytes, budget)), store="memory" if edge_bytes and edge_bytes <= budget else "files")

    return _each(edges, root, "budget_bytes bigint", [(b, config(b)) for b in budgets])


def sweep_storage(edges: DataFrame, root: int, cfg: RunConfig, folders: dict[str, str]) -> DataFrame:
    """The same run with its lists on each of several kinds of storage."""
    return _each(edges, root, "storage string", [(k, replace(cfg, volumes=[v])) for k, v in folders.items()])


def threads_command(script: str, threads: Iterable[int] = (1, 2, 4, 8)) -> list[list[str]]:
    """A session's threads are fixed when it starts, so each number needs a process of its own: the commands to run."""
    return [["env", f"BENCH_CPUS={n}", "python", script] for n in threads]
