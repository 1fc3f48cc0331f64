"""Cost and accuracy measures of runs."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.traverse import TraversalResult

#: Bytes of one record: an edge or update of two 64-bit ids, a vertex with its level.
EDGE_BYTES, UPDATE_BYTES, VERTEX_BYTES = 16, 16, 12


def input_data(result: TraversalResult) -> int:
    """Bytes read, by the records that each iteration reads."""
    return sum(EDGE_BYTES * r["edges_in"] + UPDATE_BYTES * r["updates_out"] + VERTEX_BYTES * r["vertex_reads"] for r in result.rows)


def total_data(result: TraversalResult) -> int:
    """Bytes read and written."""
    wrote = sum(UPDATE_BYTES * r["updates_out"] + VERTEX_BYTES * r["vertex_writes"] + (EDGE_BYTES * r["residual_out"] if r["residual_committed"] else 0) for r in result.rows)
    return input_data(result) + wrote


def reduction(ours: float, theirs: float) -> float:
    """The share saved against another method."""
    return 1 - ours / theirs if theirs else 0.0


def speedup(ours: TraversalResult, theirs: TraversalResult) -> float:
    spent = [sum(r["wall_ms"] for r in x.rows) for x in (ours, theirs)]
    return spent[1] / max(1, spent[0])


def edges_per_second(result: TraversalResult) -> float:
    """Edges of reached vertices by seconds."""
    return sum(r["updates_out"] for r in result.rows) / max(1e-3, sum(r["wall_ms"] for r in result.rows) / 1000)


def convergence_curve(ledger: DataFrame) -> DataFrame:
    """``(iteration, edges_in, share)``: how the list of useful edges shrinks."""
    first = F.first("edges_in").over(Window.partitionBy(F.lit(0)).orderBy("iteration"))
    return ledger.select("iteration", "edges_in", F.round(F.col("edges_in") / first, 6).alias("share"))


def compare_levels(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows ``(v, level)`` that only one side has; none if both are equal."""
    x, y = a.select("v", F.col("level").cast("bigint").alias("level")), b.select("v", F.col("level").cast("bigint").alias("level"))
    return x.exceptAll(y).union(y.exceptAll(x))


def graph_profile(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """One row ``(n_vertices, n_edges, max_out_degree, n_reached, depth)``."""
    ends = edges.select(F.explode(F.array("src", "dst")).alias("v")).agg(F.count_distinct("v").alias("n_vertices"))
    degree = edges.groupBy("src").agg(F.count("*").alias("d")).agg(F.coalesce(F.sum("d"), F.lit(0)).alias("n_edges"), F.max("d").alias("max_out_degree"))
    out = ends.crossJoin(degree)  # one row each
    if vertices is not None:
        out = out.crossJoin(vertices.agg(F.count("*").alias("n_reached"), F.max("level").alias("depth")))
    return out


def partition_balance(edges: DataFrame, sp) -> DataFrame:
    """``(sp, n_vertices, n_edges)``: vertices by any end, edges by their source."""
    e = edges.groupBy(sp(F.col("src")).cast("bigint").alias("sp")).agg(F.count("*").alias("n_edges"))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    n = ends.groupBy(sp(F.col("v")).cast("bigint").alias("sp")).agg(F.count("*").alias("n_vertices"))
    return n.join(e, "sp", "left").select("sp", "n_vertices", F.coalesce("n_edges", F.lit(0)).alias("n_edges"))


def stage_metrics(spark: SparkSession, after: int = -1) -> list[dict]:
    """Bytes read, written and shuffled and run times of the stages after ``after`` that Spark still remembers."""
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
    out = []
    for i in range(stages.size()):
        s = stages.apply(i)
        if s.stageId() > after:
            out.append({"stage": s.stageId(), "input_bytes": s.inputBytes(), "output_bytes": s.outputBytes(), "shuffle_write_bytes": s.shuffleWriteBytes(), "run_ms": s.executorRunTime(), "cpu_ms": s.executorCpuTime() / 1e6})
    return out


def wait_ratio(stages: list[dict]) -> float:
    """Share of task time in which the CPU was not busy: a stand-in for time spent waiting for data."""
    run = sum(s["run_ms"] for s in stages)
    return max(0.0, 1 - sum(s["cpu_ms"] for s in stages) / run) if run else 0.0


@dataclass(frozen=True)
class Cost:
    """What a run has cost: seconds, physical bytes, and the share of task time spent waiting."""

    seconds: float
    read_bytes: int
    written_bytes: int
    shuffled_bytes: int
    wait: float


def measured(spark: SparkSession, run: Callable[[], TraversalResult]) -> tuple[TraversalResult, Cost]:
    """Runs and measures; jobs of others that run meanwhile would be counted too."""
    before = max((s["stage"] for s in stage_metrics(spark)), default=-1)
    began = time.time()
    result = run()
    seconds = time.time() - began
    stages = stage_metrics(spark, before)
    total = {k: sum(s[k] for s in stages) for k in ("input_bytes", "output_bytes", "shuffle_write_bytes")}
    return result, Cost(seconds, total["input_bytes"], total["output_bytes"], total["shuffle_write_bytes"], wait_ratio(stages))


def fusion_saving(fused: TraversalResult, split: TraversalResult) -> float:
    """Share of vertex reads that running scatter and gather as one job saves."""
    reads = [sum(r["vertex_reads"] for r in x.rows) for x in (fused, split)]
    return reduction(*reads)
