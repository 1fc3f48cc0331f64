"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

``BENCH_GRAPHS`` limits the graphs, ``BENCH_REPEATS`` sets the repeats of a run (the median counts).
"""

from __future__ import annotations

import json
import os
import statistics
import sys

from pyspark.sql import SparkSession

from ebbgraph.functions import measures
from ebbgraph.functions.sweeps import counts_of
from ebbgraph.operators import baselines
from ebbgraph.plans.config import RunConfig, TrimPolicy, layout_kind_mod, layout_mod
from ebbgraph.plans.store import shared_folder
from ebbgraph.plans.traverse import trim_bfs
from ebbgraph.sources.graphs import GRAPHS, rmat

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
REPEATS = int(os.environ.get("BENCH_REPEATS", "3"))
CHOSEN = os.environ.get("BENCH_GRAPHS", "cust_order_part,star_und,part_next,rmat16,rmat18,rmat20").split(",")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.scheduler.mode", "FAIR")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    home = shared_folder(spark)
    seconds: dict[str, float] = {}
    ledger: dict[str, dict] = {}

    def runs(name: str) -> dict:
        if name.startswith("rmat"):
            edges, root, layout = rmat(spark, int(name[4:])), 0, layout_mod(8)
        else:
            graph = GRAPHS[name]
            edges, root = graph.build(spark, SF), graph.root
            layout = layout_kind_mod(1, graph.stride) if graph.stride > 1 else layout_mod(8)
        path = f"{home}/bench-{name}"
        edges.write.mode("overwrite").parquet(path)
        stored = spark.read.parquet(path)
        shards = baselines.build_shards(stored, 8)
        return {
            "trim": lambda: trim_bfs(stored, [root], RunConfig(layout=layout, policy=TrimPolicy.break_even(job_edges=300_000), skip="no_new", write="async", tail_edges=500_000)),
            "edge_stream": lambda: baselines.edge_stream_bfs(stored, [root], RunConfig(layout=layout)),
            "interval_shard": lambda: baselines.interval_shard_bfs(shards, [root]),
        }

    for run in runs("part_next").values():  # warm-up
        run()
    for name in CHOSEN:
        for kind, run in runs(name).items():
            taken = [measures.measured(spark, run) for _ in range(1 if name == "rmat20" else REPEATS)]
            result, cost = taken[-1]
            # the loop alone: laying the edges out is preprocessing, as building shards is
            loops = [sum(r["wall_ms"] for r in x.rows) / 1000 for x, _ in taken]
            counts = counts_of(result)
            seconds[f"{kind}_{name}"] = round(statistics.median(loops), 2)
            ledger[f"{kind}_{name}"] = {
                "edges_in": counts[0], "residual_written": counts[2], "commits": counts[3], "parts_skipped": counts[4], "input_bytes": counts[6], "total_bytes": counts[7],
                "read_bytes": cost.read_bytes, "written_bytes": cost.written_bytes, "wait": round(cost.wait, 3), "with_layout_s": round(cost.seconds, 2), "teps": int(measures.edges_per_second(result)),
            }
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "sf": SF, "ledger": ledger}))
    sys.stdout.flush()


if __name__ == "__main__":
    main()
