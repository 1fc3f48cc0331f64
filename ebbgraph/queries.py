"""Registered queries: traversal, baselines, measures, applications and operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import graph_sql as sql
from .functions import measures
from .operators import apps, baselines
from .plans.config import RunConfig, TrimPolicy, layout_mod
from .plans.traverse import TraversalResult, trim_bfs
from .sources.graphs import GRAPHS, _kind, rmat_events

Query = Callable[[SparkSession, str], DataFrame]
PARTS = 8
#: Live edges at which one task finishes a traversal. Neighbour lists are long in levels but have few edges a vertex, so
#: theirs is the most that such a task takes; beyond it, levels run over all tasks until so few are left.
TAIL = {"knn": 1_000_000}
LEDGER = ["iteration", "frontier", "edges_in", "updates_out", "residual_out", "new_visited"]


def build(spark: SparkSession, sf_dir: str, graph: str) -> DataFrame:
    return GRAPHS[graph].build(spark, sf_dir)


def root_of(graph: str) -> int:
    return GRAPHS[graph].root


def traverse(spark: SparkSession, sf_dir: str, graph: str, **options) -> TraversalResult:
    cfg = RunConfig(layout=layout_mod(options.pop("parts", PARTS), GRAPHS[graph].stride), **options)
    return trim_bfs(build(spark, sf_dir, graph), [root_of(graph)], cfg)


def _ledger(graph: str, extra: tuple[str, ...] = (), **options) -> Query:
    return lambda spark, d: traverse(spark, d, graph, **options).ledger.select(*LEDGER, *extra)


def _total(spark: SparkSession, d: str, graph: str) -> DataFrame:
    run = traverse(spark, d, graph, policy=TrimPolicy.always())
    return spark.createDataFrame([(measures.input_data(run), measures.total_data(run))], "input_bytes bigint, total_bytes bigint")


def _cut(spark: SparkSession, d: str, graph: str) -> DataFrame:
    trimmed = sum(r["edges_in"] for r in traverse(spark, d, graph, policy=TrimPolicy.always()).rows)
    plain = sum(r["edges_in"] for r in baselines.edge_stream_bfs(build(spark, d, graph), [root_of(graph)], RunConfig(layout=layout_mod(PARTS, GRAPHS[graph].stride))).rows)
    return spark.createDataFrame([(plain, trimmed, round(measures.reduction(trimmed, plain), 6))], "untrimmed bigint, trimmed bigint, read_cut double")


def _profile(spark: SparkSession, d: str, graph: str) -> DataFrame:
    return measures.graph_profile(build(spark, d, graph), traverse(spark, d, graph).vertices)


def _shards(spark: SparkSession, d: str, graph: str, mode: str) -> TraversalResult:
    return baselines.interval_shard_bfs(baselines.build_shards(build(spark, d, graph), 4), [root_of(graph)], mode)


def _unreached(spark: SparkSession, d: str, graph: str) -> DataFrame:
    e = build(spark, d, graph)
    return e.select(F.explode(F.array("src", "dst")).alias("v")).distinct().join(traverse(spark, d, graph).vertices, "v", "left_anti")


def _path(spark: SparkSession, d: str, graph: str, target: int) -> DataFrame:
    path = apps.shortest_path(build(spark, d, graph), root_of(graph), target, RunConfig(layout=layout_mod(PARTS, GRAPHS[graph].stride)))
    return path.agg(F.max("step").alias("hops")).where("hops is not null")


def catalogue() -> dict[str, tuple[Query, str]]:
    """Name to query and DuckDB SQL."""
    out: dict[str, tuple[Query, str]] = {}

    def add(name: str, query: Query, oracle: str) -> None:
        out[name] = (query, oracle)

    always = TrimPolicy.always()
    for g in GRAPHS:
        add(f"graph_{g}", lambda s, d, g=g: build(s, d, g).select("src", "dst"), f"SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM ({sql.EDGES[g]})")
        add(f"bfs_hist_{g}", lambda s, d, g=g: apps.level_histogram(traverse(s, d, g, tail_edges=TAIL.get(g, 20_000)).vertices), sql.histogram(g))
    for scale in (10, 12):
        # read from a table; the traversals of rmat10 and rmat12 keep the generated graphs of a fixed size
        add(f"graph_rmat{scale}", lambda s, d, scale=scale: rmat_events(s, d, scale), f"SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM ({sql.rmat_events_sql(scale)})")
    for g in ("order_part", "cust_order_part", "star_und", "star_dag", "part_next", "user_hour", "order_chain", "knn", "rmat10"):
        add(f"bfs_levels_{g}", lambda s, d, g=g: traverse(s, d, g, tail_edges=TAIL.get(g)).vertices.select("v", "level"), sql.levels(g))
    for g in ("order_part", "star_und", "part_next"):
        add(f"bfs_parent_{g}", lambda s, d, g=g: traverse(s, d, g).vertices.select("v", "level", "parent"), sql.parents(g))
    for g in ("order_part", "star_und", "order_chain", "rmat12"):
        add(f"profile_{g}", lambda s, d, g=g: _profile(s, d, g), sql.profile(g))
    for g in ("star_dag", "doc_line", "page_link"):
        add(f"reach_{g}", lambda s, d, g=g: traverse(s, d, g).vertices.select("v"), f"{sql.with_levels(g)} SELECT v FROM bfs")
        add(f"unreached_{g}", lambda s, d, g=g: _unreached(s, d, g), sql.unreached(g))
    for g in ("cust_order_part", "star_und", "order_chain", "rmat10"):
        add(f"ledger_untrimmed_{g}", _ledger(g, policy=TrimPolicy.never()), sql.ledger_untrimmed(g))
        add(f"ledger_trim_{g}", _ledger(g, policy=always), sql.ledger_trim(g))
        add(f"ledger_theta_{g}", _ledger(g, policy=TrimPolicy.when_kept_at_most(0.75)), sql.ledger_theta(g, 0.75))
        add(f"read_cut_{g}", lambda s, d, g=g: _cut(s, d, g), sql.read_cut(g))
    for g in ("cust_order_part", "star_und", "rmat10"):
        add(f"ledger_after2_{g}", _ledger(g, policy=TrimPolicy.after(2)), sql.ledger_after(g, 2))
        add(f"ledger_literal_{g}", _ledger(g, policy=TrimPolicy.after(2), rule="frontier"), sql.ledger_literal(g, 2))
        add(f"ledger_skip_{g}", _ledger(g, ("parts_active", "parts_skipped"), policy=always, skip="no_updates"), sql.ledger_skip(g, PARTS))
        add(f"ledger_cancel_{g}", _ledger(g, policy=always, cancel_plan=lambda i, p: i % 2 == 0 and p % 2 == 1), sql.ledger_cancel(g, PARTS))
        add(f"curve_{g}", lambda s, d, g=g: measures.convergence_curve(traverse(s, d, g, policy=always).ledger), sql.curve(g))
        add(f"total_data_{g}", lambda s, d, g=g: _total(s, d, g), sql.total_data(g))
        add(f"ledger_skip_new_{g}", _ledger(g, ("parts_active", "parts_skipped"), policy=always, skip="no_new"), sql.ledger_skip_new(g, PARTS))
    for g in ("order_part", "star_und", "part_next", "rmat10"):
        add(f"shard_ledger_{g}", lambda s, d, g=g: _shards(s, d, g, "sync").ledger.select("iteration", "frontier", "edges_in", "updates_out", "new_visited", "parts_active"), sql.shard_ledger(g, 4))
    for g in ("order_part", "page_link"):
        add(f"diam_{g}", lambda s, d, g=g: s.createDataFrame([(apps.double_sweep_diameter(build(s, d, g), root_of(g)),)], "diameter bigint"), sql.double_sweep(g))
    g = "star_und"
    variants = {
        "async_two_volumes": {"policy": always, "write": "async", "write_groups": 2},
        "memory": {"policy": always, "store": "memory"},
        "unfused": {"policy": always, "fuse": False},
        "break_even": {"policy": TrimPolicy.break_even()},
        "skip_no_new": {"policy": always, "skip": "no_new"},
        "both_ends": {"policy": always, "rule": "both_ends"},
        "shuffled": {"policy": always, "broadcast_rows": 0},
        "bucketed": {"policy": always, "broadcast_rows": 0, "buckets": 8},
        "bucketed_skip": {"policy": TrimPolicy.when_kept_at_most(0.75), "buckets": 4, "skip": "no_new", "write": "async"},
        "single_pass": {"policy": always, "write": "single_pass"},
        "bounded_reads": {"policy": always, "max_partition_bytes": 1 << 20},
    }
    for name, options in variants.items():
        add(f"variant_{name}_{g}", lambda s, d, options=options: traverse(s, d, "star_und", **options).vertices.select("v", "level", "parent"), sql.parents(g))
    for g in ("order_part", "part_next"):
        add(f"stream_levels_{g}", lambda s, d, g=g: baselines.edge_stream_bfs(build(s, d, g), [root_of(g)]).vertices.select("v", "level"), sql.levels(g))
        add(f"shard_levels_{g}_sync", lambda s, d, g=g: _shards(s, d, g, "sync").vertices.select("v", "level"), sql.levels(g))
        add(f"shard_levels_{g}_in_place", lambda s, d, g=g: _shards(s, d, g, "in_place").vertices.select("v", "level"), sql.levels(g))
    add("recursive_sql_star_dag", lambda s, d: baselines.recursive_sql_bfs(build(s, d, "star_dag"), root_of("star_dag"), 8), sql.levels("star_dag"))
    for g in ("order_part", "page_link"):
        add(f"khop2_{g}", lambda s, d, g=g: apps.khop(build(s, d, g), [root_of(g)], 2), sql.khop(g, 2))
        add(f"ecc_{g}", lambda s, d, g=g: s.createDataFrame([(apps.eccentricity(build(s, d, g), root_of(g))[0],)], "eccentricity bigint"), sql.eccentricity(g))
        add(f"bipartite_{g}", lambda s, d, g=g: apps.bipartite_conflicts(build(s, d, g), root_of(g)), sql.conflicts(g))
    add("path_order_part", lambda s, d: _path(s, d, "order_part", _kind("part", 7)), sql.path_length("order_part", _kind("part", 7)))
    add("path_star_und", lambda s, d: _path(s, d, "star_und", _kind("part", 11)), sql.path_length("star_und", _kind("part", 11)))
    pair = [_kind("part", 0), _kind("part", 1)]
    add("multi_order_part", lambda s, d: apps.multi_bfs(build(s, d, "order_part"), pair), sql.multi("order_part", pair))
    for g in ("doc_line", "turns", "page_link"):
        add(f"components_{g}", lambda s, d, g=g: apps.components(build(s, d, g)), sql.components(g))
    add("balance_star_und", lambda s, d: measures.partition_balance(build(s, d, "star_und"), layout_mod(PARTS, 16).of), sql.balance("star_und", PARTS))
    from .operators.relational import catalogue as relational
    from .operators.surface import catalogue as surface

    return out | relational() | surface()


def queries() -> dict[str, Query]:
    return {k: q for k, (q, _) in catalogue().items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for k, (_, s) in catalogue().items() if s}
