"""More operators with their SQL: stored layouts, replayed streams, functions outside the JVM, the SQL surface, sources and experiments."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import graph_sql as sql
from ..functions import sweeps
from ..functions.arrow import WalkPath, degree_entropy, pack_id
from ..plans.config import RunConfig, TrimPolicy, layout_kind_mod, layout_mod
from ..plans.store import shared_folder
from ..plans.traverse import trim_bfs
from ..sources import files
from ..sources.graphs import GRAPHS, clean, reverse, table
from ..streaming import arrival

Query = Callable[[SparkSession, str], DataFrame]


def _home(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def replay(stream: DataFrame, home: str, mode: str = "append") -> DataFrame:
    """All that a stream gives for what is there now, written to files below ``home`` and read again."""
    stream.writeStream.format("parquet").option("path", f"{home}/out").option("checkpointLocation", f"{home}/log").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{home}/out")


def joined_buckets(spark: SparkSession, d: str, buckets: int = 8) -> DataFrame:
    """Orders and lines in equal buckets of the order's key: the join moves neither."""
    home, run = _home(spark, "bucketed"), uuid.uuid4().hex
    orders = files.save_bucketed(table(spark, d, "orders").select(F.col("o_orderkey").alias("k"), "o_orderstatus"), f"ebbgraph_orders_{run}", buckets, f"{home}/orders", "k")
    lines = files.save_bucketed(table(spark, d, "lineitem").select(F.col("l_orderkey").alias("k"), "l_partkey"), f"ebbgraph_lines_{run}", buckets, f"{home}/lines", "k")
    return orders.join(lines.hint("merge"), "k")


def pruned_at_run_time(spark: SparkSession, d: str) -> DataFrame:
    """Orders in a folder per priority; which folders are read follows from the other side of the join."""
    home = _home(spark, "pruned")
    table(spark, d, "orders").select("o_orderkey", "o_orderpriority").write.partitionBy("o_orderpriority").parquet(home)
    wanted = table(spark, d, "orders").groupBy("o_orderpriority").agg(F.min("o_orderkey").alias("first")).where("o_orderpriority like '%U%'")
    return spark.read.parquet(home).join(F.broadcast(wanted), "o_orderpriority").groupBy("o_orderpriority").agg(F.count("*").alias("n"))


def round_trip(spark: SparkSession, d: str, kind: str, graph: str = "part_next") -> DataFrame:
    """The edges of a graph, written and read in one of the file formats."""
    home, e = _home(spark, f"edges-{kind}"), GRAPHS[graph].build(spark, d)
    if kind == "binary":
        files.write_edge_binary(e, home, 8)
        return files.read_edge_binary(spark, home)
    if kind == "text":
        e.select(F.concat_ws("\t", "src", "dst").alias("value")).write.text(home)
        return files.read_edge_text(spark, home)
    if kind == "csv":
        e.write.csv(home, header=True)
        return files.read_edges_csv(spark, home)
    e.write.json(home)
    return files.read_edges_json(spark, home)


def views(spark: SparkSession, d: str, graph: str = "star_und") -> DataFrame:
    """Levels and ledger as views, asked in SQL through a function of the session."""
    run = trim_bfs(GRAPHS[graph].build(spark, d), [GRAPHS[graph].root], RunConfig(layout=layout_mod(8, GRAPHS[graph].stride), policy=TrimPolicy.always()))
    run.vertices.createOrReplaceTempView("levels")
    run.ledger.createOrReplaceTempView("ledger")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION kind_of(v BIGINT) RETURNS BIGINT RETURN v % 16")
    return spark.sql("SELECT l.level, kind_of(l.v) AS kind, count(*) AS n, max(g.edges_in) AS edges_in FROM levels l JOIN ledger g ON g.iteration = l.level GROUP BY ALL")


def methods(spark: SparkSession, d: str, graph: str) -> DataFrame:
    cfg = RunConfig(layout=layout_mod(8, GRAPHS[graph].stride), policy=TrimPolicy.always())
    return sweeps.compare_methods(GRAPHS[graph].build(spark, d), GRAPHS[graph].root, cfg, 4)


def _swept(graph: str, sweep: Callable[..., DataFrame], *more) -> Query:
    return lambda s, d: sweep(GRAPHS[graph].build(s, d), GRAPHS[graph].root, RunConfig(layout=layout_mod(8, GRAPHS[graph].stride), policy=TrimPolicy.always()), *more).drop("seconds", "read_bytes", "written_bytes", "shuffled_bytes", "wait", "teps")


def _sources(graph: str) -> str:
    return f"SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM ({sql.EDGES[graph]})"


def catalogue() -> dict[str, tuple[Query, str]]:
    """Name to query and DuckDB SQL; empty SQL where the rows depend on a run."""
    out: dict[str, tuple[Query, str]] = {}
    near = lambda got, exact: (F.abs(got - exact) <= 0.1 * exact).alias("near")
    li, od, ev, pg = (lambda s, d, n=n: table(s, d, n) for n in ("lineitem", "orders", "events", "pages"))
    out["op_join_bucketed"] = (lambda s, d: joined_buckets(s, d).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.sum("l_partkey").alias("parts")), "SELECT o_orderstatus, count(*) AS n, CAST(sum(l_partkey) AS BIGINT) AS parts FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
    out["op_join_pruned_at_run_time"] = (pruned_at_run_time, "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderpriority LIKE '%U%' GROUP BY 1")
    out["op_agg_sort"] = (lambda s, d: od(s, d).groupBy("o_custkey").agg(F.max("o_orderpriority").alias("top"), F.min("o_orderstatus").alias("least")), "SELECT o_custkey, max(o_orderpriority) AS top, min(o_orderstatus) AS least FROM orders GROUP BY 1")
    out["op_agg_approximate"] = (
        lambda s, d: li(s, d).groupBy("l_returnflag").agg(near(F.approx_count_distinct("l_partkey", 0.02), F.count_distinct("l_partkey")), (F.abs(F.percentile_approx("l_quantity", 0.5, 10_000) - F.percentile("l_quantity", 0.5)) <= 1).alias("near_median")),
        "SELECT DISTINCT l_returnflag, true AS near, true AS near_median FROM lineitem",
    )
    out["op_agg_grouping_sets"] = (
        lambda s, d: od(s, d).groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")),
        "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())",
    )
    out["op_agg_moments"] = (
        lambda s, d: li(s, d).groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_partkey"), 6).alias("corr"), F.round(F.skewness("l_quantity"), 4).alias("skew"), F.mode("l_linenumber", True).cast("bigint").alias("mode")),
        "SELECT l_returnflag, round(corr(l_quantity, l_partkey), 6) AS corr, round(avg(pow(l_quantity - m, 3)) / pow(avg(pow(l_quantity - m, 2)), 1.5), 4) AS skew, (SELECT CAST(l_linenumber AS BIGINT) FROM lineitem y WHERE y.l_returnflag = x.l_returnflag GROUP BY l_linenumber ORDER BY count(*) DESC, l_linenumber LIMIT 1) AS mode FROM (SELECT *, avg(l_quantity) OVER (PARTITION BY l_returnflag) AS m FROM lineitem) x GROUP BY l_returnflag",
    )
    out["op_agg_map"] = (
        lambda s, d: od(s, d).groupBy("o_custkey", "o_orderstatus").agg(F.count("*").alias("n")).groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m")).select("o_custkey", F.coalesce(F.element_at("m", F.lit("F")), F.lit(0)).alias("f"), F.size(F.map_filter("m", lambda k, v: v > 1)).cast("bigint").alias("many"), F.aggregate(F.map_values(F.transform_values("m", lambda k, v: v * 2)), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("twice")),
        "SELECT o_custkey, CAST(coalesce(sum(n) FILTER (o_orderstatus = 'F'), 0) AS BIGINT) AS f, count(*) FILTER (n > 1) AS many, CAST(2 * sum(n) AS BIGINT) AS twice FROM (SELECT o_custkey, o_orderstatus, count(*) AS n FROM orders GROUP BY 1, 2) GROUP BY 1",
    )
    hubs = lambda: Window.partitionBy(F.pmod("l_partkey", F.lit(16)))
    so_far = lambda: hubs().orderBy(F.desc("n"), "l_partkey").rowsBetween(Window.unboundedPreceding, 0)
    out["op_window_cumulative_share"] = (
        lambda s, d: li(s, d).groupBy("l_partkey").agg(F.count("*").alias("n")).select("l_partkey", F.round(F.sum("n").over(so_far()) / F.sum("n").over(hubs()), 6).alias("share")),
        "SELECT l_partkey, round(sum(n) OVER (PARTITION BY l_partkey % 16 ORDER BY n DESC, l_partkey ROWS UNBOUNDED PRECEDING) / sum(n) OVER (PARTITION BY l_partkey % 16), 6) AS share FROM (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1)",
    )
    out["op_parse_url"] = (lambda s, d: pg(s, d).select("page_id", F.expr("try_parse_url(url, 'HOST')").alias("host"), F.expr("try_parse_url(url, 'PROTOCOL')").alias("scheme")), "SELECT page_id, nullif(regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1), '') AS host, nullif(regexp_extract(url, '^([a-z]+)://', 1), '') AS scheme FROM pages")
    pairs = lambda s, d: li(s, d).select(F.when(F.col("l_linenumber") > 1, F.col("l_orderkey")).alias("src"), F.col("l_partkey").alias("dst"))
    out["op_reverse_clean"] = (lambda s, d: clean(reverse(pairs(s, d))), "SELECT DISTINCT l_partkey AS src, l_orderkey AS dst FROM lineitem WHERE l_linenumber > 1 AND l_partkey <> l_orderkey")
    out["op_degree_entropy"] = (
        lambda s, d: li(s, d).groupBy("l_suppkey", "l_partkey").agg(F.count("*").cast("double").alias("n")).groupBy("l_suppkey").agg(F.round(degree_entropy("n"), 6).alias("bits")),
        "SELECT l_suppkey, round(-sum(n / t * log2(n / t)), 6) + 0.0 AS bits FROM (SELECT *, sum(n) OVER (PARTITION BY l_suppkey) AS t FROM (SELECT l_suppkey, l_partkey, count(*) AS n FROM lineitem GROUP BY 1, 2)) GROUP BY 1",
    )
    out["op_pack_id"] = (lambda s, d: od(s, d).select(pack_id(F.col("o_orderkey").cast("bigint"), F.lit(3).cast("bigint")).alias("v")), "SELECT CAST(o_orderkey AS BIGINT) * 16 + 3 AS v FROM orders")

    def walks(s: SparkSession, d: str) -> DataFrame:
        s.udtf.register("walk_path", WalkPath)
        ev(s, d).select("event_id", F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("next")).where("next is not null").createOrReplaceTempView("one_step")
        return s.sql("SELECT event_id, w.step, w.v FROM one_step, LATERAL walk_path(map(event_id, next), event_id) w")

    lead = "(SELECT user_id, event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events)"
    out["op_walk_path"] = (walks, f"SELECT src AS event_id, CAST(0 AS BIGINT) AS step, src AS v FROM {lead} WHERE dst IS NOT NULL UNION ALL SELECT src, 1, dst FROM {lead} WHERE dst IS NOT NULL")
    out["op_sql_surface"] = (views, f"SELECT level, kind, n, edges_in FROM (SELECT level, v % 16 AS kind, count(*) AS n FROM ({sql.levels('star_und')}) GROUP BY ALL) JOIN ({sql.ledger_trim('star_und')}) ON iteration = level")
    stream = lambda s, d: arrival.stream_events(s, d, glob="events.parquet")
    out["stream_chain_events"] = (lambda s, d: replay(arrival.chain_edges(stream(s, d)), _home(s, "stream")), f"SELECT user_id, src, dst FROM {lead} WHERE dst IS NOT NULL")
    out["stream_with_customer"] = (lambda s, d: replay(arrival.with_customer(stream(s, d), table(s, d, "customer")), _home(s, "stream")).select("event_id", "c_mktsegment"), "SELECT event_id, c_mktsegment FROM events LEFT JOIN customer ON c_custkey = user_id")
    for kind in ("binary", "text", "csv", "json"):
        out[f"source_{kind}_part_next"] = (lambda s, d, kind=kind: round_trip(s, d, kind), _sources("part_next"))
    for g in ("star_und", "rmat10"):
        out[f"methods_{g}"] = (
            lambda s, d, g=g: methods(s, d, g).select("method", "edges_in"),
            f"SELECT 'trim' AS method, trimmed AS edges_in FROM ({sql.read_cut(g)}) UNION ALL SELECT 'edge_stream', untrimmed FROM ({sql.read_cut(g)}) UNION ALL SELECT 'interval_shard', CAST(sum(edges_in) AS BIGINT) FROM ({sql.shard_ledger(g, 4)})",
        )
    out["sweep_policies_order_chain"] = (_swept("order_chain", sweeps.sweep_policies, (0.5, 0.75), (2, 8)), "")
    out["sweep_skip_star_und"] = (_swept("star_und", sweeps.sweep_skip, [layout_mod(8, 16), layout_kind_mod(2, 16)]), "")
    out["sweep_memory_rmat10"] = (_swept("rmat10", sweeps.sweep_memory, [1 << 10, 1 << 14, 1 << 24], 1024, 12, 1 << 20), "")
    out["sweep_volumes_rmat10"] = (lambda s, d: sweeps.sweep_volumes(GRAPHS["rmat10"].build(s, d), 0, RunConfig(policy=TrimPolicy.always()), [_home(s, "volume-a"), _home(s, "volume-b")]).select("volumes", "edges_in", "commits"), "")
    return out
