"""Graphs on the given tables, and generated graphs. All are ``(src bigint, dst bigint)``.

Graphs with several kinds of vertices use ``key * 16 + kind``; ``STRIDE`` says
what a layout must divide by before it takes a remainder.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .nearest import nearest

# The last digit (base 16) of a vertex id by the kind of vertex.
KINDS = {"order": 0, "part": 1, "supplier": 2, "customer": 3, "nation": 4, "region": 5, "user": 6, "hour": 7, "page": 8, "href": 9, "document": 10, "line": 11}
STRIDE = 16


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A Parquet table of the data set."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vertex(key: Column | str, kind: str) -> Column:
    key = F.col(key) if isinstance(key, str) else key
    return key.cast("bigint") * STRIDE + KINDS[kind]


def micros(column: str) -> Column:
    """Microseconds since 1970 of a timestamp without zone, whatever the session's zone."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', {column})")


def edges(df: DataFrame, src: Column, dst: Column) -> DataFrame:
    return df.select(src.cast("bigint").alias("src"), dst.cast("bigint").alias("dst"))


def symmetrize(e: DataFrame) -> DataFrame:
    """Both directions of every edge, each once."""
    return e.unionByName(reverse(e)).distinct()


def reverse(e: DataFrame) -> DataFrame:
    return e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def clean(e: DataFrame, loops: bool = True, repeats: bool = True) -> DataFrame:
    """Without null ends, and on request without loops and repeated edges."""
    e = e.where("src is not null and dst is not null")
    if loops:
        e = e.where("src <> dst")
    return e.distinct() if repeats else e


def _lines(spark, d):
    return table(spark, d, "lineitem")


def order_part(spark: SparkSession, d: str) -> DataFrame:
    return symmetrize(edges(_lines(spark, d), vertex("l_orderkey", "order"), vertex("l_partkey", "part")))


def cust_order_part(spark: SparkSession, d: str) -> DataFrame:
    own = edges(table(spark, d, "orders"), vertex("o_custkey", "customer"), vertex("o_orderkey", "order"))
    return symmetrize(own.union(edges(_lines(spark, d), vertex("l_orderkey", "order"), vertex("l_partkey", "part"))))


def _star(spark, d, suppliers_by_nation: bool) -> DataFrame:
    nation = edges(table(spark, d, "nation"), vertex("n_regionkey", "region"), vertex("n_nationkey", "nation"))
    customer = edges(table(spark, d, "customer"), vertex("c_nationkey", "nation"), vertex("c_custkey", "customer"))
    order = edges(table(spark, d, "orders"), vertex("o_custkey", "customer"), vertex("o_orderkey", "order"))
    part = edges(_lines(spark, d), vertex("l_orderkey", "order"), vertex("l_partkey", "part"))
    if suppliers_by_nation:
        last = edges(table(spark, d, "supplier"), vertex("s_nationkey", "nation"), vertex("s_suppkey", "supplier"))
    else:
        last = edges(_lines(spark, d), vertex("l_partkey", "part"), vertex("l_suppkey", "supplier"))
    return nation.union(customer).union(order).union(part).union(last).distinct()


def star_und(spark: SparkSession, d: str) -> DataFrame:
    return symmetrize(_star(spark, d, True))


def star_dag(spark: SparkSession, d: str) -> DataFrame:
    return _star(spark, d, False)


def cust_supp(spark: SparkSession, d: str) -> DataFrame:
    bought = table(spark, d, "orders").join(_lines(spark, d), F.col("o_orderkey") == F.col("l_orderkey"))
    return symmetrize(edges(bought, vertex("o_custkey", "customer"), vertex("l_suppkey", "supplier")).distinct())


def part_supp(spark: SparkSession, d: str) -> DataFrame:
    return symmetrize(edges(_lines(spark, d), vertex("l_partkey", "part"), vertex("l_suppkey", "supplier")))


def _next(df: DataFrame, key: str, by: str, *order: str) -> DataFrame:
    following = F.lead(key).over(Window.partitionBy(by).orderBy(*order))
    return edges(df.withColumn("following", following), F.col(key), F.col("following")).where("dst is not null")


def part_next(spark: SparkSession, d: str) -> DataFrame:
    return _next(_lines(spark, d), "l_partkey", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").distinct()


def user_next(spark: SparkSession, d: str) -> DataFrame:
    """The user of each event and of the next one in time.

    The order is global, so it is cut into days: the last event of a day is
    followed by the first of the next day that has any. Only the days' first
    and last events meet in one window.
    """
    ev = table(spark, d, "events").select("ts", "event_id", "user_id", F.to_date("ts").alias("day"))
    inside = ev.withColumn("following", F.lead("user_id").over(Window.partitionBy("day").orderBy("ts", "event_id"))).where("following is not null")
    at = F.struct("ts", "event_id", "user_id")
    days = ev.groupBy("day").agg(F.min(at).alias("first"), F.max(at).alias("last"))
    across = days.select(F.col("last.user_id").alias("user_id"), F.lead("first.user_id").over(Window.orderBy("day")).alias("following")).where("following is not null")
    return edges(inside.select("user_id", "following").union(across), F.col("user_id"), F.col("following")).distinct()


def user_hour(spark: SparkSession, d: str) -> DataFrame:
    hour = F.floor(micros("ts") / 3_600_000_000)
    return symmetrize(edges(table(spark, d, "events"), vertex("user_id", "user"), vertex(hour, "hour")))


def order_chain(spark: SparkSession, d: str) -> DataFrame:
    orders = table(spark, d, "orders")
    following = F.lead("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    chain = edges(orders.withColumn("following", following).where("following is not null"), vertex("o_orderkey", "order"), vertex("following", "order"))
    first = edges(_lines(spark, d).where("l_linenumber = 1"), vertex("l_orderkey", "order"), vertex("l_partkey", "part"))
    return symmetrize(chain.union(first))


def event_chain(spark: SparkSession, d: str) -> DataFrame:
    return _next(table(spark, d, "events"), "event_id", "user_id", "ts", "event_id")


def turns(spark: SparkSession, d: str) -> DataFrame:
    at = F.col("conv_id") * 1000 + F.col("turn")
    return edges(table(spark, d, "conversations"), at, at + 1).distinct()


def _ranked(df: DataFrame, text: str) -> DataFrame:
    """``(text, rank)`` of the distinct texts, from 0 in byte order.

    Ranks are local positions in a range-partitioned sort plus the sizes of the
    ranges before, so no single task sees all texts.
    """
    ordered = df.select(text).distinct().repartitionByRange(text).sortWithinPartitions(text)
    placed = ordered.withColumn("wide", F.monotonically_increasing_id()).persist()
    part, own = F.shiftright("wide", 33), F.col("wide").bitwiseAND((1 << 33) - 1)
    sizes = placed.groupBy(part.alias("part")).agg(F.count("*").alias("n"))
    before = sizes.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    return placed.withColumn("part", part).join(F.broadcast(before), "part").select(text, (F.col("before") + own).alias("rank"))


def _by_text(df: DataFrame, key: Column, text: str, kind: str) -> DataFrame:
    pairs = df.select(key.alias("own"), text)
    return symmetrize(edges(pairs.join(_ranked(pairs, text), text), F.col("own"), vertex("rank", kind)))


def page_link(spark: SparkSession, d: str) -> DataFrame:
    found = table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r'href="(/[^"]*)"'), F.lit(1))).alias("href"))
    return _by_text(found, vertex("page_id", "page"), "href", "href")


def doc_line(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line"))
    return _by_text(lines.where(F.length("line") > 30), vertex("doc_id", "document"), "line", "line")


def knn(spark: SparkSession, d: str, k: int = 4) -> DataFrame:
    """Each vector's ``k`` nearest by cosine, exactly; ties to the smaller id. Compares all pairs, block against block."""
    v = table(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    return nearest(v, k)


# Quadrant shares in percent (57, 19, 19, 5), from the public benchmark's generator.
QUADRANTS = (57, 19, 19, 5)


def rmat(spark: SparkSession, scale: int, edge_factor: int = 16) -> DataFrame:
    """Recursive-matrix graph from integer arithmetic alone: both directions, no loops, each edge once.

    A linear congruential walk per edge picks a quadrant per bit. As one expression
    the walk outgrows what Spark compiles, so it runs over Arrow batches.
    """
    return rmat_of(spark.range(edge_factor << scale), scale)


def rmat_events(spark: SparkSession, d: str, scale: int) -> DataFrame:
    """The recursive-matrix graph with one edge drawn per row of ``events``, its walk started by ``event_id``."""
    return rmat_of(table(spark, d, "events").select("event_id").where("event_id is not null"), scale)


def rmat_of(starts: DataFrame, scale: int) -> DataFrame:
    """An edge for each of the numbers in the only column of ``starts``."""
    a, b, c, _ = QUADRANTS

    def walk(parts):
        for part in parts:
            x = (part.column(0).to_numpy() % 2147483647 * 48271 + 12345) % 2147483647
            src, dst = np.zeros(len(x), np.int64), np.zeros(len(x), np.int64)
            for _ in range(scale):
                x = (x * 48271 + 11) % 2147483647
                q = x // 7 % 100
                src = src * 2 + (q >= a + b)
                dst = dst * 2 + (((q >= a) & (q < a + b)) | (q >= a + b + c))
            apart = src != dst
            yield pa.RecordBatch.from_arrays([pa.array(src[apart]), pa.array(dst[apart])], names=["src", "dst"])

    return symmetrize(starts.mapInArrow(walk, "src bigint, dst bigint").distinct())


def path_graph(spark: SparkSession, n: int) -> DataFrame:
    return edges(spark.range(n - 1), F.col("id"), F.col("id") + 1)


def cycle_graph(spark: SparkSession, n: int) -> DataFrame:
    return edges(spark.range(n), F.col("id"), (F.col("id") + 1) % n)


def star_graph(spark: SparkSession, n: int) -> DataFrame:
    return edges(spark.range(1, n), F.lit(0), F.col("id"))


def complete_graph(spark: SparkSession, n: int) -> DataFrame:
    return edges(spark.range(n).select("id", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("other")), F.col("id"), F.col("other")).where("src <> dst")


def grid_graph(spark: SparkSession, rows: int, columns: int) -> DataFrame:
    cells = spark.range(rows * columns)
    right = edges(cells.where((F.col("id") % columns) < columns - 1), F.col("id"), F.col("id") + 1)
    down = edges(cells.where(F.col("id") < (rows - 1) * columns), F.col("id"), F.col("id") + columns)
    return symmetrize(right.union(down))


def tree_graph(spark: SparkSession, height: int) -> DataFrame:
    return edges(spark.range(1, (1 << (height + 1)) - 1), F.floor((F.col("id") - 1) / 2), F.col("id"))


@dataclass(frozen=True)
class Graph:
    """A named workload: builder, root, and whether ids carry a kind."""

    name: str
    build: Callable[[SparkSession, str], DataFrame]
    root: int
    stride: int = 1


def _kind(name: str, key: int = 0) -> int:
    return key * STRIDE + KINDS[name]


GRAPHS: dict[str, Graph] = {
    g.name: g
    for g in (
        Graph("order_part", order_part, _kind("part"), STRIDE),
        Graph("cust_order_part", cust_order_part, _kind("customer"), STRIDE),
        Graph("star_und", star_und, _kind("region"), STRIDE),
        Graph("star_dag", star_dag, _kind("region"), STRIDE),
        Graph("cust_supp", cust_supp, _kind("customer"), STRIDE),
        Graph("part_supp", part_supp, _kind("part"), STRIDE),
        Graph("part_next", part_next, 0),
        Graph("user_next", user_next, 0),
        Graph("user_hour", user_hour, _kind("user"), STRIDE),
        Graph("order_chain", order_chain, _kind("order"), STRIDE),
        Graph("event_chain", event_chain, 0),
        Graph("turns", turns, 0),
        Graph("page_link", page_link, _kind("page"), STRIDE),
        Graph("doc_line", doc_line, _kind("document"), STRIDE),
        Graph("knn", knn, 0),
        Graph("rmat10", lambda spark, d: rmat(spark, 10), 0),
        Graph("rmat12", lambda spark, d: rmat(spark, 12), 0),
    )
}
