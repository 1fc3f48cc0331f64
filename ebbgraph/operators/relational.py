"""Relational operators for building graphs out of tables and reading results, each with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.graphs import micros, table

Query = Callable[[SparkSession, str], DataFrame]


def asof_join(left: DataFrame, right: DataFrame, by: str, on: str, value: str, name: str) -> DataFrame:
    """Each left row with the last right ``value`` of the same ``by`` at or before its ``on``.

    One exchange by key: both sides are put together, and a window carries the
    latest value forward. At equal times right rows come first.
    """
    spare = [c for c in left.columns if c not in (by, on)]
    a = left.select(by, on, F.struct(*spare).alias("own"), F.lit(None).cast(dict(right.dtypes)[value]).alias(name), F.lit(1).alias("side"))
    b = right.select(by, on, F.lit(None).cast(a.schema["own"].dataType).alias("own"), F.col(value).alias(name), F.lit(0).alias("side"))
    ahead = Window.partitionBy(by).orderBy(on, "side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.unionByName(b).withColumn(name, F.last(name, ignorenulls=True).over(ahead)).where("side = 1").select(by, on, *[F.col(f"own.{c}").alias(c) for c in spare], name)


def within(events: DataFrame, seconds: int) -> DataFrame:
    """Pairs ``(src, dst)`` of one user's events at most ``seconds`` apart, the earlier id first: a range join by time cells."""
    cell = F.floor(micros("ts") / (seconds * 1_000_000))
    a = events.select("user_id", F.col("event_id").alias("src"), micros("ts").alias("ta"), cell.alias("cell"))
    b = events.select("user_id", F.col("event_id").alias("dst"), micros("ts").alias("tb"), F.explode(F.array(cell - 1, cell, cell + 1)).alias("cell"))
    return a.join(b, ["user_id", "cell"]).where((F.col("src") < F.col("dst")) & (F.abs(F.col("ta") - F.col("tb")) <= seconds * 1_000_000)).select("src", "dst")


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """``(key, total)`` in two steps, for keys that hold much of the table."""
    salted = df.groupBy(key, F.pmod(F.xxhash64(*df.columns), F.lit(salts)).alias("salt")).agg(F.sum(value).alias("part"))
    return salted.groupBy(key).agg(F.sum("part").alias("total"))


def catalogue() -> dict[str, tuple[Query, str]]:
    out: dict[str, tuple[Query, str]] = {}

    def add(name: str, query: Query, oracle: str) -> None:
        out[f"op_{name}"] = (query, oracle)

    def t(name: str) -> Callable[[SparkSession, str], DataFrame]:
        return lambda s, d: table(s, d, name)

    li, od, cu, ev, su, em, pg = (t(x) for x in ("lineitem", "orders", "customer", "events", "supplier", "embeddings", "pages"))
    def n() -> Column:
        return F.count("*").alias("n")

    # projections and filters
    add("endpoints", lambda s, d: li(s, d).select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst")), "SELECT l_orderkey AS src, l_partkey AS dst FROM lineitem")
    add("filter_range", lambda s, d: li(s, d).where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R")).groupBy("l_returnflag").agg(n()), "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A','R') GROUP BY 1")
    add("filter_like", lambda s, d: cu(s, d).where(F.col("c_name").like("%1%") & ~F.col("c_mktsegment").rlike("^B")).select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_name LIKE '%1%' AND NOT regexp_matches(c_mktsegment, '^B')")
    add("case_null", lambda s, d: od(s, d).select("o_orderkey", F.when(F.col("o_totalprice") > 100000, "big").when(F.col("o_totalprice") > 10000, "mid").otherwise("small").alias("size"), F.nullif(F.col("o_orderstatus"), F.lit("O")).alias("status")), "SELECT o_orderkey, CASE WHEN o_totalprice > 100000 THEN 'big' WHEN o_totalprice > 10000 THEN 'mid' ELSE 'small' END AS size, nullif(o_orderstatus, 'O') AS status FROM orders")
    add("sample_edges", lambda s, d: li(s, d).where(F.pmod("l_orderkey", F.lit(100)) < 10).select("l_orderkey", "l_partkey"), "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_orderkey % 100 < 10")
    add("induced", lambda s, d: li(s, d).select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst")).join(od(s, d).where("o_orderstatus = 'F'").select(F.col("o_orderkey").alias("src")), "src", "left_semi").join(t("part")(s, d).where("p_size < 10").select(F.col("p_partkey").alias("dst")), "dst", "left_semi").select("src", "dst"), "SELECT l_orderkey AS src, l_partkey AS dst FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_orderstatus = 'F') AND l_partkey IN (SELECT p_partkey FROM part WHERE p_size < 10)")
    # joins
    add("join_broadcast", lambda s, d: cu(s, d).join(F.broadcast(t("nation")(s, d)), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(n()), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
    add("join_shuffle_hash", lambda s, d: od(s, d).hint("shuffle_hash").join(cu(s, d), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(n()), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
    add("join_semi", lambda s, d: od(s, d).join(li(s, d), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
    add("join_anti", lambda s, d: od(s, d).join(li(s, d), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
    per_order = lambda s, d: li(s, d).groupBy("l_orderkey").agg(F.count("*").alias("lines"))
    add("join_left", lambda s, d: od(s, d).join(per_order(s, d), F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("lines", F.lit(0)).alias("lines")), "SELECT o_orderkey, count(l_orderkey) AS lines FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
    # outer joins of whole tables: either side has keys that the other lacks
    flagged = lambda s, d: (od(s, d).where("o_orderstatus = 'F'").select(F.col("o_orderkey").alias("k")), li(s, d).where("l_returnflag = 'R'").select(F.col("l_orderkey").alias("j")).distinct())
    for how, word in (("full", "FULL"), ("right", "RIGHT")):

        def whole_join(s, d, how=how):
            a, b = flagged(s, d)
            return a.join(b, a.k == b.j, how)

        add(f"join_{how}_tables", whole_join, f"SELECT k, j FROM (SELECT o_orderkey AS k FROM orders WHERE o_orderstatus = 'F') {word} JOIN (SELECT DISTINCT l_orderkey AS j FROM lineitem WHERE l_returnflag = 'R') ON k = j")
    add("join_null_safe", lambda s, d: od(s, d).select("o_orderkey", F.nullif(F.col("o_orderstatus"), F.lit("O")).alias("x")).join(s.createDataFrame([(None,), ("F",)], "y string"), F.col("x").eqNullSafe(F.col("y"))).select("o_orderkey", "y"), "SELECT o_orderkey, y FROM (SELECT o_orderkey, nullif(o_orderstatus, 'O') AS x FROM orders) JOIN (VALUES (NULL), ('F')) t(y) ON x IS NOT DISTINCT FROM y")
    pair = lambda s, d: li(s, d).select("l_orderkey", F.col("l_partkey").alias("a")).distinct().join(li(s, d).select("l_orderkey", F.col("l_partkey").alias("b")).distinct(), "l_orderkey").where("a < b")
    add("join_self_pairs", lambda s, d: pair(s, d).groupBy("a", "b").agg(n()), "SELECT a, b, count(*) AS n FROM (SELECT DISTINCT l_orderkey, l_partkey AS a FROM lineitem) JOIN (SELECT DISTINCT l_orderkey, l_partkey AS b FROM lineitem) USING (l_orderkey) WHERE a < b GROUP BY a, b")
    star = lambda s, d: cu(s, d).join(od(s, d), F.col("c_custkey") == F.col("o_custkey")).join(li(s, d), F.col("o_orderkey") == F.col("l_orderkey")).join(su(s, d), F.col("l_suppkey") == F.col("s_suppkey"))
    add("join_star", lambda s, d: star(s, d).groupBy("c_nationkey", "s_nationkey").agg(n()), "SELECT c_nationkey, s_nationkey, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2")
    add("join_range_within", lambda s, d: within(ev(s, d), 3600), "SELECT a.event_id AS src, b.event_id AS dst FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000")
    clicks, buys = ("click", "purchase")
    kinds = lambda s, d, k: ev(s, d).where(F.col("event_type") == k)
    add("join_asof", lambda s, d: asof_join(kinds(s, d, buys).select("user_id", "ts", "event_id"), kinds(s, d, clicks).select("user_id", "ts", "value"), "user_id", "ts", "value", "last_value").select("event_id", "last_value"), f"SELECT a.event_id, b.value AS last_value FROM (SELECT * FROM events WHERE event_type = '{buys}') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = '{clicks}') b ON a.user_id = b.user_id AND a.ts >= b.ts")
    add("join_lateral", lambda s, d: em(s, d).select("vec_id", F.posexplode(F.slice("embedding", 1, 3)).alias("pos", "x")).select("vec_id", F.col("pos").cast("bigint").alias("pos"), F.col("x").cast("double").alias("x")), "SELECT vec_id, CAST(i - 1 AS BIGINT) AS pos, CAST(embedding[i] AS DOUBLE) AS x FROM embeddings, range(1, 4) r(i)")
    # aggregations
    add("agg_basic", lambda s, d: li(s, d).groupBy("l_returnflag", "l_linestatus").agg(n(), F.sum("l_quantity").alias("quantity"), F.min("l_partkey").alias("lo"), F.max("l_partkey").alias("hi"), F.count_if(F.col("l_discount") > 0.05).alias("discounted")), "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS quantity, min(l_partkey) AS lo, max(l_partkey) AS hi, count_if(l_discount > 0.05) AS discounted FROM lineitem GROUP BY 1, 2")
    add("agg_distinct", lambda s, d: li(s, d).groupBy("l_linenumber").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers")), "SELECT l_linenumber, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
    add("agg_rollup", lambda s, d: od(s, d).rollup("o_orderstatus", "o_orderpriority").agg(n()), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
    add("agg_cube", lambda s, d: od(s, d).cube("o_orderstatus", "o_orderpriority").agg(n(), F.grouping_id().alias("g")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping_id(o_orderstatus, o_orderpriority) AS BIGINT) AS g FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
    add("agg_pivot", lambda s, d: od(s, d).groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0), "SELECT o_orderpriority, count_if(o_orderstatus = 'F') AS F, count_if(o_orderstatus = 'O') AS O, count_if(o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
    add("agg_unpivot", lambda s, d: su(s, d).select(F.col("s_suppkey").alias("k"), F.col("s_nationkey").cast("bigint").alias("nation"), F.col("s_suppkey").alias("own")).unpivot("k", ["nation", "own"], "what", "value"), "SELECT s_suppkey AS k, 'nation' AS what, CAST(s_nationkey AS BIGINT) AS value FROM supplier UNION ALL SELECT s_suppkey, 'own', s_suppkey FROM supplier")
    add("agg_collect", lambda s, d: li(s, d).groupBy("l_orderkey").agg(F.array_join(F.array_sort(F.collect_set("l_partkey")).cast("array<string>"), ",").alias("parts")), "SELECT l_orderkey, array_to_string(list_sort(list(DISTINCT l_partkey)), ',') AS parts FROM lineitem GROUP BY 1")
    add("agg_having_hubs", lambda s, d: li(s, d).groupBy("l_partkey").agg(n()).where("n > 40"), "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 40")
    add("agg_max_by", lambda s, d: od(s, d).groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"), F.bool_or(F.col("o_orderstatus") == "F").alias("any_f")), "SELECT o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest, bool_or(o_orderstatus = 'F') AS any_f FROM orders GROUP BY 1")
    add("agg_percentile", lambda s, d: li(s, d).groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("median"), F.round(F.stddev("l_quantity"), 6).alias("sd")), "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median, round(stddev(l_quantity), 6) AS sd FROM lineitem GROUP BY 1")
    add("agg_bitmap", lambda s, d: li(s, d).groupBy(F.expr("bitmap_bucket_number(l_partkey)").alias("bucket")).agg(F.expr("bitmap_count(bitmap_construct_agg(bitmap_bit_position(l_partkey)))").alias("n")).groupBy().agg(F.sum("n").alias("n")), "SELECT CAST(count(DISTINCT l_partkey) AS BIGINT) AS n FROM lineitem")
    add("agg_salted", lambda s, d: salted_sum(ev(s, d).select("event_type", F.col("user_id").alias("x"), "event_id"), "event_type", "x"), "SELECT event_type, CAST(sum(user_id) AS BIGINT) AS total FROM events GROUP BY 1")
    # windows
    deg = lambda s, d: li(s, d).groupBy("l_partkey").agg(n())
    w = lambda: Window.partitionBy(F.pmod("l_partkey", F.lit(16))).orderBy(F.desc("n"), "l_partkey")
    add("window_ranks", lambda s, d: deg(s, d).select("l_partkey", F.row_number().over(w()).cast("bigint").alias("rn"), F.ntile(4).over(w()).cast("bigint").alias("quarter")), "SELECT l_partkey, row_number() OVER w AS rn, ntile(4) OVER w AS quarter FROM (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1) WINDOW w AS (PARTITION BY l_partkey % 16 ORDER BY n DESC, l_partkey)")
    by_n = lambda: Window.partitionBy(F.pmod("l_partkey", F.lit(16))).orderBy(F.desc("n"))
    add("window_dense", lambda s, d: deg(s, d).select("l_partkey", F.rank().over(by_n()).cast("bigint").alias("r"), F.dense_rank().over(by_n()).cast("bigint").alias("dr"), F.round(F.percent_rank().over(by_n()), 6).alias("pr"), F.round(F.cume_dist().over(by_n()), 6).alias("cd")), "SELECT l_partkey, rank() OVER w AS r, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1) WINDOW w AS (PARTITION BY l_partkey % 16 ORDER BY n DESC)")
    u = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
    add("window_lead_lag", lambda s, d: ev(s, d).select("event_id", F.lead("event_id").over(u()).alias("next"), F.lag("event_id", 2).over(u()).alias("before2")), "SELECT event_id, lead(event_id) OVER w AS next, lag(event_id, 2) OVER w AS before2 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
    add("window_running", lambda s, d: ev(s, d).select("event_id", F.sum("user_id").over(u().rowsBetween(Window.unboundedPreceding, -1)).alias("before"), F.count("*").over(u().rowsBetween(-1, 1)).alias("around")), "SELECT event_id, CAST(sum(user_id) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS BIGINT) AS before, count(*) OVER (w ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS around FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
    hour = lambda: Window.partitionBy("user_id").orderBy("sec").rangeBetween(-3600, 0)
    add("window_range", lambda s, d: ev(s, d).withColumn("sec", F.floor(micros("ts") / 1_000_000)).select("event_id", F.count("*").over(hour()).alias("last_hour")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
    whole = lambda: u().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    add("window_first_last", lambda s, d: ev(s, d).select("event_id", F.first("event_id").over(whole()).alias("first"), F.last("event_id").over(whole()).alias("last"), F.nth_value("event_id", 2).over(whole()).alias("second")), "SELECT event_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER w AS last, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
    # sorts, limits, top k
    add("top_hubs", lambda s, d: deg(s, d).orderBy(F.desc("n"), "l_partkey").limit(10), "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 ORDER BY n DESC, l_partkey LIMIT 10")
    add("limit_offset", lambda s, d: od(s, d).select("o_orderkey").orderBy("o_orderkey").offset(5).limit(7), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 7 OFFSET 5")
    add("top_per_group", lambda s, d: od(s, d).withColumn("r", F.row_number().over(Window.partitionBy("o_orderstatus").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 3").select("o_orderstatus", "o_orderkey"), "SELECT o_orderstatus, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) <= 3")
    # set operations
    sides = lambda s, d: (li(s, d).select(F.col("l_partkey").alias("v")), od(s, d).select(F.col("o_custkey").alias("v")))
    for name, word in (("union", "UNION"), ("intersect", "INTERSECT"), ("intersectAll", "INTERSECT ALL"), ("subtract", "EXCEPT"), ("exceptAll", "EXCEPT ALL")):

        def both(s, d, name=name):
            a, b = sides(s, d)
            return a.union(b).distinct() if name == "union" else getattr(a, name)(b)

        add(f"set_{name.lower()}", both, f"SELECT l_partkey AS v FROM lineitem {word} SELECT o_custkey FROM orders")
    # scalar functions
    add("string_functions", lambda s, d: pg(s, d).select("page_id", F.length("html").cast("bigint").alias("n"), F.md5("html").alias("md5"), F.lower(F.substring("url", 1, 12)).alias("head"), F.regexp_extract("url", r"://([^/]+)", 1).alias("host"), F.concat_ws("-", "page_id", F.lit("x")).alias("tag"), F.startswith("url", F.lit("https")).alias("https")), "SELECT page_id, CAST(length(html) AS BIGINT) AS n, md5(html) AS md5, lower(substring(url, 1, 12)) AS head, regexp_extract(url, '://([^/]+)', 1) AS host, concat_ws('-', page_id, 'x') AS tag, starts_with(url, 'https') AS https FROM pages")
    add("date_functions", lambda s, d: od(s, d).select("o_orderkey", F.year("o_orderdate").cast("bigint").alias("y"), F.date_format("o_orderdate", "yyyy-MM").alias("ym"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).cast("bigint").alias("days")), "SELECT o_orderkey, year(o_orderdate) AS y, strftime(o_orderdate, '%Y-%m') AS ym, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
    add("math_functions", lambda s, d: li(s, d).select("l_orderkey", "l_partkey", "l_suppkey", F.pmod("l_partkey", F.lit(7)).alias("m"), F.expr("l_partkey div 7").alias("q"), F.shiftleft("l_suppkey", 3).alias("sh"), F.col("l_partkey").bitwiseXOR(F.col("l_suppkey")).alias("x"), F.greatest("l_partkey", "l_suppkey").alias("g"), F.round(F.sqrt("l_extendedprice"), 6).alias("root")), "SELECT l_orderkey, l_partkey, l_suppkey, l_partkey % 7 AS m, l_partkey // 7 AS q, l_suppkey << 3 AS sh, xor(l_partkey, l_suppkey) AS x, greatest(l_partkey, l_suppkey) AS g, round(sqrt(l_extendedprice), 6) AS root FROM lineitem")
    add("array_functions", lambda s, d: em(s, d).select("vec_id", F.size("embedding").cast("bigint").alias("dims"), F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive"), F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 6).alias("norm2")), "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS dims, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 6) AS norm2 FROM embeddings")
    add("json_functions", lambda s, d: ev(s, d).select("event_id", F.from_json("props", "k bigint")["k"].alias("k"), F.get_json_object("props", "$.k").alias("raw")), "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, json_extract_string(props, '$.k') AS raw FROM events")
    add("map_struct", lambda s, d: od(s, d).select("o_orderkey", F.element_at(F.create_map(F.lit("F"), F.lit(1), F.lit("O"), F.lit(2)), F.col("o_orderstatus")).cast("bigint").alias("code"), F.struct(F.col("o_custkey").alias("c"))["c"].alias("cust")), "SELECT o_orderkey, CAST(CASE o_orderstatus WHEN 'F' THEN 1 WHEN 'O' THEN 2 END AS BIGINT) AS code, o_custkey AS cust FROM orders")
    add("try_cast", lambda s, d: ev(s, d).select("event_id", F.expr("try_cast(event_type as bigint)").alias("x"), F.try_divide(F.col("user_id"), F.lit(0)).alias("z")), "SELECT event_id, TRY_CAST(event_type AS BIGINT) AS x, CAST(NULL AS DOUBLE) AS z FROM events")
    return out
