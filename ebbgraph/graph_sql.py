"""DuckDB SQL that the registered queries are compared with."""

from __future__ import annotations

from .sources.graphs import GRAPHS, KINDS, QUADRANTS


def _v(key: str, kind: str) -> str:
    return f"CAST({key} AS BIGINT) * 16 + {KINDS[kind]}"


def _und(q: str) -> str:
    return f"SELECT src, dst FROM ({q}) UNION SELECT dst, src FROM ({q})"


_OP = f"SELECT {_v('l_orderkey', 'order')} AS src, {_v('l_partkey', 'part')} AS dst FROM lineitem"
_CO = f"SELECT {_v('o_custkey', 'customer')} AS src, {_v('o_orderkey', 'order')} AS dst FROM orders"
_STAR = f"""SELECT {_v('n_regionkey', 'region')} AS src, {_v('n_nationkey', 'nation')} AS dst FROM nation
 UNION SELECT {_v('c_nationkey', 'nation')}, {_v('c_custkey', 'customer')} FROM customer UNION {_CO} UNION {_OP}"""
_LEAD = "lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey)"


def rmat_sql(scale: int, edge_factor: int = 16) -> str:
    return _rmat(f"SELECT (i * 48271 + 12345) % 2147483647 AS x, CAST(0 AS BIGINT) AS src, CAST(0 AS BIGINT) AS dst FROM range({edge_factor << scale}) t(i)", scale)


def rmat_events_sql(scale: int) -> str:
    """One edge per row of ``events``; remainders of negative ids are lifted, so walks start alike."""
    start = "(event_id % 2147483647 + 2147483647) % 2147483647"
    return _rmat(f"SELECT ({start} * 48271 + 12345) % 2147483647 AS x, CAST(0 AS BIGINT) AS src, CAST(0 AS BIGINT) AS dst FROM events WHERE event_id IS NOT NULL", scale)


def _rmat(q: str, scale: int) -> str:
    a, b, c, _ = QUADRANTS
    for _ in range(scale):
        q = f"SELECT x, src * 2 + CAST((x // 7) % 100 >= {a + b} AS BIGINT) AS src, dst * 2 + CAST(((x // 7) % 100 >= {a} AND (x // 7) % 100 < {a + b}) OR (x // 7) % 100 >= {a + b + c} AS BIGINT) AS dst FROM (SELECT (x * 48271 + 11) % 2147483647 AS x, src, dst FROM ({q}))"
    return _und(f"SELECT src, dst FROM ({q}) WHERE src <> dst")


def _by_text(pairs: str, kind: str) -> str:
    return _und(f"SELECT own AS src, (dense_rank() OVER (ORDER BY t) - 1) * 16 + {KINDS[kind]} AS dst FROM ({pairs})")


EDGES: dict[str, str] = {
    "order_part": _und(_OP),
    "cust_order_part": _und(f"{_CO} UNION {_OP}"),
    "star_und": _und(f"{_STAR} UNION SELECT {_v('s_nationkey', 'nation')}, {_v('s_suppkey', 'supplier')} FROM supplier"),
    "star_dag": f"{_STAR} UNION SELECT {_v('l_partkey', 'part')}, {_v('l_suppkey', 'supplier')} FROM lineitem",
    "cust_supp": _und(f"SELECT {_v('o_custkey', 'customer')} AS src, {_v('l_suppkey', 'supplier')} AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey"),
    "part_supp": _und(f"SELECT {_v('l_partkey', 'part')} AS src, {_v('l_suppkey', 'supplier')} AS dst FROM lineitem"),
    "part_next": f"SELECT DISTINCT l_partkey AS src, nxt AS dst FROM (SELECT l_partkey, {_LEAD} AS nxt FROM lineitem) WHERE nxt IS NOT NULL",
    "user_next": "SELECT DISTINCT user_id AS src, nxt AS dst FROM (SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL",
    "user_hour": _und(f"SELECT {_v('user_id', 'user')} AS src, {_v('epoch_us(ts) // 3600000000', 'hour')} AS dst FROM events"),
    "order_chain": _und(
        f"SELECT {_v('o_orderkey', 'order')} AS src, {_v('nxt', 'order')} AS dst FROM (SELECT o_orderkey, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS nxt FROM orders) WHERE nxt IS NOT NULL UNION {_OP} WHERE l_linenumber = 1"
    ),
    "event_chain": "SELECT event_id AS src, nxt AS dst FROM (SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL",
    "turns": "SELECT DISTINCT conv_id * 1000 + turn AS src, conv_id * 1000 + turn + 1 AS dst FROM conversations",
    "page_link": _by_text(f"SELECT {_v('page_id', 'page')} AS own, unnest(regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)) AS t FROM pages", "href"),
    "doc_line": _by_text(f"SELECT own, trim(l, ' ') AS t FROM (SELECT {_v('doc_id', 'document')} AS own, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE length(trim(l, ' ')) > 30", "line"),
    "knn": "SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) DESC, b.vec_id) AS k FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE k <= 4",
    "rmat10": rmat_sql(10),
    "rmat12": rmat_sql(12),
}


def with_levels(graph: str, root: str | None = None) -> str:
    """``e(src, dst)`` and ``bfs(v, level)``."""
    at = root if root is not None else str(GRAPHS[graph].root)
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM ({EDGES[graph]})),
bfs(v, level) USING KEY (v) AS (
  SELECT CAST({at} AS BIGINT), CAST(0 AS BIGINT)
  UNION
  SELECT DISTINCT e.dst, b.level + 1 FROM bfs b JOIN e ON e.src = b.v LEFT JOIN recurring.bfs r ON r.v = e.dst WHERE r.v IS NULL
)"""


def with_iterations(graph: str) -> str:
    """Also ``lv(src, dst, level)`` of edges by their source, ``total(n)`` and ``it(i, frontier, u, kept, fresh)``."""
    return f"""{with_levels(graph)},
lv AS MATERIALIZED (SELECT e.src, e.dst, b.level FROM e LEFT JOIN bfs b ON b.v = e.src),
total AS (SELECT count(*) AS n FROM e),
it AS MATERIALIZED (
  SELECT f.level AS i, f.n AS frontier,
    (SELECT count(*) FROM lv WHERE lv.level = f.level) AS u,
    (SELECT count(*) FROM lv WHERE lv.level IS NULL OR lv.level > f.level) AS kept,
    (SELECT count(*) FROM bfs WHERE bfs.level = f.level + 1) AS fresh
  FROM (SELECT level, count(*) AS n FROM bfs GROUP BY level) f
)"""


def levels(graph: str) -> str:
    return f"{with_levels(graph)} SELECT v, level FROM bfs"


def histogram(graph: str) -> str:
    return f"{with_levels(graph)} SELECT level, count(*) AS n FROM bfs GROUP BY level"


def parents(graph: str) -> str:
    return f"{with_levels(graph)} SELECT c.v, c.level, min(p.v) AS parent FROM bfs c LEFT JOIN e ON e.dst = c.v LEFT JOIN bfs p ON p.v = e.src AND p.level = c.level - 1 GROUP BY c.v, c.level"


def unreached(graph: str) -> str:
    return f"{with_levels(graph)} SELECT v FROM (SELECT src AS v FROM e UNION SELECT dst FROM e) WHERE v NOT IN (SELECT v FROM bfs)"


def profile(graph: str) -> str:
    return f"""{with_levels(graph)} SELECT (SELECT count(*) FROM (SELECT src FROM e UNION SELECT dst FROM e)) AS n_vertices, (SELECT count(*) FROM e) AS n_edges,
(SELECT max(n) FROM (SELECT count(*) AS n FROM e GROUP BY src)) AS max_out_degree, count(*) AS n_reached, max(level) AS depth FROM bfs"""


_ROW = "i AS iteration, frontier, {read} AS edges_in, u AS updates_out, {kept} AS residual_out, fresh AS new_visited"


def _ledger(graph: str, read: str, more: str = "", source: str = "it", kept: str = "kept") -> str:
    return f"{with_iterations(graph)}{more} SELECT {_ROW.format(read=f'CAST({read} AS BIGINT)', kept=f'CAST({kept} AS BIGINT)')} FROM {source}"


def ledger_untrimmed(graph: str) -> str:
    return _ledger(graph, "(SELECT n FROM total)")


def ledger_trim(graph: str) -> str:
    return _ledger(graph, "kept + u")


def ledger_after(graph: str, k: int) -> str:
    return _ledger(graph, f"CASE WHEN i <= {k} THEN (SELECT n FROM total) ELSE kept + u END")


def ledger_literal(graph: str, k: int) -> str:
    gone = f"(SELECT coalesce(sum(u), 0) FROM it j WHERE j.i >= {k} AND j.i < it.i)"
    read = f"(SELECT n FROM total) - {gone}"
    return _ledger(graph, read, kept=f"{read} - u")


def ledger_theta(graph: str, share: float) -> str:
    more = f""", th(i, read) AS (
  SELECT CAST(0 AS BIGINT), (SELECT n FROM total)
  UNION ALL
  SELECT th.i + 1, CASE WHEN it.kept <= {share} * th.read THEN it.kept ELSE th.read END FROM th JOIN it ON it.i = th.i WHERE th.i < (SELECT max(i) FROM it)
)"""
    return _ledger(graph, "read", more, "it JOIN th USING (i)")


def _part(v: str, stride: int, parts: int) -> str:
    return f"(({v}) // {stride}) % {parts}"


def ledger_skip(graph: str, parts: int) -> str:
    stride = GRAPHS[graph].stride
    more = f""", act AS (
  SELECT CAST(0 AS BIGINT) AS i, {_part(str(GRAPHS[graph].root), stride, parts)} AS p
  UNION SELECT DISTINCT level + 1, {_part('dst', stride, parts)} FROM lv WHERE level IS NOT NULL
), own AS (SELECT i, p FROM act WHERE p IN (SELECT {_part('src', stride, parts)} FROM e)),
rd AS (SELECT own.i, count(lv.src) AS read, count(DISTINCT own.p) AS n_active FROM own LEFT JOIN lv ON {_part('lv.src', stride, parts)} = own.p AND (lv.level IS NULL OR lv.level >= own.i) GROUP BY own.i)"""
    live = f"(SELECT count(DISTINCT {_part('src', stride, parts)}) FROM e)"
    return f"{with_iterations(graph)}{more} SELECT i AS iteration, frontier, coalesce(read, 0) AS edges_in, u AS updates_out, coalesce(read, 0) - u AS residual_out, fresh AS new_visited, coalesce(n_active, 0) AS parts_active, {live} - coalesce(n_active, 0) AS parts_skipped FROM it LEFT JOIN rd USING (i)"


def ledger_cancel(graph: str, parts: int) -> str:
    """Odd partitions lose the residuals of even iterations."""
    part = _part("lv.src", GRAPHS[graph].stride, parts)
    # the last iteration before it.i whose residual an odd partition kept
    last = "CASE WHEN (it.i - 1) % 2 = 1 THEN it.i - 1 ELSE it.i - 2 END"
    read = f"(SELECT count(*) FROM lv WHERE lv.level IS NULL OR lv.level > CASE WHEN {part} % 2 = 0 THEN it.i - 1 ELSE {last} END)"
    return _ledger(graph, read)


def shard_ledger(graph: str, intervals: int) -> str:
    """Rounds over shards: the edges in the windows of the intervals that hold a vertex of the frontier."""
    return f"""{with_iterations(graph)},
span AS (SELECT min(dst) AS lo, (max(dst) - min(dst) + {intervals}) // {intervals} AS width FROM e),
own AS MATERIALIZED (SELECT DISTINCT level AS i, greatest(0, least({intervals - 1}, CAST(floor((v - lo) / width) AS BIGINT))) AS j FROM bfs, span),
cut AS MATERIALIZED (SELECT greatest(0, least({intervals - 1}, CAST(floor((src - lo) / width) AS BIGINT))) AS j, count(*) AS n FROM e, span GROUP BY 1),
rd AS (SELECT i, count(own.j) AS parts, CAST(coalesce(sum(cut.n), 0) AS BIGINT) AS read FROM own LEFT JOIN cut USING (j) GROUP BY i)
SELECT it.i AS iteration, frontier, read AS edges_in, u AS updates_out, fresh AS new_visited, parts AS parts_active FROM it JOIN rd USING (i)"""


def ledger_skip_new(graph: str, parts: int) -> str:
    """Partitions without a newly visited vertex are not read."""
    stride = GRAPHS[graph].stride
    more = f""", own AS (SELECT DISTINCT level AS i, {_part('v', stride, parts)} AS p FROM bfs WHERE {_part('v', stride, parts)} IN (SELECT {_part('src', stride, parts)} FROM e)),
rd AS (SELECT own.i, count(lv.src) AS read, count(DISTINCT own.p) AS n_active FROM own LEFT JOIN lv ON {_part('lv.src', stride, parts)} = own.p AND (lv.level IS NULL OR lv.level >= own.i) GROUP BY own.i)"""
    live = f"(SELECT count(DISTINCT {_part('src', stride, parts)}) FROM e)"
    return f"{with_iterations(graph)}{more} SELECT i AS iteration, frontier, coalesce(read, 0) AS edges_in, u AS updates_out, coalesce(read, 0) - u AS residual_out, fresh AS new_visited, coalesce(n_active, 0) AS parts_active, {live} - coalesce(n_active, 0) AS parts_skipped FROM it LEFT JOIN rd USING (i)"


def double_sweep(graph: str) -> str:
    """The eccentricity of the smallest of the vertices that lie farthest from the root, or the root's, if larger."""
    return f"""{with_levels(graph)},
far AS MATERIALIZED (SELECT v, level FROM bfs ORDER BY level DESC, v LIMIT 1),
again(v, level) USING KEY (v) AS (
  SELECT v, CAST(0 AS BIGINT) FROM far
  UNION
  SELECT DISTINCT e.dst, b.level + 1 FROM again b JOIN e ON e.src = b.v LEFT JOIN recurring.again r ON r.v = e.dst WHERE r.v IS NULL
) SELECT greatest((SELECT level FROM far), (SELECT max(level) FROM again)) AS diameter"""


def read_cut(graph: str) -> str:
    return f"{with_iterations(graph)} SELECT CAST(sum((SELECT n FROM total)) AS BIGINT) AS untrimmed, CAST(sum(kept + u) AS BIGINT) AS trimmed, round(1 - sum(kept + u) / sum((SELECT n FROM total)), 6) AS read_cut FROM it"


def curve(graph: str) -> str:
    return f"{with_iterations(graph)} SELECT i AS iteration, kept + u AS edges_in, round((kept + u) / (SELECT n FROM total), 6) AS share FROM it"


def total_data(graph: str) -> str:
    from .functions.measures import EDGE_BYTES as E
    from .functions.measures import UPDATE_BYTES as U
    from .functions.measures import VERTEX_BYTES as V

    seen = "(SELECT sum(frontier) FROM it j WHERE j.i <= it.i)"
    read = f"sum({E} * (kept + u) + {U} * u + {V} * {seen})"
    write = f"sum({U} * u + {V} * fresh + {E} * kept)"
    return f"{with_iterations(graph)} SELECT CAST({read} AS BIGINT) AS input_bytes, CAST({read} + {write} AS BIGINT) AS total_bytes FROM it"


def balance(graph: str, parts: int) -> str:
    s = GRAPHS[graph].stride
    return f"""WITH e AS (SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM ({EDGES[graph]})), v AS (SELECT src AS v FROM e UNION SELECT dst FROM e),
a AS (SELECT {_part('v', s, parts)} AS sp, count(*) AS n_vertices FROM v GROUP BY 1), b AS (SELECT {_part('src', s, parts)} AS sp, count(*) AS n_edges FROM e GROUP BY 1)
SELECT a.sp, n_vertices, coalesce(n_edges, 0) AS n_edges FROM a LEFT JOIN b USING (sp)"""


def khop(graph: str, k: int) -> str:
    return f"{with_levels(graph)} SELECT v, level FROM bfs WHERE level <= {k}"


def multi(graph: str, roots: list[int]) -> str:
    e = f"e AS MATERIALIZED (SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM ({EDGES[graph]}))"
    values = ", ".join(f"(CAST({r} AS BIGINT), CAST({r} AS BIGINT), CAST(0 AS BIGINT))" for r in roots)
    return f"""WITH RECURSIVE {e}, m(root, v, level) USING KEY (root, v) AS (
  SELECT * FROM (VALUES {values}) t(root, v, level)
  UNION
  SELECT DISTINCT m.root, e.dst, m.level + 1 FROM m JOIN e ON e.src = m.v LEFT JOIN recurring.m r ON r.root = m.root AND r.v = e.dst WHERE r.v IS NULL
) SELECT root, v, level FROM m"""


def components(graph: str) -> str:
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM ({EDGES[graph]}) UNION SELECT CAST(dst AS BIGINT), CAST(src AS BIGINT) FROM ({EDGES[graph]})),
c(v, component) USING KEY (v) AS (
  SELECT src, least(src, min(dst)) FROM e GROUP BY src
  UNION
  SELECT e.dst, min(c.component) FROM c JOIN e ON e.src = c.v JOIN recurring.c r ON r.v = e.dst WHERE c.component < r.component GROUP BY e.dst
) SELECT v, component FROM c"""


def path_length(graph: str, target: int) -> str:
    return f"{with_levels(graph)} SELECT level AS hops FROM bfs WHERE v = {target}"


def eccentricity(graph: str) -> str:
    return f"{with_levels(graph)} SELECT max(level) AS eccentricity FROM bfs"


def conflicts(graph: str) -> str:
    return f"{with_levels(graph)} SELECT count(*) AS conflicts FROM e JOIN bfs a ON a.v = e.src JOIN bfs b ON b.v = e.dst WHERE a.level % 2 = b.level % 2"
