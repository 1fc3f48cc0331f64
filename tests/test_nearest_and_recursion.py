"""Nearest neighbours against their SQL on odd vectors, and recursion over many paths."""

import duckdb
import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

import __spark_entry__
from ebbgraph import queries as engine
from ebbgraph.operators import baselines
from ebbgraph.sources.nearest import nearest


@pytest.fixture(scope="module")
def vectors(tmp_path_factory):
    """Copies, near ties, zero vectors, a null, a part that is not finite; ids out of order."""
    rng = np.random.default_rng(7)
    x = rng.normal(size=(400, 8)).astype(np.float32)
    x[:20] = x[0]
    x[20:30] = 2 * x[0]
    x[30:60] = x[31] * rng.uniform(0.5, 2, (30, 1)).astype(np.float32)
    x[100:103] = 0
    x[103, 2] = np.inf
    rows = [*x.tolist(), None]
    home = tmp_path_factory.mktemp("vectors")
    order = rng.permutation(len(rows))
    pq.write_table(pa.table({"vec_id": pa.array(order, pa.int64()), "embedding": pa.array([rows[k] for k in order], pa.list_(pa.float32())), "label": pa.array(order % 3, pa.int32())}), home / "embeddings.parquet")
    return str(home)


@pytest.mark.parametrize("name", ["graph_knn", "bfs_hist_knn", "bfs_levels_knn"])
def test_nearest_of_odd_vectors_equal_the_sql(spark, vectors, name):
    with duckdb.connect() as db:
        db.sql(f"CREATE VIEW embeddings AS SELECT * FROM '{vectors}/embeddings.parquet'")
        want = sorted(db.sql(__spark_entry__.oracle_sql()[name]).fetchall())
    assert sorted(map(tuple, __spark_entry__.queries()[name](spark, vectors).collect())) == want


def test_nearest_over_several_blocks(spark):
    rng = np.random.default_rng(8)
    x = rng.normal(size=(4500, 4))
    x[1000:1100] = x[5]
    rows = [(k, v) for k, v in enumerate(x.tolist())]
    got = {}
    for src, dst in nearest(spark.createDataFrame(rows, "vec_id bigint, x array<double>"), 3).collect():
        got.setdefault(src, set()).add(dst)
    norm = np.linalg.norm(x, axis=1)
    for src in (*range(0, 4500, 450), 5, 1000, 1099):
        cosine = np.round(x @ x[src] / (norm * norm[src]), 12)
        order = [k for k in np.lexsort((np.arange(4500), -cosine)).tolist() if k != src]
        assert got[src] == set(order[:3])
    assert spark.createDataFrame([], "vec_id bigint, x array<double>").transform(nearest, 3).count() == 0


def test_levels_of_more_than_a_few_neighbour_lists_end_in_one_task(spark, tmp_path, monkeypatch):
    x = np.random.default_rng(9).normal(size=(5200, 4)).astype(np.float32)
    pq.write_table(pa.table({"vec_id": pa.array(range(5200), pa.int64()), "embedding": pa.array(x.tolist(), pa.list_(pa.float32()))}), tmp_path / "embeddings.parquet")
    runs, plain = [], engine.trim_bfs
    monkeypatch.setattr(engine, "trim_bfs", lambda *a: runs.append(plain(*a)) or runs[-1])
    got = {name: sorted(map(tuple, engine.queries()[name](spark, str(tmp_path)).collect())) for name in ("bfs_levels_knn", "bfs_hist_knn")}
    assert [len(r.rows) for r in runs] == [2, 2]
    edges = engine.build(spark, str(tmp_path), "knn").collect()
    after = {}
    for src, dst in edges:
        after.setdefault(src, []).append(dst)
    level, now = {0: 0}, [0]
    while now:
        reach = sorted({w for v in now for w in after[v]} - level.keys())
        level |= dict.fromkeys(reach, level[now[0]] + 1)
        now = reach
    assert len(edges) == 20_800 and max(level.values()) > 5
    assert got["bfs_levels_knn"] == sorted(level.items())
    assert [r[:2] for r in got["bfs_hist_knn"]] == [(k, list(level.values()).count(k)) for k in range(max(level.values()) + 1)]


def test_recursion_does_not_multiply_paths(spark):
    """Seven layers of ten: a million paths to the last one, more rows than a recursion may have by default."""
    pairs = [(10 * layer + a, 10 * (layer + 1) + b) for layer in range(7) for a in range(10) for b in range(10)]
    edges = spark.createDataFrame([(-1, a) for a in range(10)] + pairs, "src bigint, dst bigint")
    limit = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(limit)
    got = {r.v: r.level for r in baselines.recursive_sql_bfs(edges, -1).collect()}
    assert got == {-1: 0} | {v: v // 10 + 1 for v in range(80)}
    assert spark.conf.get(limit) == before


def test_recursion_over_a_cycle_and_more_rows_than_the_limit(spark):
    spark.conf.set("spark.sql.cteRecursionRowLimit", 50)
    try:
        edges = spark.range(100).selectExpr("id AS src", "(id + 1) % 100 AS dst").union(spark.range(1, 60).selectExpr("0L AS src", "id AS dst"))
        assert {r.v: r.level for r in baselines.recursive_sql_bfs(edges, 0, 3).collect()} == {0: 0} | {v: 1 for v in range(1, 60)} | {60: 2, 61: 3}
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")
