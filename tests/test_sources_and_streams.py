import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from ebbgraph.functions.arrow import WalkPath, degree_entropy, entropy_of, pack_id
from ebbgraph.operators.baselines import local_bfs
from ebbgraph.plans.store import shared_folder
from ebbgraph.sources import files
from ebbgraph.streaming import arrival


def test_edge_files(spark, tmp_path):
    text = tmp_path / "edges.txt"
    text.write_text("# a comment\n1 2\n3\t4\nbad line\n5,6\n\n7\n")
    assert {tuple(r) for r in files.read_edge_text(spark, str(text)).collect()} == {(1, 2), (3, 4), (5, 6)}
    e = spark.createDataFrame([(i, i * 10) for i in range(2600)], "src bigint, dst bigint")
    for width in (4, 8):
        path = str(tmp_path / f"binary{width}")
        files.write_edge_binary(e, path, width)
        assert {tuple(r) for r in files.read_edge_binary(spark, path).collect()} == {(i, i * 10) for i in range(2600)}
    e.limit(5).write.csv(str(tmp_path / "csv"), header=True)
    e.limit(5).write.json(str(tmp_path / "json"))
    assert files.read_edges_csv(spark, str(tmp_path / "csv")).count() == 5
    assert files.read_edges_json(spark, str(tmp_path / "json")).count() == 5


def test_arrow_functions(spark):
    df = spark.createDataFrame([(1, 4.0), (1, 4.0), (2, 1.0)], "k bigint, degree double")
    got = dict(map(tuple, df.groupBy("k").agg(degree_entropy("degree")).collect()))
    assert got[1] == pytest.approx(entropy_of([4, 4])) and got[2] == pytest.approx(0)
    assert df.select((pack_id(F.col("k"), F.lit(3).cast("bigint")) - (F.col("k") * 16 + 3)).alias("d")).distinct().collect() == [(0,)]
    spark.udtf.register("walk_path", WalkPath)
    assert [tuple(r) for r in spark.sql("SELECT * FROM walk_path(map(4L, 3L, 3L, 1L), 4L)").collect()] == [(0, 4), (1, 3), (2, 1)]


def drain(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


@pytest.fixture(scope="module")
def event_dir(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events"))
    ev = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    ev.withColumn("day", F.to_date("ts")).repartitionByRange(4, "ts").sortWithinPartitions("ts").drop("day").write.mode("overwrite").parquet(path)
    return path, ev


def test_streams_equal_batches(spark, event_dir):
    path, ev = event_dir
    counts = drain(arrival.windowed_counts(arrival.stream_events(spark, path), "1 day"), "counts", "complete")
    assert counts.agg(F.sum("n")).first()[0] == ev.count()
    chain = drain(arrival.chain_edges(arrival.stream_events(spark, path, 100)), "chain")
    assert chain.count() == ev.count() - ev.select("user_id").distinct().count()
    joined = drain(arrival.with_customer(arrival.stream_events(spark, path), spark.read.parquet("/root/testdata/sf0.001/customer.parquet")), "joined")
    assert joined.count() == ev.count()


def test_inserted_edges_relax_levels(spark):
    edges = [(0, 1), (1, 2), (2, 3), (3, 4), (0, 3)]
    e = spark.createDataFrame(edges, "src bigint, dst bigint")
    old = spark.createDataFrame(list(local_bfs(edges[:4], [0]).items()), "v bigint, level bigint")
    root, turn = shared_folder(spark), [0]

    def keep(df):
        turn[0] += 1
        path = f"{root}/relax-test-{id(turn)}-{turn[0]}"
        df.write.mode("overwrite").parquet(path)
        return spark.read.parquet(path)

    new = arrival.relax_batch(spark.createDataFrame([(0, 3)], "src bigint, dst bigint"), e, old, keep)
    assert dict(map(tuple, new.collect())) == local_bfs(edges, [0])


def test_outer_joins_take_the_whole_tables(spark):
    import duckdb
    import __spark_entry__

    at = "/root/testdata/sf0.001"
    for how in ("full", "right"):
        name = f"op_join_{how}_tables"
        got = sorted(((r.k, r.j) for r in __spark_entry__.queries()[name](spark, at).collect()), key=str)
        db = duckdb.connect()
        for t in ("orders", "lineitem"):
            db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{at}/{t}.parquet'")
        assert got == sorted(db.execute(__spark_entry__.oracle_sql()[name]).fetchall(), key=str)
        assert any(k is None for k, _ in got) and any(None not in r for r in got)
        assert any(j is None for _, j in got) == (how == "full")
        assert max(j or 0 for _, j in got) > 300


def test_the_catalogue_needs_no_session():
    import os
    import subprocess
    import sys

    repo = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    code = "import __spark_entry__ as m; assert set(m.oracle_sql()) <= set(m.queries()); print(len(m.queries()))"
    got = subprocess.run([sys.executable, "-c", code], cwd=repo, capture_output=True, text=True, timeout=120)
    assert got.returncode == 0 and int(got.stdout) > 100, got.stderr[-1500:]


@pytest.mark.parametrize("scale", [10, 12])
def test_random_graphs_read_the_events(spark, tmp_path, scale):
    """An edge per event, whatever its id; another table gives another graph."""
    pq.write_table(pa.table({"event_id": pa.array([*range(500), 10**15, -7, None], pa.int64())}), tmp_path / "events.parquet")
    with duckdb.connect() as db:
        db.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
        want = sorted(db.sql(__spark_entry__.oracle_sql()[f"graph_rmat{scale}"]).fetchall())
    got = __spark_entry__.queries()[f"graph_rmat{scale}"](spark, str(tmp_path))
    assert sorted(map(tuple, got.collect())) == want
    assert got.inputFiles()
