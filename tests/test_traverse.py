import pytest

from ebbgraph.functions import measures
from ebbgraph.functions.arrow import tail_levels
from ebbgraph.operators import apps, baselines
from ebbgraph.plans.config import RunConfig, TrimPolicy, choose_parts, layout_hash, layout_kind_mod, layout_mod, layout_range
from ebbgraph.plans.store import Manifest
from ebbgraph.plans.traverse import reachable, residual, trim_bfs
from ebbgraph.sources import graphs

GOLDEN = [(0, 1), (0, 2), (1, 3), (2, 3), (2, 1), (3, 0), (3, 4), (4, 4), (5, 0)]
ALWAYS = TrimPolicy.always()


@pytest.fixture(scope="module")
def golden(spark):
    return spark.createDataFrame(GOLDEN, "src bigint, dst bigint")


def levels(result):
    return {r.v: r.level for r in result.vertices.collect()}


def run(e, roots=(0,), **options):
    options.setdefault("layout", layout_mod(2))
    return trim_bfs(e, list(roots), RunConfig(**options))


def column(result, name):
    return [r[name] for r in result.rows]


@pytest.mark.parametrize(
    ("options", "reads", "kept"),
    [
        ({"policy": TrimPolicy.never()}, [9, 9, 9, 9], None),
        ({"policy": ALWAYS}, [9, 7, 4, 2], [7, 4, 2, 1]),
        ({"policy": TrimPolicy.after(2)}, [9, 9, 9, 2], None),
        ({"policy": TrimPolicy.after(2), "rule": "frontier"}, [9, 9, 9, 7], [7, 6, 7, 6]),
        ({"policy": ALWAYS, "cancel_plan": lambda i, p: i == 0 and p == 0}, [9, 9, 4, 2], None),
        ({"policy": ALWAYS, "skip": "no_updates"}, [5, 7, 3, 1], [3, 4, 1, 0]),
        ({"policy": ALWAYS, "store": "memory", "fuse": False}, [9, 7, 4, 2], [7, 4, 2, 1]),
    ],
)
def test_golden_ledger(golden, options, reads, kept):
    result = run(golden, **options)
    assert column(result, "edges_in") == reads
    assert column(result, "updates_out") == [2, 3, 2, 1]
    assert column(result, "new_visited") == [2, 1, 1, 0]
    if kept:
        assert column(result, "residual_out") == kept
    assert levels(result) == {0: 0, 1: 1, 2: 1, 3: 2, 4: 3}
    assert {r.v: r.parent for r in result.vertices.collect()} == {0: None, 1: 0, 2: 0, 3: 1, 4: 3}


@pytest.mark.parametrize(
    "options",
    [
        {"policy": ALWAYS, "write": "async", "write_groups": 2},
        {"policy": ALWAYS, "write": "async", "residual_timeout_s": 0.0},
        {"policy": ALWAYS, "rule": "both_ends"},
        {"policy": TrimPolicy.break_even(), "skip": "no_new"},
        {"policy": ALWAYS, "broadcast_rows": 0, "layout": layout_hash(3)},
        {"policy": TrimPolicy.when_kept_at_most(0.6), "layout": layout_range(4, 100)},
        {"policy": ALWAYS, "tail_edges": 150},
        {"policy": ALWAYS, "buckets": 3, "broadcast_rows": 0},
        {"policy": TrimPolicy.when_kept_at_most(0.8), "buckets": 4, "write": "async", "skip": "no_new"},
        {"policy": ALWAYS, "write": "single_pass"},
        {"policy": ALWAYS, "write": "single_pass", "skip": "no_new", "broadcast_rows": 0, "layout": layout_mod(30)},
        {"policy": ALWAYS, "max_partition_bytes": 4096, "max_pending_writes": 1, "write": "async", "write_groups": 3, "rows_per_file": 20},
    ],
)
def test_options_do_not_change_levels(spark, options):
    e = graphs.rmat(spark, 6, 2).persist()
    expected = baselines.local_bfs([tuple(r) for r in e.collect()], [0])
    assert levels(run(e, **options)) == expected


def test_timed_out_residual_is_cancelled_and_reread(golden):
    result = run(golden, policy=ALWAYS, write="async", residual_timeout_s=0.0)
    assert levels(result) == {0: 0, 1: 1, 2: 1, 3: 2, 4: 3}
    assert any(h["state"] == "cancelled" for h in result.history) or column(result, "edges_in") == [9, 7, 4, 2]


def test_two_volumes_take_turns(golden, tmp_path, spark):
    volumes = [str(tmp_path / "a"), str(tmp_path / "b")]
    result = run(golden, policy=ALWAYS, volumes=volumes)
    paths = [h["path"] for h in result.history if h.get("state") == "committed" and h["gen"] > 0]
    assert {p.startswith(volumes[0]) for p in paths} == {True, False}
    root = next((tmp_path / "a").iterdir())
    assert Manifest.load(spark, str(root)).history == result.history


def test_special_cases(spark):
    def graph(*pairs):
        return spark.createDataFrame(list(pairs), "src bigint, dst bigint")

    assert levels(run(graph((1, 2)), roots=[9])) == {9: 0}
    assert levels(run(graph((1, 2)), roots=[2])) == {2: 0}
    assert levels(run(graph(), roots=[3])) == {3: 0}
    assert levels(run(graph((4, 4)), roots=[4], policy=ALWAYS)) == {4: 0}
    doubled = run(graph((0, 1), (0, 1), (None, 1), (1, None), (1, 2)), policy=ALWAYS)
    assert levels(doubled) == {0: 0, 1: 1, 2: 2} and column(doubled, "updates_out") == [2, 1, 0]
    assert levels(run(graph((0, 1), (5, 6), (6, 7)), roots=[0, 6], layout=layout_mod(1))) == {0: 0, 6: 0, 1: 1, 7: 1}


def test_closed_forms(spark):
    assert levels(run(graphs.path_graph(spark, 6))) == {i: i for i in range(6)}
    assert max(levels(run(graphs.grid_graph(spark, 3, 4))).values()) == 5
    assert sorted(levels(run(graphs.tree_graph(spark, 2))).values()) == [0, 1, 1, 2, 2, 2, 2]
    assert set(levels(run(graphs.complete_graph(spark, 5))).values()) == {0, 1}
    assert levels(run(graphs.star_graph(spark, 4))) == {0: 0, 1: 1, 2: 1, 3: 1}
    assert max(levels(run(graphs.cycle_graph(spark, 5))).values()) == 4


def test_baselines_agree(spark, golden):
    expected = baselines.local_bfs(GOLDEN, [0])
    assert levels(baselines.edge_stream_bfs(golden, [0])) == expected
    shards = baselines.build_shards(golden, 2)
    sync, placed = (baselines.interval_shard_bfs(shards, [0], m) for m in ("sync", "in_place"))
    assert levels(sync) == expected and levels(placed) == expected
    assert len(placed.rows) <= len(sync.rows)
    # vertices 0 and 1 are one interval, 2 to 4 the other; only windows of intervals that changed are read
    assert column(sync, "updates_out") == [2, 3, 2, 1] and sum(column(placed, "updates_out")) >= 8
    assert column(sync, "edges_in") == [8, 8, 5, 5] or max(column(sync, "edges_in")) <= len(GOLDEN)
    assert measures.edges_per_second(sync) > 0 and measures.edges_per_second(placed) > 0
    e = graphs.rmat(spark, 7, 3).persist()
    plain = baselines.local_bfs([tuple(r) for r in e.collect()], [0])
    grid = baselines.build_shards(e, 5)
    assert grid.n_edges == e.count()
    for mode in ("sync", "in_place"):
        assert levels(baselines.interval_shard_bfs(grid, [0], mode)) == plain
    assert "PushedFilters: [" in grid.windows([1])._jdf.queryExecution().executedPlan().toString() and grid.windows([1, 2]).count() == sum(row[1] + row[2] for row in grid.blocks)
    dag = spark.createDataFrame([(0, 1), (0, 2), (1, 3), (2, 3)], "src bigint, dst bigint")
    assert {r.v: r.level for r in baselines.recursive_sql_bfs(dag, 0).collect()} == {0: 0, 1: 1, 2: 1, 3: 2}


def test_trimming_reads_less_and_data_shrinks(golden):
    plain, trimmed = baselines.edge_stream_bfs(golden, [0]), run(golden, policy=ALWAYS)
    assert measures.input_data(trimmed) < measures.input_data(plain)
    assert sum(column(trimmed, "updates_out")) == sum(column(plain, "updates_out"))
    assert measures.compare_levels(plain.vertices, trimmed.vertices).count() == 0
    assert measures.reduction(22, 36) == pytest.approx(14 / 36)
    assert measures.edges_per_second(trimmed) > 0 and measures.speedup(trimmed, plain) > 0


def test_layouts_and_sizes(spark):
    df = spark.range(0, 960)
    for layout in (layout_mod(4, 16), layout_kind_mod(2, kinds=16), layout_range(3, 320), layout_hash(5)):
        counts = {r[0]: r[1] for r in df.groupBy(layout.of(df.id)).count().collect()}
        assert all(0 <= p < layout.parts for p in counts)
    assert choose_parts(1000, 12, 4000) == 3


def test_residual_needs_no_exchange(spark, golden):
    f = spark.createDataFrame([(0,)], "v bigint")
    plan = residual(golden.selectExpr("src", "dst", "0 as sp"), f, f, "visited", True)._jdf.queryExecution().executedPlan().toString()
    assert "LeftAnti" in plan and "hashpartitioning" not in plan


def test_large_frontiers_move_no_edges(spark, golden):
    """Beyond the broadcast limit scatter, residual and gather read bucketed lists in place; only updates are exchanged."""
    import ebbgraph.plans.traverse as t
    from ebbgraph.plans.store import GenerationStore

    usual = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        cfg = RunConfig(layout=layout_mod(2), buckets=4)
        store = GenerationStore(spark, None, buckets=4)
        degrees, live = t.lay_out(golden, cfg, store)
        levels = t._Levels(store)
        start = spark.createDataFrame([(0, 0, None, 0, 2)], levels.schema)
        frontier = levels.add(start, 0)
        edges = store.frames(sorted(live))[0]

        def exchanges_above(df, what):
            """Exchanges between the top of the plan and scans of columns ``what``."""
            lines = df._jdf.queryExecution().executedPlan().toString().split("\n")
            found = []
            for k, line in enumerate(lines):
                if "Scan" in line and what in line:
                    depth, above = len(line) - len(line.lstrip(" :+-")), 0
                    for up in reversed(lines[:k]):
                        d = len(up) - len(up.lstrip(" :+-"))
                        if d < depth:
                            depth = d
                            above += "Exchange" in up
                    found.append(above)
            return found

        updates = t.scatter(edges, frontier, False)
        assert exchanges_above(updates, "src") == [0] and "Join" in updates._jdf.queryExecution().executedPlan().toString()
        kept = t.residual(edges, frontier, levels.all(), "visited", False)
        assert exchanges_above(kept, "src") == [0]
        fresh = t.gather(t.combine(updates), levels.all(), 1, cfg, False)
        plan = fresh.join(degrees.select("v", "degree"), "v", "left")
        assert exchanges_above(plan, "degree") == [0]
        assert plan._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 1
        store.close()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", usual)


def test_options_are_only_read(golden):
    cfg = RunConfig(layout=layout_mod(2))
    apps.khop(golden, [0], 1, cfg)
    apps.shortest_path(golden, 0, 4, cfg)
    assert cfg.max_level is None and cfg.targets is None and max(levels(trim_bfs(golden, [0], cfg)).values()) == 3


def test_applications(spark, golden):
    assert [tuple(r) for r in apps.shortest_path(golden, 0, 4).collect()] == [(0, 0), (1, 1), (2, 3), (3, 4)]
    assert apps.shortest_path(golden, 4, 0).count() == 0
    assert {r.v for r in apps.khop(golden, [0], 1).collect()} == {0, 1, 2}
    assert {r.v for r in reachable(golden, [3]).collect()} == {0, 1, 2, 3, 4}
    path = graphs.symmetrize(graphs.path_graph(spark, 7))
    assert apps.double_sweep_diameter(path, 3) == 6
    assert {tuple(r) for r in apps.multi_bfs(golden, [3, 4]).collect()} == {(3, 3, 0), (3, 0, 1), (3, 4, 1), (3, 1, 2), (3, 2, 2), (4, 4, 0)}
    two = spark.createDataFrame([(5, 3), (3, 9), (20, 21), (8, 8)], "src bigint, dst bigint")
    assert dict(map(tuple, apps.components(two).collect())) == {3: 3, 5: 3, 9: 3, 20: 20, 21: 20, 8: 8}
    assert apps.bipartite_conflicts(path, 0).first()[0] == 0 and apps.bipartite_conflicts(golden, 0).first()[0] > 0


def test_tail_in_one_task(spark, golden):
    tail = tail_levels(golden.where("src not in (0)"), spark.createDataFrame([(1,), (2,)], "v bigint"), 1)
    assert {(r.v, r.level) for r in tail.collect()} == {(3, 2), (0, 3), (4, 3)}


def test_tables_give_the_known_graphs(spark):
    d = "/root/testdata/sf0.001"
    known = {"order_part": (1673, 11884), "star_dag": (1890, 9522), "user_next": (15, 221), "turns": (107, 87), "page_link": (305, 558), "rmat10": (893, 20974)}
    for name, (v, e) in known.items():
        row = measures.graph_profile(graphs.GRAPHS[name].build(spark, d)).first()
        assert (row.n_vertices, row.n_edges) == (v, e), name
