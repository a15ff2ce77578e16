"""Exact neighbours by cells against all pairs: copies, ties, outliers, more dimensions, and what a task holds."""

import numpy as np
import pytest

from ngraph.functions import similarity as S
from ngraph.operators import cells, exact


def frame(spark, points, sim, ids=None):
    ids = range(len(points)) if ids is None else ids
    return spark.createDataFrame([(int(i), p) for i, p in zip(ids, points, strict=True)], f"node_id long, point {sim.kind}")


def brute(ids, points, qi, queries, k, sim):
    grid = sim.matrix(sim.prepare(queries), sim.prepare(points))
    out = set()
    for q, row in zip(qi, grid, strict=True):
        best = sorted((-s, i) for s, i in zip(row.tolist(), ids, strict=True) if i != q)[:k]
        out |= {(q, i, -s, r) for r, (s, i) in enumerate(best, 1)}
    return out


def held(df):
    return {tuple(r) for r in df.collect()}


def clouds(dimensions, n=600):
    rng = np.random.default_rng(dimensions)
    x = np.round(rng.normal(0, 1, (n, dimensions)) + 6.0 * rng.integers(0, 3, (n, 1)), 1)
    x[: n // 5] = x[0]  # more copies than a list holds
    x[-1] = 900.0
    return x.tolist()


@pytest.fixture
def small(monkeypatch):
    monkeypatch.setattr(cells, "SMALL", 40)
    monkeypatch.setattr(cells, "LARGE", 60)


@pytest.mark.parametrize("dimensions", [1, 3, 20])
def test_cells_equal_all_pairs(spark, small, dimensions):
    sim, points = S.euclidean(), clouds(dimensions)
    df = frame(spark, points, sim)
    expected = brute(range(len(points)), points, range(len(points)), points, 7, sim)
    assert held(exact.build_blocked(df, 7, sim, blocks=2)) == expected
    nodes = exact.build_graph(df, 7, sim).edges
    assert held(nodes.select("src", "dst", "sim", "rank")) == expected
    if dimensions == 3:
        assert held(exact.build_pivot(df, 7, sim)) == expected


def test_scalars_and_lists_longer_than_cells(spark, small):
    sim = S.scalar()
    points = [float(x) for x in np.random.default_rng(1).integers(-50, 50, 300)]
    df = frame(spark, points, sim)
    for k in (5, 90, 400):
        assert held(exact.build_blocked(df, k, sim)) == brute(range(300), points, range(300), points, k, sim)


def test_search_meets_only_cells_within_reach(spark, small):
    sim, points = S.euclidean(), clouds(3)
    queries = [[x + 0.05 for x in p] for p in points[::3]] + [[-1e6, 0.0, 0.0], points[5]]
    asks = [*range(10_000, 10_000 + len(queries) - 1), 5]
    got = exact.search(frame(spark, points, sim), frame(spark, queries, sim, asks).withColumnRenamed("node_id", "query_id"), 6, sim)
    assert held(got.select("query_id", "id", "sim", "rank")) == brute(range(len(points)), points, asks, queries, 6, sim)


def test_blocks_asked_for_do_not_set_what_a_task_holds(spark, small):
    sim = S.euclidean()
    points = np.random.default_rng(2).uniform(0, 1, (2000, 3))
    space = cells.cut(frame(spark, points.tolist(), sim), 2000, 3, 4)
    assert space.cells >= 50
    assert np.bincount(space.assign(points)).max() <= 4 * 40


def test_other_values_take_tiles(spark):
    sim = S.euclidean()
    assert cells.fits(frame(spark, [[1.0], [float("nan")]], sim), sim) == (2, 0)
    assert cells.fits(frame(spark, [[1.0], [1.0, 2.0]], sim), sim) == (2, 0)
    assert cells.fits(frame(spark, ["a"], S.jaro_winkler()), S.jaro_winkler()) == (1, 0)


#: Queries over exact graphs in few dimensions.
BY_CELLS = ["exact_search", "edge_cut", "remove_cost", "naive_add", "exact_knn_pivot", "remove_affected", "heuristic_agreement", "naive_remove", "remove_nodes", "remove_candidates"]


@pytest.mark.parametrize("name", BY_CELLS)
def test_query_makes_no_tiles(spark, small, data, monkeypatch, name):
    from ngraph.plans import graph_queries

    def tiles(*_):
        raise AssertionError("every point in every block")

    monkeypatch.setattr(exact, "_tiles", tiles)
    assert graph_queries.QUERIES[name](spark, data).count() > 0


@pytest.mark.parametrize("name", ["cost_bounds", "eager_model", "source_mixture"])
def test_query_reads_a_given_table(spark, data, name):
    from ngraph.plans import graph_queries, streaming_queries  # noqa: F401  (registers)

    assert [f for f in graph_queries.QUERIES[name](spark, data).inputFiles() if f.endswith((f"{data}/lineitem.parquet", f"{data}/part.parquet"))]


def test_climbs_cross_regions(spark, small, monkeypatch):
    from pyspark.sql import functions as F

    from ngraph.operators import search

    sim, rng = S.euclidean(3), np.random.default_rng(4)
    graph = exact.build_graph(frame(spark, np.round(rng.uniform(0, 5, (500, 3)), 1).tolist(), sim), 6, sim)
    asks = frame(spark, rng.uniform(0, 5, (60, 3)).tolist(), sim, range(1000, 1060)).select(F.col("node_id").alias("query_id"), "point", F.lit(0).cast("long").alias("start"))
    asks = asks.unionByName(frame(spark, [[1.0, 1.0, 1.0]], sim, [2000]).select(F.col("node_id").alias("query_id"), "point", F.lit(-7).cast("long").alias("start")))
    expected = held(search._climb_by_steps(graph, search._climb_starts(graph, asks)))
    monkeypatch.setattr(search, "REGION", 60)
    monkeypatch.setattr(search, "CLIMBS", 7)
    monkeypatch.setattr(search, "_climb_by_steps", None)  # a join a step
    got = held(search.climb_single(graph, asks))
    assert got == expected and len(got) == 60 and max(r[3] for r in got) > 3


def test_components_of_long_paths_take_few_rounds(spark, monkeypatch):
    from ngraph.operators import components as C

    n, rounds = 400, []
    real = C.materialise
    monkeypatch.setattr(C, "materialise", lambda df, tag: rounds.append(tag) or real(df, tag))
    rows = [(i, i + 1) for i in range(10, n)] + [(5000, 5002), (5002, 5001), (7, 7)] + [(9000, 9001 + i) for i in range(50)]
    got = held(C.components(spark.createDataFrame(rows, "src long, dst long")))
    assert got == {(i, 10) for i in range(10, n + 1)} | {(i, 5000) for i in (5000, 5001, 5002)} | {(i, 9000) for i in range(9000, 9051)}
    assert rounds.count("component-tops") <= 7 and rounds.count("component-edges") <= 7
    assert C.components(spark.createDataFrame([(1, 1)], "src long, dst long")).count() == 0


def test_hops_both_ways_write_no_second_copy_of_the_edges(spark, data, monkeypatch):
    from ngraph.operators import partition
    from ngraph.plans import graph_queries

    tags = []
    real = partition.materialise
    monkeypatch.setattr(partition, "materialise", lambda df, tag: tags.append(tag) or real(df, tag))
    assert graph_queries.QUERIES["hop_distance"](spark, data).count() > 0
    assert "hop-edges" not in tags


def test_medoids_by_bounds_equal_all_totals(spark, small, monkeypatch):
    from pyspark.sql import functions as F

    from ngraph.operators import partition

    sim = S.euclidean()
    points = frame(spark, clouds(3), sim).where("node_id < 599").withColumn("part", (F.col("node_id") % 3).cast("int"))
    expected = partition._tiled_medoids(points, sim, "distance").collect()
    monkeypatch.setattr(partition, "_tiled_medoids", None)
    assert {tuple(map(str, r)) for r in partition.recompute_medoids(points, sim).collect()} == {tuple(map(str, r)) for r in expected}
    able = partition._able(points, points, cells.cut(points, 599, 3))
    assert 3 <= able.count() < 599


def test_points_are_shuffled_once_and_lists_not_at_all(spark, small):
    import re

    found = cells.found(frame(spark, clouds(3), S.euclidean()), None, 7, S.euclidean(), cells.cut(frame(spark, clouds(3), S.euclidean()), 600, 3))
    assert found.count() == 600
    rows = found.where("ident >= 0")
    rows.collect()
    plan = re.split("== Initial Plan ==", rows._jdf.queryExecution().executedPlan().toString())[0]
    assert plan.count("ReusedExchange") >= 2
    # what other cells found goes home; a cell's own lists stay where they are made
    assert len(re.findall(r"Exchange hashpartitioning", plan)) - plan.count("ReusedExchange") == 3


def test_raw_visits_follow_no_group(spark, monkeypatch):
    from ngraph.operators import propagate

    sizes = []
    real = propagate.materialise
    monkeypatch.setattr(propagate, "materialise", lambda df, tag: sizes.append((tag, real(df, tag).count())) or real(df, tag))
    edges = spark.createDataFrame([(i, (i + s) % 30) for i in range(30) for s in (1, 2, 5)] + [(30, 3), (31, 32)], "src long, dst long")
    starts = spark.createDataFrame([(g, (g * 7 + s) % 33) for g in range(200) for s in range(3)] + [(500, 32), (501, 99)], "group_id long, node_id long")
    got = {tuple(r) for r in propagate.raw_visits(edges, starts, 3).collect()}
    near, expected = {}, set()
    for a, b in edges.collect():
        near.setdefault(a, []).append(b)
    groups = {}
    for g, n in starts.distinct().collect():
        groups.setdefault(g, []).append(n)
    for g, level in groups.items():
        for depth in range(4):
            expected |= {(g, depth, len(level))} if level else set()
            level = [b for a in level for b in near.get(a, [])]
    assert got == expected
    assert all(n <= 32 for tag, n in sizes if tag == "visits")


def test_many_groups_walk_inside_regions(spark, small, monkeypatch):
    from ngraph.operators import propagate

    sim, rng = S.euclidean(3), np.random.default_rng(6)
    graph = exact.build_graph(frame(spark, np.round(rng.uniform(0, 5, (500, 3)), 1).tolist(), sim), 6, sim)
    rows = [(g, int(x)) for g in range(90) for x in rng.integers(0, 500, 1 + g % 3)] + [(7, 9999), (1000, 9999), (1001, -5)]
    starts = spark.createDataFrame(rows, "group_id long, node_id long")
    for name, value in (("REGION", 60), ("BROADCAST_FRONTIER", 0), ("LOT", 7), ("AT_ONCE", 2)):
        monkeypatch.setattr(propagate, name, value)
    for depth in (0, 1, 2, 4):
        expected = held(propagate.reach(graph.edges, starts, depth))
        monkeypatch.setattr(propagate, "reach", None)  # a join a hop
        assert held(propagate.reach_near(graph, starts, depth)) == expected
        monkeypatch.undo()
        for name, value in (("REGION", 60), ("BROADCAST_FRONTIER", 0), ("LOT", 7), ("AT_ONCE", 2)):
            monkeypatch.setattr(propagate, name, value)


def test_many_dimensions_have_large_cells(spark, monkeypatch):
    from pyspark.sql import functions as F

    points = spark.range(30_000).select(F.col("id").alias("node_id"), F.array(*(F.rand(a) for a in range(20))).alias("point"))
    assert cells.cut(points, 30_000, 20).cells == 1  # a point is sent to every cell near it
    monkeypatch.setattr(cells, "SMALL", 40)
    monkeypatch.setattr(cells, "LARGE", 300)  # bounds from a part of a cell's points
    sim, some = S.euclidean(), clouds(20)
    assert held(exact.build_blocked(frame(spark, some, sim), 7, sim)) == brute(range(600), some, range(600), some, 7, sim)
