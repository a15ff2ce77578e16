"""The graph operators on hand-made graphs, and their invariants."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from ngraph.functions import jaro
from ngraph.functions import similarity as S
from ngraph.operators import analytics, cost, exact, insert, partition, propagate, quality, search
from ngraph.operators import relational as R
from ngraph.operators import remove as removal
from ngraph.operators.graph import from_edges, with_parts
from ngraph.operators.search import SearchParams
from ngraph.operators.search_kernel import Subgraph, walk
from ngraph.sources import points as P
from ngraph.sources.store import GraphStore

EUC = S.euclidean()


def frame(spark, rows, kind="array<double>"):
    return spark.createDataFrame(rows, f"node_id long, point {kind}")


def line(spark, n=9):
    return frame(spark, [(i, [float(i)]) for i in range(n)])


def graph_of(points, k, sim=EUC):
    return from_edges(points, exact.build_blocked(points, k, sim), k, sim)


def edges(rows):
    return {(r["src"], r["dst"]) for r in rows.collect()}


def test_jaro_winkler_textbook_pairs():
    assert jaro.similarity(["MARTHA", "DWAYNE", "DIXON", ""], ["MARHTA", "DUANE", "DICKSONX", ""]) == pytest.approx([0.9611, 0.84, 0.8133, 0.0], abs=1e-4)
    assert jaro.similarity(["é"], ["è"])[0] == pytest.approx(0.667, abs=1e-3) and jaro.similarity(["é"], ["è"], unit="char")[0] == 0


def test_closed_forms():
    assert [round(cost.eager_model(k, d)[3], 2) for k, d in ((4, 2), (10, 2), (10, 3), (10, 4))] == [2.67, 4.67, 2.57, 1.73]
    assert cost.update_bound(10, 2)[0] == 1000 and cost.naive_build(50_000) == 1_249_975_000
    assert quality.q_add(100, 10, 5, 550) == pytest.approx(1.0) and quality.q_remove(100, 10, 5, 450) == pytest.approx(1.0)
    assert cost.remove_bound(10, 1) == 1210 and partition.capacity(10, 4, 1.0) == 3
    with pytest.raises(ValueError):
        partition.capacity(10, 4, 0.5)


def test_exact_forms_agree(spark):
    rng = np.random.default_rng(0)
    points = frame(spark, [(i, rng.normal(size=3).tolist()) for i in range(60)])
    a, b, c = edges(exact.build(points, 4, S.euclidean(3))), edges(exact.build_blocked(points, 4, S.euclidean(3), blocks=3)), edges(exact.build_pivot(points, 4, S.euclidean(3)))
    assert a == b == c and len(a) == 240
    with pytest.raises(ValueError):
        exact.build_pivot(points, 4, S.jaro_winkler())


def test_ties_go_to_the_smaller_id(spark):
    points = frame(spark, [(i, "same") for i in range(6)], "string")
    got = exact.build_blocked(points, 2, S.jaro_winkler(), blocks=2)
    assert edges(got.where("src = 3")) == {(3, 0), (3, 1)}
    back = got.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "sim")
    assert quality.correct_edges(back, got, "tie_aware").first()[0] == 12 > quality.correct_edges(back, got).first()[0]


def test_propagation_depths_and_path_counts(spark):
    g = graph_of(line(spark), 2)
    starts = spark.createDataFrame([(7, 4)], "group_id long, node_id long")
    got = {r["node_id"]: r["depth"] for r in propagate.reach(g.edges, starts, 2).collect()}
    assert got[4] == 0 and got[3] == got[5] == 1 and set(got) <= set(range(9))
    visits = {r["depth"]: r["visits"] for r in propagate.raw_visits(g.edges, starts, 3).collect()}
    assert visits == {0: 1, 1: 2, 2: 4, 3: 8}


def island_graph(spark):
    rows = [(i, [float(i % 5) + 100 * (i // 5)]) for i in range(10)]
    return graph_of(frame(spark, rows), 2), rows


def test_walk_needs_restarts_between_islands(spark):
    _, rows = island_graph(spark)
    points = {i: p for i, p in rows}
    near = {i: [j for j in sorted(points, key=lambda j: (abs(points[j][0] - points[i][0]), j)) if j != i][:2] for i in points}
    sub = Subgraph.of(list(points), list(points.values()), [near[i] for i in points], EUC)
    for move in ("eager", "steepest"):
        got = walk(sub, EUC.prepare([[102.2]]), 99, 3, EUC, budget=10, move=move)
        assert got.ids.tolist() == [7, 8, 6] and got.evaluations == 10 and got.restarts >= 1
        small = walk(sub, EUC.prepare([[102.2]]), 99, 3, EUC, budget=4, move=move)
        assert small.evaluations <= 4
    rejecting = walk(sub, EUC.prepare([[102.2]]), 99, 3, EUC, budget=10, expansion=1.01)
    assert rejecting.rejected_starts > 0 and rejecting.ids.tolist() == [7, 8, 6]
    with pytest.raises(ValueError):
        walk(sub, EUC.prepare([[1.0]]), 99, 3, EUC, budget=3, expansion=1.0)


def test_cut_edges_count_as_boundary_restarts(spark):
    g = with_parts(graph_of(line(spark, 8), 2), spark.createDataFrame([(i, i // 4) for i in range(8)], "node_id long, part int"))
    queries = spark.createDataFrame([(100, [3.6])], "query_id long, point array<double>")
    found, stats = search.search_with_stats(g, queries, search.exhaustive())
    assert [r["id"] for r in found.orderBy("rank").collect()] == [4, 3]
    assert stats.agg(F.sum("sims")).first()[0] == 8 and stats.agg(F.sum("boundary_restarts")).first()[0] >= 1


@pytest.fixture(scope="module")
def mixture(spark, data):
    return P.gm3(spark, data).cache()


def test_naive_addition_is_perfect_and_walks_come_close(spark, mixture):
    base, new = P.base(mixture), P.added(mixture)
    n, na = base.count(), new.count()
    g, truth = graph_of(base, 10), exact.build_blocked(mixture, 10, EUC)
    assert quality.q_add(n, na, 10, quality.correct_edges(exact.add(g, new).edges, truth).first()[0]) == pytest.approx(1.0)
    shallow = quality.correct_edges(insert.add_seeded(g, new, 0).edges, truth).first()[0]
    deep = quality.correct_edges(insert.add_seeded(g, new, 3).edges, truth).first()[0]
    assert shallow <= deep and quality.q_add(n, na, 10, deep) > 0.95
    parted = partition.partitioned(g, 4, "sampled", fraction=0.3)
    grown, costs = insert.add(parted, new, SearchParams(speedup=2.0), batch_size=20)
    lists = grown.nodes.select("node_id", "nbrs").collect()
    for r in lists:
        ids, sims = [e["id"] for e in r["nbrs"]], [e["sim"] for e in r["nbrs"]]
        assert len(set(ids)) == len(ids) == 10 and r["node_id"] not in ids and sims == sorted(sims, reverse=True)
    assert grown.nodes.count() == n + na and costs.count() == -(-na // 20)
    old = {r["node_id"]: r["nbrs"][-1]["sim"] for r in g.nodes.collect()}
    assert all(r["nbrs"][-1]["sim"] >= old[r["node_id"]] for r in lists if r["node_id"] in old)


def test_one_at_a_time_sees_earlier_newcomers(spark):
    g = graph_of(line(spark, 6), 2)
    new = frame(spark, [(100, [50.0]), (101, [50.5])])
    grown, _ = insert.add(g, new, search.exhaustive(), batch_size=1)
    got = {r["node_id"]: [e["id"] for e in r["nbrs"]] for r in grown.nodes.collect()}
    assert got[101][0] == 100 and got[100][0] == 101


def test_removing_a_hub(spark):
    star = [(0, [0.0, 0.0])] + [(i, [float(np.cos(i * 2 * np.pi / 5)), float(np.sin(i * 2 * np.pi / 5))]) for i in range(1, 6)]
    g = graph_of(frame(spark, star), 2)
    hub = spark.createDataFrame([(0,)], "node_id long")
    hit = removal.affected(g, hub).count()
    left, cost_row = removal.remove(g, hub, 3)
    assert cost_row.first()["affected"] == hit > 0 and cost_row.first()["underfull"] == 0
    assert all(e["id"] != 0 for r in left.nodes.collect() for e in r["nbrs"]) and left.nodes.count() == 5
    assert edges(left.edges) == edges(exact.remove(g, hub).edges)


def test_removed_medoid_is_replaced(spark):
    g = partition.partitioned(graph_of(line(spark, 12), 2), 2, "full")
    first = g.medoids.orderBy("part").first()["medoid_id"]
    left, _ = removal.remove(g, spark.createDataFrame([(first,)], "node_id long"))
    assert left.medoids.count() == 2 and first not in {r["medoid_id"] for r in left.medoids.collect()}


def test_capacity_holds_even_without_similarity(spark):
    points = frame(spark, [(i, "aaaa" if i % 2 else "bbbb") for i in range(6)], "string")
    medoids = spark.createDataFrame([(0, 100, "zz"), (1, 101, "yy")], "part int, medoid_id long, point string")
    parts = partition.assign(points, medoids, S.jaro_winkler(), imbalance=1.0, shards=1)
    assert [r["count"] for r in parts.groupBy("part").count().collect()] == [3, 3]


def test_partitioning_cuts_fewer_edges_than_chance(spark, mixture):
    g = graph_of(mixture, 10)
    cut = lambda method: quality.edge_cut(g.edges, partition.partitioned(g, 4, method).nodes.select("node_id", "part")).first()["share"]
    assert cut("full") < cut("random")
    assert quality.balance(partition.partitioned(g, 4, "full").nodes, 4).first()["balance"] <= 1.1 + 4 * 4 / 200


def test_components_of_a_long_chain(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(200) if i != 120], "src long, dst long")
    got = {r["node_id"]: r["component"] for r in analytics.graph_components(chain).collect()}
    assert set(got.values()) == {0, 121} and got[120] == 0 and got[200] == 121
    assert analytics.graph_components(chain.limit(0)).count() == 0


def test_store_versions(spark, tmp_path):
    store = GraphStore(spark, f"file://{tmp_path}/graph")
    assert store.current() is None
    g = graph_of(line(spark), 2)
    store.write(g, 0)
    store.write(g.with_nodes(g.nodes.where("node_id < 5")), 1)
    store.write(g.with_nodes(g.nodes.where("node_id < 5")), 1)
    assert store.versions() == [0, 1] and store.read(EUC).nodes.count() == 5 and store.read(EUC, 0).nodes.count() == 9
    assert store.read(EUC, 0, parts=[3]).nodes.count() == 0
    store.drop_before(1)
    assert store.versions() == [1]


def test_relational_twins(spark, data):
    points = P.part3(spark, data)
    a, b = points.select(F.col("node_id").alias("a"), F.col("point").alias("p")), points.select(F.col("node_id").alias("b"), F.col("point").alias("q"))
    nested = a.join(b, F.col("a") < F.col("b")).where(F.sqrt(S.squared_distance(F.col("p"), F.col("q"))) <= 3.0).count()
    assert R.radius_graph(points, 3.0).count() == nested
    left = spark.createDataFrame([(1, 10), (1, 20), (2, 5)], "k int, v int")
    right = spark.createDataFrame([(1, "x"), (1, "y")], "k int, w string")
    assert R.salted_join(left, right, "k", 3).count() == left.join(right, "k").count() == 4


def test_similarities_stay_in_bounds(spark):
    from ngraph.functions.similarity import validate

    validate(frame(spark, [(1, [0.0, 1.0]), (2, [1.0, 0.0])]), S.cosine())
    bad = S.custom("bad", "double", lambda a, b: a - b, lambda a, b: np.full((len(a), len(b)), 2.0))
    with pytest.raises(ValueError):
        validate(frame(spark, [(1, 1.0)], "double"), bad)


def test_intermediates_can_be_released(spark):
    from ngraph.runtime import materialise, release

    kept = materialise(line(spark, 3), "scrap")
    assert kept.count() == 3 and release(spark) >= 1 and release(spark) == 0


def test_full_medoids_count_every_member(spark):
    frame = spark.createDataFrame([(i, [i / 1000, 0.0]) for i in range(4501)], "node_id long, point array<double>")
    _, medoids = partition.kmedoids(frame, 1, S.euclidean(), iters=1)
    assert medoids.first()["medoid_id"] == 2250  # the middle one
