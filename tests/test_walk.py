"""The walk against a plain Python one, its cost against the size of the graph, and pieces around it."""

import time

import numpy as np
import pytest

from ngraph.functions import similarity as S
from ngraph.operators import exact, insert, partition, search
from ngraph.operators.graph import from_edges, merge_lists
from ngraph.operators.search import SearchParams
from ngraph.operators.search_kernel import Subgraph, shuffled, walk
from ngraph.sources import points as P
from ngraph.sources.store import GraphStore

EUC = S.euclidean(3)


def plain_walk(points, lists, query, query_id, starts, budget, expansion, move):
    """Restarted climbing, one evaluation at a time, straight from the definition."""
    def sim(x):
        return round(1.0 / (1.0 + float(np.sqrt(((points[x] - query) ** 2).sum()))), 9)

    known, counts, best = {}, {"evaluations": 0, "expansions": 0, "restarts": 0, "rejected_starts": 0}, -1.0
    for start in starts:
        if counts["evaluations"] >= budget:
            break
        if start in known or start == query_id:
            continue
        known[start] = sim(start)
        counts["evaluations"] += 1
        rejected = expansion is not None and best >= 0 and known[start] < best / expansion
        best = max(best, known[start])
        if rejected:
            counts["rejected_starts"] += 1
            continue
        at, stuck = start, False
        while not stuck:
            counts["expansions"] += 1
            to, afford = None, budget - counts["evaluations"]
            for x in lists[at]:
                if x == query_id:
                    continue
                if x not in known:
                    if not afford:
                        if move == "eager":
                            break
                        continue
                    known[x] = sim(x)
                    counts["evaluations"] += 1
                    afford -= 1
                if move == "eager" and known[x] > known[at]:
                    to = x
                    break
            if move != "eager":
                near = [x for x in lists[at] if x in known and x != query_id]
                to = min(near, key=lambda x: (-known[x], x), default=None)
                to = to if to is not None and known[to] > known[at] else None
            if to is None:
                stuck = True
                counts["restarts"] += 1
            else:
                at, best = to, max(best, known[to])
                if counts["evaluations"] >= budget:
                    break
    return sorted(known, key=lambda x: (-known[x], x))[:5], counts


def graph_of(n, seed, k=6):
    rng = np.random.default_rng(seed)
    points = rng.normal(size=(n, 3)) + rng.integers(0, 4, (n, 1)) * 3
    near = np.argsort(((points[:, None] - points[None]) ** 2).sum(2) + np.eye(n) * 1e9, axis=1)[:, :k]
    return points, near.tolist()


@pytest.mark.parametrize("move", ["eager", "steepest"])
@pytest.mark.parametrize("expansion", [None, 1.1, 4.5])
@pytest.mark.parametrize("axes", [3, 10])
def test_walk_equals_a_plain_one(move, expansion, axes):
    import hashlib

    points, lists = graph_of(120, 3)
    points = np.hstack([points, np.zeros((120, axes - 3))])
    sub = Subgraph.of(list(range(120)), points.tolist(), lists, EUC)
    for query_id, budget in [(5, 10), (17, 40), (500, 120), (501, 25), (60, 119)]:
        query = points[query_id] if query_id < 120 else np.array([1.0, 2.0, query_id % 7] + [0.0] * (axes - 3))
        got = walk(sub, EUC.prepare([query.tolist()]), query_id, 5, EUC, budget=budget, expansion=expansion, move=move, seed=4)
        salt = int.from_bytes(hashlib.md5(f"4:{query_id}".encode()).digest()[:8], "big")
        best, counts = plain_walk(points, lists, query, query_id, shuffled(120, salt), budget, expansion, move)
        assert got.ids.tolist() == best
        assert {c: getattr(got, c) for c in counts} == counts


def test_starts_are_a_permutation():
    for n in (0, 1, 2, 17, 1000):
        order = list(shuffled(n, 9))
        assert sorted(order) == list(range(n)) and (n < 17 or order != sorted(order))
    first = np.bincount([next(shuffled(10, s)) for s in range(4000)], minlength=10)
    assert first.min() > 300


def test_cost_of_a_query_does_not_follow_the_graph():
    def seconds(n):
        rng = np.random.default_rng(1)
        points = rng.normal(size=(n, 3))
        near = rng.integers(0, n, (n, 5))
        sub = Subgraph(np.arange(n), EUC.prepare(points.tolist()), near.tolist(), np.zeros(n, bool))
        walk(sub, EUC.prepare([[0.0, 0.0, 0.0]]), n, 5, EUC, budget=5)
        start = time.perf_counter()
        for q in range(60):
            walk(sub, EUC.prepare([[0.0, 0.0, 0.0]]), n + q, 5, EUC, budget=50)
        return time.perf_counter() - start

    seconds(1000)
    assert seconds(300_000) < 6 * seconds(3000) + 0.2


def test_lots_do_not_change_results(spark, data, monkeypatch):
    points = P.gm3(spark, data)
    graph = partition.partitioned(from_edges(P.base(points), exact.build_blocked(P.base(points), 10, EUC), 10, EUC), 2, "random")
    queries = P.added(points).selectExpr("node_id AS query_id", "point")
    rows = lambda: sorted(map(tuple, search.graph_search(graph, queries, SearchParams(speedup=3.0, expansion=4.5)).collect()))
    whole = rows()
    monkeypatch.setattr(search, "LOT", 5)
    assert rows() == whole and len(whole) == 10 * queries.count()


def test_hub_offers_are_pruned_without_changing_lists(spark):
    nodes = spark.createDataFrame([(0, [0.0], 0, [(1, 0.9), (2, 0.5)]), (9, [1.0], 0, [])], "node_id long, point array<double>, part int, nbrs array<struct<id:long,sim:double>>")
    offers = [(0, i, 0.4) for i in range(100, 200)] + [(0, 1, 0.9), (0, 3, 0.5), (0, 4, 0.95), (0, 4, 0.95), (9, 0, 0.1)]
    got = {r["node_id"]: [tuple(e) for e in r["nbrs"]] for r in merge_lists(nodes, spark.createDataFrame(offers, "node_id long, id long, sim double"), 2).collect()}
    assert got == {0: [(4, 0.95), (1, 0.9)], 9: [(0, 0.1)]}


def test_batches_are_cut_in_order(spark):
    new = spark.range(2537).selectExpr("(id * 7919) % 100003 AS node_id", "array(1.0D) AS point")
    parts = [sorted(r["node_id"] for r in b.collect()) for b in insert.batches(new, 1000)]
    assert list(map(len, parts)) == [1000, 1000, 537] and sum(parts, []) == sorted(r["node_id"] for r in new.collect())


def test_pointer_survives_a_crash_between_steps(spark, data, tmp_path):
    points = P.gm3(spark, data)
    graph = from_edges(points, exact.build_blocked(points, 4, EUC), 4, EUC)
    store = GraphStore(spark, f"file://{tmp_path}/store")
    for version in (0, 1, 2):
        store.write(graph, version)
    (tmp_path / "store" / ".pointer-000000000003.tmp").write_text("half")  # a writer that died before its rename
    assert store.current()["version"] == 2 and len(store._pointers()) == 2
    store.write(graph, 3)
    assert store.current()["version"] == 3


def test_similar_pairs_equal_all_pairs(spark, data):
    points = P.label(spark, data)
    jw = S.jaro_winkler()
    got = {(r["a"], r["b"]) for r in exact.similar_pairs(points, 0.9, jw, blocks=3).collect()}
    a, b = points.toDF("a", "p"), points.toDF("b", "q")
    from pyspark.sql import functions as F

    expected = {(r["a"], r["b"]) for r in a.join(b, F.col("a") < F.col("b")).where(jw.expr(F.col("p"), F.col("q")) >= 0.9).select("a", "b").collect()}
    assert got == expected and got


def test_refresh_keeps_the_graph(spark, data):
    points = P.gm3(spark, data)
    graph = partition.partitioned(from_edges(points, exact.build_blocked(points, 5, EUC), 5, EUC), 3, "sampled")
    fresh = partition.refresh(graph)
    assert sorted(map(tuple, fresh.edges.collect())) == sorted(map(tuple, graph.edges.collect())) and fresh.medoids.count() == 3
