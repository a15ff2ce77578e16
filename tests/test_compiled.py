"""The walk in the JVM against the Python one, and how often a part is sent."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from ngraph.functions import similarity as S
from ngraph.operators import compiled, exact, partition, search
from ngraph.operators.graph import from_edges
from ngraph.operators.search import SearchParams
from ngraph.operators.search_kernel import Subgraph, walk
from ngraph.sources import points as P

EUC = S.euclidean(3)


@pytest.mark.parametrize("axes", [1, 3, 10])
def test_jvm_walks_as_python_does(spark, axes):
    rng, n = np.random.default_rng(3), 500
    points = rng.normal(size=(n, axes)) + rng.integers(0, 4, (n, 1)) * 3
    points[50:80] = points[0]  # ties
    ids = rng.permutation(5000)[:n].astype(np.int64)
    near = np.argsort(((points[:, None] - points[None]) ** 2).sum(2) + np.eye(n) * 1e9, axis=1)[:, :6]
    lists = [[int(ids[x]) if (x + i) % 5 else 10_000 + int(x) for x in near[i]] for i in range(n)]  # some neighbours are elsewhere
    sub = Subgraph.of(ids.tolist(), points.tolist(), lists, EUC)
    packed = compiled.Packed.of(ids, points, np.concatenate(lists), np.array([len(x) for x in lists]))
    asked, queries = np.array([ids[3], ids[60], 70_001, 70_002, 9]), np.vstack([points[3], points[60], points[9] + 0.1, points[9] * 2, points[0]])
    tasks, expected = [], []
    for move in ("eager", "steepest"):
        for expansion in (None, 1.1, 4.5):
            for budget, most in ((1, None), (10, None), (125, 3), (499, None), (500, 2)):
                options = {"budget": budget, "expansion": expansion, "move": move, "seed": 4, "max_restarts": most}
                tasks.append((len(tasks), packed.task(asked, queries, 10, **options)))
                expected.append(compiled.result(((int(i), walk(sub, EUC.prepare([q.tolist()]), int(i), 10, EUC, **options)) for i, q in zip(asked, queries, strict=True)), 10))
    name = compiled.function(spark)
    got = spark.createDataFrame(tasks, "at int, task binary").select("at", F.call_function(name, F.col("task")).alias("found")).collect()
    assert {r["at"]: bytes(r["found"]) for r in got} == dict(enumerate(expected))


def test_search_is_the_same_without_the_jvm(spark, data, monkeypatch):
    points = P.gm3(spark, data)
    graph = partition.partitioned(from_edges(P.base(points), exact.build_blocked(P.base(points), 10, EUC), 10, EUC), 2, "random")
    queries = P.added(points).selectExpr("node_id AS query_id", "point")
    rows = lambda: sorted(map(tuple, search.walked(graph, queries, SearchParams(expansion=4.5)).collect()), key=str)
    compiled_rows = rows()
    monkeypatch.setattr(compiled, "function", lambda spark: None)
    assert rows() == compiled_rows


def test_copies_of_a_part_follow_its_queries(spark, data, monkeypatch):
    points = P.gm3(spark, data)
    graph = partition.partitioned(from_edges(P.base(points), exact.build_blocked(P.base(points), 10, EUC), 10, EUC), 2, "random")
    queries = P.added(points).selectExpr("node_id AS query_id", "point")
    sent, dealt = [], search.dealt
    monkeypatch.setattr(search, "LOT", 1)
    monkeypatch.setattr(search, "dealt", lambda df, *keys, **options: sent.append(df) or dealt(df, *keys, **options))
    search.walked(graph, queries)
    assert sent[0].where("NOT asks").count() <= 9 * graph.nodes.count()
