"""Queries over the graph operators, each with its SQL twin where SQL can express it.

Every query takes (spark, sf_dir). Graphs are built on whole point sets; results are exact where a twin exists."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ngraph.functions import similarity as S
from ngraph.operators import analytics, cost, exact, insert, partition, propagate, quality, search
from ngraph.operators import remove as removal
from ngraph.operators.graph import Graph, with_parts
from ngraph.operators.search import SearchParams
from ngraph.plans import oracles as O
from ngraph.runtime import materialise
from ngraph.sources import points as P

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
K = 10
EUC3 = S.euclidean(3)


def query(name: str, oracle: str | None = None):
    def register(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return register


def edges_out(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", F.round("sim", 6).alias("sim"), F.col("rank").cast("long").alias("rank"))


EDGES_SQL = "SELECT src, dst, round(sim, 6) AS sim, CAST(rank AS BIGINT) AS rank FROM {}"


def truth(spark: SparkSession, points: DataFrame, k: int = K, sim: S.Sim = EUC3) -> Graph:
    """The exact graph of a point set."""
    points = materialise(points, "points")
    return exact.build_graph(points, k, sim, "exact-graph")


def base_graph(spark: SparkSession, points: DataFrame, k: int = K, sim: S.Sim = EUC3) -> Graph:
    return truth(spark, P.base(points), k, sim)


def as_queries(points: DataFrame) -> DataFrame:
    return points.select(F.col("node_id").alias("query_id"), "point")


def hashed_parts(points: DataFrame, p: int = 4) -> DataFrame:
    return partition.random(points, p)


def parted(graph: Graph, p: int = 4) -> Graph:
    """The graph on p hashed partitions, with the p first medoids for routing."""
    return with_parts(graph, hashed_parts(graph.points, p), materialise(partition.initial(graph.points, p), "medoids"))


# --- exact graphs -------------------------------------------------------------------------------------------

GM3, PART3 = O.points("gm3"), O.points("part3")
PART3_GRAPH = [PART3, O.knn("e", "p", "p", "euclidean3", K)]


@query("exact_knn_euclid", O.sql(PART3_GRAPH, EDGES_SQL.format("e")))
def exact_knn_euclid(spark, d):
    return edges_out(exact.build(P.part3(spark, d), K, EUC3))


@query("exact_knn_embeddings", O.sql([O.points("emb64"), O.knn("e", "p", "p", "euclidean", K)], EDGES_SQL.format("e")))
def exact_knn_embeddings(spark, d):
    return edges_out(exact.build_blocked(P.emb64(spark, d), K, S.euclidean()))


@query("exact_knn_embeddings20", O.sql([O.points("emb20"), O.knn("e", "p", "p", "euclidean", K)], EDGES_SQL.format("e")))
def exact_knn_embeddings20(spark, d):
    return edges_out(exact.build_blocked(P.emb20(spark, d), K, S.euclidean()))


@query("exact_knn_cosine", O.sql([O.points("emb64"), O.knn("e", "p", "p", "cosine", K)], EDGES_SQL.format("e")))
def exact_knn_cosine(spark, d):
    return edges_out(exact.build_blocked(P.emb64(spark, d), K, S.cosine()))


@query("exact_knn_text", O.sql([O.points("label"), O.knn("e", "p", "p", "jaro_winkler", K)], EDGES_SQL.format("e")))
def exact_knn_text(spark, d):
    return edges_out(exact.build_blocked(P.label(spark, d), K, S.jaro_winkler()))


@query("exact_knn_jaro", O.sql([O.points("page"), O.knn("e", "p", "p", "jaro", K)], EDGES_SQL.format("e")))
def exact_knn_jaro(spark, d):
    return edges_out(exact.build_blocked(P.page(spark, d), K, S.jaro_plain()))


def ascii_titles(spark, d):
    """Titles with other characters as question marks: the SQL engine counts edits in bytes."""
    return P.page(spark, d).select("node_id", F.regexp_replace("point", r"[^\x00-\x7F]", "?").alias("point"))


@query("exact_knn_levenshtein", O.sql([f"p AS MATERIALIZED (SELECT node_id, regexp_replace(point, '[^\\x00-\\x7F]', '?', 'g') AS point FROM ({O.POINTS['page']}))", O.knn("e", "p", "p", "levenshtein", K)], EDGES_SQL.format("e")))
def exact_knn_levenshtein(spark, d):
    return edges_out(exact.build(ascii_titles(spark, d), K, S.levenshtein()))


@query("exact_knn_jaccard", O.sql([O.points("tok"), O.knn("e", "p", "p", "jaccard", K)], EDGES_SQL.format("e")))
def exact_knn_jaccard(spark, d):
    return edges_out(exact.build(P.tok(spark, d), K, S.jaccard()))


SCALAR = "p AS MATERIALIZED (SELECT CAST(c_custkey AS BIGINT) AS node_id, c_acctbal AS point FROM customer)"


@query("exact_knn_scalar", O.sql([SCALAR, O.knn("e", "p", "p", "euclidean", K).replace("list_distance(a.point, b.point)", "abs(a.point - b.point)")], EDGES_SQL.format("e")))
def exact_knn_scalar(spark, d):
    rows = P.table(spark, d, "customer").select(F.col("c_custkey").cast("long").alias("node_id"), F.col("c_acctbal").cast("double").alias("point"))
    return edges_out(exact.build_blocked(rows, K, S.scalar()))


GM3_GRAPH = [GM3, O.knn("e", "p", "p", "euclidean3", K)]


@query("exact_knn_mixture", O.sql(GM3_GRAPH, EDGES_SQL.format("e")))
def exact_knn_mixture(spark, d):
    return edges_out(exact.build(P.gm3(spark, d), K, EUC3))


@query("exact_knn_blocked", O.sql(GM3_GRAPH, EDGES_SQL.format("e")))
def exact_knn_blocked(spark, d):
    return edges_out(exact.build_blocked(materialise(P.gm3(spark, d), "points"), K, EUC3, blocks=4))


@query("exact_knn_pivot", O.sql(GM3_GRAPH, EDGES_SQL.format("e")))
def exact_knn_pivot(spark, d):
    return edges_out(exact.build_pivot(materialise(P.gm3(spark, d), "points"), K, EUC3))


@query("exact_knn_dim20", O.sql([O.points("gm20"), O.knn("e", "p", "p", "euclidean", K)], EDGES_SQL.format("e")))
def exact_knn_dim20(spark, d):
    return edges_out(exact.build_blocked(materialise(P.gm20(spark, d), "points"), K, S.euclidean()))


ASKED = [GM3, f"b AS MATERIALIZED (SELECT * FROM p WHERE {O.BASE})", f"a AS MATERIALIZED (SELECT * FROM p WHERE {O.ADDED})"]
FOUND = [*ASKED, O.knn("f", "a", "b", "euclidean3", K)]
FOUND_SQL = "SELECT src AS query_id, dst AS id, round(sim, 6) AS sim, CAST(rank AS BIGINT) AS rank FROM f"


def found_out(found: DataFrame) -> DataFrame:
    return found.select("query_id", "id", F.round("sim", 6).alias("sim"), F.col("rank").cast("long").alias("rank"))


@query("exact_search", O.sql(FOUND, FOUND_SQL))
def exact_search(spark, d):
    points = materialise(P.gm3(spark, d), "points")
    return found_out(exact.search(P.base(points), as_queries(P.added(points)), K, EUC3))


@query("exact_search_joined", O.sql(FOUND, FOUND_SQL))
def exact_search_joined(spark, d):
    points = P.gm3(spark, d)
    return found_out(exact.search_joined(P.base(points), as_queries(P.added(points)), K, EUC3))


@query("exact_sample", O.sql([GM3, f"s AS MATERIALIZED (SELECT * FROM p ORDER BY {O.u(chr(39) + 'truth:' + chr(39), 'CAST(node_id AS VARCHAR)')}, node_id LIMIT 100)", O.knn("f", "s", "p", "euclidean3", K)], FOUND_SQL))
def exact_sample(spark, d):
    return found_out(exact.sample(P.gm3(spark, d), 100, K, EUC3))


@query("naive_add", O.sql(GM3_GRAPH, EDGES_SQL.format("e")))
def naive_add(spark, d):
    points = P.gm3(spark, d)
    return edges_out(exact.add(base_graph(spark, points), P.added(points)).edges)


REST = f"r AS MATERIALIZED (SELECT * FROM p WHERE NOT ({O.REMOVED}))"


@query("naive_remove", O.sql([GM3, REST, O.knn("e", "r", "r", "euclidean3", K)], EDGES_SQL.format("e")))
def naive_remove(spark, d):
    points = P.gm3(spark, d)
    return edges_out(exact.remove(truth(spark, points), P.removed(points)).edges)


# --- search -------------------------------------------------------------------------------------------------


@query("graph_search_exhaustive", O.sql(FOUND, FOUND_SQL))
def graph_search_exhaustive(spark, d):
    points = P.gm3(spark, d)
    return found_out(search.graph_search(parted(base_graph(spark, points)), as_queries(P.added(points)), search.exhaustive()))


@query("graph_search")
def graph_search(spark, d):
    points = P.gm3(spark, d)
    return found_out(search.graph_search(parted(base_graph(spark, points)), as_queries(P.added(points)), SearchParams(expansion=4.5)))


@query("graph_search_probe")
def graph_search_probe(spark, d):
    points = P.gm3(spark, d)
    graph = partition.partitioned(base_graph(spark, points), 4, "sampled")
    return found_out(search.graph_search(graph, as_queries(P.added(points)), SearchParams(probe=2)))


@query("search_stats")
def search_stats(spark, d):
    points = P.gm3(spark, d)
    return search.search_with_stats(parted(base_graph(spark, points)), as_queries(P.added(points)), SearchParams(expansion=4.5))[1]


@query("search_ablation")
def search_ablation(spark, d):
    from ngraph.plans.workloads import ablation

    return ablation(spark, d)


CLIMB_SIM = O.sim("euclidean3", "q.point", "x.point")
CLIMB = [
    *ASKED, O.knn("e", "b", "b", "euclidean3", K),
    "q AS MATERIALIZED (SELECT a.node_id AS query_id, a.point, (SELECT min(node_id) FROM b) AS start FROM a)",
    f"v AS MATERIALIZED (SELECT q.query_id, x.node_id AS id, {CLIMB_SIM} AS s FROM q, b x)",
    "nx AS MATERIALIZED (SELECT query_id, id, nid, ns FROM (SELECT h.query_id, h.id, n.id AS nid, n.s AS ns, h.s, row_number() OVER (PARTITION BY h.query_id, h.id ORDER BY n.s DESC, n.id) AS rn FROM v h JOIN e ON e.src = h.id JOIN v n ON n.query_id = h.query_id AND n.id = e.dst) WHERE rn = 1 AND ns > s)",
    "c AS (SELECT query_id, start AS id, 0 AS steps FROM q UNION ALL SELECT c.query_id, nx.nid, c.steps + 1 FROM c JOIN nx ON nx.query_id = c.query_id AND nx.id = c.id)",
]


@query("climb_single", O.sql(CLIMB, "SELECT query_id, id, round(s, 6) AS sim, CAST(steps AS BIGINT) AS steps FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY steps DESC) AS rn FROM c) JOIN v USING (query_id, id) WHERE rn = 1"))
def climb_single(spark, d):
    points = P.gm3(spark, d)
    graph = base_graph(spark, points)
    start = graph.points.agg(F.min("node_id").alias("start"))
    queries = as_queries(P.added(points)).withColumn("one", F.lit(1)).join(F.broadcast(start.withColumn("one", F.lit(1))), "one").drop("one")
    return search.climb_single(graph, queries).select("query_id", "id", F.round("sim", 6).alias("sim"), F.col("steps").cast("long").alias("steps"))


# --- propagation and insertion ------------------------------------------------------------------------------

BASE_GRAPH = [*ASKED, O.knn("e", "b", "b", "euclidean3", K), O.knn("f", "a", "b", "euclidean3", K), "st AS MATERIALIZED (SELECT src AS group_id, dst AS node_id FROM f)"]


def seeded(spark, d):
    points = materialise(P.gm3(spark, d), "points")
    graph = base_graph(spark, points)
    new = P.added(points)
    return graph, new, materialise(exact.search(graph.points, as_queries(new), K, EUC3), "seeds")


def starts_of(found: DataFrame) -> DataFrame:
    return found.select(F.col("query_id").alias("group_id"), F.col("id").alias("node_id"))


@query("propagate_depth", O.sql([*BASE_GRAPH, O.reach("w", "e", "st", 2)], "SELECT group_id, node_id, CAST(depth AS BIGINT) AS depth FROM w"))
def propagate_depth(spark, d):
    graph, _, found = seeded(spark, d)
    return propagate.reach_near(graph, starts_of(found), 2).select("group_id", "node_id", F.col("depth").cast("long").alias("depth"))


RAW = [*BASE_GRAPH, "l0 AS (SELECT group_id, node_id, 1 AS paths FROM st)", *(f"l{i} AS (SELECT group_id, e.dst AS node_id, sum(paths) AS paths FROM l{i - 1} JOIN e ON e.src = l{i - 1}.node_id GROUP BY 1, 2)" for i in (1, 2))]


@query("propagate_raw_visits", O.sql(RAW, "SELECT group_id, CAST(depth AS BIGINT) AS depth, CAST(sum(paths) AS BIGINT) AS visits FROM (" + " UNION ALL ".join(f"SELECT group_id, {i} AS depth, paths FROM l{i}" for i in range(3)) + ") GROUP BY 1, 2"))
def propagate_raw_visits(spark, d):
    graph, _, found = seeded(spark, d)
    rows = propagate.raw_visits(graph.edges, starts_of(found), 2)
    return rows.select("group_id", F.col("depth").cast("long").alias("depth"), F.col("visits").cast("long").alias("visits"))


def _added_sql(depth: int) -> list[str]:
    offers = f"SELECT w.node_id, w.group_id AS id, {O.sim('euclidean3', 'a.point', 'b.point')} AS sim FROM w JOIN a ON a.node_id = w.group_id JOIN b ON b.node_id = w.node_id"
    rows = f"SELECT src AS node_id, dst AS id, sim FROM e UNION ALL {offers} UNION ALL SELECT src, dst, sim FROM f UNION ALL SELECT src, dst, sim FROM n"
    return [*BASE_GRAPH, O.knn("n", "a", "a", "euclidean3", K), O.reach("w", "e", "st", depth), O.top("g", rows, "node_id", K)]


ADDED_SQL = "SELECT node_id AS src, id AS dst, round(sim, 6) AS sim, CAST(rank AS BIGINT) AS rank FROM g"


@query("add_batch_exact_seeded", O.sql(_added_sql(2), ADDED_SQL))
def add_batch_exact_seeded(spark, d):
    points = P.gm3(spark, d)
    return edges_out(insert.add_seeded(base_graph(spark, points), P.added(points), 2).edges)


@query("add_nodes_exhaustive", O.sql(_added_sql(3), ADDED_SQL))
def add_nodes_exhaustive(spark, d):
    points = P.gm3(spark, d)
    graph, _ = insert.add(parted(base_graph(spark, points)), P.added(points), search.exhaustive(), max_depth=3)
    return edges_out(graph.edges)


@query("add_nodes")
def add_nodes(spark, d):
    points = P.gm3(spark, d)
    graph = partition.partitioned(base_graph(spark, points), 4, "sampled")
    return edges_out(insert.add(graph, P.added(points), SearchParams(expansion=4.5), batch_size=200, refresh_every=400)[0].edges)


@query("add_nodes_text")
def add_nodes_text(spark, d):
    points = P.label(spark, d)
    graph = partition.partitioned(base_graph(spark, points, K, S.jaro_winkler()), 4, "sampled")
    return edges_out(insert.add(graph, P.added(points), SearchParams(expansion=1.1))[0].edges)


@query("upsert_nodes")
def upsert_nodes(spark, d):
    """A changed point is a removal and an addition."""
    points = materialise(P.gm3(spark, d), "points")
    graph = parted(truth(spark, points))
    changed = points.join(P.removed(points), "node_id", "left_semi").select("node_id", F.transform("point", lambda x: x + 1.0).alias("point"))
    return edges_out(insert.upsert(graph, changed)[0].edges)


@query("sliding_graph")
def sliding_graph(spark, d):
    """The graph of the points that arrived last: older ones expire."""
    from ngraph.streaming.maintain import slide

    points = materialise(P.gm3(spark, d), "points")
    arrivals = points.select("node_id", F.timestamp_seconds(F.col("node_id")).alias("ts"))
    last = points.agg(F.max("node_id")).first()[0]
    return edges_out(slide(parted(truth(spark, points)), arrivals, last, last * 19 // 20)[0].edges)


# --- removal ------------------------------------------------------------------------------------------------

GONE = [*GM3_GRAPH, f"gone AS MATERIALIZED (SELECT node_id FROM p WHERE {O.REMOVED})", "af AS MATERIALIZED (SELECT e.dst AS removed_id, e.src AS node_id FROM e WHERE e.dst IN (SELECT node_id FROM gone) AND e.src NOT IN (SELECT node_id FROM gone))", "st AS MATERIALIZED (SELECT removed_id AS group_id, node_id FROM af UNION SELECT node_id, node_id FROM gone)"]


def leaving(spark, d):
    points = materialise(P.gm3(spark, d), "points")
    return truth(spark, points), P.removed(points)


@query("remove_affected", O.sql(GONE, "SELECT removed_id, node_id FROM af"))
def remove_affected(spark, d):
    return removal.affected(*leaving(spark, d))


@query("remove_candidates", O.sql([*GONE, O.reach("w", "e", "st", 2)], "SELECT group_id, node_id, CAST(depth AS BIGINT) AS depth FROM w WHERE node_id NOT IN (SELECT node_id FROM gone)"))
def remove_candidates(spark, d):
    return removal.candidates(*leaving(spark, d), max_depth=2).select("group_id", "node_id", F.col("depth").cast("long").alias("depth"))


REFILLED = [
    *GONE, O.reach("w", "e", "st", 2),
    "kept AS MATERIALIZED (SELECT src AS node_id, dst AS id, sim FROM e WHERE src NOT IN (SELECT node_id FROM gone) AND dst NOT IN (SELECT node_id FROM gone))",
    f"offers AS MATERIALIZED (SELECT c.node_id, c.id, {O.sim('euclidean3', 'x.point', 'y.point')} AS sim FROM (SELECT DISTINCT af.node_id, w.node_id AS id FROM af JOIN w ON w.group_id = af.removed_id WHERE w.node_id <> af.node_id AND w.node_id NOT IN (SELECT node_id FROM gone)) c JOIN p x ON x.node_id = c.node_id JOIN p y ON y.node_id = c.id WHERE NOT EXISTS (SELECT 1 FROM kept k WHERE k.node_id = c.node_id AND k.id = c.id))",
    "holes AS (SELECT node_id, count(*) AS holes FROM af GROUP BY node_id)",
    "fill AS (SELECT node_id, id, sim FROM (SELECT o.*, holes, row_number() OVER (PARTITION BY o.node_id ORDER BY sim DESC, id) AS rn FROM offers o JOIN holes USING (node_id)) WHERE rn <= holes)",
    O.top("g", "SELECT * FROM kept UNION ALL SELECT * FROM fill", "node_id", K),
]


@query("remove_nodes", O.sql(REFILLED, ADDED_SQL))
def remove_nodes(spark, d):
    return edges_out(removal.remove(*leaving(spark, d), max_depth=2)[0].edges)


@query("remove_cost", O.sql(REFILLED, "SELECT (SELECT count(*) FROM offers) AS sims, (SELECT count(*) FROM holes) AS affected, (SELECT count(*) FROM holes h WHERE holes > (SELECT count(*) FROM fill f WHERE f.node_id = h.node_id)) AS underfull"))
def remove_cost(spark, d):
    return removal.remove(*leaving(spark, d), max_depth=2)[1]


# --- partitioning -------------------------------------------------------------------------------------------

MEDOIDS = [PART3, f"m AS MATERIALIZED (SELECT CAST(row_number() OVER (ORDER BY h, node_id) - 1 AS BIGINT) AS part, node_id AS medoid_id, point FROM (SELECT node_id, point, {O.u(chr(39) + 'med:' + chr(39), 'CAST(node_id AS VARCHAR)')} AS h FROM p ORDER BY h, node_id LIMIT 4))"]
ROUTED = [*MEDOIDS, f"rt AS MATERIALIZED (SELECT node_id, part FROM (SELECT p.node_id, m.part, row_number() OVER (PARTITION BY p.node_id ORDER BY {O.sim('euclidean3', 'p.point', 'm.point')} DESC, m.part) AS rn FROM p, m) WHERE rn = 1)"]


def part_out(rows: DataFrame) -> DataFrame:
    return rows.select("node_id", F.col("part").cast("long").alias("part"))


@query("medoid_initial", O.sql(MEDOIDS, "SELECT part, medoid_id FROM m"))
def medoid_initial(spark, d):
    return partition.initial(P.part3(spark, d), 4).select(F.col("part").cast("long").alias("part"), "medoid_id")


@query("medoid_route", O.sql(ROUTED, "SELECT node_id, part FROM rt"))
def medoid_route(spark, d):
    points = P.part3(spark, d)
    return part_out(partition.route(points, partition.initial(points, 4), EUC3))


@query("kmedoids_assign_free", O.sql(ROUTED, "SELECT node_id, part FROM rt"))
def kmedoids_assign_free(spark, d):
    points = P.part3(spark, d)
    return part_out(partition.assign(points, partition.initial(points, 4), EUC3, imbalance=None))


MEDOID_STEP = [*ROUTED, f"tot AS MATERIALIZED (SELECT x.part, x.node_id, round(coalesce(sum(1.0 / {O.sim('euclidean3', 'px.point', 'py.point')} - 1.0), 0.0), 6) AS total FROM rt x JOIN rt y ON x.part = y.part AND x.node_id <> y.node_id JOIN p px ON px.node_id = x.node_id JOIN p py ON py.node_id = y.node_id GROUP BY 1, 2)"]


@query("medoid_recompute", O.sql(MEDOID_STEP, "SELECT part, node_id AS medoid_id FROM (SELECT *, row_number() OVER (PARTITION BY part ORDER BY total, node_id) AS rn FROM tot) WHERE rn = 1"))
def medoid_recompute(spark, d):
    points = materialise(P.part3(spark, d), "points")
    routed = partition.route(points, partition.initial(points, 4), EUC3)
    return partition.recompute_medoids(routed, EUC3).select(F.col("part").cast("long").alias("part"), "medoid_id")


def _balanced_sql(shards: int) -> list[str]:
    hashed = lambda tag: O.u(f"'{tag}:'", "CAST(node_id AS VARCHAR)")
    return [
        *MEDOIDS,
        f"o AS MATERIALIZED (SELECT node_id, point, shard, row_number() OVER (PARTITION BY shard ORDER BY h, node_id) AS turn, ceil(count(*) OVER (PARTITION BY shard) * 1.1 / 4) AS cap FROM (SELECT node_id, point, CAST(floor({hashed('shard')} * {shards}) AS BIGINT) AS shard, {hashed('ord')} AS h FROM p))",
        f"s AS MATERIALIZED (SELECT o.shard, o.turn, o.node_id, any_value(o.cap) AS cap, list({O.sim('euclidean3', 'o.point', 'm.point')} ORDER BY m.part) AS sims FROM o, m GROUP BY 1, 2, 3)",
        "pick AS (SELECT shard, CAST(0 AS BIGINT) AS turn, CAST(NULL AS BIGINT) AS node_id, CAST(-1 AS BIGINT) AS best, [0, 0, 0, 0]::BIGINT[] AS sizes FROM s GROUP BY shard UNION ALL "
        "SELECT shard, turn, node_id, best, [sizes[1] + CAST(best = 0 AS BIGINT), sizes[2] + CAST(best = 1 AS BIGINT), sizes[3] + CAST(best = 2 AS BIGINT), sizes[4] + CAST(best = 3 AS BIGINT)] FROM (SELECT c.shard, s.turn, s.node_id, c.sizes, list_position(sc, list_max(sc)) - 1 AS best FROM (SELECT c.shard, c.turn, c.sizes, list_transform([1, 2, 3, 4], lambda i: CASE WHEN c.sizes[i] < s.cap THEN s.sims[i] * (1.0 - c.sizes[i] / s.cap) ELSE -1.0 END) AS sc FROM pick c JOIN s ON s.shard = c.shard AND s.turn = c.turn + 1) c JOIN s ON s.shard = c.shard AND s.turn = c.turn + 1))",
    ]


PICKED = "SELECT node_id, CAST(best AS BIGINT) AS part FROM pick WHERE node_id IS NOT NULL"


@query("kmedoids_assign_balanced", O.sql(_balanced_sql(4), PICKED))
def kmedoids_assign_balanced(spark, d):
    points = P.part3(spark, d)
    return part_out(partition.assign(points, partition.initial(points, 4), EUC3, imbalance=1.1, shards=4))


@query("kmedoids_assign_global", O.sql(_balanced_sql(1), PICKED))
def kmedoids_assign_global(spark, d):
    points = P.part3(spark, d)
    return part_out(partition.assign(points, partition.initial(points, 4), EUC3, imbalance=1.1, shards=1))


@query("local_assignment_error", O.sql([x.replace("pick AS", "pick4 AS").replace("FROM pick c", "FROM pick4 c").replace("o AS MAT", "o4 AS MAT").replace("FROM o, m", "FROM o4 o, m").replace("s AS MATERIALIZED (SELECT o.shard", "s4 AS MATERIALIZED (SELECT o.shard").replace("FROM s GROUP", "FROM s4 GROUP").replace("JOIN s ON", "JOIN s4 s ON") for x in _balanced_sql(4)] + _balanced_sql(1)[2:], "SELECT count(*) AS n, CAST(sum(CASE WHEN a.best <> b.best THEN 1 ELSE 0 END) AS BIGINT) AS misplaced FROM pick4 a JOIN pick b USING (node_id)"))
def local_assignment_error(spark, d):
    points = materialise(P.part3(spark, d), "points")
    medoids = materialise(partition.initial(points, 4), "medoids")
    return quality.local_error(partition.assign(points, medoids, EUC3, 1.1, 4), partition.assign(points, medoids, EUC3, 1.1, 1))


@query("kmedoids_sampled")
def kmedoids_sampled(spark, d):
    return part_out(partition.kmedoids_sampled(P.gm3(spark, d), 4, EUC3)[0])


@query("kmedoids_full")
def kmedoids_full(spark, d):
    return part_out(partition.kmedoids(P.gm3(spark, d), 4, EUC3)[0])


HASHED = f"rp AS MATERIALIZED (SELECT node_id, CAST(floor({O.u(chr(39) + 'part:' + chr(39), 'CAST(node_id AS VARCHAR)')} * 4) AS BIGINT) AS part FROM p)"


@query("random_partition", O.sql([GM3, HASHED], "SELECT node_id, part FROM rp"))
def random_partition(spark, d):
    return part_out(hashed_parts(P.gm3(spark, d)))


@query("edge_cut", O.sql([*GM3_GRAPH, HASHED], "SELECT count(*) AS edges, CAST(sum(CASE WHEN a.part <> b.part THEN 1 ELSE 0 END) AS BIGINT) AS cut, round(avg(CASE WHEN a.part <> b.part THEN 1.0 ELSE 0.0 END), 6) AS share FROM e JOIN rp a ON a.node_id = e.src JOIN rp b ON b.node_id = e.dst"))
def edge_cut(spark, d):
    graph = truth(spark, P.gm3(spark, d))
    return quality.edge_cut(graph.edges, hashed_parts(graph.points))


@query("partition_balance", O.sql([GM3, HASHED], "SELECT CAST(sum(c) AS BIGINT) AS n, count(*) AS parts, max(c) AS largest, round(max(c) * 4 / sum(c), 6) AS balance FROM (SELECT part, count(*) AS c FROM rp GROUP BY part)"))
def partition_balance(spark, d):
    return quality.balance(hashed_parts(P.gm3(spark, d)), 4)


@query("capacity_table", "SELECT CAST(n AS BIGINT) AS n, CAST(p AS BIGINT) AS p, round(i, 6) AS imbalance, CAST(ceil(n * i / p) AS BIGINT) AS capacity FROM (SELECT count(*) AS n FROM part), (VALUES (1), (2), (4), (8), (16)) t(p), (VALUES (1.0::DOUBLE), (1.1::DOUBLE), (1.5::DOUBLE)) u(i)")
def capacity_table(spark, d):
    n = P.table(spark, d, "part").agg(F.count("*").alias("n"))
    grid = spark.createDataFrame([(p, i) for p in (1, 2, 4, 8, 16) for i in (1.0, 1.1, 1.5)], "p long, imbalance double")
    return grid.withColumn("one", F.lit(1)).join(F.broadcast(n.withColumn("one", F.lit(1))), "one").select("n", "p", "imbalance", F.ceil(F.col("n") * F.col("imbalance") / F.col("p")).alias("capacity"))


HOP_SQL = [*GM3_GRAPH, f"m AS MATERIALIZED (SELECT CAST(row_number() OVER (ORDER BY h, node_id) - 1 AS BIGINT) AS part, node_id AS medoid_id, point FROM (SELECT node_id, point, {O.u(chr(39) + 'med:' + chr(39), 'CAST(node_id AS VARCHAR)')} AS h FROM p ORDER BY h, node_id LIMIT 4))", "both_ways AS MATERIALIZED (SELECT src, dst FROM e UNION SELECT dst, src FROM e)", "st AS MATERIALIZED (SELECT part AS group_id, medoid_id AS node_id FROM m)", O.reach("w", "both_ways", "st", 6)]


@query("hop_distance", O.sql(HOP_SQL, "SELECT node_id, CAST(group_id AS BIGINT) AS part, CAST(depth AS BIGINT) AS hops FROM (SELECT *, row_number() OVER (PARTITION BY node_id ORDER BY depth, group_id) AS rn FROM w) WHERE rn = 1"))
def hop_distance(spark, d):
    graph = truth(spark, P.gm3(spark, d))
    rows = partition.hop_distance(graph, partition.initial(graph.points, 4), 6)
    return rows.select("node_id", F.col("part").cast("long").alias("part"), F.col("hops").cast("long").alias("hops"))


@query("heuristic_agreement", O.sql([*HOP_SQL, "hp AS (SELECT node_id, group_id AS part FROM (SELECT *, row_number() OVER (PARTITION BY node_id ORDER BY depth, group_id) AS rn FROM w) WHERE rn = 1)", f"sp AS (SELECT node_id, part FROM (SELECT p.node_id, m.part, row_number() OVER (PARTITION BY p.node_id ORDER BY {O.sim('euclidean3', 'p.point', 'm.point')} DESC, m.part) AS rn FROM p, m) WHERE rn = 1)"], "SELECT count(*) AS n, round(avg(CASE WHEN hp.part = sp.part THEN 1.0 ELSE 0.0 END), 6) AS agreement FROM hp JOIN sp USING (node_id)"))
def heuristic_agreement(spark, d):
    graph = truth(spark, P.gm3(spark, d))
    return partition.heuristic_agreement(graph, partition.initial(graph.points, 4), 6).select("n", F.round("agreement", 6).alias("agreement"))


# --- measures -----------------------------------------------------------------------------------------------


def _quality_sql(dataset: str, correct: str, op: str) -> str:
    counts = "(SELECT count(*) FROM b)" if op == "add" else "(SELECT count(*) FROM p)"
    changed = "(SELECT count(*) FROM a)" if op == "add" else "(SELECT count(*) FROM gone)"
    em = "na * 10 + n * 10 * na / CAST(na + n AS DOUBLE)" if op == "add" else "CAST(10 * na AS DOUBLE)"
    total = "(n + na) * 10" if op == "add" else "(n - na) * 10"
    return f"SELECT '{dataset}' AS dataset, n, na AS n_changed, CAST(10 AS BIGINT) AS k, e_c, round(em, 6) AS e_m, round(total - em, 6) AS e_u, round((e_c - (total - em)) / em, 6) AS q, round(e_c / CAST(total AS DOUBLE), 6) AS recall FROM (SELECT *, {em} AS em, {total} AS total FROM (SELECT {counts} AS n, {changed} AS na, ({correct}) AS e_c))"


def quality_out(rows: DataFrame) -> DataFrame:
    return rows.select("dataset", "n", "n_changed", "k", "e_c", F.round("e_m", 6).alias("e_m"), F.round("e_u", 6).alias("e_u"), "q", "recall")


TRUTH_ALL = O.knn("t", "p", "p", "euclidean3", K)


@query("quality_add", O.sql([*_added_sql(2), TRUTH_ALL], _quality_sql("gm3", "SELECT count(*) FROM g JOIN t ON t.src = g.node_id AND t.dst = g.id", "add")))
def quality_add(spark, d):
    points = materialise(P.gm3(spark, d), "points")
    graph = base_graph(spark, points)
    n, na = graph.nodes.count(), P.added(points).count()
    grown = insert.add_seeded(graph, P.added(points), 2)
    return quality_out(quality.report(quality.correct_edges(grown.edges, exact.build_blocked(points, K, EUC3)), n, na, K, "gm3"))


@query("quality_remove", O.sql([*REFILLED, REST, O.knn("t", "r", "r", "euclidean3", K)], _quality_sql("gm3", "SELECT count(*) FROM g JOIN t ON t.src = g.node_id AND t.dst = g.id", "remove")))
def quality_remove(spark, d):
    graph, ids = leaving(spark, d)
    n, nr = graph.nodes.count(), ids.count()
    rest = graph.points.join(ids, "node_id", "left_anti")
    return quality_out(quality.report(quality.correct_edges(removal.remove(graph, ids, 2)[0].edges, exact.build_blocked(rest, K, EUC3)), n, nr, K, "gm3", "remove"))


TIES = [O.points("label"), O.knn("t", "p", "p", "jaro_winkler", K), "mirrored AS MATERIALIZED (SELECT src, dst, sim FROM t)", "worst AS (SELECT src, min(sim) AS worst FROM t GROUP BY src)", "rev AS MATERIALIZED (SELECT dst AS src, src AS dst, sim FROM t)"]


@query("quality_tie_aware", O.sql(TIES, "SELECT (SELECT count(*) FROM rev JOIN t USING (src, dst)) AS strict, (SELECT count(*) FROM rev JOIN worst USING (src) WHERE rev.sim >= worst) AS tie_aware"))
def quality_tie_aware(spark, d):
    """The reversed text graph against the text graph: ids alone, and by similarity."""
    edges = materialise(exact.build_blocked(P.label(spark, d), K, S.jaro_winkler()), "edges")
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "sim")
    strict = quality.correct_edges(back, edges).select(F.col("e_c").alias("strict"), F.lit(1).alias("one"))
    return strict.join(quality.correct_edges(back, edges, "tie_aware").select(F.col("e_c").alias("tie_aware"), F.lit(1).alias("one")), "one").drop("one")


@query("eager_model", "SELECT k, d, round(k / pow(2.0, d), 6) AS eh, round(k - k / pow(2.0, d), 6) AS el, round((k - k / pow(2.0, d)) / (1 + k / pow(2.0, d)), 6) AS es, round((k - k / pow(2.0, d)) / (1 + k / pow(2.0, d)) + 1, 6) AS expected_evals, round(k / ((k - k / pow(2.0, d)) / (1 + k / pow(2.0, d))), 6) AS speedup FROM (SELECT DISTINCT k FROM (SELECT CAST(count(*) AS INTEGER) AS k FROM lineitem GROUP BY l_orderkey)), (VALUES (2), (3), (4), (20)) t(d)")
def eager_model(spark, d):
    """The model for lists as long as orders have lines, in a few dimensions."""
    lines = P.table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.count("*").cast("int").alias("k")).select("k").distinct()
    return cost.eager_model_rows(spark, lines.withColumn("d", F.explode(F.array(*(F.lit(x) for x in (2, 3, 4, 20))))))


@query("eager_empirical", O.sql([*GM3_GRAPH, f"src_nodes AS MATERIALIZED (SELECT * FROM p WHERE {O.u(chr(39) + 'emp:' + chr(39), 'CAST(node_id AS VARCHAR)')} < 0.1)", f"qs AS MATERIALIZED (SELECT * FROM p WHERE {O.ADDED})", f"h AS (SELECT q.node_id AS qid, s.node_id AS src, {O.sim('euclidean3', 'q.point', 's.point')} AS here FROM qs q JOIN src_nodes s ON q.node_id <> s.node_id)", f"x AS (SELECT h.qid, h.src, sum(CASE WHEN {O.sim('euclidean3', 'q.point', 'n.point')} > here THEN 1 ELSE 0 END) AS high, count(*) AS k FROM h JOIN e ON e.src = h.src JOIN p n ON n.node_id = e.dst JOIN qs q ON q.node_id = h.qid WHERE e.dst <> h.qid GROUP BY 1, 2)"], "SELECT count(*) AS pairs, round(avg(high), 6) AS eh, round(avg(k - high), 6) AS el FROM x"))
def eager_empirical(spark, d):
    points = materialise(P.gm3(spark, d), "points")
    return cost.eager_empirical(truth(spark, points), as_queries(P.added(points)))


@query("cost_bounds", "SELECT shipped_on, CAST(n AS BIGINT) AS n, CAST(k AS BIGINT) AS k, CAST(depth AS BIGINT) AS depth, CAST(p AS BIGINT) AS p, CAST(n * (n - 1) / 2 AS BIGINT) AS naive_build, CAST(100 * n + 100 * 99 / 2 AS BIGINT) AS naive_add, CAST(k * n * 100 AS BIGINT) AS naive_remove, CAST(pow(k, depth + 1) AS BIGINT) AS update_bound, CAST((SELECT sum(pow(k, j)) FROM range(1, 20) t(j) WHERE j <= depth + 1) AS BIGINT) AS update_levels, CAST(k * pow(k + 1, depth + 1) AS BIGINT) AS remove_bound, round(n / CAST(k AS DOUBLE), 6) AS worst_chain, round((n / CAST(p AS DOUBLE)) * (n / CAST(p AS DOUBLE) - 1) / 2, 6) AS medoid_pairs, CAST(k * p AS BIGINT) AS shipped FROM (SELECT CAST(l_shipdate AS VARCHAR) AS shipped_on, count(*) AS n FROM lineitem GROUP BY 1), (VALUES (10, 2, 8), (10, 3, 8), (10, 3, 16), (5, 1, 4)) v(k, depth, p)")
def cost_bounds(spark, d):
    """Bounds of the costs on the order lines of each shipping date."""
    sizes = P.table(spark, d, "lineitem").groupBy(F.col("l_shipdate").cast("string").alias("shipped_on")).agg(F.count("*").alias("n"))
    return cost.bounds(sizes, [(10, 2, 8), (10, 3, 8), (10, 3, 16), (5, 1, 4)])


# --- analytics ----------------------------------------------------------------------------------------------


@query("graph_components", O.sql([*GM3_GRAPH, "both_ways AS MATERIALIZED (SELECT src, dst FROM e UNION SELECT dst, src FROM e)", "cc AS (SELECT node_id, node_id AS label FROM p UNION SELECT b.dst, cc.label FROM cc JOIN both_ways b ON b.src = cc.node_id WHERE cc.label < b.dst)"], "SELECT node_id, min(label) AS component FROM cc GROUP BY node_id"))
def graph_components(spark, d):
    graph = truth(spark, P.gm3(spark, d))
    return analytics.graph_components(graph.edges, graph.points)


LABEL_GRAPH = [O.points("label"), O.knn("e", "p", "p", "jaro_winkler", K)]


@query("label_vote", O.sql([O.points("emb64"), O.knn("e", "p", "p", "euclidean", K)], "SELECT src AS node_id, CAST(label AS BIGINT) AS predicted, votes FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY votes DESC, label) AS rn FROM (SELECT e.src, l.label, count(*) AS votes FROM e JOIN embeddings l ON l.vec_id = e.dst GROUP BY 1, 2)) WHERE rn = 1"))
def label_vote(spark, d):
    edges = exact.build_blocked(P.emb64(spark, d), K, S.euclidean())
    rows = analytics.label_vote(edges, P.table(spark, d, "embeddings"), "vec_id", "label")
    return rows.select("node_id", F.col("predicted").cast("long").alias("predicted"), "votes")


CLASSES_SQL = "c AS MATERIALIZED (SELECT point, min(node_id) AS class, count(*) AS copies FROM p GROUP BY point)"


@query("near_duplicates", O.sql([O.points("label"), CLASSES_SQL], f"SELECT a.class AS a, b.class AS b, a.copies AS copies_a, b.copies AS copies_b, round({O.sim('jaro_winkler', 'a.point', 'b.point')}, 6) AS sim FROM c a JOIN c b ON a.class < b.class WHERE {O.sim('jaro_winkler', 'a.point', 'b.point')} >= 0.95"))
def near_duplicates(spark, d):
    """Every pair of different labels of similarity 0.95 or more, between the classes of equal ones."""
    classes, pairs = analytics.near_duplicates(P.label(spark, d), 0.95, S.jaro_winkler())
    copies = classes.groupBy("class").agg(F.count("*").alias("copies"))
    side = lambda n: copies.select(F.col("class").alias(n), F.col("copies").alias(f"copies_{n}"))
    return pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "copies_a", "copies_b", F.round("sim", 6).alias("sim"))


@query("near_duplicate_classes", O.sql([O.points("label")], "SELECT node_id, min(node_id) OVER (PARTITION BY point) AS class FROM p"))
def near_duplicate_classes(spark, d):
    return analytics.near_duplicates(P.label(spark, d), 0.95, S.jaro_winkler())[0].select("node_id", "class")
