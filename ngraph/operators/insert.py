"""Insertion: find a newcomer's neighbours, walk outward from them, and let visited nodes adopt it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.operators import partition
from ngraph.operators.graph import NBRS, Graph, merge_lists, to_lists
from ngraph.operators.propagate import reach_near
from ngraph.operators.search import SearchParams, merge_topk, stats, walked
from ngraph.runtime import materialise


def proposals(graph: Graph, new: DataFrame, starts: DataFrame, max_depth: int) -> DataFrame:
    """(node_id, id, sim): newcomers offered to every node within max_depth hops of their start nodes.

    starts: (group_id, node_id), the group being the newcomer. Points join last, by id, so the walk moves ids alone."""
    seen = reach_near(graph, starts, max_depth)
    fresh = new.select(F.col("node_id").alias("group_id"), F.col("point").alias("q"))
    pairs = seen.join(graph.points, "node_id").join(fresh, "group_id")
    return pairs.select("node_id", F.col("group_id").alias("id"), graph.sim.expr(F.col("q"), F.col("point")).alias("sim"))


def intra_batch(new: DataFrame, k: int, sim) -> DataFrame:
    """(query_id, id, sim): the k best other members of the batch for each newcomer."""
    from ngraph.operators.exact import build_blocked

    return build_blocked(new, k, sim).select(F.col("src").alias("query_id"), F.col("dst").alias("id"), "sim")


def update(graph: Graph, new: DataFrame, found: DataFrame, max_depth: int = 3, intra: str = "exact") -> tuple[Graph, DataFrame]:
    """Fold newcomers with found neighbours (query_id, id, sim) into the graph; also the offers made, for counting."""
    starts = found.select(F.col("query_id").alias("group_id"), F.col("id").alias("node_id"))
    offered = materialise(proposals(graph, new, starts, max_depth), "offers")
    old = merge_lists(graph.nodes, offered, graph.k)
    own = found.select("query_id", "id", "sim")
    if intra == "exact":
        own = own.unionByName(intra_batch(new, graph.k, graph.sim))
    lists = to_lists(own.select(F.col("query_id").alias("src"), F.col("id").alias("dst"), "sim"), graph.k)
    routed = partition.route(new, graph.medoids, graph.sim) if graph.medoids is not None else new.withColumn("part", F.lit(0))
    fresh = routed.join(lists, "node_id", "left").select("node_id", "point", "part", F.coalesce("nbrs", F.array().cast(NBRS)).alias("nbrs"))
    return graph.with_nodes(materialise(old.unionByName(fresh), "graph")), offered


#: Newcomers of one batch: they meet one another in full, so a batch costs the square of its size.
BATCH = 1000


def batches(new: DataFrame, batch_size: int | None) -> list[DataFrame]:
    """New points in id order, cut into micro-batches.

    Ids are counted by range first, so no task sorts all arrivals: exact cut points come from each range's own ranks."""
    if not batch_size:
        return [new]
    n = new.count()
    if n <= batch_size:
        return [new]
    from pyspark.sql.window import Window

    sorted_ = new.repartitionByRange("node_id").withColumn("span", F.spark_partition_id())
    sorted_ = materialise(sorted_, "arrivals-by-range")
    before = {r["span"]: r["n"] for r in sorted_.groupBy("span").agg(F.count("*").alias("n")).collect()}  # one row a partition
    starts, total = [], 0
    for span in sorted(before):
        starts.append((span, total))
        total += before[span]
    offsets = new.sparkSession.createDataFrame(starts, "span int, start long")
    within = F.row_number().over(Window.partitionBy("span").orderBy("node_id")) - 1
    ranked = sorted_.join(F.broadcast(offsets), "span").withColumn("batch", F.floor((F.col("start") + within) / batch_size))
    ranked = materialise(ranked.drop("start", "span"), "batches")
    return [ranked.where(F.col("batch") == b).drop("batch") for b in range(-(-n // batch_size))]


def add(graph: Graph, new: DataFrame, search: SearchParams = SearchParams(), max_depth: int = 3, batch_size: int | None = BATCH, intra: str = "exact", refresh_every: int | None = None) -> tuple[Graph, DataFrame]:
    """The graph with the new points (node_id, point), and what it cost: one row per batch.

    batch_size=None takes all in one batch; batch_size=1 takes one newcomer at a time; larger batches see the graph before the batch and one another."""
    spark = graph.nodes.sparkSession
    costs, since = [], 0
    new = materialise(new.select("node_id", "point"), "arrivals")
    for b, batch in enumerate(batches(new, batch_size)):
        queries = batch.select(F.col("node_id").alias("query_id"), "point")
        walks = materialise(walked(graph, queries, search), "walks")
        found = materialise(merge_topk(walks, graph.k), "found")
        graph, offered = update(graph, batch, found, max_depth, intra if batch_size != 1 else "none")
        n = batch.count()
        s = stats(walks).agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("sims", "restarts", "boundary_restarts", "rejected_starts"))).first()
        costs.append((b, n, s["sims"], offered.count(), n * (n - 1) // 2 if intra == "exact" and batch_size != 1 else 0, s["restarts"], s["boundary_restarts"], s["rejected_starts"]))
        since += n
        if refresh_every and graph.medoids is not None and since >= refresh_every:
            graph, since = partition.refresh(graph), 0
    return graph, spark.createDataFrame(costs, "batch int, n long, search_sims long, update_sims long, batch_sims long, restarts long, boundary_restarts long, rejected_starts long")


def add_seeded(graph: Graph, new: DataFrame, max_depth: int, intra: str = "exact") -> Graph:
    """Insertion with exact start lists over the old graph: deterministic, the test of the update step."""
    from ngraph.operators.exact import search as exact_search

    found = materialise(exact_search(graph.points, new.select(F.col("node_id").alias("query_id"), "point"), graph.k, graph.sim), "seeds")
    return update(graph, materialise(new.select("node_id", "point"), "arrivals"), found, max_depth, intra)[0]




def upsert(graph: Graph, changed: DataFrame, search: SearchParams = SearchParams(), max_depth: int = 3, **options) -> tuple[Graph, DataFrame]:
    """Changed points (node_id, point): those already in the graph leave it first, then all are added."""
    from ngraph.operators import remove as removal

    changed = materialise(changed.select("node_id", "point"), "changes")
    known = changed.select("node_id").join(graph.nodes.select("node_id"), "node_id", "left_semi")
    if known.take(1):
        graph, _ = removal.remove(graph, known, max_depth)
    return add(graph, changed, search, max_depth, **options)
