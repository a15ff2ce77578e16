"""Removal: nodes that pointed at a departed one are refilled from a candidate pool that they share."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ngraph.operators.graph import Graph, best_first
from ngraph.operators.propagate import reach
from ngraph.runtime import materialise


def affected(graph: Graph, ids: DataFrame) -> DataFrame:
    """(removed_id, node_id): remaining nodes whose list holds a removed id."""
    gone = ids.select(F.col("node_id").alias("removed_id"))
    hit = graph.edges.join(gone, F.col("dst") == F.col("removed_id")).select("removed_id", F.col("src").alias("node_id"))
    return hit.join(gone.withColumnRenamed("removed_id", "gone"), F.col("node_id") == F.col("gone"), "left_anti")


def candidates(graph: Graph, ids: DataFrame, max_depth: int = 3) -> DataFrame:
    """(group_id, node_id, depth): each removed node's pool, walked outward from its affected nodes and itself."""
    gone = ids.select(F.col("node_id").alias("gone"))
    starts = affected(graph, ids).select(F.col("removed_id").alias("group_id"), "node_id").unionByName(ids.select(F.col("node_id").alias("group_id"), "node_id"))
    return reach(graph.edges, starts, max_depth).join(gone, F.col("node_id") == F.col("gone"), "left_anti")


def scored(graph: Graph, ids: DataFrame, max_depth: int = 3) -> DataFrame:
    """(node_id, id, sim): each affected node with every member of its pools that it does not list yet."""
    gone = ids.select(F.col("node_id").alias("gone"))
    hit = materialise(affected(graph, ids), "affected")
    pool = candidates(graph, ids, max_depth).select(F.col("group_id").alias("removed_id"), F.col("node_id").alias("id"))
    pairs = hit.join(pool, "removed_id").where("node_id != id").select("node_id", "id").distinct()
    listed = graph.edges.join(gone, F.col("dst") == F.col("gone"), "left_anti").select(F.col("src").alias("node_id"), F.col("dst").alias("id"))
    pairs = pairs.join(listed, ["node_id", "id"], "left_anti")
    points = graph.points
    both = pairs.join(points.select("node_id", F.col("point").alias("a")), "node_id").join(points.select(F.col("node_id").alias("id"), F.col("point").alias("b")), "id")
    return both.select("node_id", "id", graph.sim.expr(F.col("a"), F.col("b")).alias("sim"))


def remove(graph: Graph, ids: DataFrame, max_depth: int = 3) -> tuple[Graph, DataFrame]:
    """The graph without the ids, and the cost: evaluations, affected nodes, nodes left with holes."""
    spark = graph.nodes.sparkSession
    ids = materialise(ids.select("node_id").distinct(), "departures")
    gone = ids.select(F.col("node_id").alias("gone"))
    offers = materialise(scored(graph, ids, max_depth), "refills")
    holes = affected(graph, ids).groupBy("node_id").agg(F.count("*").alias("holes"))
    order = Window.partitionBy("node_id").orderBy(F.col("sim").desc(), "id")
    chosen = offers.withColumn("at", F.row_number().over(order)).where(F.col("at") <= graph.k).join(holes, "node_id").where("at <= holes")
    refills = chosen.groupBy("node_id").agg(F.collect_list(F.struct("id", "sim")).alias("more"))
    rest = graph.nodes.join(gone, F.col("node_id") == F.col("gone"), "left_anti")
    lost = holes.join(refills, "node_id", "left").join(affected(graph, ids).groupBy("node_id").agg(F.collect_set("removed_id").alias("lost")), "node_id")
    joined = rest.join(lost, "node_id", "left")
    kept = F.filter("nbrs", lambda e: ~F.array_contains(F.col("lost"), e["id"]))
    lists = F.when(F.col("lost").isNull(), F.col("nbrs")).otherwise(best_first(F.concat(kept, F.coalesce("more", F.array().cast("array<struct<id:long,sim:double>>"))), graph.k))
    nodes = materialise(joined.select("node_id", "point", "part", lists.alias("nbrs"), F.coalesce("holes", F.lit(0)).alias("holes"), F.size(F.coalesce("more", F.array().cast("array<struct<id:long,sim:double>>"))).alias("filled")), "graph")
    cost = (offers.count(), nodes.where("holes > 0").count(), nodes.where("filled < holes").count())
    medoids = replaced_medoids(graph, gone)
    out = Graph(nodes.select("node_id", "point", "part", "nbrs"), graph.k, graph.sim, medoids, graph.version + 1)
    return out, spark.createDataFrame([cost], "sims long, affected long, underfull long")


def replaced_medoids(graph: Graph, gone: DataFrame) -> DataFrame | None:
    """Medoids after a removal: one that left is replaced by the member most similar to it."""
    if graph.medoids is None:
        return None
    left = graph.medoids.join(gone, F.col("medoid_id") == F.col("gone"), "left_semi")
    if not left.take(1):
        return graph.medoids
    members = graph.nodes.select("part", "node_id", "point").join(gone, F.col("node_id") == F.col("gone"), "left_anti")
    near = members.join(F.broadcast(left.select("part", F.col("point").alias("m"))), "part")
    best = near.groupBy("part").agg(F.min(F.struct((-graph.sim.expr(F.col("point"), F.col("m"))).alias("d"), "node_id", "point")).alias("b"))
    fresh = best.select("part", F.col("b.node_id").alias("medoid_id"), F.col("b.point").alias("point"))
    stay = graph.medoids.join(gone, F.col("medoid_id") == F.col("gone"), "left_anti").select("part", "medoid_id", "point")
    return materialise(stay.unionByName(fresh), "medoids")
