"""The graph in its two forms, and merging neighbour lists.

Nodes: (node_id, point, part, nbrs), nbrs an array of (id, sim), best first. Edges: (src, dst, sim, rank)."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ngraph.functions.similarity import Sim
from ngraph.runtime import materialise

NBRS = "array<struct<id:long,sim:double>>"


def nodes_schema(sim: Sim) -> T.StructType:
    return T._parse_datatype_string(f"node_id long, point {sim.kind}, part int, nbrs {NBRS}")


@dataclass(frozen=True)
class Graph:
    nodes: DataFrame
    k: int
    sim: Sim
    medoids: DataFrame | None = None
    version: int = 0

    def with_nodes(self, nodes: DataFrame) -> Graph:
        return replace(self, nodes=nodes, version=self.version + 1)

    @property
    def edges(self) -> DataFrame:
        return to_edges(self.nodes)

    @property
    def points(self) -> DataFrame:
        return self.nodes.select("node_id", "point")


def best_first(entries: Column, k: int) -> Column:
    """The k best of an array of (id, sim), ties to the smaller id, each id once."""
    order = F.array_sort(F.transform(entries, lambda e: F.struct((-e["sim"]).alias("d"), e["id"].alias("id"))))
    return F.transform(F.slice(F.array_distinct(order), 1, k), lambda e: F.struct(e["id"].alias("id"), (-e["d"]).alias("sim")))


def to_edges(nodes: DataFrame) -> DataFrame:
    each = nodes.select(F.col("node_id").alias("src"), F.posexplode("nbrs").alias("at", "e"))
    return each.select("src", F.col("e.id").alias("dst"), F.col("e.sim").alias("sim"), (F.col("at") + 1).cast("int").alias("rank"))


def to_lists(edges: DataFrame, k: int) -> DataFrame:
    """(node_id, nbrs) from edges."""
    return edges.groupBy(F.col("src").alias("node_id")).agg(F.collect_list(F.struct(F.col("dst").alias("id"), "sim")).alias("e")).select("node_id", best_first(F.col("e"), k).alias("nbrs"))


def top_k(rows: DataFrame, by: str, k: int, sim: str = "sim", ident: str = "id") -> DataFrame:
    """The k best rows of each group, ranked from 1; written so that Spark prunes before the shuffle."""
    order = Window.partitionBy(by).orderBy(F.col(sim).desc(), F.col(ident))
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def from_edges(points: DataFrame, edges: DataFrame, k: int, sim: Sim, tag: str = "graph") -> Graph:
    """A graph of one partition from points and edges; nodes without edges keep an empty list."""
    nodes = points.select("node_id", "point").join(to_lists(edges, k), "node_id", "left")
    nodes = nodes.select("node_id", "point", F.lit(0).alias("part"), F.coalesce("nbrs", F.array().cast(NBRS)).alias("nbrs"))
    return Graph(materialise(nodes, tag), k, sim)


def with_parts(graph: Graph, parts: DataFrame, medoids: DataFrame | None = None) -> Graph:
    """The graph with partitions (node_id, part)."""
    nodes = graph.nodes.drop("part").join(parts.select("node_id", "part"), "node_id").select("node_id", "point", "part", "nbrs")
    return replace(graph.with_nodes(materialise(nodes, "graph-parts")), medoids=medoids)


def merge_lists(nodes: DataFrame, proposals: DataFrame, k: int) -> DataFrame:
    """Every node keeps the k best of its list and its proposals (node_id, id, sim).

    Offers below a full list's worst entry go before anything is gathered, and of the rest each node gathers k."""
    worst = nodes.select("node_id", F.when(F.size("nbrs") >= k, F.array_min(F.transform("nbrs", lambda e: e["sim"]))).alias("worst"))
    useful = proposals.select("node_id", "id", "sim").distinct().join(worst, "node_id").where(F.col("worst").isNull() | (F.col("sim") >= F.col("worst")))
    grouped = top_k(useful, "node_id", 2 * k).groupBy("node_id").agg(F.collect_list(F.struct("id", "sim")).alias("more"))
    joined = nodes.join(grouped, "node_id", "left")
    merged = F.when(F.col("more").isNull(), F.col("nbrs")).otherwise(best_first(F.concat("nbrs", F.coalesce("more", F.array().cast(NBRS))), k))
    return joined.select("node_id", "point", "part", merged.alias("nbrs"))
