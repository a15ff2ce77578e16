"""What a finished graph is used for: components, votes among neighbours, near duplicates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.functions.similarity import Sim
from ngraph.operators.components import components
from ngraph.operators.exact import similar_pairs
from ngraph.runtime import materialise


def graph_components(edges: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
    """(node_id, component), isolated nodes included when `nodes` is given."""
    found = components(edges).withColumnRenamed("node", "node_id")
    if nodes is None:
        return found
    return nodes.select("node_id").join(found, "node_id", "left").select("node_id", F.coalesce("component", "node_id").alias("component"))


def label_vote(edges: DataFrame, labels: DataFrame, key: str, label: str) -> DataFrame:
    """(node_id, predicted, votes): the label most of a node's labelled neighbours bear, ties to the smaller."""
    known = labels.select(F.col(key).alias("dst"), F.col(label).alias("label"))
    votes = edges.join(known, "dst").groupBy("src", "label").agg(F.count("*").alias("votes"))
    best = votes.groupBy("src").agg(F.min(F.struct((-F.col("votes")).alias("n"), "label")).alias("b"))
    return best.select(F.col("src").alias("node_id"), F.col("b.label").alias("predicted"), (-F.col("b.n")).alias("votes"))


def near_duplicates(points: DataFrame, least: float, sim: Sim) -> tuple[DataFrame, DataFrame]:
    """(classes, pairs): the class of equal points that each node belongs to, named by its smallest id, and every pair
    (a, b, sim) of classes with at least this similarity."""
    classes = materialise(points.groupBy("point").agg(F.min("node_id").alias("class"), F.collect_list("node_id").alias("members")), "classes")
    pairs = similar_pairs(classes.select(F.col("class").alias("node_id"), "point"), least, sim)
    return classes.select("class", F.explode("members").alias("node_id")), pairs
