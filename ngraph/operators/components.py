"""Connected components by contraction: every node joins a neighbour, and what is left is a smaller graph, all in joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.runtime import materialise


def components(edges: DataFrame, a: str = "src", b: str = "dst") -> DataFrame:
    """(node, component): the least id reachable from each node that has an edge, edges read in both directions.

    In every round a node joins the member of least hash among itself and its neighbours, and that one's choice in turn; the edges
    between what has been joined go on. Hashes differ by round, so no order of ids makes long chains, and the edges shrink each
    round: a node is only met again as the one that others joined. A hub is no hot key: choices are pre-aggregated before the shuffle."""
    links = materialise(edges.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).where("a != b"), "component-edges")
    joined: list[DataFrame] = []
    while links.take(1):
        order = lambda c, salt=len(joined): F.struct(F.xxhash64(F.lit(salt), F.col(c)).alias("h"), F.col(c).alias("id"))
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        near = both.groupBy("a").agg(F.min(order("b")).alias("near"))
        up = materialise(near.select(F.col("a").alias("node"), F.least("near", order("a"))["id"].alias("up")), "component-up")
        over = up.select(F.col("node").alias("up"), F.col("up").alias("top"))
        to = materialise(up.join(over, "up").select("node", "top"), "component-tops")
        joined.append(to)
        side = lambda c, to=to: to.select(F.col("node").alias(c), F.col("top").alias(f"top_{c}"))
        left = links.join(side("a"), "a").join(side("b"), "b").where("top_a != top_b")
        links = materialise(left.select(F.least("top_a", "top_b").alias("a"), F.greatest("top_a", "top_b").alias("b")).distinct(), "component-edges")
    if not joined:
        return links.select(F.col("a").alias("node"), F.col("b").alias("component"))
    tops = joined.pop()
    while joined:
        later = tops.select(F.col("node").alias("top"), F.col("top").alias("last"))
        tops = joined.pop().join(later, "top", "left").select("node", F.coalesce("last", "top").alias("top"))
    tops = materialise(tops, "component-tops")
    least = tops.groupBy("top").agg(F.min("node").alias("component"))
    return tops.join(least, "top").select("node", "component")
