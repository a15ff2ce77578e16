"""Bounded breadth-first walks along out-edges, from the start nodes of many groups at once."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ngraph.operators import cells
from ngraph.operators.graph import Graph
from ngraph.runtime import dealt, materialise


#: Rows of a frontier up to which it is broadcast, so that the edges are read in place.
BROADCAST_FRONTIER = 100_000


def reach(edges: DataFrame, starts: DataFrame, max_depth: int, both_ways: bool = False) -> DataFrame:
    """(group_id, node_id, depth): nodes within max_depth hops of a group's starts, each once, at its least depth.

    One join a hop, with the frontier as its small side; edges carry ids alone. both_ways: edges are walked backward too."""
    links = edges.select("src", "dst")
    frontier = materialise(starts.select("group_id", "node_id").distinct().withColumn("depth", F.lit(0)), "reach")
    seen = frontier
    for depth in range(1, max_depth + 1):
        n = frontier.count()
        if not n:
            break
        held = F.broadcast(frontier) if n <= BROADCAST_FRONTIER else frontier
        step = held.join(links, held["node_id"] == links["src"]).select("group_id", F.col("dst").alias("node_id"))
        if both_ways:
            step = step.unionByName(held.join(links, held["node_id"] == links["dst"]).select("group_id", F.col("src").alias("node_id")))
        new = step.distinct().join(seen.select("group_id", "node_id"), ["group_id", "node_id"], "left_anti").withColumn("depth", F.lit(depth))
        frontier = materialise(new, "reach")
        seen = seen.unionByName(frontier)
    return seen


#: Nodes of a region, which a task of reach_near holds with its rim; groups of one region in one task, and those walked at once.
REGION, LOT, AT_ONCE = 40_000, 20_000, 2000
WALKED = "group_id long, node_id long, depth int"


def reach_near(graph: Graph, starts: DataFrame, max_depth: int) -> DataFrame:
    """The same along the lists of a graph. Many groups on a large graph under a distance walk inside a region of the space.

    A group belongs to the region of one of its starts. A region's task has the lists of its nodes and of those outside that its groups can
    reach in fewer than max_depth hops, so a walk ends where it began and only its result leaves the task."""
    starts = materialise(starts.select("group_id", "node_id").distinct(), "reach-starts")
    n, dimensions = cells.fits(graph.points, graph.sim) if starts.count() > BROADCAST_FRONTIER else (0, 0)
    if not dimensions or n <= REGION:
        return reach(graph.edges, starts, max_depth)
    space = cells.cut(graph.points, n, dimensions, each=REGION)

    def place(batches):
        for batch in batches:
            cell = space.assign(cells.vectors(pa.chunked_array([batch.column("point")]))) if len(batch) else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(cell.astype(np.int32)), batch.column("node_id"), batch.column("near")], ["home", "node_id", "near"])

    nodes = graph.nodes.select("node_id", "point", F.transform("nbrs", lambda e: e["id"]).alias("near"))
    nodes = materialise(nodes.mapInArrow(place, "home int, node_id long, near array<long>"), "regions")
    homes = nodes.select("node_id", "home")
    least = F.coalesce(F.min("home").over(Window.partitionBy("group_id")), F.lit(0))
    asked = materialise(starts.join(homes, "node_id", "left").select(least.alias("cell"), "group_id", "node_id", "home"), "reach-starts")

    own = nodes.select(F.col("home").alias("cell"), "node_id", "near")
    wanted = asked.where("home != cell").select("cell", "node_id").distinct()
    rim = materialise(wanted.join(nodes, "node_id").where("cell != home").select("cell", "node_id", "near"), "rim")
    for _ in range(1, max_depth):
        listed = own.unionByName(rim).select("cell", F.explode("near").alias("node_id")).unionByName(rim.select("cell", "node_id")).distinct()
        rim = materialise(listed.join(nodes, "node_id").where("cell != home").select("cell", "node_id", "near"), "rim")

    def walk(asked: pa.Table, held: pa.Table) -> pa.Table:
        out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int32))]
        if len(asked):
            lists = held.column("near").combine_chunks() if len(held) else pa.array([], pa.list_(pa.int64()))
            to, lengths = lists.flatten().to_numpy(zero_copy_only=False), np.diff(lists.offsets.to_numpy())
            owner, starts_ = held.column("node_id").to_numpy(), asked.column("node_id").to_numpy()
            ids = np.unique(np.concatenate([owner, to, starts_]))
            turn = np.arange(len(to)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
            table = np.full((len(ids), int(lengths.max(initial=0))), -1, np.int64)
            table[np.repeat(np.searchsorted(ids, owner), lengths), turn] = np.searchsorted(ids, to)
            groups, g = np.unique(asked.column("group_id").to_numpy(), return_inverse=True)
            order = np.argsort(g, kind="stable")
            keys = g[order] * len(ids) + np.searchsorted(ids, starts_)[order]
            for x in range(0, len(groups), AT_ONCE):
                seen = np.sort(keys[np.searchsorted(g[order], x) : np.searchsorted(g[order], x + AT_ONCE)])
                new, depth = seen, 0
                while True:
                    out.append((groups[new // len(ids)], ids[new % len(ids)], np.full(len(new), depth, np.int32)))
                    if depth == max_depth or not len(new):
                        break
                    near = table[new % len(ids)]
                    step = np.unique(((new // len(ids) * len(ids))[:, None] + near)[near >= 0])
                    spot = np.minimum(np.searchsorted(seen, step), len(seen) - 1)
                    new, depth = step[seen[spot] != step], depth + 1
                    seen = np.sort(np.concatenate([seen, new]))
        return pa.Table.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], ["group_id", "node_id", "depth"])

    lots = F.broadcast(asked.groupBy("cell").agg(F.greatest(F.lit(1), F.ceil(F.approx_count_distinct("group_id") / LOT).cast("int")).alias("lots")))  # one row a region
    asks = asked.join(lots, "cell").select("cell", F.pmod(F.xxhash64("group_id"), F.col("lots")).cast("int").alias("lot"), "group_id", "node_id")
    regions = own.unionByName(rim).join(lots, "cell").select("cell", F.explode(F.sequence(F.lit(0), F.col("lots") - 1)).alias("lot"), "node_id", "near")
    both = dealt(asks, "cell", "lot").groupBy("cell", "lot").cogroup(dealt(regions, "cell", "lot").groupBy("cell", "lot"))
    return both.applyInArrow(lambda a, b: walk(a, b), WALKED)


def raw_visits(edges: DataFrame, starts: DataFrame, max_depth: int) -> DataFrame:
    """(group_id, depth, visits): evaluations of the walk that does not remember visited nodes (path counts).

    Paths are counted once a node, from their far end: a node's paths of some length are the sum of those, one shorter, of the nodes
    that it lists. A group then adds up its starts, so no group's walk is followed by itself."""
    links = edges.select("src", "dst")
    own = materialise(starts.select("group_id", "node_id").distinct(), "visits-starts")
    out = own.groupBy("group_id").agg(F.count("*").alias("visits")).withColumn("depth", F.lit(0))
    if not max_depth:
        return out.select("group_id", "depth", "visits")
    paths = materialise(links.groupBy(F.col("src").alias("node_id")).agg(F.count("*").alias("paths1")), "visits")
    for depth in range(2, max_depth + 1):
        longer = links.join(paths.select(F.col("node_id").alias("dst"), F.col(f"paths{depth - 1}").alias("n")), "dst").groupBy(F.col("src").alias("node_id")).agg(F.sum("n").alias(f"paths{depth}"))
        paths = materialise(paths.join(longer, "node_id", "left"), "visits")
    each = own.join(paths, "node_id").groupBy("group_id").agg(*(F.sum(f"paths{d}").alias(f"paths{d}") for d in range(1, max_depth + 1)))
    levels = F.array(*(F.struct(F.lit(d).alias("depth"), F.col(f"paths{d}").alias("visits")) for d in range(1, max_depth + 1)))
    deep = each.select("group_id", F.explode(levels).alias("l")).select("group_id", F.col("l.visits").alias("visits"), F.col("l.depth").alias("depth")).where("visits IS NOT NULL")
    return out.unionByName(deep).select("group_id", "depth", "visits")
