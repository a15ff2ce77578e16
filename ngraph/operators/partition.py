"""Size-balanced k-medoids partitioning, its sampled form, and the plain alternatives.

Medoids: (part, medoid_id, point), p rows, so they travel by broadcast or in a closure."""

from __future__ import annotations

import math
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.functions.similarity import Sim
from ngraph.operators import cells
from ngraph.operators.exact import TILE
from ngraph.operators.graph import Graph, with_parts
from ngraph.runtime import dealt, materialise
from ngraph.sources.points import u


def random(points: DataFrame, p: int, seed: str = "") -> DataFrame:
    """(node_id, part): nodes dealt by hash."""
    return points.select("node_id", F.floor(u(f"part{seed}:", F.col("node_id")) * p).cast("int").alias("part"))


def capacity(n: int, p: int, imbalance: float) -> int:
    """Most points of a cluster: 1 means perfectly balanced."""
    if imbalance < 1:
        raise ValueError("imbalance must be at least 1")
    return math.ceil(round(n * imbalance / p, 9))  # 1.1 * 200 / 4 is 55, not a little more


def sample(points: DataFrame, fraction: float) -> DataFrame:
    return points.where(u("smp:", F.col("node_id")) < fraction)


def initial(points: DataFrame, p: int) -> DataFrame:
    """The p points with the least salted hashes."""
    from pyspark.sql.window import Window

    few = points.select("node_id", "point", u("med:", F.col("node_id")).alias("h")).orderBy("h", "node_id").limit(p)
    return few.select((F.row_number().over(Window.orderBy("h", "node_id")) - 1).cast("int").alias("part"), F.col("node_id").alias("medoid_id"), "point")


#: Points that one task deals out in turn.
SHARD = 50_000


def assign(points: DataFrame, medoids: DataFrame, sim: Sim, imbalance: float | None = 1.1, shards: int | None = None) -> DataFrame:
    """(node_id, part): greedy, in hash order, to the medoid of highest similarity times (1 - size / capacity).

    Sizes and capacities are a shard's own: four shards at least, and one for every SHARD points; shards=1 gives the
    global form, imbalance=None drops the penalty."""
    if imbalance is None:
        return route(points, medoids, sim).select("node_id", "part")
    shards = shards or max(4, math.ceil(points.count() / SHARD))
    centres = sorted(((r["part"], r["point"]) for r in medoids.select("part", "point").collect()), key=lambda x: x[0])  # p rows
    parts = np.array([c[0] for c in centres])
    held = [c[1] for c in centres]
    rows = points.select("node_id", "point", F.floor(u("shard:", F.col("node_id")) * shards).cast("int").alias("shard"), u("ord:", F.col("node_id")).alias("turn"))

    def deal(table: pa.Table) -> pa.Table:
        turn, ids = table.column("turn").to_numpy(), table.column("node_id").to_numpy()
        order = np.lexsort((ids, turn))
        points_ = table.column("point").to_pylist()
        grid = sim.matrix(sim.prepare([points_[i] for i in order.tolist()]), sim.prepare(held))
        most = capacity(len(ids), len(parts), imbalance)
        size = np.zeros(len(parts))
        chosen = np.empty(len(ids), np.int64)
        for i in range(len(ids)):
            score = np.where(size < most, grid[i] * (1.0 - size / most), -1.0)
            chosen[i] = best = int(score.argmax())
            size[best] += 1
        return pa.Table.from_arrays([pa.array(ids[order]), pa.array(parts[chosen].astype(np.int32))], ["node_id", "part"])

    return dealt(rows, "shard").groupBy("shard").applyInArrow(lambda t: deal(t), "node_id long, part int")


def route(points: DataFrame, medoids: DataFrame, sim: Sim) -> DataFrame:
    """points with the part of their most similar medoid, ties to the smaller part."""
    pairs = points.join(F.broadcast(medoids.select("part", F.col("point").alias("m"))))
    columns = [c for c in points.columns if c != "part"]
    best = pairs.groupBy("node_id").agg(F.min(F.struct((-sim.expr(F.col("point"), F.col("m"))).alias("d"), "part")).alias("b"))
    return points.select(*columns).join(best.select("node_id", F.col("b.part").alias("part")), "node_id")


#: Greatest extent of a space in which bounds on totals allow for the rounding of similarities.
EXTENT = 1e4
#: Points of a cell, and most cells, for the bounds of the members that larger cells have left.
FINE, FINEST = 100, 20_000


def recompute_medoids(assigned: DataFrame, sim: Sim, on: str = "distance") -> DataFrame:
    """(part, medoid_id, point) of the member with the least total distance (or greatest total similarity) in each part.

    Every member is a candidate and every pair counts. Under a distance, bounds by cells leave out members whose total cannot be
    the least, and the totals of the others are computed in full; else all totals are."""
    if sim.name == "euclidean" and on == "distance":
        assigned = materialise(assigned.select("part", "node_id", "point"), "members")
        n, dimensions = cells.fits(assigned, sim)
        if dimensions and (able := _able(assigned, assigned, cells.cut(assigned, n, dimensions))) is not None:
            fine = cells.cut(assigned, n, dimensions, each=max(FINE, math.ceil(n / FINEST)))
            return _least_total(assigned, _able(assigned, able, fine), sim)
    return _tiled_medoids(assigned, sim, on)


def _able(assigned: DataFrame, asked: DataFrame, space: cells.Boxes) -> DataFrame | None:
    """Those asked of the members whose total distance may be the least of their part; None where the space is too wide for the bounds.

    Of a cell's points with count c, mean m and mean squared distance v from it, the distances to y add up to at least
    c * |y - m| and at most c * sqrt(|y - m| ** 2 + v)."""

    def sums(batches):
        total: dict[tuple[int, int], np.ndarray] = {}
        for batch in batches:
            if len(batch):
                x, part = cells.vectors(pa.chunked_array([batch.column("point")])), batch.column("part").to_numpy().astype(np.int64)
                key = part * space.cells + space.assign(x)
                order = np.argsort(key, kind="stable")
                names, starts = np.unique(key[order], return_index=True)
                each = np.add.reduceat(np.hstack([np.ones((len(x), 1)), x, x * x])[order], starts)
                for name, row in zip(names.tolist(), each, strict=True):
                    total[name] = total.get(name, 0.0) + row
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int64()), pa.array([x.tolist() for x in total.values()], pa.list_(pa.float64()))], ["name", "sums"])

    partial = assigned.select("part", "point").mapInArrow(sums, "name long, sums array<double>")
    held = partial.groupBy("name").agg(F.collect_list("sums").alias("each")).select("name", F.expr("aggregate(slice(each, 2, size(each)), each[0], (s, x) -> zip_with(s, x, (a, b) -> a + b))").alias("sums")).collect()  # one row a part and cell
    row = assigned.agg(*(F.max(F.col("point")[k]) - F.min(F.col("point")[k]) for k in range(len(assigned.first()["point"])))).first()
    dimensions = len(row)
    extent = math.sqrt(sum(x * x for x in row))
    if extent > EXTENT:
        return None
    far = max((abs(x) for r in held for x in r["sums"][1 : 1 + dimensions]), default=0.0)
    slack = 1e-9 * (1.0 + extent) ** 2 + 1e-12 * (1.0 + far)  # rounding of a pair's similarity, and of sums
    own: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
    for part in {r["name"] // space.cells for r in held}:
        each = np.array([r["sums"] for r in held if r["name"] // space.cells == part])
        count = each[:, 0]
        mean = each[:, 1 : 1 + dimensions] / count[:, None]
        spread = np.maximum((each[:, 1 + dimensions :] / count[:, None] - mean**2).sum(1), 0.0) + 1e-9 * (1.0 + (mean**2).sum(1))
        own[part] = count, mean, spread

    def bound(batches):
        for batch in batches:
            x, part = cells.vectors(pa.chunked_array([batch.column("point")])) if len(batch) else None, batch.column("part").to_numpy()
            low, high = np.zeros(len(batch)), np.zeros(len(batch))
            for name in np.unique(part).tolist():
                count, mean, spread = own[name]
                rows = np.flatnonzero(part == name)
                step = max(1, cells.GRID // len(count))
                for at in range(0, len(rows), step):
                    some = rows[at : at + step]
                    total = np.zeros((len(some), len(count)))
                    for k in range(mean.shape[1]):
                        total += (x[some, k, None] - mean[:, k]) ** 2
                    low[some] = np.sqrt(total) @ count * (1 - 1e-9) - slack * count.sum()
                    high[some] = np.sqrt(total + spread) @ count * (1 + 1e-9) + slack * count.sum()
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("part", "node_id", "point")), pa.array(low), pa.array(high)], ["part", "node_id", "point", "low", "high"])

    bounds = materialise(asked.select("part", "node_id", "point").mapInArrow(bound, f"part int, node_id long, point {assigned.schema['point'].dataType.simpleString()}, low double, high double"), "bounds")
    least = bounds.groupBy("part").agg(F.min("high").alias("least"))  # one row a part
    return materialise(bounds.join(F.broadcast(least), "part").where(F.col("low") <= F.col("least") + 1e-5).select("part", "node_id", "point"), "candidates")


def _least_total(rows: DataFrame, able: DataFrame, sim: Sim) -> DataFrame:
    """The candidate of least total distance from all members of its part: lots of candidates meet blocks of members."""
    lots = able.groupBy("part").agg(F.ceil(F.count("*") / TILE).cast("int").alias("lots"))  # one row a part
    blocks = rows.groupBy("part").agg(F.ceil(F.count("*") / TILE).cast("int").alias("blocks")).join(lots, "part")
    spread = lambda name, of: F.floor(u(name, F.col("node_id")) * F.col(of)).cast("int")
    every = lambda of: F.explode(F.sequence(F.lit(0), F.col(of) - 1))
    members = rows.join(F.broadcast(blocks), "part").select("part", every("lots").alias("lot"), spread("mem:", "blocks").alias("block"), "node_id", "point", F.lit(False).alias("asks"))
    asking = able.join(F.broadcast(blocks), "part").select("part", spread("able:", "lots").alias("lot"), every("blocks").alias("block"), "node_id", "point", F.lit(True).alias("asks"))

    def tile(table: pa.Table) -> pa.Table:
        asks, ids, points = table.column("asks").to_numpy(zero_copy_only=False), table.column("node_id").to_numpy(), cells.vectors(table.column("point"))
        total = np.zeros(int(asks.sum()))
        if len(total) and not asks.all():
            a, b = points[asks], points[~asks]
            step = max(1, cells.GRID // len(b))
            for at in range(0, len(a), step):
                total[at : at + step] = sim.distance(sim.matrix(a[at : at + step], b)).sum(1)
        return pa.Table.from_arrays([pa.array(np.full(len(total), table.column("part")[0].as_py(), np.int32)), pa.array(ids[asks]), pa.array(total)], ["part", "node_id", "cost"])

    keys = ("part", "lot", "block")
    partial = dealt(members.unionByName(asking), *keys).groupBy(*keys).applyInArrow(lambda t: tile(t), "part int, node_id long, cost double")
    return _medoids_of(partial, able)


def _medoids_of(partial: DataFrame, rows: DataFrame) -> DataFrame:
    totals = partial.groupBy("part", "node_id").agg(F.round(F.sum("cost"), 6).alias("total"))
    best = totals.groupBy("part").agg(F.min(F.struct("total", "node_id")).alias("b")).select("part", F.col("b.node_id").alias("medoid_id"))
    return best.join(rows.select(F.col("node_id").alias("medoid_id"), "point"), "medoid_id").select("part", "medoid_id", "point")


def _tiled_medoids(assigned: DataFrame, sim: Sim, on: str) -> DataFrame:
    """All totals: a task holds two blocks of about TILE members and returns a partial sum a member."""
    rows = assigned.select("part", "node_id", "point")
    blocks = rows.groupBy("part").agg(F.ceil(F.count("*") / TILE).cast("int").alias("blocks"))  # one row a part
    held = rows.join(F.broadcast(blocks), "part").withColumn("block", F.floor(u("mem:", F.col("node_id")) * F.col("blocks")).cast("int"))
    pairs = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.least(F.col("block"), o).alias("i"), F.greatest(F.col("block"), o).alias("j")))
    tiles = held.select("part", "node_id", "point", "block", F.explode(pairs).alias("t")).select("part", "node_id", "point", "block", "t.i", "t.j")

    def tile(table: pa.Table) -> pa.Table:
        block, ids, points = table.column("block").to_numpy(), table.column("node_id").to_numpy(), table.column("point").to_pylist()
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        side = lambda k: (ids[block == k], sim.prepare([p for p, x in zip(points, block == k, strict=True) if x]))
        (ia, a), (ib, b) = side(i), side(j)
        if not len(ia) or not len(ib):
            found, sums = np.zeros(0, np.int64), np.zeros(0)
        else:
            grid = sim.matrix(a, b)
            cost = sim.distance(grid) if on == "distance" else -grid
            if i == j:
                np.fill_diagonal(cost, 0.0)
            found, sums = (ia, cost.sum(1)) if i == j else (np.concatenate([ia, ib]), np.concatenate([cost.sum(1), cost.sum(0)]))
        return pa.Table.from_arrays([pa.array(np.full(len(found), table.column("part")[0].as_py(), np.int32)), pa.array(found), pa.array(sums)], ["part", "node_id", "cost"])

    partial = dealt(tiles, "part", "i", "j").groupBy("part", "i", "j").applyInArrow(lambda t: tile(t), "part int, node_id long, cost double")
    return _medoids_of(partial, rows)


def kmedoids(points: DataFrame, p: int, sim: Sim, iters: int = 5, imbalance: float = 1.1, shards: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(assignment, medoids) after sweeps over all points; stops when the medoids stand still."""
    points = materialise(points.select("node_id", "point"), "points")
    medoids = materialise(initial(points, p), "medoids")
    parts = None
    for _ in range(iters):
        parts = materialise(assign(points, medoids, sim, imbalance, shards), "assignment")
        fresh = recompute_medoids(points.join(parts, "node_id"), sim)
        kept = medoids.join(fresh.select("part"), "part", "left_anti").select("part", "medoid_id", "point")  # an empty part keeps its medoid
        fresh = materialise(fresh.unionByName(kept), "medoids")
        before, after = ({(r["part"], r["medoid_id"]) for r in m.select("part", "medoid_id").collect()} for m in (medoids, fresh))  # p rows each
        medoids = fresh
        if before == after:
            break
    return (parts if parts is not None else assign(points, medoids, sim, imbalance, shards)), medoids


def kmedoids_sampled(points: DataFrame, p: int, sim: Sim, fraction: float = 0.1, iters: int = 5, imbalance: float = 1.1, shards: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Medoids from a sample's sweeps, then all points assigned once."""
    some = materialise(sample(points, fraction), "medoid-sample")
    if some.count() < p:
        some = points
    _, medoids = kmedoids(some, p, sim, iters, imbalance, shards)
    return assign(points, medoids, sim, imbalance, shards), medoids


METHODS = {"none": None, "random": "random", "sampled": "sampled", "full": "full"}


def partitioned(graph: Graph, p: int, method: str = "sampled", **options) -> Graph:
    """The graph partitioned by one of METHODS."""
    points = graph.points
    if method == "none" or p == 1:
        return with_parts(graph, points.select("node_id", F.lit(0).alias("part")))
    if method == "random":
        return with_parts(graph, random(points, p))
    maker = kmedoids_sampled if method == "sampled" else kmedoids
    parts, medoids = maker(points, p, graph.sim, **options)
    return with_parts(graph, parts, materialise(medoids, "medoids"))


def refresh(graph: Graph, fraction: float = 0.1, **options) -> Graph:
    """New medoids and a new assignment for a graph that has drifted."""
    p = graph.medoids.count()
    return replace(partitioned(graph, p, "sampled", fraction=fraction, **options), version=graph.version + 1)


def maybe_refresh(graph: Graph, since: int, refresh_every: int | None) -> tuple[Graph, int]:
    """Refresh when `refresh_every` additions have come since the last time."""
    if refresh_every and graph.medoids is not None and since >= refresh_every:
        return refresh(graph), 0
    return graph, since


def hop_distance(graph: Graph, medoids: DataFrame, max_hops: int = 10) -> DataFrame:
    """(node_id, part, hops): nearest medoid by hops along edges read both ways; a diagnostic of what similarity replaces."""
    from ngraph.operators.propagate import reach

    starts = medoids.select(F.col("part").cast("long").alias("group_id"), F.col("medoid_id").alias("node_id"))
    seen = reach(graph.edges, starts, max_hops, both_ways=True)
    best = seen.groupBy("node_id").agg(F.min(F.struct("depth", "group_id")).alias("b"))
    return best.select("node_id", F.col("b.group_id").cast("int").alias("part"), F.col("b.depth").alias("hops"))


def heuristic_agreement(graph: Graph, medoids: DataFrame, max_hops: int = 10) -> DataFrame:
    """One row: share of reached nodes whose nearest medoid is the same by hops and by similarity."""
    hops = hop_distance(graph, medoids, max_hops).select("node_id", F.col("part").alias("by_hops"))
    sims = route(graph.points, medoids, graph.sim).select("node_id", "part")
    return hops.join(sims, "node_id").agg(F.count("*").alias("n"), F.avg((F.col("by_hops") == F.col("part")).cast("double")).alias("agreement"))
