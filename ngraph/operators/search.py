"""Distributed search: the walk runs in every partition by itself, and the k best of all partitions are merged."""

from __future__ import annotations

import math
from dataclasses import asdict, dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  (pa.compute)
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.operators import cells, compiled
from ngraph.operators.graph import Graph, top_k
from ngraph.operators.search_kernel import Subgraph, walk
from ngraph.runtime import dealt, materialise

#: Queries of one part that walk in one task, which holds the part's sub-graph; and tasks that a part with fewer than so many queries is sent to at most.
#: With more queries, a part's nodes are sent COPIES times as often as it has queries, at most.
LOT, COPIES = 500, 8
STATS = compiled.STATS
WALKED = "query_id long, part int, id long, sim double, " + ", ".join(f"{c} long" for c in STATS)


@dataclass(frozen=True)
class SearchParams:
    speedup: float = 4.0
    expansion: float | None = None
    move: str = "eager"
    seed: int = 0
    max_restarts: int | None = None
    probe: int | None = None


#: The plain climb, each shortcut alone, and both.
VARIANTS = {"climb": SearchParams(move="steepest"), "reject": SearchParams(move="steepest", expansion=4.5), "eager": SearchParams(), "full": SearchParams(expansion=4.5)}


def fan_out(graph: Graph, queries: DataFrame, probe: int | None) -> DataFrame:
    """(query_id, point, part): every partition, or those of the `probe` most similar medoids."""
    if probe and graph.medoids is not None:
        pairs = queries.join(F.broadcast(graph.medoids.select(F.col("part"), F.col("point").alias("m"))))
        ranked = top_k(pairs.select("query_id", F.col("point"), F.col("part").alias("id"), graph.sim.expr(F.col("point"), F.col("m")).alias("sim")), "query_id", probe)
        return ranked.select("query_id", "point", F.col("id").alias("part"))
    parts = F.broadcast(graph.nodes.select("part").distinct())
    return queries.select("query_id", "point").join(parts)


def walked(graph: Graph, queries: DataFrame, params: SearchParams = SearchParams(), k: int | None = None) -> DataFrame:
    """Candidates of every query and partition (see WALKED); the counters stand on each walk's row with a null id.

    A task holds one part's sub-graph and a lot of its queries: LOT, or more where the copies of the part would outgrow its queries."""
    k, sim = k or graph.k, graph.sim
    options = asdict(params)
    speedup = options.pop("speedup")
    options.pop("probe")
    name = compiled.function(graph.nodes.sparkSession) if sim.name == "euclidean" else None
    asked = materialise(fan_out(graph, queries, params.probe), "asked")
    sizes = graph.nodes.groupBy("part").agg(F.count("*").alias("size"))
    most = F.greatest(F.lit(COPIES), F.ceil(COPIES * F.col("asks") / F.col("size")))
    lots = asked.groupBy("part").agg(F.count("*").alias("asks")).join(sizes, "part").select("part", F.least(F.ceil(F.col("asks") / LOT), most).cast("int").alias("lots"))  # one row a part
    nodes = graph.nodes.join(F.broadcast(lots), "part").withColumn("lot", F.explode(F.sequence(F.lit(0), F.col("lots") - 1)))
    nodes = nodes.select("part", "lot", F.col("node_id").alias("ident"), "point", F.transform("nbrs", lambda e: e["id"]).alias("near"), F.lit(False).alias("asks"))
    asked = asked.join(F.broadcast(lots), "part").withColumn("lot", F.pmod(F.xxhash64("query_id"), F.col("lots")).cast("int"))
    asked = asked.select("part", "lot", F.col("query_id").alias("ident"), "point", F.array().cast("array<long>").alias("near"), F.lit(True).alias("asks"))

    def pack(table: pa.Table) -> pa.Table:
        asks = table.column("asks")
        held, asking = table.filter(pa.compute.invert(asks)), table.filter(asks)
        ids, asked_ids = held.column("ident").to_numpy(), asking.column("ident").to_numpy()
        budget, task, found = math.ceil(len(held) / speedup), None, None
        if name and compiled.even(table.column("point")):
            near = held.column("near").combine_chunks()
            sub = compiled.Packed.of(ids, cells.vectors(held.column("point")), near.flatten().to_numpy(zero_copy_only=False), np.diff(near.offsets.to_numpy()))
            task = sub.task(asked_ids, cells.vectors(asking.column("point")), k, budget=budget, **options)
        if task is None:
            sub = Subgraph.of(ids.tolist(), held.column("point").to_pylist(), held.column("near").to_pylist(), sim)
            found = compiled.result(((i, walk(sub, sim.prepare([p]), i, k, sim, budget=budget, **options)) for i, p in zip(asked_ids.tolist(), asking.column("point").to_pylist(), strict=True)), k)
        return pa.Table.from_arrays([table.column("part").slice(0, 1), pa.array([task], pa.binary()), pa.array([found], pa.binary())], ["part", "task", "found"])

    def unpack(batches):
        for batch in batches:
            for part, found in zip(batch.column("part").to_pylist(), batch.column("found").to_pylist(), strict=True):
                yield compiled.rows(part, found, k)

    packed = dealt(nodes.unionByName(asked), "part", "lot", times=4).groupBy("part", "lot").applyInArrow(lambda t: pack(t), "part int, task binary, found binary")
    found = F.coalesce("found", F.call_function(name, F.col("task"))) if name else F.col("found")
    return packed.select("part", found.alias("found")).mapInArrow(unpack, WALKED)


def merge_topk(found: DataFrame, k: int) -> DataFrame:
    """k per query out of k per query and partition: (query_id, id, sim, rank)."""
    return top_k(found.where("id IS NOT NULL").select("query_id", "id", "sim"), "query_id", k).select("query_id", "id", "sim", F.col("rank").cast("int").alias("rank"))


def graph_search(graph: Graph, queries: DataFrame, params: SearchParams = SearchParams(), k: int | None = None) -> DataFrame:
    """Approximate k nearest of each query (query_id, point)."""
    return merge_topk(walked(graph, queries, params, k), k or graph.k)


def stats(found: DataFrame) -> DataFrame:
    return found.where("id IS NULL").select("query_id", "part", *STATS)


def search_with_stats(graph: Graph, queries: DataFrame, params: SearchParams = SearchParams(), k: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Results and counters of the same walks."""
    found = materialise(walked(graph, queries, params, k), "walks")
    return merge_topk(found, k or graph.k), stats(found)


def exhaustive() -> SearchParams:
    """Every node ends up evaluated, so the result is exact."""
    return SearchParams(speedup=1.0)


#: Nodes of a region, which a task of climb_single holds whole, and climbs of one region in one task.
REGION, CLIMBS = 40_000, 20_000


def climb_single(graph: Graph, queries: DataFrame) -> DataFrame:
    """One steepest climb from a given start, no restart: queries (query_id, point, start) -> (query_id, id, sim, steps).

    Under a distance a task holds a region of the space and takes its climbs on until they end or leave it, so rounds are
    regions crossed. Else one join a step for all climbs together, until none moves."""
    n, dimensions = cells.fits(graph.points, graph.sim)
    at = _climb_starts(graph, queries)
    if dimensions and cells.fits(at.select("point"), graph.sim)[1] == dimensions:
        return _climb_by_regions(graph, at, cells.cut(graph.points, n, dimensions, each=REGION))
    return _climb_by_steps(graph, at)


def _climb_starts(graph: Graph, queries: DataFrame) -> DataFrame:
    """(query_id, point, id, sim, steps): climbs at their starts; those whose start is no node are left out."""
    starts = queries.select("start").distinct().join(graph.points.withColumnsRenamed({"node_id": "start", "point": "p"}), "start")
    at = queries.join(starts, "start").select("query_id", "point", F.col("start").alias("id"), graph.sim.expr(F.col("point"), F.col("p")).alias("sim"), F.lit(0).alias("steps"))
    return materialise(at, "climb")


def _climb_by_regions(graph: Graph, at: DataFrame, space: cells.Boxes) -> DataFrame:
    sim, kind = graph.sim, graph.sim.kind

    def place(batches):
        for batch in batches:
            cell = space.assign(cells.vectors(pa.chunked_array([batch.column("point")]))) if len(batch) else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(cell.astype(np.int32)), *batch.columns], ["home", *batch.schema.names])

    nodes = graph.nodes.select("node_id", "point", F.transform("nbrs", lambda e: e["id"]).alias("near"))
    nodes = materialise(nodes.mapInArrow(place, f"home int, node_id long, point {kind}, near array<long>"), "regions")
    # a region's nodes, and those that they list, which other regions hold
    listed = nodes.select(F.col("home").alias("cell"), F.explode("near").alias("node_id")).distinct()
    rim = listed.join(nodes.select("node_id", "home", "point"), "node_id").where("cell != home")
    held = nodes.select("home", "node_id", "point", "near", F.col("home").alias("cell"))
    held = materialise(held.unionByName(rim.withColumn("near", F.lit(None).cast("array<long>"))), "regions")
    home = nodes.select(F.col("node_id").alias("id"), F.col("home").alias("cell"))
    first = at.select("id").distinct().join(home, "id")
    at = at.join(first, "id").select("query_id", "point", "id", "sim", "steps", "cell")

    def climb(asked: pa.Table, region: pa.Table) -> pa.Table:
        out = asked.select(["query_id", "point", "id", "sim", "steps", "cell"])
        if not len(asked) or not len(region):
            return out.append_column("moves", pa.array(np.zeros(len(asked), bool)))
        region = region.sort_by("node_id")
        ids, homes, p = region.column("node_id").to_numpy(), region.column("home").to_numpy(), cells.vectors(region.column("point"))
        near = region.column("near").combine_chunks()
        lengths = np.nan_to_num(pa.compute.list_value_length(near).to_numpy(zero_copy_only=False), nan=0).astype(np.int64)
        to = near.flatten().to_numpy(zero_copy_only=False)
        owner = np.repeat(np.arange(len(ids)), lengths)
        spot = np.minimum(np.searchsorted(ids, to), len(ids) - 1)
        good = ids[spot] == to  # a list may name what is no node
        owner, spot = owner[good], spot[good]
        order = np.lexsort((spot, owner))
        owner, spot = owner[order], spot[order]
        turn = np.arange(len(owner)) - np.searchsorted(owner, owner)
        table = np.full((len(ids), int(turn.max(initial=0)) + 1), -1, np.int64)
        table[owner, turn] = spot  # of equal similarities the smaller id comes first
        inside = homes == region.column("cell")[0].as_py()

        q = cells.vectors(out.column("point"))
        now = np.searchsorted(ids, out.column("id").to_numpy())
        value, steps = out.column("sim").to_numpy().copy(), out.column("steps").to_numpy().copy()
        alive = np.arange(len(q))
        moves = np.zeros(len(q), bool)
        while len(alive):
            leaving = ~inside[now[alive]]
            moves[alive[leaving]] = True
            alive = alive[~leaving]
            ended = []
            for x in range(0, len(alive), CLIMBS):
                some = alive[x : x + CLIMBS]
                options = table[now[some]]
                flat = options.ravel()
                sims = cells.similar(sim, np.repeat(q[some], options.shape[1], axis=0), p[flat]).reshape(options.shape)
                sims[options < 0] = -1.0
                best = sims.argmax(1)
                gain = sims[np.arange(len(some)), best]
                up = gain > value[some]
                ended.append(~up)
                some, best, gain = some[up], best[up], gain[up]
                now[some], value[some] = options[up, best], gain
                steps[some] += 1
            alive = alive[~np.concatenate(ended)] if ended else alive
        columns = [out.column("query_id"), out.column("point"), pa.array(ids[now]), pa.array(value), pa.array(steps), pa.array(homes[now]), pa.array(moves)]
        return pa.Table.from_arrays(columns, ["query_id", "point", "id", "sim", "steps", "cell", "moves"])

    shape = f"query_id long, point {kind}, id long, sim double, steps int, cell int, moves boolean"
    done = None
    while True:
        lots = at.groupBy("cell").agg(F.ceil(F.count("*") / CLIMBS).cast("int").alias("lots"))  # one row a region
        asked = at.join(F.broadcast(lots), "cell").withColumn("lot", F.pmod(F.xxhash64("query_id"), F.col("lots")).cast("int")).drop("lots")
        regions = held.join(F.broadcast(lots), "cell").withColumn("lot", F.explode(F.sequence(F.lit(0), F.col("lots") - 1))).drop("lots")
        both = dealt(asked, "cell", "lot").groupBy("cell", "lot").cogroup(dealt(regions, "cell", "lot").groupBy("cell", "lot"))
        step = materialise(both.applyInArrow(lambda a, b: climb(a, b), shape), "climb")
        ended = step.where("NOT moves").select("query_id", "id", "sim", "steps")
        done = ended if done is None else done.unionByName(ended)
        at = step.where("moves").drop("moves")
        if not at.take(1):
            return done


def _climb_by_steps(graph: Graph, at: DataFrame) -> DataFrame:
    value = lambda p, q: graph.sim.expr(q, p)
    at = at.withColumnRenamed("point", "q")
    links = graph.edges.select("src", "dst")
    done = None
    while True:
        near = at.join(links, at["id"] == links["src"]).select("query_id", "q", F.col("dst").alias("to"))
        near = near.join(graph.points.withColumnsRenamed({"node_id": "to", "point": "p"}), "to").select("query_id", F.col("to"), value(F.col("p"), F.col("q")).alias("s"))
        best = near.groupBy("query_id").agg(F.min(F.struct((-F.col("s")).alias("d"), "to")).alias("b")).select("query_id", F.col("b.to").alias("to"), (-F.col("b.d")).alias("s"))
        step = materialise(at.join(best, "query_id", "left").withColumn("moves", F.coalesce(F.col("s") > F.col("sim"), F.lit(False))), "climb")
        stuck = step.where("NOT moves").select("query_id", "id", "sim", "steps")
        done = stuck if done is None else done.unionByName(stuck)
        moving = step.where("moves")
        if not moving.take(1):
            return done
        at = moving.select("query_id", "q", F.col("to").alias("id"), F.col("s").alias("sim"), (F.col("steps") + 1).alias("steps"))
