"""Brute-force graphs and searches: the baselines, and the truth that quality is measured against."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.functions.similarity import Sim
from ngraph.operators import cells
from ngraph.operators.graph import NBRS, Graph, from_edges, top_k
from ngraph.runtime import dealt, materialise
from ngraph.sources.points import u

EDGES = "src long, dst long, sim double"
#: Points of one side of a tile.
TILE = 2000


def _ranked(rows: DataFrame, k: int) -> DataFrame:
    return top_k(rows, "src", k, ident="dst").select("src", "dst", "sim", F.col("rank").cast("int").alias("rank"))


def build(points: DataFrame, k: int, sim: Sim) -> DataFrame:
    """Exact edges from half of all pairs, mirrored; plain joins and expressions."""
    spread = dealt(points, "node_id")  # small files would make one task
    a, b = spread.select(F.col("node_id").alias("a"), F.col("point").alias("pa")), points.select(F.col("node_id").alias("b"), F.col("point").alias("pb"))
    pairs = a.join(b, F.col("a") < F.col("b")).select("a", "b", sim.expr(F.col("pa"), F.col("pb")).alias("sim"))
    both = pairs.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))).alias("e"), "sim")
    return _ranked(both.select("e.src", "e.dst", "sim"), k)


def _best(ids: np.ndarray, others: np.ndarray, grid: np.ndarray, k: int, same: bool) -> list[np.ndarray]:
    """Rows (src, dst, sim) with the k best of each row of a tile; ties go to the smaller id."""
    if same:
        grid = grid.copy()
        np.fill_diagonal(grid, -1.0)
    k = min(k, grid.shape[1])
    order = np.argsort(others, kind="stable")
    grid, others = grid[:, order], others[order]
    if grid.shape[1] > 4 * k:  # a cut that keeps every tie of the k-th best
        least = -np.partition(-grid, k - 1, axis=1)[:, k - 1]
        rows, cols = np.nonzero(grid >= least[:, None])
    else:
        rows, cols = (x.ravel() for x in np.indices(grid.shape))
    sims = grid[rows, cols]
    rank = np.lexsort((cols, -sims, rows))
    rows, cols, sims = rows[rank], cols[rank], sims[rank]
    place = np.arange(len(rows)) - np.searchsorted(rows, rows)
    good = (place < k) & (sims >= 0)
    return [ids[rows[good]], others[cols[good]], sims[good]]


def _tiles(points: DataFrame, blocks: int | None = None) -> tuple[DataFrame, int]:
    """Points copied into every pair of hash blocks (i <= j) that their block belongs to."""
    if blocks is None:
        blocks = max(1, math.ceil(points.count() / TILE))
    rows = points.select("node_id", "point", F.floor(u("block:", F.col("node_id")) * blocks).cast("int").alias("block"))
    pairs = F.transform(F.sequence(F.lit(0), F.lit(blocks - 1)), lambda o: F.struct(F.least(F.col("block"), o).alias("i"), F.greatest(F.col("block"), o).alias("j")))
    return rows.select("node_id", "point", "block", F.explode(pairs).alias("t")).select("node_id", "point", "block", "t.i", "t.j"), blocks


def _sides(table: pa.Table, sim: Sim):
    """Ids and prepared points of both blocks of a tile, and whether they are one."""
    block = table.column("block").to_numpy()
    i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
    ids, held = table.column("node_id").to_numpy(), table.column("point").to_pylist()
    side = lambda k: (ids[block == k], sim.prepare([p for p, x in zip(held, block == k, strict=True) if x]))
    return *side(i), *side(j), i == j


def _edges_of(found: DataFrame, src: str, dst: str) -> DataFrame:
    each = found.select(F.col("ident").alias(src), F.posexplode(F.arrays_zip("ids", "sims")).alias("at", "e"))
    return each.select(src, F.col("e.ids").alias(dst), F.col("e.sims").alias("sim"), (F.col("at") + 1).cast("int").alias("rank"))


def build_graph(points: DataFrame, k: int, sim: Sim, tag: str = "graph") -> Graph:
    """The exact graph of a point set, its lists written as they are found."""
    n, dimensions = cells.fits(points, sim)
    if not dimensions:
        return from_edges(points, build_blocked(points, k, sim), k, sim, tag)
    found = cells.found(points, None, k, sim, cells.cut(points, n, dimensions))
    nodes = found.select(F.col("ident").alias("node_id"), "point", F.lit(0).alias("part"), F.arrays_zip(F.col("ids").alias("id"), F.col("sims").alias("sim")).cast(NBRS).alias("nbrs"))
    return Graph(materialise(nodes, tag), k, sim)


def build_blocked(points: DataFrame, k: int, sim: Sim, blocks: int | None = None) -> DataFrame:
    """Exact edges block by block.

    Points of few dimensions under a distance: blocks (at least as many as asked for) are cells of the space, and a point meets only
    the blocks within reach of its k-th neighbour. Else every pair of hash blocks meets in one task, a numpy tile, which returns k rows a point."""
    n, dimensions = cells.fits(points, sim)
    if dimensions:
        return _edges_of(cells.found(points, None, k, sim, cells.cut(points, n, dimensions, blocks)), "src", "dst")
    if sim.name in ("jaro", "jaro_winkler"):
        return _build_texts(points, k, sim, blocks)
    return _build_tiles(points, k, sim, max(blocks or 1, math.ceil(n / TILE)))


def _build_texts(points: DataFrame, k: int, sim: Sim, blocks: int | None) -> DataFrame:
    """Exact edges where points are texts: different texts meet once each, by the least id of each, and their lists serve all copies.

    A list needs no more than a text's k + 1 least ids, and no other texts than the k + 1 best by similarity and least id."""
    texts = materialise(points.select("node_id", F.coalesce("point", F.lit("")).alias("point")), "texts")
    few = top_k(texts.select("point", F.col("node_id").alias("id"), F.lit(0).alias("same")), "point", k + 1, sim="same")
    names = materialise(few.groupBy("point").agg(F.min("id").alias("node_id"), F.collect_list("id").alias("ids")), "names")
    leads = names.select("node_id", "point")
    others = _build_tiles(leads, k + 1, sim, max(blocks or 1, math.ceil(names.count() / TILE))).select("src", "dst", "sim")
    itself = leads.select(F.col("node_id").alias("src"), F.col("node_id").alias("dst"), sim.expr(F.col("point"), F.col("point")).alias("sim"))
    each = others.unionByName(itself).join(names.select(F.col("node_id").alias("dst"), "ids"), "dst").select("src", F.explode("ids").alias("id"), "sim")
    lists = top_k(each, "src", k + 1).groupBy("src").agg(F.sort_array(F.collect_list(F.struct("rank", "id", "sim"))).alias("best"))
    held = names.join(lists, F.col("node_id") == F.col("src")).select("point", "best")
    own = texts.join(held, "point").select(F.col("node_id").alias("src"), F.slice(F.filter("best", lambda e: e["id"] != F.col("node_id")), 1, k).alias("best"))
    return own.select("src", F.posexplode("best").alias("at", "e")).select("src", F.col("e.id").alias("dst"), F.col("e.sim").alias("sim"), (F.col("at") + 1).cast("int").alias("rank"))


def _build_tiles(points: DataFrame, k: int, sim: Sim, blocks: int) -> DataFrame:
    """Exact edges by all pairs of hash blocks."""
    tiles, _ = _tiles(points, blocks)

    def tile(table: pa.Table) -> pa.Table:
        ia, a, ib, b, same = _sides(table, sim)
        out = []
        if len(ia) and len(ib):
            grid = sim.matrix(a, b)
            out.append(_best(ia, ib, grid, k, same))
            if not same:
                out.append(_best(ib, ia, grid.T, k, False))
        columns = [np.concatenate(x) for x in zip(*out, strict=True)] if out else [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
        return pa.Table.from_arrays([pa.array(c) for c in columns], ["src", "dst", "sim"])

    return _ranked(dealt(tiles, "i", "j", times=2).groupBy("i", "j").applyInArrow(lambda t: tile(t), EDGES), k)


def build_pivot(points: DataFrame, k: int, sim: Sim, pivots: int | None = None) -> DataFrame:
    """Exact edges of a metric, with the triangle inequality sparing evaluations.

    Every point belongs to the cell of its nearest pivot (the root of their number, unless given), and its cell mates bound its k-th distance. It is then
    compared only with the cells that reach into that bound: distance to the pivot less the cell's radius."""
    if sim.name not in ("euclidean", "scalar"):
        raise ValueError("pruning by the triangle inequality needs a metric of the form 1 / (1 + distance)")
    n, dimensions = cells.fits(points, sim)
    if not dimensions:
        return build_blocked(points, k, sim)
    chosen = points.orderBy(u("pivot:", F.col("node_id")), "node_id").limit(pivots or max(8, math.isqrt(n))).select("point")
    return _edges_of(cells.found(points, None, k, sim, cells.Pivots(cells.vectors(chosen.toArrow().column("point")))), "src", "dst")


def similar_pairs(points: DataFrame, least: float, sim: Sim, blocks: int | None = None) -> DataFrame:
    """(a, b, sim), a < b: every pair of at least this similarity, from the same tiles; only such pairs leave a task."""
    tiles, _ = _tiles(points, blocks)

    def tile(table: pa.Table) -> pa.Table:
        ia, a, ib, b, same = _sides(table, sim)
        found = [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
        if len(ia) and len(ib):
            grid = sim.matrix(a, b)
            rows, cols = np.nonzero(grid >= least)
            if same:
                rows, cols = rows[rows < cols], cols[rows < cols]
            found = [np.minimum(ia[rows], ib[cols]), np.maximum(ia[rows], ib[cols]), grid[rows, cols]]
        return pa.Table.from_arrays([pa.array(c) for c in found], ["a", "b", "sim"])

    return dealt(tiles, "i", "j", times=2).groupBy("i", "j").applyInArrow(lambda t: tile(t), "a long, b long, sim double")


def search(points: DataFrame, queries: DataFrame, k: int, sim: Sim, blocks: int | None = None) -> DataFrame:
    """The k points most similar to each query (query_id, point), itself left out: (query_id, id, sim, rank).

    Queries are a stated set; in few dimensions they meet the cells within reach of their k-th neighbour, else every block of points in numpy tiles."""
    n, dimensions = cells.fits(points, sim)
    if dimensions and cells.fits(queries, sim)[1] == dimensions:
        return _edges_of(cells.found(points, queries, k, sim, cells.cut(points, n, dimensions, blocks)), "query_id", "id")
    blocks = max(blocks or 1, math.ceil(n / TILE))
    q = queries.select(F.col("query_id").cast("long").alias("node_id"), "point", F.lit(True).alias("asks"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
    p = points.select("node_id", "point", F.lit(False).alias("asks"), F.floor(u("block:", F.col("node_id")) * blocks).cast("int").alias("block"))

    def tile(table: pa.Table) -> pa.Table:
        asks = table.column("asks").to_numpy(zero_copy_only=False)
        ids, held = table.column("node_id").to_numpy(), table.column("point").to_pylist()
        side = lambda which: (ids[which], sim.prepare([x for x, w in zip(held, which, strict=True) if w]))
        (qi, a), (pi, b) = side(asks), side(~asks)
        got = [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
        if len(qi) and len(pi):
            grid = sim.matrix(a, b)
            grid[qi[:, None] == pi[None, :]] = -1.0
            got = _best(qi, pi, grid, k, False)
        return pa.Table.from_arrays([pa.array(c) for c in got], ["query_id", "id", "sim"])

    got = dealt(q.unionByName(p), "block", times=2).groupBy("block").applyInArrow(lambda t: tile(t), "query_id long, id long, sim double")
    return top_k(got, "query_id", k).select("query_id", "id", "sim", F.col("rank").cast("int").alias("rank"))


#: Queries up to which search_joined broadcasts them.
BROADCAST_QUERIES = 100_000


def search_joined(points: DataFrame, queries: DataFrame, k: int, sim: Sim) -> DataFrame:
    """The same in expressions alone: queries are broadcast, so they must be few; with more, use search()."""
    if queries.count() > BROADCAST_QUERIES:
        return search(points, queries, k, sim)
    points = dealt(points, "node_id")
    pairs = points.join(F.broadcast(queries.select("query_id", F.col("point").alias("q"))), F.col("query_id") != F.col("node_id"))
    rows = pairs.select("query_id", F.col("node_id").alias("id"), sim.expr(F.col("q"), F.col("point")).alias("sim"))
    return top_k(rows, "query_id", k).select("query_id", "id", "sim", F.col("rank").cast("int").alias("rank"))


def add(graph: Graph, new: DataFrame) -> Graph:
    """Naive insertion: newcomers meet every node and one another, and both sides' lists are put right."""
    old = graph.points
    found = search(old.unionByName(new), new.select(F.col("node_id").alias("query_id"), "point"), graph.k, graph.sim)
    lists = found.select(F.col("query_id").alias("src"), F.col("id").alias("dst"), "sim")
    back = search(new, old.select(F.col("node_id").alias("query_id"), "point"), graph.k, graph.sim)
    kept = graph.edges.select("src", "dst", "sim").unionByName(back.select(F.col("query_id").alias("src"), F.col("id").alias("dst"), "sim"))
    edges = kept.unionByName(lists)
    return from_edges(old.unionByName(new), _ranked(edges, graph.k), graph.k, graph.sim, "naive-add")


def remove(graph: Graph, ids: DataFrame) -> Graph:
    """Naive removal: every node that lost a neighbour is compared with all that remain."""
    gone = ids.select(F.col("node_id").alias("gone"))
    rest = graph.points.join(gone, F.col("node_id") == F.col("gone"), "left_anti")
    left = graph.edges.join(gone, F.col("src") == F.col("gone"), "left_anti")
    affected = left.join(gone, F.col("dst") == F.col("gone"), "left_semi").select(F.col("src").alias("node_id")).distinct()
    again = search(rest, rest.join(affected, "node_id", "left_semi").select(F.col("node_id").alias("query_id"), "point"), graph.k, graph.sim)
    same = left.join(affected, F.col("src") == F.col("node_id"), "left_anti").select("src", "dst", "sim")
    edges = same.unionByName(again.select(F.col("query_id").alias("src"), F.col("id").alias("dst"), "sim"))
    return from_edges(rest, _ranked(edges, graph.k), graph.k, graph.sim, "naive-remove")


def sample(points: DataFrame, m: int, k: int, sim: Sim) -> DataFrame:
    """Exact lists of m nodes chosen by hash, for estimates where the whole truth is out of reach."""
    some = points.orderBy(u("truth:", F.col("node_id")), "node_id").limit(m)
    return search(points, some.select(F.col("node_id").alias("query_id"), "point"), k, sim)
