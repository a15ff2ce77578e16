"""Exact neighbours of points in few dimensions: every cell of the space by itself, then the cells that its points' reach touches.

A first task a cell finds each query's k best there, which bounds its k-th distance. The query is then sent to every other
cell that may hold a point within that bound, and to no more; what it finds there goes back to its own cell, whose lists are then made
a second time rather than sent around. A task holds one cell's points and works through the queries in chunks."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.functions.similarity import DIGITS, Sim
from ngraph.runtime import dealt
from ngraph.sources.points import u

#: Points of a cell, in few dimensions and in more, where bounds spare little and larger cells send fewer copies.
SMALL, LARGE, FEW = 2000, 64_000, 4
#: Dimensions beyond which bounds spare nothing.
MOST = 32
#: Points looked at, and points a cell, when the space is cut.
CUT_FROM, CUT_EACH = 262_144, 64
#: Coordinates beyond this lose too much to squares.
HUGE = 1e15
#: Pairs of one chunk.
CHUNK = 4_000_000
#: Pairs of one matrix product, which stays in a core's cache, and pairs that are then computed in full at once.
GRID, HITS = 262_144, 500_000
#: Every so manieth point of a large cell gives a bound: for its own lists, and for what is asked of other cells.
EIGHTH, QUARTER = 8, 4
#: Half a unit of the rounding, and the other side's half.
TIE = 10.0**-DIGITS

SENT = "cell int, home int, ident long, point {kind}, least double"


def vectors(column: pa.ChunkedArray) -> np.ndarray:
    """Points of a column as rows of a matrix."""
    held = column.combine_chunks()
    if pa.types.is_list(held.type):
        return held.flatten().to_numpy(zero_copy_only=False).reshape(len(held), -1)
    return held.to_numpy(zero_copy_only=False).reshape(len(held), 1)


def similar(sim: Sim, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Similarity of row and row, in the order of operations of the similarity's other forms."""
    if sim.name == "scalar":
        return np.round(1.0 / (1.0 + np.abs(a[:, 0] - b[:, 0])), DIGITS)
    total = np.zeros(len(a))
    for k in range(a.shape[1]):
        total += (a[:, k] - b[:, k]) ** 2
    return np.round(1.0 / (1.0 + np.sqrt(total)), DIGITS)


def reach_of(least: np.ndarray) -> np.ndarray:
    """The distance within which a point may still round to this similarity or a higher one."""
    low = least - TIE
    return np.where(low > TIE, (1.0 / np.maximum(low, TIE) - 1.0) * (1 + 1e-9) + 1e-12, np.inf)


def few_copies(ids: np.ndarray, points: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Points without the copies that no list can hold: of equal points only the k + 1 of smallest id, in order of id."""
    order = np.lexsort((ids, *points.T))
    first = np.ones(len(ids), bool)
    first[1:] = (points[order[1:]] != points[order[:-1]]).any(1)
    starts = np.flatnonzero(first)
    place = np.arange(len(ids)) - np.repeat(starts, np.diff(np.append(starts, len(ids))))
    kept = order[place <= k]
    kept = kept[np.argsort(ids[kept], kind="stable")]
    return ids[kept], points[kept]


def nearest(qi: np.ndarray, q: np.ndarray, pi: np.ndarray, p: np.ndarray, k: int, sim: Sim, least: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, id, sim) of the k best points of each query, itself left out, best first and ties to the smaller id; with `least`, none below it.

    A matrix product finds the pairs that may count, with a margin for its rounding; their similarity is then computed in full."""
    out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
    if len(qi) and len(pi):
        pi, p = few_copies(pi, p, k)
        n, middle = len(p), p.mean(0)
        b = (p - middle).astype(np.float32)
        norm = np.einsum("ij,ij->i", b, b)
        sides = np.vstack([-2.0 * b.T, norm[None, :]])
        few = np.ascontiguousarray(sides[:, :: max(1, min(n // SMALL, EIGHTH))])
        most = float(norm.max())
        wide = min(n, 2 * SMALL)
        step = max(1, GRID // wide)
        waiting, count = [], 0
        for at in range(0, len(qi), step):
            a = (q[at : at + step] - middle).astype(np.float32)
            own = np.einsum("ij,ij->i", a, a).astype(float)
            a = np.hstack([a, np.ones((len(a), 1), np.float32)])
            grid = a @ sides if n == wide else None  # squared distances less the query's own part
            margin = (2e-6 + 5e-7 * p.shape[1]) * (own + most) + 1e-30
            if least is not None:
                reach = reach_of(least[at : at + step])
            elif n > k + 1:  # one more than k, as the query itself may be among them
                kth = kth_least(a @ few if grid is None else grid, k + 1) + own
                reach = reach_of(1.0 / (1.0 + np.sqrt(np.maximum(kth + margin, 0.0))) - TIE)
            else:
                reach = np.full(len(a), np.inf)
            with np.errstate(over="ignore"):
                limit = np.nextafter((reach * reach + margin - own).astype(np.float32), np.float32(np.inf))
            for x in range(0, n, wide):
                part = a @ sides[:, x : x + wide] if grid is None else grid
                hits = np.flatnonzero(part <= limit[:, None])
                waiting.append((hits // part.shape[1] + at, hits % part.shape[1] + x))
                count += len(hits)
            if count < HITS and at + step < len(qi):
                continue
            rows, cols = (np.concatenate(x) for x in zip(*waiting, strict=True))
            waiting, count = [], 0
            good = qi[rows] != pi[cols]
            rows, cols = rows[good], cols[good]
            sims = similar(sim, q[rows], p[cols])
            if least is not None:
                good = sims >= least[rows]
                rows, cols, sims = rows[good], cols[good], sims[good]
            out.append(ranked(rows, pi[cols], sims, k))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def kth_least(grid: np.ndarray, k: int) -> np.ndarray:
    """A bound on the k-th least value of each row, from the least of every eighth column where there are many; infinite where there are fewer than k."""
    wide = grid.shape[1] // 8
    if wide >= 8 * k:
        grid, whole = grid[:, :wide].copy(), grid
        for x in range(wide, 8 * wide, wide):
            np.minimum(grid, whole[:, x : x + wide], out=grid)
    return np.partition(grid, k - 1, axis=1)[:, k - 1].astype(float) if grid.shape[1] >= k else np.full(len(grid), np.inf)


def span(qi: np.ndarray, q: np.ndarray, pi: np.ndarray, p: np.ndarray, k: int, sim: Sim) -> np.ndarray:
    """A similarity that the k best of each query, itself left out, have at least; -1 where there may be fewer. Large cells have it from the lists among every fourth point."""
    least = np.full(len(qi), -1.0)
    if len(p) > 2 * SMALL:
        rows, _, sims = nearest(qi, q, pi[::QUARTER], p[::QUARTER], k, sim)
        full = np.bincount(rows, minlength=len(qi)) == k
        least[full] = sims[np.searchsorted(rows, np.flatnonzero(full), side="right") - 1]
    elif len(p) > k:
        middle = p.mean(0)
        b = (p - middle).astype(np.float32)
        norm = np.einsum("ij,ij->i", b, b)
        sides, step = np.vstack([-2.0 * b.T, norm[None, :]]), max(1, GRID // len(p))
        for at in range(0, len(qi), step):
            a = (q[at : at + step] - middle).astype(np.float32)
            own = np.einsum("ij,ij->i", a, a).astype(float)
            kth = kth_least(np.hstack([a, np.ones((len(a), 1), np.float32)]) @ sides, k + 1) + own + (2e-6 + 5e-7 * p.shape[1]) * (own + float(norm.max())) + 1e-30
            least[at : at + step] = np.maximum(1.0 / (1.0 + np.sqrt(np.maximum(kth, 0.0))) - TIE, -1.0)
    return least


def ranked(rows: np.ndarray, ids: np.ndarray, sims: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k best of each row, best first, ties to the smaller id."""
    order = np.lexsort((ids, -sims, rows))
    rows, ids, sims = rows[order], ids[order], sims[order]
    good = np.arange(len(rows)) - np.searchsorted(rows, rows) < k
    return rows[good], ids[good], sims[good]


def listed(rows: np.ndarray, n: int, values: np.ndarray) -> pa.ListArray:
    """Values of ascending rows as one list for each of n rows."""
    return pa.ListArray.from_arrays(pa.array(np.searchsorted(rows, np.arange(n + 1)).astype(np.int32)), pa.array(values))


@dataclass(frozen=True)
class Boxes:
    """A space cut at medians of a sample's widest axis, cell by cell; bounds are the cells' own least and greatest coordinates."""

    axis: np.ndarray  # of each inner node; -1 - cell where the node is a cell
    split: np.ndarray
    below: np.ndarray
    above: np.ndarray

    @classmethod
    def of(cls, some: np.ndarray, cells: int) -> Boxes:
        axis, split, below, above, leaves = [], [], [], [], 0
        waiting = [(np.arange(len(some)), cells, None)]
        while waiting:
            rows, want, parent = waiting.pop()
            here = len(axis)
            if parent is not None:
                (below if parent[1] else above)[parent[0]] = here
            wide = np.ptp(some[rows], axis=0) if len(rows) else np.zeros(some.shape[1])
            x = int(wide.argmax())
            if want > 1 and wide[x] > 0:
                values = some[rows, x]
                cut = float(np.quantile(values, (want // 2) / want))
                left = values <= cut
                if left.all():
                    cut = float(values[values < values.max()].max())
                    left = values <= cut
                axis.append(x), split.append(cut), below.append(0), above.append(0)
                waiting += [(rows[left], want // 2, (here, True)), (rows[~left], want - want // 2, (here, False))]
            else:
                axis.append(-1 - leaves), split.append(0.0), below.append(here), above.append(here)
                leaves += 1
        return cls(np.array(axis), np.array(split), np.array(below), np.array(above))

    @property
    def cells(self) -> int:
        return int((self.axis < 0).sum())

    def assign(self, points: np.ndarray) -> np.ndarray:
        at = np.zeros(len(points), np.int64)
        rows = np.arange(len(points))
        while len(rows := rows[self.axis[at[rows]] >= 0]):
            here = at[rows]
            at[rows] = np.where(points[rows, self.axis[here]] <= self.split[here], self.below[here], self.above[here])
        return -1 - self.axis[at]

    def extent(self, points: np.ndarray, cell: np.ndarray) -> np.ndarray:
        """What is greatest of each column over a cell's points bounds the cell."""
        return np.hstack([points, -points])

    @staticmethod
    def low(points: np.ndarray, extents: np.ndarray) -> np.ndarray:
        """Least distance of each point from any point of each cell."""
        d = points.shape[1]
        total = np.zeros((len(points), len(extents)))
        for k in range(d):
            x = points[:, k, None]
            gap = np.maximum(np.maximum(x - extents[:, k], -extents[:, d + k] - x), 0.0)
            total += gap * gap
        return np.sqrt(total)


@dataclass(frozen=True)
class Pivots:
    """Cells of the nearest of given points; bounds are their radii, by the triangle inequality."""

    at: np.ndarray

    @property
    def cells(self) -> int:
        return len(self.at)

    def distances(self, points: np.ndarray) -> np.ndarray:
        total = np.zeros((len(points), len(self.at)))
        for k in range(points.shape[1]):
            gap = points[:, k, None] - self.at[:, k]
            total += gap * gap
        return np.sqrt(total)

    def assign(self, points: np.ndarray) -> np.ndarray:
        step = max(1, CHUNK // len(self.at))
        return np.concatenate([self.distances(points[i : i + step]).argmin(1) for i in range(0, len(points), step)] or [np.zeros(0, np.int64)])

    def extent(self, points: np.ndarray, cell: np.ndarray) -> np.ndarray:
        total = np.zeros(len(points))
        for k in range(points.shape[1]):
            total += (points[:, k] - self.at[cell, k]) ** 2
        return np.hstack([np.sqrt(total)[:, None], self.at[cell]])

    @staticmethod
    def low(points: np.ndarray, extents: np.ndarray) -> np.ndarray:
        return np.maximum(Pivots(extents[:, 1:]).distances(points) * (1 - 1e-9) - extents[:, 0] * (1 + 1e-9), 0.0)


def fits(points: DataFrame, sim: Sim) -> tuple[int, int]:
    """Number of points, and their dimensions; 0 where the similarity or a point does not allow cells."""
    if sim.name not in ("euclidean", "scalar"):
        return points.count(), 0
    if sim.name == "scalar":
        size, bad = F.lit(1), F.col("point").isNull() | F.isnan("point") | (F.abs("point") > HUGE)
    else:
        size, bad = F.coalesce(F.size("point"), F.lit(-1)), F.col("point").isNull() | F.exists("point", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) > HUGE))
    row = points.agg(F.count("*").alias("n"), F.min(size).alias("least"), F.max(size).alias("most"), F.max(bad).alias("bad")).first()
    return row["n"], row["most"] if row["n"] and row["least"] == row["most"] and not row["bad"] and 0 < row["most"] <= MOST else 0


def cut(points: DataFrame, n: int, dimensions: int, cells: int | None = None, each: int | None = None) -> Boxes:
    """The space cut into cells of `each` points, else SMALL or LARGE, from a sample by hash of at most about CUT_FROM of them."""
    cells = max(cells or 1, math.ceil(n / (each or (SMALL if dimensions <= FEW else LARGE))))
    share = min(CUT_EACH * cells, CUT_FROM) / max(n, 1)
    some = points if share >= 1 else points.where(u("cut:", F.col("node_id")) < share)
    held = vectors(some.select("point").toArrow().column("point"))
    return Boxes.of(held if len(held) else np.zeros((0, dimensions)), min(cells, max(1, len(held) // 8)))


def found(points: DataFrame, queries: DataFrame | None, k: int, sim: Sim, space: Boxes | Pivots) -> DataFrame:
    """(ident, point, ids, sims): the k best points of every query (query_id, point), or of every point where no queries are given."""
    kind = sim.kind

    def placed(rows: DataFrame, ident: str, asks: int) -> DataFrame:
        def place(batches):
            for batch in batches:
                x = vectors(pa.chunked_array([batch.column("point")])) if len(batch) else None
                cell = space.assign(x).astype(np.int32) if len(batch) else np.zeros(0, np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(cell), batch.column("ident"), batch.column("point")], ["cell", "ident", "point"])

        return rows.select(F.col(ident).cast("long").alias("ident"), "point").mapInArrow(place, f"cell int, ident long, point {kind}").withColumn("asks", F.lit(asks))

    def extents(batches):
        most: dict[int, np.ndarray] = {}
        for batch in batches:
            if len(batch):
                x = vectors(pa.chunked_array([batch.column("point")]))
                cell = space.assign(x)
                order = np.argsort(cell, kind="stable")
                sizes = space.extent(x, cell)[order]
                names, starts = np.unique(cell[order], return_index=True)
                for c, row in zip(names.tolist(), np.maximum.reduceat(sizes, starts), strict=True):
                    most[c] = np.maximum(most[c], row) if c in most else row
        yield pa.RecordBatch.from_arrays([pa.array(list(most), pa.int32()), pa.array([x.tolist() for x in most.values()], pa.list_(pa.float64()))], ["cell", "most"])

    partial = points.select("point").mapInArrow(extents, "cell int, most array<double>")
    bounds = partial.groupBy("cell").agg(F.collect_list("most").alias("each")).orderBy("cell").select("cell", F.expr("aggregate(slice(each, 2, size(each)), each[0], (s, x) -> zip_with(s, x, (a, b) -> greatest(a, b)))").alias("most")).collect()  # one row a cell
    names = np.array([r["cell"] for r in bounds], np.int32)
    sizes = np.array([r["most"] for r in bounds]).reshape(len(names), -1)

    own = placed(points, "node_id", 2 if queries is None else 0)
    spread = dealt(own if queries is None else own.unionByName(placed(queries, "query_id", 1)), "cell", times=2)  # shuffled once, read in each step

    def inside(table: pa.Table) -> tuple:
        """Queries of a cell (ids, points), and its own points."""
        asks = table.column("asks").to_numpy()
        ids, x, held = table.column("ident").to_numpy(), vectors(table.column("point")), asks != 1
        return ids[asks > 0], x[asks > 0], ids[held], x[held]

    def asking_of(table: pa.Table) -> pa.Array:
        return table.column("point").filter(pa.array(table.column("asks").to_numpy() > 0)).combine_chunks()

    def here(table: pa.Table) -> pa.Table:
        cell, points_ = table.column("cell")[0].as_py(), asking_of(table)
        qi, q, *_ = both = inside(table)
        least = span(*both, k, sim)
        reach = reach_of(least)
        sent, to = [np.zeros(0, np.int64)], [np.zeros(0, np.int32)]
        order = np.argsort(reach, kind="stable")
        step = max(1, CHUNK // max(1, len(names)))
        for at in range(0, len(order), step):
            some = order[at : at + step]
            r, c = np.nonzero(space.low(q[some], sizes) * (1 - 1e-9) <= reach[some][:, None])
            r, c = some[r], names[c]
            sent.append(r[c != cell]), to.append(c[c != cell])
        sent, to = np.concatenate(sent), np.concatenate(to)
        columns = [pa.array(to), pa.array(np.full(len(to), cell, np.int32)), pa.array(qi[sent]), points_.take(pa.array(sent)), pa.array(least[sent])]
        return pa.Table.from_arrays(columns, ["cell", "home", "ident", "point", "least"])

    def there(asked: pa.Table, table: pa.Table) -> pa.Table:
        held = table.filter(pa.array(table.column("asks").to_numpy() != 1)) if len(table) else table
        rows, got, sims = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
        if len(asked) and len(held):
            rows, got, sims = nearest(asked.column("ident").to_numpy(), vectors(asked.column("point")), held.column("ident").to_numpy(), vectors(held.column("point")), k, sim, asked.column("least").to_numpy())
        asking = np.unique(rows)  # those that found something
        at = np.searchsorted(asking, rows)
        some = asked.select(["home", "ident"]).take(pa.array(asking)) if len(asking) else asked.select(["home", "ident"]).slice(0, 0)
        columns = [*(x.combine_chunks() for x in some.columns), listed(at, len(asking), got), listed(at, len(asking), sims)]
        return pa.Table.from_arrays(columns, ["cell", "ident", "ids", "sims"])

    def merge(table: pa.Table, more: pa.Table) -> pa.Table:
        qi, *_ = both = inside(table)
        rows, got, sims = nearest(*both, k, sim)
        if len(more):
            order = np.argsort(qi, kind="stable")
            lists, values = more.column("ids").combine_chunks(), more.column("sims").combine_chunks()
            place = order[np.searchsorted(qi[order], more.column("ident").to_numpy())]
            place = np.repeat(place, np.diff(lists.offsets.to_numpy()))
            rows, got, sims = ranked(np.concatenate([rows, place]), np.concatenate([got, lists.flatten().to_numpy()]), np.concatenate([sims, values.flatten().to_numpy()]), k)
        return pa.Table.from_arrays([pa.array(qi), asking_of(table), listed(rows, len(qi), got), listed(rows, len(qi), sims)], ["ident", "point", "ids", "sims"])

    asked = dealt(spread.groupBy("cell").applyInArrow(lambda t: here(t), SENT.format(kind=kind)), "cell", times=2)
    more = asked.groupBy("cell").cogroup(spread.groupBy("cell")).applyInArrow(lambda a, b: there(a, b), "cell int, ident long, ids array<long>, sims array<double>")
    both = spread.groupBy("cell").cogroup(dealt(more, "cell", times=2).groupBy("cell"))
    return both.applyInArrow(lambda a, b: merge(a, b), f"ident long, point {kind}, ids array<long>, sims array<double>")
