"""The sequential graph walk on one sub-graph, in numpy: no Spark here. Walk.java does the same under the Euclidean similarity.

Restarted hill climbing under an evaluation budget, with two options: starts far worse than the best found
are dropped at once, and a climb may move on the first neighbour that improves."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from math import sqrt
from typing import Any

import numpy as np

from ngraph.functions.similarity import DIGITS, Sim


@dataclass
class Subgraph:
    """Node ids, prepared points, and neighbours within the sub-graph as places; `outside` marks cut edges."""

    ids: np.ndarray
    points: Any
    neighbours: list[list[int]]
    outside: np.ndarray
    rows: list | None = None  # points of few coordinates once more, as plain numbers

    @classmethod
    def of(cls, ids: list[int], points: list, lists: list[list[int]], sim: Sim) -> Subgraph:
        order = np.argsort(np.asarray(ids, np.int64), kind="stable")
        at = {int(ids[i]): place for place, i in enumerate(order.tolist())}
        near = [[at[x] for x in lists[i] if x in at] for i in order.tolist()]
        outside = np.array([any(x not in at for x in lists[i]) for i in order.tolist()], bool)
        return cls(np.asarray(ids, np.int64)[order], sim.prepare([points[i] for i in order.tolist()]), near, outside)


@dataclass
class Walk:
    """What a query's walk found and what it cost."""

    ids: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    sims: np.ndarray = field(default_factory=lambda: np.zeros(0))
    evaluations: int = 0
    expansions: int = 0
    restarts: int = 0
    boundary_restarts: int = 0
    rejected_starts: int = 0


def shuffled(n: int, salt: int) -> Iterator[int]:
    """0 .. n - 1 in a random order, drawn one at a time: a few draws cost a few steps, whatever n."""
    draw = np.random.Generator(np.random.PCG64(salt))
    moved: dict[int, int] = {}
    at, block = 0, 16
    while at < n:
        ends = min(n, at + block)
        for to in (np.arange(at, ends) + (draw.random(ends - at) * (n - np.arange(at, ends))).astype(np.int64)).tolist():
            yield moved.get(to, to)
            moved[to] = moved.pop(at, at)
            at += 1
        block *= 2


def salt_of(seed: int, query_id: int) -> int:
    """What a query's starts are drawn with."""
    return int.from_bytes(hashlib.md5(f"{seed}:{query_id}".encode()).digest()[:8], "big")


def walk(graph: Subgraph, query: Any, query_id: int, k: int, sim: Sim, *, budget: int, expansion: float | None = None, move: str = "eager", seed: int = 0, max_restarts: int | None = None) -> Walk:
    """Walk until the budget is spent or every node is evaluated. `query` is a prepared block of one point."""
    if expansion is not None and expansion <= 1:
        raise ValueError("expansion must exceed 1")
    n = len(graph.ids)
    value: dict[int, float] = {}  # similarities known so far, by place
    out = Walk()
    if not n:
        return out
    salt = salt_of(seed, query_id)
    own = np.searchsorted(graph.ids, query_id)
    itself = int(own) if own < n and graph.ids[own] == query_id else -1

    if sim.name == "euclidean" and query.shape[1] <= 8:  # few coordinates: plain numbers, in the same order as elsewhere
        if graph.rows is None:
            graph.rows = graph.points.tolist()
        held, centre, scale = graph.rows, query[0].tolist(), 10.0**DIGITS

        def one(x: int) -> float:
            total = 0.0
            for a, b in zip(held[x], centre):
                total += (a - b) * (a - b)
            return round(1.0 / (1.0 + sqrt(total)) * scale) / scale

        def several(places: list[int]) -> list[float]:
            return [one(x) for x in places]
    else:
        one = None

        def several(places: list[int]) -> list[float]:
            return sim.matrix(query, sim.take(graph.points, np.array(places)))[0].tolist() if places else []

    best, target = -1.0, -1
    for start in shuffled(n, salt):
        if out.evaluations >= budget or (max_restarts is not None and out.restarts > max_restarts):
            break
        if start in value or start == itself:
            continue
        value[start] = several([start])[0]
        out.evaluations += 1
        if expansion is not None and best >= 0 and value[start] < best / expansion:
            out.rejected_starts += 1
            best = max(best, value[start])
            continue
        best = max(best, value[start])
        at = start
        while True:
            out.expansions += 1
            if move == "eager":
                # list order: known neighbours may be moved to for nothing, new ones are paid for up to the first gain
                target, own = -1, value[at]
                near = graph.neighbours[at]
                place = None if one else dict(zip(fresh := [x for x in near if x not in value and x != itself][: budget - out.evaluations], several(fresh), strict=True))
                for x in near:
                    seen = value.get(x)
                    if seen is None:
                        if x == itself:
                            continue
                        if out.evaluations >= budget:
                            break
                        value[x] = seen = one(x) if one else place[x]
                        out.evaluations += 1
                    if seen > own:
                        target = x
                        break
            else:
                near = [x for x in graph.neighbours[at] if x != itself]
                fresh = [x for x in near if x not in value][: budget - out.evaluations]
                value.update(zip(fresh, several(fresh), strict=True))
                out.evaluations += len(fresh)
                target = min((x for x in near if x in value), key=lambda x: (-value[x], graph.ids[x]), default=-1)
                if target >= 0 and value[target] <= value[at]:
                    target = -1
            if target < 0:
                break
            at = target
            best = max(best, value[at])
            if out.evaluations >= budget:
                break
        if target < 0:
            out.restarts += 1
            out.boundary_restarts += int(graph.outside[at])
    known, sims = np.fromiter(value, np.int64, len(value)), np.fromiter(value.values(), float, len(value))
    order = np.lexsort((graph.ids[known], -sims))[:k]
    out.ids, out.sims = graph.ids[known[order]], sims[order]
    return out
