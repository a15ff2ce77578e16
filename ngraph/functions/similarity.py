"""The similarity registry. Every similarity lies in [0, 1] and is rounded to nine digits before any comparison.

A `Sim` carries a Column form for joins, and a numpy form for walks and tiles: `prepare` turns a list of points
into whatever `pairwise` takes. Nothing in the engine asks more of a similarity, metric or not."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from typing import Any

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DIGITS = 9


@dataclass(frozen=True)
class Sim:
    name: str
    kind: str  # Spark type of a point
    metric: bool
    column: Callable[[Column, Column], Column]
    prepare: Callable[[list], Any]
    pairwise: Callable[[Any, Any], np.ndarray]
    take: Callable[[Any, np.ndarray], Any] = lambda block, index: block[index]

    def expr(self, a: Column, b: Column) -> Column:
        return F.round(self.column(a, b), DIGITS)

    def matrix(self, a: Any, b: Any) -> np.ndarray:
        return np.round(self.pairwise(a, b), DIGITS)

    def distance(self, sim: Column | np.ndarray):
        """What the medoid step adds up: the distance itself for the Euclidean similarity, else 1 - similarity."""
        return 1.0 / sim - 1.0 if self.name == "euclidean" else 1.0 - sim


def _vectors(points: list) -> np.ndarray:
    return np.array([np.asarray(p, np.float64) for p in points]).reshape(len(points), -1)


def _strings(points: list) -> np.ndarray:
    return np.array(["" if p is None else p for p in points], object)


def _squared(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    total = np.zeros((len(a), len(b)))
    for k in range(a.shape[1]):  # axis by axis, as the Column form adds
        total += (a[:, k, None] - b[None, :, k]) ** 2
    return total


def squared_distance(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)


def euclidean(dimensions: int | None = None) -> Sim:
    """1 / (1 + distance). With `dimensions` given (small), the Column form is plain arithmetic inside generated code."""

    def column(a: Column, b: Column) -> Column:
        if dimensions:
            total = None
            for k in range(dimensions):
                term = (a[k] - b[k]) * (a[k] - b[k])
                total = term if total is None else total + term
        else:
            total = squared_distance(a, b)
        return 1.0 / (1.0 + F.sqrt(total))

    return Sim("euclidean", "array<double>", True, column, _vectors, lambda a, b: 1.0 / (1.0 + np.sqrt(_squared(a, b))))


def cosine() -> Sim:
    """(1 + cosine) / 2."""
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)

    def pairwise(a, b):
        total = np.zeros((len(a), len(b)))
        for k in range(a.shape[1]):
            total += a[:, k, None] * b[None, :, k]
        norm = lambda x: np.sqrt((x**2).sum(1))
        return (1.0 + total / np.maximum(norm(a)[:, None] * norm(b)[None, :], 1e-300)) / 2.0

    return Sim("cosine", "array<double>", False, lambda a, b: (1.0 + dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))) / 2.0, _vectors, pairwise)


def scalar() -> Sim:
    """1 / (1 + absolute difference) of numbers."""
    return Sim("scalar", "double", True, lambda a, b: 1.0 / (1.0 + F.abs(a - b)), lambda p: np.asarray(p, np.float64), lambda a, b: 1.0 / (1.0 + np.abs(a[:, None] - b[None, :])))


def _pairs_udf(**options):
    """An Arrow UDF of two string columns; made when called, as that needs a running session."""

    def similar(a: pd.Series, b: pd.Series) -> pd.Series:
        from ngraph.functions import jaro

        return pd.Series(jaro.similarity(a.fillna("").tolist(), b.fillna("").tolist(), **options))

    return F.pandas_udf(similar, "double")


def jw_sim():
    """Jaro-Winkler similarity of two string columns, bytes compared."""
    return _pairs_udf()


def jaro_sim():
    """Jaro similarity of two string columns, bytes compared."""
    return _pairs_udf(boost=False)


def _text(name: str, **options) -> Sim:
    def pairwise(a, b):
        from ngraph.functions import jaro

        return jaro.matrix(list(a), list(b), **options)

    return Sim(name, "string", False, lambda a, b: _pairs_udf(**options)(a, b), _strings, pairwise)


def jaro_winkler(prefix: float = 0.1, max_prefix: int = 4, boost_at: float = 0.7, unit: str = "byte") -> Sim:
    return _text("jaro_winkler", scale=prefix, most=max_prefix, boost_at=boost_at, unit=unit)


def jaro_plain(unit: str = "byte") -> Sim:
    return _text("jaro", boost=False, unit=unit)


def _edit(a: str, b: str) -> int:
    before = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        now = [i]
        for j, y in enumerate(b, 1):
            now.append(min(before[j] + 1, now[-1] + 1, before[j - 1] + (x != y)))
        before = now
    return before[-1]


def levenshtein() -> Sim:
    """1 - edits / length of the longer string; two empty strings are equal."""
    longest = lambda a, b: F.greatest(F.char_length(a), F.char_length(b), F.lit(1))
    grid = lambda a, b: np.array([[1.0 - _edit(x, y) / max(len(x), len(y), 1) for y in b] for x in a]).reshape(len(a), len(b))
    return Sim("levenshtein", "string", True, lambda a, b: 1.0 - F.levenshtein(a, b) / longest(a, b), _strings, grid)


def jaccard() -> Sim:
    """Share of common members of two token sets; two empty sets have 0."""
    union = lambda a, b: F.greatest(F.size(F.array_union(a, b)), F.lit(1))

    def grid(a, b):
        return np.array([[len(x & y) / max(len(x | y), 1) for y in b] for x in a]).reshape(len(a), len(b))

    def sets(points):
        out = np.empty(len(points), object)
        out[:] = [frozenset(p) for p in points]
        return out

    return Sim("jaccard", "array<string>", True, lambda a, b: F.size(F.array_intersect(a, b)) / union(a, b), sets, grid)


def custom(name: str, kind: str, column, pairwise, prepare=None, metric: bool = False) -> Sim:
    """A user's similarity, from a Column lambda and a numpy function over lists of points."""
    return Sim(name, kind, metric, column, prepare or (lambda p: np.array(p, object)), pairwise)


def validate(points: DataFrame, sim: Sim, n: int = 50) -> None:
    """Raise unless the similarity of a few points lies in [0, 1]."""
    some = [r[0] for r in points.select("point").limit(n).collect()]
    block = sim.prepare(some)
    grid = sim.matrix(block, block)
    if grid.size and (grid.min() < 0 or grid.max() > 1):
        raise ValueError(f"similarity {sim.name} leaves [0, 1]")


REGISTRY: dict[str, Callable[..., Sim]] = {"euclidean": euclidean, "cosine": cosine, "scalar": scalar, "jaro_winkler": jaro_winkler, "jaro": jaro_plain, "levenshtein": levenshtein, "jaccard": jaccard}
