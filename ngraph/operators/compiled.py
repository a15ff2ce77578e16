"""The walk in the JVM: the driver compiles Walk.java with the compiler that Spark itself uses, and executors fetch the class once.

A task packs its sub-graph and its queries as bytes, the class walks, and another step reads its bytes. Where the class
cannot be made, or points are not all finite and of one length, search_kernel.walk does the same in Python."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from dataclasses import dataclass
from importlib import resources

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  (pa.compute)
from pyspark.sql import SparkSession

from ngraph.operators.search_kernel import salt_of

#: Bytes of a packed task at most; an array of bytes has no more than 2 ** 31.
MOST = 2_000_000_000
STATS = ("sims", "expansions", "restarts", "boundary_restarts", "rejected_starts")
_made: dict[str, tuple | None] = {}


def function(spark: SparkSession) -> str | None:
    """Name of the SQL function that walks, registered in this session; None where it cannot be made."""
    app = spark.sparkContext.applicationId
    if app not in _made:
        try:
            _made[app] = _compiled(spark)
        except Exception:  # a JVM without that compiler, or out of reach: Python walks
            _made[app] = None
    if not _made[app]:
        return None
    name, made = _made[app]
    spark._jsparkSession.udf().register(name, made, spark.sparkContext._jvm.org.apache.spark.sql.types.DataTypes.BinaryType)
    return name


def _compiled(spark: SparkSession) -> tuple:
    jvm = spark.sparkContext._jvm
    compiler = jvm.org.codehaus.janino.SimpleCompiler()
    compiler.setParentClassLoader(spark._jsparkSession.getClass().getClassLoader())
    compiler.cook(resources.files("ngraph.operators").joinpath("Walk.java").read_text())
    name = f"walk_{uuid.uuid4().hex}"
    jar = os.path.join(os.path.realpath(tempfile.mkdtemp(prefix="walk-")), f"{name}.jar")
    with zipfile.ZipFile(jar, "w") as out:
        for one, code in dict(compiler.getBytecodes()).items():
            out.writestr(f"{one.replace('.', '/')}.class", bytes(code))
    spark.sparkContext._jsc.addJar(jar)
    none = [spark.sparkContext._gateway.new_array(kind, 0) for kind in (jvm.java.lang.Class, jvm.java.lang.Object)]
    return name, compiler.getClassLoader().loadClass("Walk").getDeclaredConstructor(none[0]).newInstance(none[1])


def even(points: pa.ChunkedArray) -> bool:
    """Whether all points are there, have as many coordinates each, and finite ones."""
    if points.null_count or not len(points):
        return False
    lengths, flat = pa.compute.min_max(pa.compute.list_value_length(points)).as_py(), pa.compute.list_flatten(points)
    return lengths["min"] == lengths["max"] > 0 and not flat.null_count and bool(np.isfinite(flat.to_numpy()).all())


def by_space(points: np.ndarray) -> np.ndarray:
    """Rows in an order in which near points are mostly near: through a grid on at most three axes, of about 16 points a cell."""
    axes = min(3, points.shape[1])
    each = max(1, round((len(points) / 16) ** (1 / axes)))
    place = points[:, :axes].argsort(0).argsort(0) * each // max(1, len(points))
    return np.lexsort(place.T)


@dataclass
class Packed:
    """A sub-graph in arrays, a row a node, near points in near rows: so a climb stays in a core's cache.

    `dealt` has the rows in order of id, `near` the neighbours within the sub-graph as rows, and `outside` tells who lists others."""

    ids: np.ndarray
    points: np.ndarray
    dealt: np.ndarray
    first: np.ndarray
    near: np.ndarray
    outside: np.ndarray

    @classmethod
    def of(cls, ids: np.ndarray, points: np.ndarray, to: np.ndarray, lengths: np.ndarray) -> Packed:
        """`to` has the lists one after another, in the order of ids."""
        n, order = len(ids), by_space(points)
        row = np.empty(n, np.int64)
        row[order] = np.arange(n)
        by_id = np.argsort(ids, kind="stable")
        spot = np.minimum(np.searchsorted(ids, to, sorter=by_id), max(n - 1, 0))
        spot = by_id[spot]
        inside, owner = ids[spot] == to, np.repeat(row, lengths)
        outside = np.zeros(n, np.uint8)
        outside[owner[~inside]] = 1
        owner, spot = owner[inside], row[spot[inside]]
        kept = np.argsort(owner, kind="stable")
        return cls(ids[order], points[order], row[by_id].astype(np.int32), np.searchsorted(owner[kept], np.arange(n + 1)).astype(np.int32), spot[kept].astype(np.int32), outside)

    def task(self, query_ids: np.ndarray, queries: np.ndarray, k: int, *, budget: int, expansion: float | None = None, move: str = "eager", seed: int = 0, max_restarts: int | None = None) -> bytes | None:
        """What Walk.java takes; None where it is too large."""
        if expansion is not None and expansion <= 1:
            raise ValueError("expansion must exceed 1")
        n, d = self.points.shape
        head = np.array([n, d, len(self.near), len(query_ids), k, min(budget, n), 0, move == "eager", -1 if max_restarts is None else max_restarts], np.int64)
        head[6:7] = np.array([expansion or 0.0]).view(np.int64)
        asked = np.empty((len(query_ids), 6 + d), np.int64)
        spot = self.dealt[np.minimum(np.searchsorted(self.ids, query_ids, sorter=self.dealt), n - 1)]
        asked[:, 0], asked[:, 1] = query_ids, np.where(self.ids[spot] == query_ids, spot, -1)
        seeds = np.empty((len(query_ids), 4), np.uint64)
        low = (1 << 64) - 1
        for i, query_id in enumerate(query_ids.tolist()):
            at = np.random.PCG64(salt_of(seed, query_id)).state["state"]
            seeds[i] = at["state"] >> 64, at["state"] & low, at["inc"] >> 64, at["inc"] & low
        asked[:, 2:6] = seeds.view(np.int64)
        asked[:, 6:] = np.ascontiguousarray(queries).view(np.int64)
        held = [np.ascontiguousarray(x) for x in (head, self.points, self.ids, self.dealt, self.first, self.near, self.outside, asked)]
        if sum(x.nbytes for x in held) > MOST or 8 + len(asked) * (16 * k + 56) > MOST:
            return None
        return b"".join(x.tobytes() for x in held)


def result(walks: Iterator, k: int) -> bytes:
    """The bytes that Walk.java returns, from Python's walks: (query_id, walk)."""
    rows = []
    for query_id, got in walks:
        counts = np.array([query_id, len(got.ids), got.evaluations, got.expansions, got.restarts, got.boundary_restarts, got.rejected_starts], np.int64)
        ids, sims = np.full(k, -1, np.int64), np.full(k, -1.0)
        ids[: len(got.ids)], sims[: len(got.ids)] = got.ids, got.sims
        rows.append(counts.tobytes() + ids.tobytes() + sims.tobytes())
    return np.int64(len(rows)).tobytes() + b"".join(rows)


def rows(part: int, found: bytes, k: int) -> pa.RecordBatch:
    """Rows (query_id, part, id, sim, counters) of one task's bytes; the counters stand on a row with a null id."""
    held = np.frombuffer(found, np.int64, offset=8).reshape(-1, 7 + 2 * k)
    ids, n = held[:, 0], held[:, 1]
    good = np.arange(k) < n[:, None]
    some, m = int(n.sum()), len(held)
    after = lambda a, kind: pa.concat_arrays([pa.array(a), pa.nulls(m, kind)])
    before = lambda a: pa.concat_arrays([pa.nulls(some, pa.int64()), pa.array(a)])
    sims = np.ascontiguousarray(held[:, 7 + k :]).view(np.float64)
    columns = [pa.array(np.concatenate([np.repeat(ids, n), ids])), pa.array(np.full(some + m, part, np.int32)), after(held[:, 7 : 7 + k][good], pa.int64()), after(sims[good], pa.float64()), *(before(held[:, 2 + c].copy()) for c in range(len(STATS)))]
    return pa.RecordBatch.from_arrays(columns, ["query_id", "part", "id", "sim", *STATS])
