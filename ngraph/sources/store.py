"""Versioned graph store: Parquet folders partitioned by part, and a small pointer that names the current version.

A version is written whole and then pointed at by a new pointer file, renamed into place; readers take the newest
pointer, so a crash at any step leaves the version before it current, and nobody sees half of one. Writing a version
again (a retried micro-batch) replaces it with the same contents."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ngraph.functions.similarity import Sim
from ngraph.operators.graph import Graph


class GraphStore:
    """Graphs under a folder that every executor reaches (any Hadoop file system)."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder.rstrip("/")
        jvm = spark.sparkContext._jvm
        self._path = jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.folder).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def _read_text(self, name: str) -> str | None:
        path = self._path(f"{self.folder}/{name}")
        if not self._fs.exists(path):
            return None
        return "\n".join(r[0] for r in self.spark.read.text(f"{self.folder}/{name}").collect())

    def _pointers(self) -> list[str]:
        """Pointer files, oldest first."""
        if not self._fs.exists(self._path(self.folder)):
            return []
        names = [s.getPath().getName() for s in self._fs.listStatus(self._path(self.folder))]
        return sorted(n for n in names if n.startswith("current-") and n.endswith(".json"))

    def _point(self, text: str) -> None:
        old = self._pointers()
        number = int(old[-1][8:-5]) + 1 if old else 0
        temporary = self._path(f"{self.folder}/.pointer-{number:012d}.tmp")
        out = self._fs.create(temporary, True)
        out.write(bytearray(text.encode()))
        out.close()
        if not self._fs.rename(temporary, self._path(f"{self.folder}/current-{number:012d}.json")):
            raise OSError(f"another writer has put pointer {number} into {self.folder}")
        for name in old[:-1]:  # the one before stays for readers that have just listed it
            self._fs.delete(self._path(f"{self.folder}/{name}"), False)

    def write(self, graph: Graph, version: int | None = None) -> int:
        """Write a version and make it the current one."""
        version = graph.version if version is None else version
        at = f"{self.folder}/v={version}"
        parts = max(1, graph.nodes.select("part").distinct().count())
        graph.nodes.repartition(parts, "part").sortWithinPartitions("node_id").write.mode("overwrite").partitionBy("part").parquet(f"{at}/nodes")
        if graph.medoids is not None:
            graph.medoids.coalesce(1).write.mode("overwrite").parquet(f"{at}/medoids")
        self._point(json.dumps({"version": version, "k": graph.k, "sim": graph.sim.name, "medoids": graph.medoids is not None}))
        return version

    def current(self) -> dict | None:
        names = self._pointers()
        text = self._read_text(names[-1]) if names else None
        return json.loads(text) if text else None

    def read(self, sim: Sim, version: int | None = None, parts: list[int] | None = None) -> Graph:
        """A version, or only some of its parts: their folders alone are listed and read."""
        meta = self.current()
        if meta is None:
            raise FileNotFoundError(self.folder)
        version = meta["version"] if version is None else version
        at = f"{self.folder}/v={version}"
        nodes = self.spark.read.parquet(f"{at}/nodes").select("node_id", "point", F.col("part").cast("int").alias("part"), "nbrs")
        if parts is not None:
            nodes = nodes.where(F.col("part").isin(parts))
        medoids = self.spark.read.parquet(f"{at}/medoids") if self._fs.exists(self._path(f"{at}/medoids")) else None
        return Graph(nodes, meta["k"], sim, medoids, version)

    def versions(self) -> list[int]:
        if not self._fs.exists(self._path(self.folder)):
            return []
        names = [s.getPath().getName() for s in self._fs.listStatus(self._path(self.folder))]
        return sorted(int(n[2:]) for n in names if n.startswith("v="))

    def drop_before(self, version: int) -> None:
        """Forget versions older than this one."""
        for v in self.versions():
            if v < version:
                self._fs.delete(self._path(f"{self.folder}/v={v}"), True)


def export(edges: DataFrame, path: str, form: str = "csv") -> None:
    """Edges as csv, json or orc."""
    writer = edges.write.mode("overwrite")
    {"csv": lambda: writer.option("header", True).csv(path), "json": lambda: writer.json(path), "orc": lambda: writer.orc(path)}[form]()
