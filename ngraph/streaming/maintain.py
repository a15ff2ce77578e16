"""Streams of arrivals and departures folded into a stored graph, one micro-batch at a time.

Every batch reads the current version and writes the next under a number made from its batch id, so a batch
that is run again replaces its own result: the graph sees each change once."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ngraph.functions.similarity import Sim
from ngraph.operators import insert, partition
from ngraph.operators import remove as removal
from ngraph.operators.search import SearchParams, graph_search
from ngraph.sources.store import GraphStore


def stream_source(spark: SparkSession, folder: str, table: str, per_trigger: int = 1) -> DataFrame:
    """A table's files as a stream."""
    schema = spark.read.parquet(f"{folder}/{table}.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{table}.parquet").option("maxFilesPerTrigger", per_trigger).parquet(folder)


def timed(stream: DataFrame, at: str = "ts", late: str = "10 minutes") -> DataFrame:
    """The stream with an event time that watermarks accept, and rows later than `late` dropped by stateful steps."""
    return stream.withColumn(at, F.col(at).cast("timestamp")).withWatermark(at, late)


def last_per_key(batch: DataFrame, key: str = "node_id", at: str = "ts") -> DataFrame:
    """Of several changes to a key within a batch, the last."""
    order = Window.partitionBy(key).orderBy(F.col(at).desc(), F.col("op").desc())
    return batch.withColumn("turn", F.row_number().over(order)).where("turn = 1").drop("turn")


class Maintainer:
    """Applies micro-batches (op, node_id, ts, point) to a stored graph; use `apply` in foreachBatch."""

    def __init__(self, store: GraphStore, sim: Sim, search: SearchParams = SearchParams(), max_depth: int = 3, refresh_every: int | None = None, base_version: int = 0):
        self.store, self.sim, self.search, self.max_depth = store, sim, search, max_depth
        self.refresh_every, self.base = refresh_every, base_version

    def apply(self, batch: DataFrame, batch_id: int) -> None:
        version = self.base + batch_id + 1
        before = max((v for v in self.store.versions() if v < version), default=self.base)
        graph = self.store.read(self.sim, before)
        changes = last_per_key(batch).persist()
        try:
            gone = changes.where("op = 'remove'").select("node_id").join(graph.nodes.select("node_id"), "node_id", "left_semi")
            if gone.take(1):
                graph, _ = removal.remove(graph, gone, self.max_depth)
            new = changes.where("op = 'add' AND point IS NOT NULL AND node_id IS NOT NULL").select("node_id", "point").join(graph.nodes.select("node_id"), "node_id", "left_anti")
            if new.take(1):
                graph, _ = insert.add(graph, new, self.search, self.max_depth)
                if self.refresh_every and graph.medoids is not None:
                    drift = graph.nodes.count() // self.refresh_every != self.store.read(self.sim, before).nodes.count() // self.refresh_every
                    graph = partition.refresh(graph) if drift else graph
            self.store.write(graph, version)
        finally:
            changes.unpersist()

    def start(self, stream: DataFrame, checkpoint: str):
        """Run over all that the stream holds now, then stop."""
        return stream.writeStream.foreachBatch(self.apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def serve(queries: DataFrame, store: GraphStore, sim: Sim, sink, checkpoint: str, search: SearchParams = SearchParams()):
    """A stream of queries (query_id, point) against the current version; `sink(results, batch_id)` takes each batch."""

    def answer(batch: DataFrame, batch_id: int) -> None:
        sink(graph_search(store.read(sim), batch, search), batch_id)

    return queries.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def slide(graph, arrivals: DataFrame, now: int, keep_seconds: int, max_depth: int = 3):
    """The graph without the points that arrived (node_id, ts) more than `keep_seconds` before `now`, and the cost."""
    return removal.remove(graph, expired(graph.points, arrivals, now, keep_seconds), max_depth)


def expired(graph_points: DataFrame, arrivals: DataFrame, now, keep_seconds: int) -> DataFrame:
    """(node_id) of points that arrived more than `keep_seconds` before `now`: what a sliding graph removes next."""
    return arrivals.join(graph_points.select("node_id"), "node_id", "left_semi").where(F.unix_timestamp(F.col("ts").cast("timestamp")) < F.lit(now) - keep_seconds).select("node_id")
