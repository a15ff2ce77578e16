"""Streaming and user-defined-function queries: streams are run over all their files and read back."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ngraph.functions import similarity as S
from ngraph.functions import udx
from ngraph.operators import partition
from ngraph.plans import oracles as O
from ngraph.plans.graph_queries import ORACLES, QUERIES, as_queries, base_graph, edges_out, query
from ngraph.plans.relational_queries import EMB, g
from ngraph.runtime import materialise, scratch_dir
from ngraph.sources import points as P
from ngraph.sources.store import GraphStore
from ngraph.streaming import maintain, windows

__all__ = ["ORACLES", "QUERIES"]


def drained(stream, mode: str = "append"):
    """All results of a stream over the files it holds now, as a table."""
    spark = stream.sparkSession
    base = f"{scratch_dir(spark)}/stream-{uuid.uuid4().hex}"
    out = f"{base}/out"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", f"{base}/check").trigger(availableNow=True).start()
    else:
        q = stream.writeStream.outputMode(mode).foreachBatch(lambda b, i: b.write.mode("overwrite").parquet(f"{out}/batch={i}")).option("checkpointLocation", f"{base}/check").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out if mode == "append" else f"{out}/batch=*")


@query("stream_tumble", "SELECT CAST(time_bucket(INTERVAL 1 HOUR, ts) AS TIMESTAMP) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumble(spark, d):
    rows = drained(windows.tumbling(maintain.timed(maintain.stream_source(spark, d, "events")), "event_type"), "complete")
    return rows.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("stream_slide", "SELECT CAST(b - INTERVAL 30 MINUTE * i AS TIMESTAMP) AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) AS b FROM events), (SELECT unnest([0, 1]) AS i) GROUP BY 1")
def stream_slide(spark, d):
    rows = drained(windows.sliding(maintain.timed(maintain.stream_source(spark, d, "events"))), "complete")
    return rows.select(F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("stream_session")
def stream_session(spark, d):
    """Sessions that the watermark has closed."""
    return drained(windows.sessions(maintain.timed(maintain.stream_source(spark, d, "events")), "user_id"))


@query("stream_dedup", "SELECT DISTINCT event_id FROM events")
def stream_dedup(spark, d):
    stream = maintain.timed(maintain.stream_source(spark, d, "events"))
    return drained(windows.without_repeats(stream, "event_id").select("event_id"))


@query("stream_drift")
def stream_drift(spark, d):
    stream = maintain.stream_source(spark, d, "events").select((F.col("user_id") % 4).cast("int").alias("part"), "event_id")
    return drained(windows.drift(stream, 1000), "update")


@query("stream_add")
def stream_add(spark, d):
    """Additions and removals from a stream of changes, folded into a stored graph."""
    points = materialise(P.gm3(spark, d), "points")
    folder = f"{scratch_dir(spark)}/store-{uuid.uuid4().hex}"
    store = GraphStore(spark, f"{folder}/graph")
    store.write(partition.partitioned(base_graph(spark, points), 4, "sampled"), 0)
    at = F.timestamp_seconds(F.lit(1704067200) + F.col("node_id"))
    come = P.added(points).select(F.lit("add").alias("op"), "node_id", at.alias("ts"), "point")
    go = P.removed(P.base(points)).select(F.lit("remove").alias("op"), "node_id", at.alias("ts"), F.lit(None).cast("array<double>").alias("point"))
    come.unionByName(go).coalesce(2).write.parquet(f"{folder}/changes")
    changes = spark.readStream.schema("op string, node_id long, ts timestamp, point array<double>").option("maxFilesPerTrigger", 1).parquet(f"{folder}/changes")
    maintain.Maintainer(store, S.euclidean(3)).start(changes, f"{folder}/check").awaitTermination()
    return edges_out(store.read(S.euclidean(3)).edges)


@query("stream_serve")
def stream_serve(spark, d):
    """A stream of queries against a stored graph."""
    points = materialise(P.gm3(spark, d), "points")
    folder = f"{scratch_dir(spark)}/serve-{uuid.uuid4().hex}"
    store = GraphStore(spark, f"{folder}/graph")
    store.write(partition.partitioned(base_graph(spark, points), 4, "sampled"), 0)
    as_queries(P.added(points)).coalesce(1).write.parquet(f"{folder}/queries")
    asked = spark.readStream.schema("query_id long, point array<double>").parquet(f"{folder}/queries")
    maintain.serve(asked, store, S.euclidean(3), lambda found, i: found.write.mode("overwrite").parquet(f"{folder}/answers/batch={i}"), f"{folder}/check").awaitTermination()
    return spark.read.parquet(f"{folder}/answers").drop("batch")


@query("udf_jaro_winkler", O.sql([O.points("page")], "SELECT node_id, round(jaro_winkler_similarity(point, 'Ench'), 6) AS jw, round(jaro_similarity(point, 'Ench'), 6) AS jaro FROM p"))
def udf_jaro_winkler(spark, d):
    udx.register(spark)
    P.page(spark, d).createOrReplaceTempView("page_points")
    return spark.sql("SELECT node_id, round(jw_sim(point, 'Ench'), 6) AS jw, round(jaro_sim(point, 'Ench'), 6) AS jaro FROM page_points")


@query("udf_topk_merge", O.sql(EMB, "SELECT lang, x.id, round(x.sim, 6) AS sim FROM (SELECT lang, unnest(list({'id': dst, 'sim': sim} ORDER BY sim DESC, dst)[1:10]) AS x FROM e JOIN documents ON doc_id = src GROUP BY lang)"))
def udf_topk_merge(spark, d):
    docs = P.table(spark, d, "documents").select(F.col("doc_id").alias("src"), "lang")
    rows = g(spark, d).join(docs, "src").groupBy("lang").agg(udx.topk_merge(10)("dst", "sim").alias("best"))
    return rows.select("lang", F.explode("best").alias("x")).select("lang", "x.id", F.round("x.sim", 6).alias("sim"))


@query("udf_vec_sim", O.sql([O.points("sup3")], "SELECT a.node_id AS a, b.node_id AS b, " + O.sim("euclidean3", "a.point", "b.point") + " AS sim FROM p a JOIN p b ON a.node_id < b.node_id"))
def udf_vec_sim(spark, d):
    udx.register(spark)
    P.sup3(spark, d).createOrReplaceTempView("supplier_points")
    return spark.sql("SELECT a.node_id AS a, b.node_id AS b, vec_sim(a.point, b.point) AS sim FROM supplier_points a JOIN supplier_points b ON a.node_id < b.node_id")


@query("udtf_knn_walk")
def udtf_knn_walk(spark, d):
    udx.register(spark)
    points = materialise(P.gm3(spark, d), "points")
    graph = partition.partitioned(base_graph(spark, points), 4, "random")
    nodes = graph.nodes.select("part", "node_id", "point", F.transform("nbrs", lambda e: e["id"]).alias("near"), F.lit(False).alias("asks"))
    asked = as_queries(P.added(points)).join(F.broadcast(graph.nodes.select("part").distinct()))
    rows = nodes.unionByName(asked.select("part", F.col("query_id").alias("node_id"), "point", F.array().cast("array<long>").alias("near"), F.lit(True).alias("asks")))
    rows.createOrReplaceTempView("walk_rows")
    return spark.sql("SELECT * FROM knn_walk(TABLE(walk_rows) PARTITION BY part)")


@query("source_mixture", "SELECT CAST(count(*) AS BIGINT) AS n, CAST(max(p_partkey) AS BIGINT) AS last FROM part")
def source_mixture(spark, d):
    """A point of the source for every part."""
    udx.register(spark)
    parts = P.table(spark, d, "part").select(F.col("p_partkey").cast("long").alias("node_id"))
    last = parts.agg(F.coalesce(F.max("node_id"), F.lit(-1))).first()[0]
    points = spark.read.format("gaussian_mixture").option("n", str(last + 1)).load()
    return parts.join(points, "node_id").agg(F.count("*").alias("n"), F.max("node_id").alias("last"))


@query("store_round_trip", O.sql([O.points("gm3"), O.knn("e", "p", "p", "euclidean3", 10)], "SELECT src, dst, round(sim, 6) AS sim, CAST(rank AS BIGINT) AS rank FROM e"))
def store_round_trip(spark, d):
    from ngraph.operators.graph import with_parts
    from ngraph.plans.graph_queries import hashed_parts, truth

    graph = truth(spark, P.gm3(spark, d))
    store = GraphStore(spark, f"{scratch_dir(spark)}/store-{uuid.uuid4().hex}")
    store.write(with_parts(graph, hashed_parts(graph.points)))
    return edges_out(store.read(graph.sim).edges)
