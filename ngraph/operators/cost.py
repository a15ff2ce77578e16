"""Closed forms of the costs, and their measured twins."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ngraph.operators.graph import Graph
from ngraph.sources.points import u


def naive_build(n: int) -> int:
    return n * (n - 1) // 2


def naive_add(n: int, na: int) -> int:
    """Evaluations of adding one node after another by comparing each with everyone."""
    return na * n + na * (na - 1) // 2


def naive_remove(n: int, nr: int, k: int) -> int:
    """k affected nodes a removal on average, each compared with all."""
    return k * n * nr


def update_bound(k: int, depth: int) -> tuple[int, int]:
    """k ** (depth + 1), and the sum over all levels beyond the first."""
    return k ** (depth + 1), sum(k**j for j in range(1, depth + 2))


def remove_bound(k: int, depth: int) -> int:
    return k * (k + 1) ** (depth + 1)


def worst_climb(n: int, k: int) -> tuple[float, int]:
    """Longest chain of a climb, and its evaluations."""
    return n / k, n


def medoid_cost(n: int, p: int) -> tuple[float, float]:
    """Pairs of one cluster of n / p members, and the order of all clusters' pairs."""
    return (n / p) * (n / p - 1) / 2, n * n / p


def shipped(k: int, p: int) -> int:
    """Candidates sent to the merge of one query."""
    return k * p


def eager_model(k: int, d: int) -> tuple[float, float, float, float]:
    """Expected improving neighbours, others, failures before the first success, and the speed-up, in uniform R^d."""
    high = k / 2**d
    low = k - high
    failures = low / (1 + high)
    return high, low, failures, k / failures


def eager_model_rows(spark: SparkSession, cases: list[tuple[int, int]] | DataFrame) -> DataFrame:
    """The model's figures for each (k, d)."""
    base = cases if isinstance(cases, DataFrame) else spark.createDataFrame(cases, "k int, d int")
    high = F.col("k") / F.pow(F.lit(2.0), F.col("d"))
    rows = base.select("k", "d", high.alias("eh"), (F.col("k") - high).alias("el"))
    rows = rows.withColumn("es", F.col("el") / (1 + F.col("eh")))
    return rows.select("k", "d", F.round("eh", 6).alias("eh"), F.round("el", 6).alias("el"), F.round("es", 6).alias("es"), F.round(F.col("es") + 1, 6).alias("expected_evals"), F.round(F.col("k") / F.col("es"), 6).alias("speedup"))


def bounds(sizes: DataFrame, settings: list[tuple[int, int, int]], changed: int = 100) -> DataFrame:
    """The closed forms for point sets of n points (column n) under each (k, depth, p), `changed` points being added or removed."""
    n, out = F.col("n"), None
    for k, depth, p in settings:
        bound, levels = update_bound(k, depth)
        numbers = {"k": k, "depth": depth, "p": p, "naive_add": naive_add(n, changed), "naive_remove": naive_remove(n, changed, k), "update_bound": bound, "update_levels": levels, "remove_bound": remove_bound(k, depth), "shipped": shipped(k, p)}
        rows = sizes.withColumns({name: (x if isinstance(x, Column) else F.lit(x)).cast("long") for name, x in numbers.items()})
        rows = rows.withColumns({"naive_build": F.expr("n * (n - 1) div 2"), "worst_chain": F.round(worst_climb(n, k)[0], 6), "medoid_pairs": F.round(medoid_cost(n, p)[0], 6)})
        out = rows if out is None else out.unionByName(rows)
    return out


def eager_empirical(graph: Graph, queries: DataFrame, nodes: float = 0.1) -> DataFrame:
    """One row: mean improving and other out-edges of hashed nodes with respect to the queries, and what the model makes of them."""
    some = graph.points.where(u("emp:", F.col("node_id")) < nodes).select(F.col("node_id").alias("src"), F.col("point").alias("p"))
    pairs = some.join(F.broadcast(queries.select("query_id", F.col("point").alias("q")))).where("src != query_id")
    pairs = pairs.select("query_id", "src", "q", graph.sim.expr(F.col("q"), F.col("p")).alias("here"))
    near = pairs.join(graph.edges.select("src", "dst"), "src").where("dst != query_id").join(graph.points.select(F.col("node_id").alias("dst"), F.col("point").alias("x")), "dst")
    each = near.groupBy("query_id", "src").agg(F.sum((graph.sim.expr(F.col("q"), F.col("x")) > F.col("here")).cast("long")).alias("high"), F.count("*").alias("k"))
    return each.agg(F.count("*").alias("pairs"), F.round(F.avg("high"), 6).alias("eh"), F.round(F.avg(F.col("k") - F.col("high")), 6).alias("el"))


def similarity_counts(costs: DataFrame) -> DataFrame:
    """One row with the sums of all evaluation counters of a run."""
    names = [c for c in costs.columns if c.endswith("sims")]
    return costs.agg(*(F.sum(c).alias(c) for c in names))


def ratio(own: float, naive: float) -> tuple[float, float]:
    """Share of the naive evaluations, and the speed-up."""
    return own / naive, naive / own if own else float("inf")


def timed(work: Callable[[], object]) -> tuple[object, float]:
    start = time.perf_counter()
    out = work()
    return out, time.perf_counter() - start
