"""Accuracy of a maintained graph against the exact one."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def correct_edges(edges: DataFrame, exact: DataFrame, mode: str = "strict") -> DataFrame:
    """One row with e_c: edges also in the exact graph, or, tie-aware, as similar as its k-th edge."""
    if mode == "strict":
        return edges.select("src", "dst").join(exact.select("src", "dst"), ["src", "dst"]).agg(F.count("*").alias("e_c"))
    worst = exact.groupBy("src").agg(F.min("sim").alias("worst"))
    return edges.select("src", "dst", "sim").join(worst, "src").where("sim >= worst").agg(F.count("*").alias("e_c"))


def expected_modified_add(n: int, na: int, k: int) -> float:
    """Edges that adding na nodes to n should change: the new nodes' own, and their share of the old nodes'."""
    return na * k + n * k * na / (na + n)


def expected_unmodified_add(n: int, na: int, k: int) -> float:
    return (n + na) * k - expected_modified_add(n, na, k)


def q_add(n: int, na: int, k: int, e_c: int) -> float:
    """Share of the expected changes that came out right; not clamped."""
    return (e_c - expected_unmodified_add(n, na, k)) / expected_modified_add(n, na, k)


def recall(n: int, na: int, k: int, e_c: int) -> float:
    return e_c / (k * (n + na))


def q_remove(n: int, nr: int, k: int, e_c: int) -> float:
    """The same share after removing nr of n nodes: k edges are lost for each."""
    changed = k * nr
    return (e_c - ((n - nr) * k - changed)) / changed


def report(counted: DataFrame, n: int, changed: int, k: int, dataset: str, op: str = "add") -> DataFrame:
    """(dataset, n, n_changed, k, e_c, e_m, e_u, q, recall) from a one-row e_c."""
    em = expected_modified_add(n, changed, k) if op == "add" else float(k * changed)
    total = (n + changed) * k if op == "add" else (n - changed) * k
    eu = total - em
    row = counted.select(F.lit(dataset).alias("dataset"), F.lit(n).cast("long").alias("n"), F.lit(changed).cast("long").alias("n_changed"), F.lit(k).cast("long").alias("k"), "e_c", F.lit(em).alias("e_m"), F.lit(eu).alias("e_u"))
    return row.withColumns({"q": F.round((F.col("e_c") - eu) / em, 6), "recall": F.round(F.col("e_c") / total, 6)})


def balance(parts: DataFrame, p: int | None = None) -> DataFrame:
    """One row: nodes, parts, the largest part, and its size over the mean of p parts."""
    sizes = parts.groupBy("part").count()
    count = F.lit(p) if p else F.count("*")
    return sizes.agg(F.sum("count").alias("n"), F.count("*").alias("parts"), F.max("count").alias("largest"), F.round(F.max("count") * count / F.sum("count"), 6).alias("balance"))


def edge_cut(edges: DataFrame, parts: DataFrame) -> DataFrame:
    """One row: edges, those between parts, and their share."""
    side = lambda name, as_: parts.select(F.col("node_id").alias(name), F.col("part").alias(as_))
    rows = edges.select("src", "dst").join(side("src", "a"), "src").join(side("dst", "b"), "dst")
    return rows.agg(F.count("*").alias("edges"), F.sum((F.col("a") != F.col("b")).cast("long")).alias("cut"), F.round(F.avg((F.col("a") != F.col("b")).cast("double")), 6).alias("share"))


def local_error(local: DataFrame, overall: DataFrame) -> DataFrame:
    """One row: nodes that the shard-local and the global assignment place differently."""
    rows = local.select("node_id", F.col("part").alias("a")).join(overall.select("node_id", F.col("part").alias("b")), "node_id")
    return rows.agg(F.count("*").alias("n"), F.sum((F.col("a") != F.col("b")).cast("long")).alias("misplaced"))
