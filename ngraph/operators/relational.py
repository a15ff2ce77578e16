"""Relational operators that users of the graph need around it: joins Spark lacks a name for, reshapes, set operations."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ngraph.sources.points import u


def in_degree(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node_id, in_degree), zero included."""
    counts = edges.groupBy(F.col("dst").alias("node_id")).agg(F.count("*").alias("n"))
    return nodes.select("node_id").join(counts, "node_id", "left").select("node_id", F.coalesce("n", F.lit(0)).alias("in_degree"))


def histogram(degrees: DataFrame) -> DataFrame:
    return degrees.groupBy("in_degree").agg(F.count("*").alias("nodes"))


def mutual(edges: DataFrame) -> DataFrame:
    """Edges whose reverse is an edge too."""
    return edges.select("src", "dst").intersect(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


def symmetrise(edges: DataFrame) -> DataFrame:
    """Every edge in both directions, once."""
    return edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()


def diff(old: DataFrame, new: DataFrame) -> DataFrame:
    """(change, src, dst): edges that one version has and the other lacks."""
    pairs = lambda e: e.select("src", "dst")
    added = pairs(new).subtract(pairs(old)).withColumn("change", F.lit("added"))
    return added.unionByName(pairs(old).subtract(pairs(new)).withColumn("change", F.lit("dropped"))).select("change", "src", "dst")


def asof(left: DataFrame, right: DataFrame, by: str, at: str, take: list[str]) -> DataFrame:
    """left with the columns `take` of the last right row of the same key at or before its time.

    One sorted window over the union instead of a range join; ties of time count as before."""
    a = left.select(*left.columns, *(F.lit(None).cast(right.schema[c].dataType).alias(f"r_{c}") for c in take), F.lit(1).alias("side"))
    b = right.select(*(F.col(c) if c in (by, at) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns), *(F.col(c).alias(f"r_{c}") for c in take), F.lit(0).alias("side"))
    order = Window.partitionBy(by).orderBy(at, "side").rowsBetween(Window.unboundedPreceding, 0)
    filled = a.unionByName(b).select("side", *left.columns, *(F.last(F.when(F.col("side") == 0, F.struct(f"r_{c}")), ignorenulls=True).over(order).alias(f"r_{c}") for c in take))
    return filled.where("side = 1").select(*left.columns, *(F.col(f"r_{c}")[f"r_{c}"].alias(f"r_{c}") for c in take))


def radius_graph(points: DataFrame, r: float) -> DataFrame:
    """(a, b, distance) of all pairs of 3-d points within r: grid cells joined with their neighbours, then measured."""
    cell = lambda k: F.floor(F.col("point")[k] / r).cast("long")
    base = points.select("node_id", "point", cell(0).alias("x"), cell(1).alias("y"), cell(2).alias("z"))
    shifts = F.array(*(F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), F.lit(k).alias("k")) for i in (-1, 0, 1) for j in (-1, 0, 1) for k in (-1, 0, 1)))
    near = base.select(F.col("node_id").alias("b"), F.col("point").alias("q"), F.col("x").alias("x0"), F.col("y").alias("y0"), F.col("z").alias("z0"), F.explode(shifts).alias("s"))
    near = near.select("b", "q", (F.col("x0") + F.col("s.i")).alias("x"), (F.col("y0") + F.col("s.j")).alias("y"), (F.col("z0") + F.col("s.k")).alias("z"))
    d = F.sqrt(sum(((F.col("point")[k] - F.col("q")[k]) * (F.col("point")[k] - F.col("q")[k]) for k in range(3)), F.lit(0.0)))
    return base.join(near, ["x", "y", "z"]).where("node_id < b").select(F.col("node_id").alias("a"), "b", d.alias("distance")).where(F.col("distance") <= r)


def interval_join(events: DataFrame, by: str, ident: str, at: str, seconds: int) -> DataFrame:
    """(by, first, second): pairs of one key's events at most `seconds` apart, found through time buckets."""
    base = events.select(by, ident, F.unix_micros(at).alias("us") if dict(events.dtypes)[at] == "timestamp" else F.unix_micros(F.col(at).cast("timestamp")).alias("us"))
    width = seconds * 1_000_000
    a = base.select(by, F.col(ident).alias("first"), F.col("us").alias("t1"), F.explode(F.array(F.floor(F.col("us") / width), F.floor(F.col("us") / width) + 1)).alias("bucket"))
    b = base.select(by, F.col(ident).alias("second"), F.col("us").alias("t2"), F.floor(F.col("us") / width).alias("bucket"))
    pairs = a.join(b, [by, "bucket"]).where((F.col("t2") >= F.col("t1")) & (F.col("t2") - F.col("t1") <= width) & ((F.col("t2") > F.col("t1")) | (F.col("first") < F.col("second"))))
    return pairs.where("first <> second").select(by, "first", "second")


def range_join(rows: DataFrame, value: Column, bands: DataFrame) -> DataFrame:
    """rows with the band (band, low, high) whose half-open range holds their value; bands are few, so they travel."""
    return rows.withColumn("range_value", value).join(F.broadcast(bands), (F.col("range_value") >= F.col("low")) & (F.col("range_value") < F.col("high"))).drop("range_value")


def salted_join(left: DataFrame, right: DataFrame, on: str, salts: int = 8, spread: str | None = None) -> DataFrame:
    """Inner join whose hot keys are dealt over `salts` tasks: left rows by hash, right rows repeated."""
    dealt = left.withColumn("join_salt", F.pmod(F.xxhash64(spread or F.struct(*left.columns)), F.lit(salts)).cast("int"))
    copies = right.withColumn("join_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return dealt.join(copies, [on, "join_salt"]).drop("join_salt")


def hash_sample(rows: DataFrame, key: str, fraction: float, salt: str = "smp:") -> DataFrame:
    """A sample that every engine draws alike."""
    return rows.where(u(salt, F.col(key)) < fraction)


def page(rows: DataFrame, order: list, offset: int, n: int) -> DataFrame:
    return rows.orderBy(*order).offset(offset).limit(n)
