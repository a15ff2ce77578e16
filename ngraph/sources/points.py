"""The point sets of the experiments, as queries over the given tables: (node_id, point).

All pseudo-random values come from md5 of a key, so that any engine gets the same bits."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ngraph.runtime import dealt

TWO32 = 4294967296.0


def word32(digest: Column, at: int = 1) -> Column:
    """Eight hex digits of an md5 digest as a number."""
    return F.conv(F.substring(digest, at, 8), 16, 10).cast("double")


def u(*parts) -> Column:
    """Uniform value in [0, 1) of a key made of text and columns."""
    return word32(F.md5(F.concat(*(F.lit(p) if isinstance(p, str) else p.cast("string") for p in parts)).cast("binary"))) / TWO32


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def mixture(ids: DataFrame, column: str, axes: int, components: int) -> DataFrame:
    """Gaussian-mixture points keyed on ids: unit noise is a sum of twelve uniforms, halved.

    Ids are dealt out first: a table of short rows may be one split, and its digests one task."""
    key = F.col(column)
    component = F.floor(u("m:", key) * components).cast("long")
    spots = []
    for a in range(axes):
        centre = 10.0 * u("c:", F.col("component"), f":{a}")
        digests = [F.md5(F.concat(F.lit("g:"), key.cast("string"), F.lit(f":{a}:{t}")).cast("binary")) for t in range(3)]
        total = sum((word32(d, 1 + 8 * w) for d in digests for w in range(4)), F.lit(0.0))
        spots.append(centre + 0.5 * (total / TWO32 - 6.0))
    return dealt(ids.select(column), column).select(column, component.alias("component")).select(key.cast("long").alias("node_id"), F.array(*spots).alias("point"))


def gm3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixture(table(spark, sf_dir, "part"), "p_partkey", 3, 8)


def gm20(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixture(table(spark, sf_dir, "customer"), "c_custkey", 20, 8)


def ord3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixture(table(spark, sf_dir, "orders"), "o_orderkey", 3, 64)


def li3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items as (quantity, price in thousands, discount in percent), one point per order line."""
    rows = table(spark, sf_dir, "lineitem")
    first = F.min(F.struct("l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount")).alias("x")
    one = rows.groupBy("l_orderkey", "l_linenumber").agg(first)
    point = F.array(F.col("x.l_quantity"), F.col("x.l_extendedprice") / 1000.0, F.col("x.l_discount") * 100.0)
    return one.select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).cast("long").alias("node_id"), point.alias("point"))


def part3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts as (size, price in tens, length of the name)."""
    point = F.array(F.col("p_size").cast("double"), F.col("p_retailprice") / 10.0, F.length("p_name").cast("double"))
    return table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("node_id"), point.alias("point"))


def sup3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers as (balance in thousands, nation, length of the name)."""
    point = F.array(F.col("s_acctbal") / 1000.0, F.col("s_nationkey").cast("double"), F.length("s_name").cast("double"))
    return table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("node_id"), point.alias("point"))


def label(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts by their label: name, brand and type in a row, a short text each."""
    return table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("node_id"), F.concat_ws(" ", "p_name", "p_brand", "p_type").alias("point"))


def emb64(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("node_id"), F.transform("embedding", lambda x: x.cast("double")).alias("point"))


def emb20(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first twenty coordinates, scaled to unit length again."""
    short = emb64(spark, sf_dir).select("node_id", F.slice("point", 1, 20).alias("p"))
    norm = F.sqrt(F.aggregate("p", F.lit(0.0), lambda s, x: s + x * x))
    return short.select("node_id", F.transform("p", lambda x: x / norm).alias("point"))


def first_line(text: Column, n: int = 60) -> Column:
    return F.substring(F.split_part(text, F.lit("\n"), F.lit(1)), 1, n)


def doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("node_id"), first_line(F.col("text")).alias("point"))


def title(html: Column) -> Column:
    return F.regexp_extract(html, "<title>(.*?)</title>", 1)


def page(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select(F.col("page_id").cast("long").alias("node_id"), title(F.col("html")).alias("point"))


def tok(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = F.array_sort(F.array_distinct(F.filter(F.split(F.lower("text"), " "), lambda w: w != "")))
    return table(spark, sf_dir, "benchmark").select(F.col("item_id").cast("long").alias("node_id"), words.alias("point"))


def ev3(spark: SparkSession, sf_dir: str) -> DataFrame:
    ts = F.col("ts")
    point = F.array(F.col("value") / 50.0, (F.hour(ts) + F.minute(ts) / 60.0) / 24.0, F.get_json_object("props", "$.k").cast("double") / 100.0)
    return table(spark, sf_dir, "events").select(F.col("event_id").cast("long").alias("node_id"), point.alias("point"), "ts")


POINT_SETS: dict[str, Callable[..., DataFrame]] = {"gm3": gm3, "gm20": gm20, "ord3": ord3, "li3": li3, "part3": part3, "sup3": sup3, "label": label, "emb64": emb64, "emb20": emb20, "doc": doc, "page": page, "tok": tok, "ev3": ev3}


def added(points: DataFrame) -> DataFrame:
    """The fifth of the points that the experiments add."""
    return points.where(u("split:", F.col("node_id")) >= 0.8)


def base(points: DataFrame) -> DataFrame:
    return points.where(u("split:", F.col("node_id")) < 0.8)


def removed(points: DataFrame, share: float = 0.02) -> DataFrame:
    return points.where(u("rm:", F.col("node_id")) < share).select("node_id")


def quarantined(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Usable points, and the rows without an id or a point."""
    bad = F.col("node_id").isNull() | F.col("point").isNull()
    return points.where(~bad), points.where(bad)
