"""Session helpers: where intermediates go, and how they are written."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder for intermediates: spark.checkpoint.dir. Only a local master gets a temporary one where that is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        base = f"file://{tempfile.mkdtemp(prefix='scratch-')}"
        try:
            spark.conf.set("spark.checkpoint.dir", base)
        except Exception as fixed:  # a session may refuse to change it; the folder itself still serves
            if "CANNOT_MODIFY" not in str(fixed):
                raise
    return base.rstrip("/")


_written: list[str] = []


def written(path: str) -> str:
    """Note a folder of intermediates for release()."""
    _written.append(path)
    return path


def release(spark: SparkSession) -> int:
    """Delete the intermediates that this driver has written so far; call it when no result that reads them is needed."""
    jvm, n = spark.sparkContext._jvm, 0
    while _written:
        path = jvm.org.apache.hadoop.fs.Path(_written.pop())
        n += bool(path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True))
    return n


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write df once as Parquet in the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = written(f"{scratch_dir(spark)}/{tag}-{uuid.uuid4().hex}")
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def dealt(df: DataFrame, *keys: str, times: int = 1) -> DataFrame:
    """df hashed on keys over `times` the session's shuffle partitions: for groups whose work is not told by their bytes,
    which adaptive execution would put together into few tasks."""
    return df.repartition(times * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *keys)
