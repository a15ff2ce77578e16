"""Helpers shared by the corpus operators: reading inputs, writing intermediates, slicing Arrow batches."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ngraph.runtime import materialise, scratch_dir, written  # noqa: F401

#: Text bytes that one numpy pass works on; a longer single text is a pass of its own. Some 40 bytes of arrays each.
PASS_BYTES = 1_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Rows of an Arrow batch between executors and their Python workers: whole texts are large.
BATCH_ROWS = 1000


def lean(df: DataFrame) -> DataFrame:
    """df, with the session's Arrow batches kept small enough for whole texts (a setting that may change at run time)."""
    conf = df.sparkSession.conf
    if int(conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > BATCH_ROWS:
        conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    return df


def release_memory() -> None:
    """Give memory that freed arrays held back to the system: workers live on through many stages."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not every C library has it
        pass


def slices(batches: Iterable[pa.RecordBatch], column: str, limit: int = PASS_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches into runs of rows whose texts hold about `limit` bytes; no text is cut."""
    import numpy as np

    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = batch.column(column).fill_null("").cast(pa.large_string())
        off = np.frombuffer(sizes.buffers()[1], np.int64)[sizes.offset : sizes.offset + len(sizes) + 1]
        at = 0
        while at < batch.num_rows:
            to = int(np.searchsorted(off, off[at] + limit, "right")) - 1
            to = min(max(to, at + 1), batch.num_rows)
            yield batch.slice(at, to - at)
            at = to
    release_memory()


def map_slices(df: DataFrame, function: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema: str, column: str = "text") -> DataFrame:
    """mapInArrow with batches cut by text bytes; `function` may return None for no rows."""

    def run(batches):
        for piece in slices(batches, column):
            if (out := function(piece)) is not None:
                yield out

    return lean(df).mapInArrow(run, schema)


def parallelism(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def crc_mod(doc_id: str, mod: int):
    """crc32 of a key's decimal text, modulo: the split of labelled rows that the queries use."""
    return F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(mod))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names that df does not have yet (case aside), made from `names`."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def with_column(df: DataFrame, name: str, kind: str, function: Callable[[pa.RecordBatch], pa.Array], text: str = "text") -> DataFrame:
    """df with one more column, computed by `function` on slices of whole rows; other columns pass untouched."""
    from pyspark.sql import types as T

    schema = T.StructType([*df.schema.fields, T.StructField(name, T._parse_datatype_string(kind))])

    def run(piece: pa.RecordBatch) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([*piece.columns, function(piece)], [*piece.schema.names, name])

    return map_slices(df, run, schema, text)


def maybe_broadcast(df: DataFrame, rows: int, limit: int) -> DataFrame:
    """Broadcast hint only where the counted rows are within the documented limit; a shuffle join beyond it."""
    return F.broadcast(df) if rows <= limit else df
