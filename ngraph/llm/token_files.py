"""Token ids as Arrow files of equal-length sequences.

Documents are range-partitioned by id and sorted by id and text; every partition streams its ids into one Arrow IPC file whose
record batches hold fixed-size lists: `ids` (uint16 where the vocabulary allows, else uint32) and `mask` (bool,
false on the padding of a file's last sequence). A second small file a partition lists its documents with their
places. Any sequence is read by number without copying. Files appear under their final name only when whole, and
hold the same bytes after a retry, so a lost executor costs one partition's work.

Defined results: null text counts as empty (one end id); null ids sort first; repeated ids keep their rows, each
with its own place; an empty table gives no files with sequences and no rows.
"""

from __future__ import annotations

import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ngraph.llm.common import lean, materialise, scratch_dir, slices, written
from ngraph.llm.tokens import encode_with_end, encoder

SEQUENCE = 2048
BATCH_SEQUENCES = 512
MANIFEST = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("n_docs", T.LongType()), T.StructField("n_ids", T.LongType())])


def _filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


class SequenceWriter:
    """Gathers ids and writes whole record batches of `length`-id sequences."""

    def __init__(self, sink, dtype, length: int = SEQUENCE):
        self.length, self.dtype = length, np.dtype(dtype)
        kind = pa.from_numpy_dtype(self.dtype)
        self.schema = pa.schema([("ids", pa.list_(kind, length)), ("mask", pa.list_(pa.bool_(), length))])
        self.writer = pa.ipc.new_file(sink, self.schema)
        self.held: list[np.ndarray] = []
        self.n = 0

    def add(self, ids: np.ndarray) -> None:
        self.held.append(ids)
        self.n += len(ids)
        block = self.length * BATCH_SEQUENCES
        if self.n >= block:
            flat = np.concatenate(self.held)
            for at in range(0, len(flat) - block + 1, block):
                self._write(flat[at : at + block], block)
            rest = flat[len(flat) // block * block :]
            self.held, self.n = [rest], len(rest)

    def _write(self, ids: np.ndarray, real: int) -> None:
        mask = np.zeros(len(ids), bool)
        mask[:real] = True
        lists = [pa.FixedSizeListArray.from_arrays(pa.array(x), self.length) for x in (ids, mask)]
        self.writer.write_batch(pa.RecordBatch.from_arrays(lists, schema=self.schema))

    def close(self) -> None:
        if self.n:
            flat = np.concatenate(self.held)
            padded = np.zeros(-(-len(flat) // self.length) * self.length, self.dtype)
            padded[: len(flat)] = flat
            self._write(padded, len(flat))
        self.writer.close()


class SequenceFile:
    """Random access to a file's sequences; ids come as views of the file's own memory where it can be mapped."""

    def __init__(self, uri: str):
        filesystem, path = _filesystem(uri)
        source = pa.memory_map(path) if filesystem.type_name == "local" else filesystem.open_input_file(path)
        self.reader = pa.ipc.open_file(source)
        self.length = self.reader.schema.field("ids").type.list_size

    def batch(self, k: int) -> np.ndarray:
        """All ids of record batch k, flat."""
        lists = self.reader.get_batch(k).column("ids")
        return lists.values.to_numpy(zero_copy_only=True)[lists.offset * self.length :]

    def sequence(self, i: int) -> tuple[np.ndarray, pa.Array]:
        """Ids and mask of sequence i."""
        batch = self.reader.get_batch(i // BATCH_SEQUENCES)
        return batch.column("ids")[i % BATCH_SEQUENCES].values.to_numpy(zero_copy_only=True), batch.column("mask")[i % BATCH_SEQUENCES].values

    def ids(self, start: int, n: int) -> np.ndarray:
        """The n ids from place `start` of the file's stream."""
        block = self.length * BATCH_SEQUENCES
        parts = []
        while n > 0:
            got = self.batch(start // block)[start % block : start % block + n]
            parts.append(got)
            start, n = start + len(got), n - len(got)
        return parts[0] if len(parts) == 1 else np.concatenate(parts) if parts else np.zeros(0, np.uint32)


def write(documents: DataFrame, folder: str, tokenizer_path: str, end_id: int, *, key: str = "doc_id", text: str = "text", length: int = SEQUENCE) -> DataFrame:
    """Write the files into `folder` (a URI all executors reach); returns the manifest, one row a file."""
    rows = lean(documents).select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")).repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")

    def run(batches):
        from pyspark import TaskContext

        context = TaskContext.get()
        part, attempt = context.partitionId(), context.taskAttemptId()
        filesystem, base = _filesystem(folder)
        filesystem.create_dir(base, recursive=True)
        names = [f"{base}/part-{part:06d}.{kind}.arrow" for kind in ("ids", "docs")]
        index = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_ids", pa.int64())])
        n_docs = n_ids = 0
        with filesystem.open_output_stream(f"{names[0]}.{attempt}") as a, filesystem.open_output_stream(f"{names[1]}.{attempt}") as b:
            sequences, docs = SequenceWriter(a, encoder(tokenizer_path).dtype, length), pa.ipc.new_file(b, index)
            for piece in slices(batches, "text"):
                ids, bounds = encode_with_end(tokenizer_path, piece.column("text"), end_id)
                docs.write_batch(pa.RecordBatch.from_arrays([piece.column("doc_id"), pa.array(n_ids + bounds[:-1]), pa.array(np.diff(bounds))], schema=index))
                sequences.add(ids)
                n_docs, n_ids = n_docs + piece.num_rows, n_ids + len(ids)
            sequences.close()
            docs.close()
        for name in names:
            filesystem.move(f"{name}.{attempt}", name)
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([n_docs]), pa.array([n_ids])], ["part", "n_docs", "n_ids"])

    return materialise(rows.mapInArrow(run, MANIFEST), "token-manifest")


def read_documents(spark: SparkSession, folder: str, manifest: DataFrame) -> DataFrame:
    """Every document read back: doc_id, start in the whole stream, n_tokens, ids_crc32 (of 32-bit ids).

    The manifest has one row a file; its running sums are taken on the driver, the files are read by tasks."""
    base, files = 0, []
    for r in sorted(manifest.where("n_docs > 0").collect(), key=lambda r: r["part"]):
        files.append((r["part"], base))
        base += r["n_ids"]
    tasks = spark.createDataFrame(files, "part int, base long").repartition(max(1, len(files)))

    def run(batches):
        for batch in batches:
            for part, base in zip(batch.column("part").to_pylist(), batch.column("base").to_pylist(), strict=True):
                stream = SequenceFile(f"{folder}/part-{part:06d}.ids.arrow")
                filesystem, path = _filesystem(f"{folder}/part-{part:06d}.docs.arrow")
                with filesystem.open_input_file(path) as f:
                    reader = pa.ipc.open_file(f)
                    for k in range(reader.num_record_batches):
                        docs = reader.get_batch(k)
                        starts, sizes = docs.column("start").to_numpy(), docs.column("n_ids").to_numpy()
                        sums = [zlib.crc32(stream.ids(s, n).astype("<u4").tobytes()) for s, n in zip(starts.tolist(), sizes.tolist(), strict=True)]
                        yield pa.RecordBatch.from_arrays([docs.column("doc_id"), pa.array(starts + base), pa.array(sizes), pa.array(sums, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return tasks.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def round_trip(documents: DataFrame, tokenizer_path: str, end_id: int) -> DataFrame:
    spark = documents.sparkSession
    folder = written(f"{scratch_dir(spark)}/token-files-{uuid.uuid4().hex}")
    return read_documents(spark, folder, write(documents, folder, tokenizer_path, end_id))
