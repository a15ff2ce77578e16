"""Packing token sequences into windows by multiway number differencing.

Documents are dealt by hash into groups of about GROUP_DOCS; each group is tokenized and packed by itself. Full
windows are cut off long documents first; what remains is cut into pieces of at most PIECE ids, and
Karmarkar-Karp differencing over k windows merges partial partitions, pairing the largest sums of one with the
smallest of the other. k begins at the least count that could hold everything and rises by one while the
fullest window exceeds the capacity. Windows come out near-equal, so little padding is left.

Defined results: null text counts as empty and has its end id alone; repeated rows are packed each by itself;
an empty table gives no rows; a text of any length is cut into full windows and a rest.
"""

from __future__ import annotations

import heapq
import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.llm.common import lean, slices
from ngraph.llm.tokens import encode_with_end

CAPACITY = 2048
PIECE = 512
GROUP_DOCS = 512
#: Windows that a group's number leaves room for.
WINDOWS_A_GROUP = 1 << 24
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def differencing(sizes: list[int], k: int) -> list[list[int]]:
    """Deal item numbers into k bins by multiway differencing of their sizes.

    A partial partition is its non-empty bins, largest first; the rest of its k bins are empty."""
    if k <= 1 or len(sizes) <= 1:
        return [list(range(len(sizes)))]
    heap = [(-s, i, [(s, [i])]) for i, s in enumerate(sizes)]
    heapq.heapify(heap)
    tie = len(sizes)
    while len(heap) > 1:
        _, _, a = heapq.heappop(heap)
        _, _, b = heapq.heappop(heap)
        clash = len(a) + len(b) - k
        if clash <= 0:
            merged = a + b
        else:  # the smallest of a take the smallest of b, in opposite order
            free = len(a) - clash
            merged = a[:free] + [(x[0] + y[0], x[1] + y[1]) for x, y in zip(a[free:], reversed(b[len(b) - clash :]), strict=True)] + b[: len(b) - clash]
        merged.sort(key=lambda x: -x[0])
        tie += 1
        low = merged[-1][0] if len(merged) == k else 0
        heapq.heappush(heap, (low - merged[0][0], tie, merged))
    return [items for _, items in heap[0][2]]


def pack_sizes(sizes: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    """Bins of item numbers, each within the capacity; no item may be larger than it."""
    if not sizes:
        return []
    k = math.ceil(sum(sizes) / capacity)
    while True:
        bins = differencing(sizes, k)
        if max(sum(sizes[i] for i in b) for b in bins) <= capacity:
            return bins
        k += 1


def pack_group(lengths: np.ndarray, capacity: int = CAPACITY, piece: int = PIECE) -> list[list[tuple[int, int, int]]]:
    """Windows of (document number, start, length) that hold every id of documents of these lengths once."""
    windows, rest = [], []
    for d, n in enumerate(lengths.tolist()):
        full = n // capacity * capacity
        windows += [[(d, s, capacity)] for s in range(0, full, capacity)]
        left = n - full
        parts = -(-left // piece)
        at = full
        for p in range(parts):
            size = left // parts + (p < left % parts)
            rest.append((d, at, size))
            at += size
    windows += [[rest[i] for i in sorted(b)] for b in pack_sizes([x[2] for x in rest], capacity)]
    return windows


def packed(documents: DataFrame, tokenizer_path: str, end_id: int, *, key: str = "doc_id", text: str = "text", capacity: int = CAPACITY, group_docs: int = GROUP_DOCS) -> DataFrame:
    """One row per piece; see SCHEMA. `offset` is the piece's place in its sequence."""
    groups = max(1, math.ceil(documents.count() / group_docs))
    rows = lean(documents).select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    # equal rows are dealt out too: by their file's rows, in the order that its reader gives them
    rows = rows.withColumn("pack_group", F.pmod(F.xxhash64("doc_id", "text", F.monotonically_increasing_id()), F.lit(groups)))

    def run(group: pa.Table) -> pa.Table:
        number = group.column("pack_group")[0].as_py()
        ids, bounds = [], [np.zeros(1, np.int64)]
        for part in slices(group.select(["text"]).to_batches(), "text"):
            got, b = encode_with_end(tokenizer_path, part.column("text"), end_id)
            ids.append(got)
            bounds.append(b[1:] + bounds[-1][-1])
        flat, bounds = np.concatenate(ids).astype("<u4"), np.concatenate(bounds)
        docs, lengths = group.column("doc_id").to_pylist(), np.diff(bounds)
        out: list[tuple] = []
        for w, window in enumerate(pack_group(lengths, capacity)):
            offset = 0
            for d, s, n in window:
                at = bounds[d] + s
                out.append((docs[d], s, n, zlib.crc32(flat[at : at + n].tobytes()), int(lengths[d]), number * WINDOWS_A_GROUP + w, offset))
                offset += n
        columns = [pa.array(c, pa.int64()) for c in zip(*out, strict=True)]
        return pa.Table.from_arrays(columns, ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

    return rows.groupBy("pack_group").applyInArrow(run, SCHEMA)
