"""Substring dedup by level-wise doubling of repeated word windows.

A word goes when it lies in a window of WINDOW words whose sequence also starts in a document with a smaller
id. `levels` begins with windows of half that length, and only at anchors: in every run of half-windows that fits in a
window, the ones with the least hash. Equal windows have equal anchors, so nothing is missed, and about one half-window
in thirteen is sent. Half-windows that occur in one document alone end there; those that repeat are extended to twice
their length: only windows around a repeated anchor are sent, and each learns whether a smaller id has it too. The
query needs no longer windows, so its loop ends at WINDOW; `repeated` runs the same loop until no window survives.

A level ships one row per slice of texts and hash bucket, packed as numpy arrays; a bucket's task needs one
sort. Positions come back per document and join the texts of the documents concerned alone. The first level's
64-bit hashes only choose candidates; from the second on a window is known by two independent hashes, 128 bits.

Defined results: null text has no words and keeps the empty string; a null id counts as the smallest; rows that
share an id are each judged against smaller ids only, by their own text; an empty table gives no rows; texts of
any length are taken whole.
"""

from __future__ import annotations

import hashlib
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.llm.common import lean, materialise, maybe_broadcast, parallelism, slices
from ngraph.llm.textkernel import Texts, Words, mix

WINDOW = 50
#: Rows (two longs) up to which the keys of the documents concerned are broadcast.
BROADCAST_KEYS = 2_000_000
_NO_ID = -(2**63)
_TOP = np.uint64(2**64 - 1)
PACKED = "bucket int, keys binary, prints binary, hashes binary, seconds binary, docs binary, places binary"
FOUND = "target int, keys binary, prints binary, counts binary, places binary"
GATHERED = "doc_key long, print long, places binary"


def keyed(documents: DataFrame, key: str, text: str) -> DataFrame:
    return lean(documents).select(F.coalesce(F.col(key).cast("long"), F.lit(_NO_ID)).alias("doc_key"), F.xxhash64(F.col(text)).alias("print"), F.col(text).alias("text"))


def _sliding(values: np.ndarray, width: int, function) -> np.ndarray:
    """function (minimum or maximum) of values[i : i + width] for every i, by doubling."""
    out, have = values, 1
    while have < width:
        step = min(have, width - have)
        out = function(out[: len(out) - step], out[step:])
        have += step
    return out


def anchors(words: Words, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """First word and hash of the half-windows that are least in some window of `window` words."""
    half = (window + 1) // 2
    n = len(words.start)
    none = np.zeros(0, np.int64), np.zeros(0, np.uint64)
    if n < window:
        return none
    at, hashes = words.windows(half)
    dense = np.full(n - half + 1, _TOP)
    dense[at] = hashes
    span = window - half + 1
    least = _sliding(dense, span, np.minimum)  # of the half-windows in the window that begins here
    first = np.arange(len(least))
    least[words.doc[first + window - 1] != words.doc[first]] = 0  # no window begins here
    padded = np.concatenate([np.zeros(span - 1, np.uint64), least, np.zeros(span - 1, np.uint64)])
    most = _sliding(padded, span, np.maximum)[: len(dense)]  # over the windows that hold this half-window
    chosen = np.flatnonzero((most == dense) & (dense != _TOP))
    return chosen, dense[chosen]


def pack(piece: pa.RecordBatch, words: Words, at: np.ndarray, hashes: np.ndarray, seconds: np.ndarray | None, buckets: int) -> pa.RecordBatch | None:
    """One row a bucket with the hashes (and second ones), documents and places (within the document) of windows."""
    if not len(at):
        return None
    rank = (mix(hashes) % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(rank, kind="stable")
    bounds = np.searchsorted(rank[order], np.arange(buckets + 1))
    doc = words.doc[at][order].astype(np.uint32)
    place = (at - words.first[words.doc[at]])[order].astype(np.uint32)
    hashes = hashes[order]
    seconds = None if seconds is None else seconds[order]
    keys, prints = (piece.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("doc_key", "print"))
    rows = []
    for b in range(buckets):
        i, j = int(bounds[b]), int(bounds[b + 1])
        if j > i:
            used, local = np.unique(doc[i:j], return_inverse=True)
            rows.append((b, keys[used].tobytes(), prints[used].tobytes(), hashes[i:j].tobytes(), b"" if seconds is None else seconds[i:j].tobytes(), local.astype(np.uint32).tobytes(), place[i:j].tobytes()))
    kinds = [pa.int32(), *[pa.binary()] * 6]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["bucket", "keys", "prints", "hashes", "seconds", "docs", "places"])


class _Bucket:
    """The windows of one bucket from all slices."""

    def __init__(self, table: pa.Table):
        get = lambda name, kind: [np.frombuffer(x, kind) for x in table.column(name).to_pylist()]
        keys = get("keys", np.int64)
        base = np.concatenate([[0], np.cumsum([len(k) for k in keys])])
        docs = get("docs", np.uint32)
        self.keys, self.prints = np.concatenate(keys), np.concatenate(get("prints", np.int64))
        self.doc = np.concatenate([d + b for d, b in zip(docs, base[:-1], strict=True)]).astype(np.int64)
        self.place = np.concatenate(get("places", np.uint32))
        hashes, seconds = np.concatenate(get("hashes", np.uint64)), np.concatenate(get("seconds", np.uint64))
        self.order = np.lexsort((seconds, hashes)) if len(seconds) else np.argsort(hashes, kind="stable")
        new = np.ones(len(hashes), bool)
        new[1:] = hashes[self.order[1:]] != hashes[self.order[:-1]]
        if len(seconds):
            new[1:] |= seconds[self.order[1:]] != seconds[self.order[:-1]]
        self.first = np.flatnonzero(new)
        self.size = np.diff(np.append(self.first, len(hashes)))
        self.key = self.keys[self.doc]

    def extent(self) -> tuple[np.ndarray, np.ndarray]:
        """Smallest and largest document key with each window's hash, for each window."""
        ranked = self.key[self.order]
        low, high = (np.empty(len(ranked), np.int64) for _ in range(2))
        low[self.order] = np.repeat(np.minimum.reduceat(ranked, self.first), self.size)
        high[self.order] = np.repeat(np.maximum.reduceat(ranked, self.first), self.size)
        return low, high

    def found(self, chosen: np.ndarray, targets: int) -> pa.Table:
        """The chosen windows' places by document, packed by hash of the document: at most `targets` rows."""
        doc, place = self.doc[chosen], self.place[chosen]
        rank = (mix(self.keys.view(np.uint64) ^ mix(self.prints.view(np.uint64))) % np.uint64(targets)).astype(np.int64)[doc]
        order = np.lexsort((place, doc, rank))
        doc, place, rank = doc[order], place[order], rank[order]
        rows = []
        bounds = np.searchsorted(rank, np.arange(targets + 1)).tolist()
        for t, (i, j) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)):
            if j > i:
                part = doc[i:j]
                first = np.flatnonzero(np.append(True, part[1:] != part[:-1]))
                counts = np.diff(np.append(first, j - i)).astype(np.uint32)
                rows.append((t, self.keys[part[first]].tobytes(), self.prints[part[first]].tobytes(), counts.tobytes(), place[i:j].tobytes()))
        columns = list(zip(*rows, strict=True)) or [()] * 5
        kinds = [pa.int32(), *[pa.binary()] * 4]
        return pa.Table.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["target", "keys", "prints", "counts", "places"])


def shared_windows(table: pa.Table, targets: int) -> pa.Table:
    bucket = _Bucket(table)
    low, high = bucket.extent()
    return bucket.found(np.flatnonzero(low < high), targets)


def later_windows(table: pa.Table, targets: int) -> pa.Table:
    bucket = _Bucket(table)
    return bucket.found(np.flatnonzero(bucket.extent()[0] < bucket.key), targets)


def _by_document(table: pa.Table) -> pa.Table:
    """One row a document with all its places, from the packed rows of one target."""
    get = lambda name, kind: np.concatenate([np.frombuffer(x, kind) for x in table.column(name).to_pylist()])
    keys, prints, counts = get("keys", np.int64), get("prints", np.int64), get("counts", np.uint32)
    owner = np.repeat(np.arange(len(keys)), counts)
    order = np.lexsort((prints, keys))
    new = np.append(True, (keys[order][1:] != keys[order][:-1]) | (prints[order][1:] != prints[order][:-1]))
    number = np.empty(len(keys), np.int64)
    number[order] = np.cumsum(new) - 1
    chosen = order[new]
    doc, place = number[owner], get("places", np.uint32)
    by_doc = np.lexsort((place, doc))
    raw = place[by_doc].tobytes()
    ends = np.cumsum(np.bincount(doc, minlength=len(chosen))) * 4
    bodies = [raw[i:j] for i, j in zip(np.append(0, ends[:-1]).tolist(), ends.tolist(), strict=True)]
    return pa.Table.from_arrays([pa.array(keys[chosen]), pa.array(prints[chosen]), pa.array(bodies, pa.binary())], ["doc_key", "print", "places"])


def gathered(found: DataFrame, tag: str) -> DataFrame:
    return materialise(found.groupBy("target").applyInArrow(lambda t: _by_document(t), GATHERED), tag)


def _places(words: Words, piece: pa.RecordBatch) -> np.ndarray:
    """Word numbers, within the slice, of the places that came with each document."""
    out = [np.zeros(0, np.int64)]
    for d, raw in enumerate(piece.column("places").to_pylist()):
        if raw:
            out.append(np.frombuffer(raw, np.uint32).astype(np.int64) + words.first[d])
    return np.unique(np.concatenate(out))


def around(words: Words, anchor: np.ndarray, window: int, half: int) -> np.ndarray:
    """First words of the windows that hold a half-window starting at one of `anchor`."""
    edge = np.zeros(len(words.start) + window + 1, np.int32)
    np.add.at(edge, np.maximum(anchor - (window - half), 0), 1)
    np.add.at(edge, anchor + 1, -1)
    return np.cumsum(edge[: len(words.start)]) > 0


def _of_table(function):
    """`function` as one of a table alone, for applyInArrow."""
    return lambda table: function(table)


def levels(rows: DataFrame, first: int, until: int | None = None):
    """The doubling loop: yields (length, (doc_key, print, places)) for each length, until no window survives.

    With `until`, level one looks at anchors of half that length only, and the last level, at `until`, keeps just the
    windows that also start in a document with a smaller key. Without it, lengths are first, 2 * first, ... and each
    level keeps what occurs in two documents or more."""
    buckets = parallelism(rows.sparkSession)
    sparse = until is not None
    length, half, before = first, 0, None

    while True:

        def level(batches, length=length, half=half, begins=before is None):
            for piece in slices(batches, "text"):
                words = Words(Texts(piece.column("text")))
                if begins and sparse:
                    out = pack(piece, words, *anchors(words, until), None, buckets)
                else:
                    at, hashes = words.windows(length)
                    seconds = words.windows(length, second=True)[1]
                    if not begins:
                        if sparse:
                            good = around(words, _places(words, piece), length, half)[at]
                        else:
                            alive = np.zeros(len(words.start) + 1, bool)
                            alive[_places(words, piece)] = True
                            good = alive[at] & alive[at + length - half]
                        at, hashes, seconds = at[good], hashes[good], seconds[good]
                    out = pack(piece, words, at, hashes, seconds, buckets)
                if out is not None:
                    yield out

        if before is None:
            source = rows
        else:
            keys = maybe_broadcast(before.select("doc_key", "print"), before.count(), BROADCAST_KEYS)
            source = rows.join(keys, ["doc_key", "print"], "left_semi").join(before, ["doc_key", "print"])
        chosen = partial(later_windows if length == until else shared_windows, targets=buckets)
        before = gathered(source.mapInArrow(level, PACKED).groupBy("bucket").applyInArrow(_of_table(chosen), FOUND), "repeated-windows")
        yield length, before
        if length == until or not before.take(1):
            return
        half, length = length, min(2 * length, until) if sparse else 2 * length


def removed_windows(rows: DataFrame, window: int = WINDOW) -> DataFrame:
    """(doc_key, print, places): starts of the windows that also start in a document with a smaller key."""
    for _, found in levels(rows, (window + 1) // 2, until=window):
        last = found
    return last


def kept_text(words: Words, keep: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of the kept words of every text joined by one space, and the bounds of each text among them."""
    texts = words.texts
    edge = np.zeros(len(texts.data) + 1, np.int8)
    edge[words.start[keep]] += 1
    edge[words.end[keep]] -= 1
    mask = np.cumsum(edge[:-1], dtype=np.int8) > 0
    which = np.flatnonzero(keep)
    inner = which[:-1][words.doc[which[1:]] == words.doc[which[:-1]]] if len(which) else which
    joint = words.end[inner]
    mask[joint] = True
    data = texts.data.copy()
    data[joint] = 32
    sums = np.concatenate([[0], np.cumsum(mask)])
    return data[mask], sums[texts.off]


OUT = "doc_key long, n_words long, n_removed long, kept_text string, kept_sha256 string"


def deduplicated(documents: DataFrame, *, key: str = "doc_id", text: str = "text", window: int = WINDOW, with_text: bool = True) -> DataFrame:
    """One row per row of documents: doc_key, n_words, n_removed, kept_text (null unless asked for), kept_sha256."""
    rows = keyed(documents, key, text)
    later = removed_windows(rows, window)
    keys = maybe_broadcast(later.select("doc_key", "print"), later.count(), BROADCAST_KEYS)

    def finish(batches):
        for piece in slices(batches, "text"):
            words = Words(Texts(piece.column("text")))
            keep = np.ones(len(words.start), bool)
            if "places" in piece.schema.names:
                keep &= ~words.covered(_places(words, piece), window)
            data, bounds = kept_text(words, keep)
            raw = data.tobytes()
            bodies = [raw[a:b] for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]
            shas = pa.array([hashlib.sha256(b).hexdigest() for b in bodies])
            texts = pa.array([b.decode() for b in bodies]) if with_text else pa.nulls(len(bodies), pa.string())
            yield pa.RecordBatch.from_arrays([piece.column("doc_key"), pa.array(words.count.astype(np.int64)), pa.array(words.count - words.per_text(keep)), texts, shas], ["doc_key", "n_words", "n_removed", "kept_text", "kept_sha256"])

    cut = rows.join(keys, ["doc_key", "print"], "left_semi").join(later, ["doc_key", "print"]).select("doc_key", "text", "places")
    whole = rows.join(keys, ["doc_key", "print"], "left_anti").select("doc_key", "text")
    out = cut.mapInArrow(finish, OUT).unionByName(whole.mapInArrow(finish, OUT))
    return out.withColumn("doc_key", F.when(F.col("doc_key") != _NO_ID, F.col("doc_key")))


def repeated(documents: DataFrame, *, key: str = "doc_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """(length, doc_key, start): windows that occur in two documents or more, at lengths window, 2 * window, ...

    Each level looks only at windows whose two halves survived the level before, until none does."""
    rows = keyed(documents, key, text)
    found = [before.withColumn("length", F.lit(length)) for length, before in levels(rows, window)][:-1]  # the last one is empty

    def unpack(batches):
        for batch in batches:
            for k, n, raw in zip(*(batch.column(c).to_pylist() for c in ("doc_key", "length", "places")), strict=True):
                at = np.frombuffer(raw, np.uint32).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), n, np.int32)), pa.array(np.full(len(at), k)), pa.array(at)], ["length", "doc_key", "start"])

    kind = "length int, doc_key long, start long"
    if not found:
        return documents.sparkSession.createDataFrame([], kind)
    whole = found[0]
    for more in found[1:]:
        whole = whole.unionByName(more)
    return whole.mapInArrow(unpack, kind)
