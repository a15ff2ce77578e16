"""Tokenizing whole texts with a public tokenizer file: each distinct stretch between cuts is encoded once a worker.

Stretches are looked up by hash and then compared byte by byte, so ids never depend on hashes being different.
A cut lies before an ASCII space or line break that follows a character which is surely not white space. Both
given tokenizers break there whatever surrounds it, so the ids of a text are those of its stretches in a row.
"""

from __future__ import annotations

import os
from functools import lru_cache

import numpy as np
import pyarrow as pa

from ngraph.llm.textkernel import Texts, byte_hash, flat_places, same_bytes

#: Distinct stretches that a worker keeps; beyond it, it starts anew. About 40 bytes each.
CACHE_ENTRIES = 2_500_000
#: Ids, or bytes of stretches, kept at most before the worker starts anew.
CACHE_BYTES = 1 << 26
#: Strings given to the tokenizer at once: its results are large objects.
ENCODE_STRINGS = 4096

_BREAK = np.zeros(256, bool)
_BREAK[[10, 32]] = True
_PLAIN = np.zeros(256, bool)
_PLAIN[33:127] = True
_LEAD2 = np.zeros(256, bool)
_LEAD2[0xC3:0xE0] = True
_LEAD3 = np.zeros(256, bool)
_LEAD3[0xE4:0xF0] = True
_TAIL = np.zeros(256, bool)
_TAIL[0x80:0xC0] = True


def public_path(name: str) -> str:
    """Where a file of the installed public tokenizers lies."""
    from ngraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


def stretches(texts: Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the stretches, and how many each text has."""
    data, off = texts.data, texts.off
    cut = np.zeros(len(data) + 1, bool)
    if len(data) > 3:
        safe = _PLAIN[data]
        tail = _TAIL[data]
        safe[1:] |= tail[1:] & _LEAD2[data[:-1]]
        safe[2:] |= tail[2:] & tail[1:-1] & _LEAD3[data[:-2]]
        cut[1:-1] = _BREAK[data[1:]] & safe[:-1]
    full = np.diff(off) > 0
    cut[off[:-1][full]] = True
    cut[len(data)] = False
    start = np.flatnonzero(cut)
    end = np.append(start[1:], len(data)) if len(start) else start
    return start, end, np.diff(np.searchsorted(start, off))


class Encoder:
    """Ids of whole texts, with a memory of stretches seen before in this worker."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.dtype = np.uint16 if self.tokenizer.get_vocab_size() <= 1 << 16 else np.uint32
        self.forget()

    def forget(self) -> None:
        self.runs: list[tuple[np.ndarray, ...]] = []  # sorted hashes; places and lengths of their ids and of their bytes
        self.ids, self.raw = np.zeros(1 << 16, self.dtype), np.zeros(1 << 18, np.uint8)
        self.used = self.raw_used = 0

    def _find(self, keys: np.ndarray) -> tuple[np.ndarray, ...]:
        found = tuple(np.zeros(len(keys), np.int64) for _ in range(4))
        known = np.zeros(len(keys), bool)
        for run, *columns in self.runs:
            at = np.minimum(np.searchsorted(run, keys), len(run) - 1)
            hit = run[at] == keys
            for into, column in zip(found, columns, strict=True):
                into[hit] = column[at[hit]]
            known |= hit
        return *found, known

    def _keep(self, keys: np.ndarray, *columns: np.ndarray) -> None:
        run = (keys, *(c.astype(np.uint32) for c in columns))
        while self.runs and len(self.runs[-1][0]) < 3 * len(run[0]):
            old = self.runs.pop()
            merged = [np.concatenate(x) for x in zip(old, run, strict=True)]
            order = np.argsort(merged[0], kind="stable")
            run = tuple(x[order] for x in merged)
        self.runs.append(run)

    def _encoded(self, texts: Texts, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places and lengths, in `ids`, of the ids of stretches given to the tokenizer."""
        raw, begin, stop = texts.data.tobytes(), start.tolist(), end.tolist()
        sizes, parts = np.empty(len(start), np.int64), []
        for at in range(0, len(start), ENCODE_STRINGS):
            strings = [raw[a:b].decode() for a, b in zip(begin[at : at + ENCODE_STRINGS], stop[at : at + ENCODE_STRINGS], strict=True)]
            got = [e.ids for e in self.tokenizer.encode_batch(strings, add_special_tokens=False)]
            sizes[at : at + len(got)] = lengths = np.fromiter(map(len, got), np.int64, len(got))
            parts.append(np.fromiter((i for ids in got for i in ids), self.dtype, int(lengths.sum())))
        flat = np.concatenate(parts)
        while self.used + len(flat) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros(len(self.ids), self.dtype)])
        self.ids[self.used : self.used + len(flat)] = flat
        where = self.used + np.cumsum(sizes) - sizes
        self.used += len(flat)
        return where, sizes

    def _remember(self, texts: Texts, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Where the stretches' bytes are kept."""
        places, ends = flat_places(start, end - start)
        while self.raw_used + len(places) > len(self.raw):
            self.raw = np.concatenate([self.raw, np.zeros(len(self.raw), np.uint8)])
        self.raw[self.raw_used : self.raw_used + len(places)] = texts.data[places]
        where = self.raw_used + ends - (end - start)
        self.raw_used += len(places)
        return where

    def encode(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts in a row, and the bounds of each text among them."""
        texts = Texts(column)
        start, end, count = stretches(texts)
        if not len(start):
            return np.zeros(0, self.dtype), np.zeros(texts.n + 1, np.int64)
        if sum(len(r[0]) for r in self.runs) > CACHE_ENTRIES or max(self.used, self.raw_used) > CACHE_BYTES:
            self.forget()
        size = end - start
        hashes = byte_hash(texts, start, end)
        order = np.argsort(hashes)
        ranked = hashes[order]
        new = np.append(True, ranked[1:] != ranked[:-1])
        keys, sample = ranked[new], order[new]
        inverse = np.empty(len(order), np.int64)
        inverse[order] = np.cumsum(new) - 1
        place, length, raw_place, raw_length, known = self._find(keys)
        equal = known & (raw_length == size[sample])  # a stretch of the same hash was seen; is it the same stretch?
        some = np.flatnonzero(equal)
        equal[some] = same_bytes(texts.data, start[sample[some]], self.raw, raw_place[some], size[sample[some]])
        missing = np.flatnonzero(~equal)
        if len(missing):
            a, b = start[sample[missing]], end[sample[missing]]
            place[missing], length[missing] = self._encoded(texts, a, b)
            fresh = missing[~known[missing]]
            if len(fresh):
                a, b = start[sample[fresh]], end[sample[fresh]]
                self._keep(keys[fresh], place[fresh], length[fresh], self._remember(texts, a, b), b - a)
        model = sample[inverse]
        alike = size == size[model]
        some = np.flatnonzero(alike)
        alike[some] = same_bytes(texts.data, start[some], texts.data, start[model[some]], size[some])
        place, length = place[inverse], length[inverse]
        if not alike.all():  # other stretches under one hash
            odd = np.flatnonzero(~alike)
            place[odd], length[odd] = self._encoded(texts, start[odd], end[odd])
        source, ends = flat_places(place, length)
        bounds = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(count)])]
        return self.ids[source], bounds


@lru_cache(4)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def encode_with_end(path: str, column: pa.Array, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """As Encoder.encode, with one more id after each text's own."""
    ids, bounds = encoder(path).encode(column)
    n = len(bounds) - 1
    out = np.full(len(ids) + n, end_id, ids.dtype)
    keep = np.ones(len(out), bool)
    keep[bounds[1:] + np.arange(n)] = False
    out[keep] = ids
    return out, bounds + np.arange(n + 1)
