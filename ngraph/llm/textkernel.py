"""Vectorised text kernel: words, word hashes and window hashes of many texts in one numpy pass.

Works on UTF-8 bytes. Separators are ASCII, so byte positions split texts exactly as code points would.
A stretch of bytes hashes to the sum of well-mixed 64-bit values of its (byte, place) pairs, so no algebra between
places cancels out; a run of words hashes by a tree of its words' hashes, combined in order. Equal sequences get
equal hashes everywhere. Two different ones share a hash with a chance of about 2^-64, so the operators use it
inside one document or to find candidates; what decides over all documents takes two independent hashes
(`second=True`, 128 bits together) or compares bytes (`same_bytes`).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

U = np.uint64
_GOLD = U(0x9E3779B97F4A7C15)
_LEFT, _RIGHT = U(0xD6E8FEB86659FD93), U(0xA0761D6478BD642F)
_RNG = np.random.Generator(np.random.PCG64(20240229))
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_FOLD = np.arange(256)
_FOLD[65:91] += 32
#: Random value of each byte, for the first hash and for the second.
_BYTE = _RNG.integers(0, 2**64, (2, 256), dtype=np.uint64)
#: Bytes hashed at a time.
_BLOCK = 1 << 21


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over the 64 output bits."""
    x = x ^ (x >> U(33))
    x *= U(0xFF51AFD7ED558CCD)
    x ^= x >> U(29)
    x *= U(0xC4CEB9FE1A85EC53)
    x ^= x >> U(32)
    return x


_places = np.zeros(0, np.uint64)


def _place_values(n: int) -> np.ndarray:
    """Random value of each of the first n places; one table is kept, as long as the longest asked for."""
    global _places
    if len(_places) < n:
        _places = mix(np.arange(1, (1 << max(12, int(n).bit_length())) + 1, dtype=np.uint64) * _GOLD)
    return _places[:n]


def flat_places(starts: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of all elements of the segments in a row, and where each segment ends among them."""
    ends = np.cumsum(lengths)
    return np.repeat(starts - (ends - lengths), lengths) + np.arange(int(ends[-1]) if len(ends) else 0), ends


def segment_hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold: bool = False, second: bool = False) -> np.ndarray:
    """Hash of the bytes data[start:end] of each segment (none empty), whatever its place; `fold` lowers A-Z."""
    code = _BYTE[int(second)][_FOLD] if fold else _BYTE[int(second)]
    lengths = ends - starts
    out = np.empty(len(starts), np.uint64)
    upto = np.cumsum(lengths)
    at = 0
    while at < len(starts):
        to = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + _BLOCK, "right")))
        where, last = flat_places(starts[at:to], lengths[at:to])
        inner = where - np.repeat(starts[at:to], lengths[at:to])
        value = code[data[where]]
        value += _place_values(int(lengths[at:to].max()))[inner]
        out[at:to] = np.add.reduceat(mix(value), last - lengths[at:to])
        at = to
    return mix(out + lengths.astype(np.uint64) * _LEFT)


def join_hashes(first: np.ndarray, then: np.ndarray) -> np.ndarray:
    """Hash of two hashes in order."""
    return mix(first * _LEFT + mix(then ^ _RIGHT))


def run_hashes(hashes: np.ndarray, n: int) -> np.ndarray:
    """Hash of hashes[i : i + n] for every i, by doubling."""
    power, width, out, have = hashes, 1, None, 0
    while True:
        if n & width:
            out = power if out is None else join_hashes(power[: len(out) - width], out[width:])
            have += width
            if have == n:
                return out
        power = join_hashes(power[:-width], power[width:])
        width *= 2


def same_bytes(a: np.ndarray, at_a: np.ndarray, b: np.ndarray, at_b: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Whether a[at_a : at_a + length] equals b[at_b : at_b + length], for each pair of stretches (none empty)."""
    out = np.empty(len(lengths), bool)
    upto = np.cumsum(lengths)
    at = 0
    while at < len(lengths):
        to = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + _BLOCK, "right")))
        places, last = flat_places(at_a[at:to], lengths[at:to])
        equal = a[places] == b[places + np.repeat(at_b[at:to] - at_a[at:to], lengths[at:to])]
        out[at:to] = np.logical_and.reduceat(equal, last - lengths[at:to])
        at = to
    return out


class Texts:
    """The bytes of a slice of texts and where each begins; null counts as empty."""

    def __init__(self, column: pa.Array):
        column = column.fill_null("").cast(pa.large_string())
        off = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
        buffer = column.buffers()[2]
        self.data = (np.frombuffer(buffer, np.uint8) if buffer is not None else np.zeros(0, np.uint8))[off[0] : off[-1]]
        self.off = off - off[0]
        self.n = len(column)

    def per_text(self, flags: np.ndarray) -> np.ndarray:
        """Sum of a per-byte array over each text."""
        sums = np.zeros(len(flags) + 1, np.int64)
        np.cumsum(flags, out=sums[1:])
        return sums[self.off[1:]] - sums[self.off[:-1]]

    def bytes_of(self, i: int) -> bytes:
        return self.data[self.off[i] : self.off[i + 1]].tobytes()


class Words:
    """Words of every text: maximal runs of bytes other than space and \\x09-\\x0D."""

    def __init__(self, texts: Texts, fold: bool = False):
        data, off = texts.data, texts.off
        self.texts = texts
        inside = ~_SPACE[data]
        begin = inside.copy()
        begin[1:] &= ~inside[:-1]
        first = off[:-1][off[:-1] < len(data)]
        begin[first] = inside[first]
        end = inside.copy()
        end[:-1] &= ~inside[1:]
        last = off[1:][off[1:] > 0] - 1
        end[last] = inside[last]
        self.start = np.flatnonzero(begin)
        self.end = np.flatnonzero(end) + 1
        self.first = np.searchsorted(self.start, off)
        self.count = np.diff(self.first)
        self.doc = np.repeat(np.arange(texts.n), self.count)
        self.inside = inside
        self._fold = fold
        self._hash: dict[bool, np.ndarray] = {}

    @property
    def hash(self) -> np.ndarray:
        return self.hashes()

    def hashes(self, second: bool = False) -> np.ndarray:
        """Every word's hash, or its second one."""
        if second not in self._hash:
            self._hash[second] = segment_hash(self.texts.data, self.start, self.end, self._fold, second)
        return self._hash[second]

    def windows(self, n: int, second: bool = False) -> tuple[np.ndarray, np.ndarray]:
        """First word and hash of every run of n consecutive words of one text."""
        total = len(self.start)
        if total < n:
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        at = np.arange(total - n + 1)
        at = at[self.doc[at + n - 1] == self.doc[at]]
        return at, run_hashes(self.hashes(second), n)[at]

    def whole(self, which: np.ndarray) -> np.ndarray:
        """Hash of all words of each chosen text; for texts of few words."""
        out, count = np.empty(len(which), np.uint64), self.count[which]
        for n in np.unique(count).tolist():
            out[count == n] = run_hashes(self.hash, n)[self.first[which[count == n]]]
        return out

    def only(self, which: np.ndarray) -> Words:
        """The chosen words, each as a text of its own."""
        length = self.end[which] - self.start[which]
        off = np.concatenate([[0], np.cumsum(length)])
        at = np.repeat(self.start[which] - off[:-1], length) + np.arange(int(off[-1]))
        texts = Texts.__new__(Texts)
        texts.data, texts.off, texts.n = self.texts.data[at], off, len(which)
        return Words(texts, self._fold)

    def covered(self, at: np.ndarray, n: int | np.ndarray) -> np.ndarray:
        """Which words lie in a run of n words that begins at one of `at`."""
        m = len(self.start) + 1
        edge = np.bincount(at, minlength=m) - np.bincount(at + n, minlength=m)
        return np.cumsum(edge[:-1]) > 0

    def per_text(self, flags: np.ndarray) -> np.ndarray:
        sums = np.zeros(len(flags) + 1, np.int64)
        np.cumsum(flags, out=sums[1:])
        return sums[self.first[1:]] - sums[self.first[:-1]]


def repeats(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each key: does it occur more than once; and is it an occurrence after the first (in index order)."""
    if not len(keys):
        return np.zeros(0, bool), np.zeros(0, bool)
    order = np.argsort(keys, kind="stable")
    ranked = keys[order]
    same = ranked[1:] == ranked[:-1]
    again = np.zeros(len(keys), bool)
    again[order[1:]] = same
    more = again.copy()
    more[order[:-1]] |= same
    return more, again


def lines(texts: Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and text index of the \\n-split lines of every text, in order."""
    breaks = np.flatnonzero(texts.data == 10)
    start = np.concatenate([texts.off[:-1], breaks + 1])
    doc = np.concatenate([np.arange(texts.n), np.searchsorted(texts.off, breaks, "right") - 1])
    order = np.lexsort((start, doc))
    start, doc = start[order], doc[order]
    end = texts.off[doc + 1].copy()
    follows = np.flatnonzero(doc[1:] == doc[:-1])
    end[follows] = start[follows + 1] - 1
    return start, end, doc


def byte_hash(texts: Texts, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    return segment_hash(texts.data, start, end)
