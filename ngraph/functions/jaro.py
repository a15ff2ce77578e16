"""Jaro and Jaro-Winkler similarity of many string pairs at once.

Strings are compared as bytes (UTF-8) or as code points. For each place of the second string, all pairs look at
once for the first free equal symbol of the first string within the window; so a batch takes as many numpy
steps as its longest second string has symbols. A matrix has the first string's places as bits of words instead.
"""

from __future__ import annotations

import numpy as np


def encode(strings: list[str], unit: str = "byte") -> tuple[np.ndarray, np.ndarray]:
    """Symbols of the strings as a padded matrix, and their lengths."""
    rows = [np.frombuffer(s.encode(), np.uint8) if unit == "byte" else np.fromiter(map(ord, s), np.uint32, len(s)) for s in strings]
    length = np.fromiter(map(len, rows), np.int64, len(rows))
    out = np.zeros((len(rows), int(length.max(initial=0))), np.uint8 if unit == "byte" else np.uint32)
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    return out, length


def jaro_pairs(a: np.ndarray, la: np.ndarray, b: np.ndarray, lb: np.ndarray) -> np.ndarray:
    """Jaro similarity of row i of a with row i of b; 0 where either is empty."""
    n = len(la)
    reach = np.maximum(np.maximum(la, lb) // 2 - 1, 0)
    free = np.arange(a.shape[1])[None, :] < la[:, None]
    used_b = np.zeros(b.shape, bool)
    columns = np.arange(a.shape[1])[None, :]
    for j in range(b.shape[1]):
        open_ = free & (a == b[:, j : j + 1]) & (np.abs(columns - j) <= reach[:, None]) & (j < lb)[:, None]
        hit = open_.any(1)
        rows = np.flatnonzero(hit)
        free[rows, open_[rows].argmax(1)] = False
        used_b[rows, j] = True
    used_a = (~free) & (columns < la[:, None])
    m = used_a.sum(1)
    swaps = np.zeros(n, np.int64)
    ra, ca = np.nonzero(used_a)
    rb, cb = np.nonzero(used_b)
    if len(ra):
        np.add.at(swaps, ra, a[ra, ca] != b[rb, cb])
    swaps //= 2
    safe = np.maximum(m, 1)
    out = (m / np.maximum(la, 1) + m / np.maximum(lb, 1) + (m - swaps) / safe) / 3.0
    return np.where(m > 0, out, 0.0)


def winkler(jaro: np.ndarray, a: np.ndarray, la: np.ndarray, b: np.ndarray, lb: np.ndarray, scale: float = 0.1, most: int = 4, boost_at: float = 0.7) -> np.ndarray:
    """Jaro similarity raised by the length of the common prefix, where it is above `boost_at`."""
    prefix = np.zeros(len(la), np.int64)
    alive = np.ones(len(la), bool)
    for k in range(min(most, a.shape[1], b.shape[1])):
        alive &= (k < la) & (k < lb) & (a[:, k] == b[:, k])
        prefix += alive
    return np.where(jaro > boost_at, jaro + prefix * scale * (1.0 - jaro), jaro)


def similarity(left: list[str], right: list[str], *, boost: bool = True, unit: str = "byte", scale: float = 0.1, most: int = 4, boost_at: float = 0.7, block: int = 20_000) -> np.ndarray:
    """Similarity of left[i] with right[i]."""
    out = np.zeros(len(left))
    for at in range(0, len(left), block):
        a, la = encode(left[at : at + block], unit)
        b, lb = encode(right[at : at + block], unit)
        got = jaro_pairs(a, la, b, lb)
        out[at : at + block] = winkler(got, a, la, b, lb, scale, most, boost_at) if boost else got
    return out


#: Pairs that go through the steps of a matrix together.
ROWS = 16_000


def bit_masks(codes: np.ndarray, symbols: int) -> np.ndarray:
    """(word, string and symbol): the places of each symbol in each of several strings of one length, 64 to a word."""
    at = np.arange(codes.shape[1], dtype=np.uint64)
    out = np.zeros((max(1, -(-len(at) // 64)), len(codes) * symbols), np.uint64)
    np.bitwise_or.at(out, ((at >> np.uint64(6)).astype(np.int64), codes + np.arange(len(codes))[:, None] * symbols), np.uint64(1) << (at & np.uint64(63)))
    return out


def windows(la: int, lb: np.ndarray, places: int) -> np.ndarray:
    """(word, place, string): bits of a string of length la that a place of each other string may take; lengths lb descend."""
    reach = np.maximum(np.maximum(la, lb) // 2 - 1, 0)
    kinds, which = np.unique(reach, return_inverse=True)
    bits, at = np.arange(max(1, -(-la // 64)) * 64), np.arange(places)
    near = np.abs(bits[None, None, :] - at[None, :, None]) <= kinds[:, None, None]
    words = np.packbits(near, axis=2, bitorder="little").view(np.dtype("<u8")).astype(np.uint64)  # (kind, place, word)
    return np.ascontiguousarray(words[which].transpose(2, 1, 0))


def jaro_rows(codes: np.ndarray, symbols: int, b: np.ndarray, active: list[int], window: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Matches and halved transpositions of some strings of one length with many. b: (place, string), longest string first; active: strings that reach each place.

    The same choices as jaro_pairs, in bits: a place takes the lowest free bit of its symbol within the window. The matched bits
    are then taken once more, lowest first, by the matched places in turn."""
    masks = bit_masks(codes, symbols)
    words, shape = len(masks), (len(codes), b.shape[1])
    free = np.full((words, *shape), ~np.uint64(0))
    same = np.zeros((words, len(active), *shape), np.uint64)
    hit = np.zeros((len(active), *shape), np.uint64)
    one, low, left, spot = np.uint64(1), np.empty(shape, np.uint64), np.empty(shape, np.uint64), np.empty(shape, np.int64)
    offset = np.arange(len(codes))[:, None] * symbols
    for j, m in enumerate(active):
        bit, open_, got = low[:, :m], left[:, :m], hit[j, :, :m]
        where = np.add(b[j, :m], offset, out=spot[:, :m])
        for w in range(words):
            x, f = same[w, j, :, :m], free[w, :, :m]
            masks[w].take(where, out=x, mode="clip")
            y = np.bitwise_and(x, window[w, j, :m], out=bit)
            y &= f
            y &= np.negative(y, out=open_)
            if w:
                y *= np.subtract(one, got, out=open_)
            f ^= y
            got += np.minimum(y, one, out=y)
    matched = np.invert(free, out=free)
    equal = np.zeros(shape, np.uint64)
    for j, m in enumerate(active):
        bit, open_ = low[:, :m], left[:, :m]
        np.copyto(open_, hit[j, :, :m])
        for w in range(words):
            f = matched[w, :, :m]
            y = np.negative(f, out=bit)
            y &= f
            y *= open_
            f ^= y
            if w + 1 < words:
                open_ -= np.minimum(y, one)
            y &= same[w, j, :, :m]
            equal[:, :m] += np.minimum(y, one, out=y)
    matches = hit.sum(0)
    return matches.astype(np.int64), ((matches - equal) // np.uint64(2)).astype(np.int64)


def matrix(left: list[str], right: list[str], *, boost: bool = True, unit: str = "byte", scale: float = 0.1, most: int = 4, boost_at: float = 0.7) -> np.ndarray:
    """Similarity of every left string with every right one; equal strings are compared once."""
    ul, il = np.unique(np.array(left, object), return_inverse=True)
    ur, ir = np.unique(np.array(right, object), return_inverse=True)
    (a, la), (b, lb) = encode(ul.tolist(), unit), encode(ur.tolist(), unit)
    order = np.argsort(-lb, kind="stable")
    b, lb = b[order], lb[order]
    held = np.unique(np.concatenate([a.ravel(), b.ravel()]))
    places = np.ascontiguousarray(np.searchsorted(held, b).T)
    active = [int((lb > j).sum()) for j in range(b.shape[1])]
    grid = np.zeros((len(ul), len(ur)))
    for n in np.unique(la).tolist():
        window, rows = windows(n, lb, b.shape[1]), np.flatnonzero(la == n)
        step = max(1, ROWS // max(1, len(lb)))
        for some in (rows[x : x + step] for x in range(0, len(rows), step)):
            m, swaps = jaro_rows(np.searchsorted(held, a[some, :n]), len(held), places, active, window)
            got = np.where(m > 0, (m / max(n, 1) + m / np.maximum(lb, 1) + (m - swaps) / np.maximum(m, 1)) / 3.0, 0.0)
            for i, row in zip(some.tolist(), got, strict=True):
                grid[i, order] = winkler(row, np.broadcast_to(a[i], (len(lb), a.shape[1])), np.full(len(lb), n), b, lb, scale, most, boost_at) if boost else row
    return grid[il][:, ir]
