"""Language-model scores by a probabilistic suffix tree, beside a smoothed unigram baseline.

Texts become symbol streams: words joined by one space, A-Z lowered, one end symbol. The tree is over symbols
(letters, marks, digits, space, end, classes of other characters). Its candidate contexts are all runs of symbols seen
SUPPORT * total ** POWER times or more before another symbol, of any length up to DEPTH, so the tree grows with the
corpus while its size stays within DEPTH * total ** (1 - POWER) / SUPPORT. A context that is frequent in the whole is frequent
in some chunk of it, so one pass proposes those of each chunk, with exact counts there, and a second pass counts the
proposed ones over all training rows. A context stays if its next-symbol distribution diverges from its nearest kept
suffix's by more than a description-length bound. Distributions are smoothed towards the suffix's. Scoring takes, at
each place, the longest suffix state, and adds the chance of the character within its class: `score` is the log10
probability of the text's symbols in a row.

The baseline needs every word's corpus count for every word of every document. Each slice of texts ships its
distinct words once, packed by hash bucket, with (document, occurrences) lists; a bucket's task adds the counts and
returns each document's partial sums. A word is sent at most once a slice, so frequent words do not gather in one task.
Words are identified by 64-bit hashes.

Defined results: null text counts as empty (one end token); every row has a score of its own, rows that share a doc_id
too; an empty table gives no rows; an empty training set leaves the uniform distribution over classes and zero counts.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ngraph.llm.common import crc_mod, lean, materialise, parallelism, release_memory, slices
from ngraph.llm.textkernel import Texts, Words, mix

#: Longest context, in symbols; the frequent ones are far shorter but for repeated junk.
DEPTH = 7
#: A context is a candidate from SUPPORT * total ** POWER occurrences on, total being the training symbols, and from LEAST at least.
SUPPORT, POWER, LEAST = 0.00029, 0.82, 16
#: Symbols of a chunk that proposes contexts; some 20 bytes each.
CHUNK = 8_000_000
#: Weight of the suffix's distribution, in observations.
PRIOR = 12.0
#: Nats of gain that a context must bring for each symbol seen after it.
GAIN = 2.0
ALPHABET = 64
END, SPACE = 0, 1
END_HASH = np.uint64(0x0123456789ABCDEF)
_EMIT = 256 + 65 * 64
_U = np.uint64


def _classes() -> np.ndarray:
    """Symbol of each character code: 0 end, 1 space, 2-27 letters, 28 digits, 29-32 marks, 33 other ASCII, 34-63 others."""
    out = np.full(_EMIT, 33, np.uint8)
    for k in range(26):
        out[65 + k] = out[97 + k] = 2 + k
    out[48:58] = 28
    for symbol, marks in enumerate((b".", b",", b";:!?", b"|"), 29):
        out[list(marks)] = symbol
    out[0], out[32] = END, SPACE
    lead, tail = np.divmod(np.arange(65 * 64), 64)
    out[256:] = 34 + (tail + 7 * lead) % 30
    return out


_CLASS = _classes()
_LOWER = np.arange(256, dtype=np.uint16)
_LOWER[65:91] += 32


class Stream:
    """Symbols of a slice of texts, and the character that each stands for."""

    def __init__(self, words: Words):
        texts = words.texts
        data = texts.data
        keep = words.inside.copy()
        inner = np.flatnonzero(words.doc[1:] == words.doc[:-1]) if len(words.doc) else np.zeros(0, np.int64)
        keep[words.end[inner]] = True  # one separator after each word but a text's last
        code = _LOWER[data]
        code[~words.inside] = 32
        code[code == 0] = 1  # code 0 is the end's
        other = np.flatnonzero(data >= 0x80)
        if len(other):  # a lead byte goes; a tail byte takes the lead just before it along
            lead = data[other] >= 0xC0
            before = np.where(other > 0, data[other - 1], 0)
            known = np.where(before >= 0xC0, (before & 0x3F).astype(np.int32) + 1, 0)
            code[other] = 256 + known * 64 + (data[other] & 0x3F)
            keep[other[lead]] = False
        counts = texts.per_text(keep)
        self.first = np.concatenate([[0], np.cumsum(counts + 1)])
        n = int(self.first[-1])
        body = np.ones(n, bool)
        body[self.first[1:] - 1] = False
        self.emit = np.zeros(n, np.uint16)
        self.emit[body] = code[keep]
        self.symbol = _CLASS[self.emit]

    def sums(self, values: np.ndarray) -> np.ndarray:
        return np.add.reduceat(values, self.first[:-1], dtype=np.float64) if len(self.first) > 1 else np.zeros(0)


def triples(symbol: np.ndarray) -> np.ndarray:
    """Code of the three symbols before each place, nearest first. Before a text stands the end symbol of another, beyond which
    no context reaches: one that holds an end symbol is not extended."""
    n = len(symbol)
    wide = np.empty(n + 3, np.int32)
    wide[3:] = symbol
    wide[:3] = END
    out = wide[2 : n + 2] << np.int32(12)
    out |= wide[1 : n + 1] << np.int32(6)
    out |= wide[:n]
    return out


def frequent(symbol: np.ndarray, least: float, depth: int = DEPTH, block: int = 1 << 20):
    """(depth, parent's code, symbol, code) of the contexts that precede a symbol `least` times or more, shorter ones first.

    Codes are 64-bit hashes of the symbols, nearest first; 0 is the empty context. Places are worked on in blocks, of which
    only those with a context that may be extended are kept, with its number."""
    # each block is read with the three symbols before it
    spans = [(at, min(at + block, len(symbol))) for at in range(0, len(symbol), block)]
    near = lambda i, j: triples(symbol[max(0, i - 3) : j])[min(i, 3) :]
    cube = np.zeros(ALPHABET**3, np.int64)
    for i, j in spans:
        cube += np.bincount(near(i, j), minlength=len(cube))
    cube = cube.reshape(ALPHABET, ALPHABET, ALPHABET)
    counts = [cube.sum((1, 2)), cube.sum(2), cube]
    counts[1][END] = counts[2][END] = counts[2][:, END] = 0
    codes, known = np.zeros(1, np.uint64), np.zeros(1, np.int64)  # of the level before: hashes, and where they stand in its table
    for k in range(1, min(depth, 3) + 1):
        kept = np.flatnonzero(counts[k - 1].ravel() >= least)
        if not len(kept):
            return
        parent = codes[np.searchsorted(known, kept // ALPHABET)] if k > 1 else np.zeros(len(kept), np.uint64)
        codes, known = _own(parent, kept % ALPHABET), kept
        yield np.full(len(kept), k, np.int32), parent, (kept % ALPHABET).astype(np.int32), codes
    label = np.full(ALPHABET**3, -1, np.int32)
    open_ = known % ALPHABET != END
    label[known[open_]] = np.flatnonzero(open_)
    parts = []
    for i, j in spans:
        own = label[near(i, j)]
        inside = np.flatnonzero(own >= 0)
        parts.append(((inside + i).astype(np.int32), own[inside]))
    for k in range(4, depth + 1):
        keys = lambda at, own: own * np.int32(ALPHABET) + symbol[at - np.int32(k)]  # noqa: B023, E731
        seen = np.zeros(len(codes) * ALPHABET, np.int64)
        for at, own in parts:
            seen += np.bincount(keys(at, own), minlength=len(seen))
        seen = seen >= least
        kept = np.flatnonzero(seen)
        if not len(kept):
            return
        parent = codes[kept // ALPHABET]
        codes = _own(parent, kept % ALPHABET)
        yield np.full(len(kept), k, np.int32), parent, (kept % ALPHABET).astype(np.int32), codes
        label = np.where(seen, np.cumsum(seen, dtype=np.int32) - np.int32(1), np.int32(-1))
        label.reshape(-1, ALPHABET)[:, END] = -1
        for n, (at, own) in enumerate(parts):
            own = label[keys(at, own)]
            goes_on = own >= 0
            parts[n] = at[goes_on], own[goes_on]


def _own(parent: np.ndarray, symbol: np.ndarray) -> np.ndarray:
    return mix(parent * _U(0x9E3779B97F4A7C15) + (symbol + 1).astype(np.uint64))


PROPOSED = "depth int, parent long, symbol int, code long"


def _chunks(batches, size: int):
    """Symbols of the batches' texts, put together to about `size`."""
    held, n = [], 0
    for piece in slices(batches, "text"):
        held.append(Stream(Words(Texts(piece.column("text")))).symbol)
        n += len(held[-1])
        if n >= size:
            yield np.concatenate(held)
            held, n = [], 0
    if held:
        yield np.concatenate(held)


def proposed(rows: DataFrame, least: float, total: int, chunk: int = CHUNK) -> DataFrame:
    """Contexts that have their share of `least` in some chunk: all that are seen `least` times in the whole, and some more."""

    def run(batches):
        for symbols in _chunks(batches, chunk):
            for depth, parent, symbol, code in frequent(symbols, max(1.0, least * len(symbols) / total)):
                yield pa.RecordBatch.from_arrays([pa.array(depth), pa.array(parent.view(np.int64)), pa.array(symbol), pa.array(code.view(np.int64))], ["depth", "parent", "symbol", "code"])
            del symbols
            release_memory()

    # small partitions are read together: a chunk's share of `least` must not fall to a few occurrences
    return rows.coalesce(max(1, -(-total // chunk))).mapInArrow(run, PROPOSED).distinct()


@dataclass
class Trie:
    """Contexts as nodes, the empty one first and longer ones later: each one's suffix, and the next node by symbol."""

    suffix: np.ndarray
    depth: np.ndarray
    row: np.ndarray  # of each node in `child`; 0, a row without children, for most
    child: np.ndarray

    @classmethod
    def of(cls, depth: np.ndarray, parent: np.ndarray, symbol: np.ndarray) -> Trie:
        """From nodes 1.. in order of depth, with the numbers of their parents."""
        inner = np.unique(parent)
        row = np.zeros(len(depth) + 1, np.int32)
        row[inner] = np.arange(1, len(inner) + 1)
        child = np.full((len(inner) + 1, ALPHABET), -1, np.int32)
        child[row[parent], symbol] = np.arange(1, len(depth) + 1)
        return cls(np.append(-1, parent).astype(np.int32), np.append(0, depth).astype(np.int32), row, child)

    @classmethod
    def from_codes(cls, depth: np.ndarray, parent: np.ndarray, symbol: np.ndarray, code: np.ndarray) -> Trie:
        order = np.lexsort((code, depth))
        depth, parent, symbol, code = depth[order], parent[order], symbol[order], code[order]
        codes = np.append(np.int64(0), code)
        by_code = np.argsort(codes, kind="stable")
        return cls.of(depth, by_code[np.searchsorted(codes[by_code], parent)], symbol)

    def _step(self, node: np.ndarray, symbol: np.ndarray) -> np.ndarray:
        return self.child[self.row[node], symbol]

    def _near(self) -> np.ndarray:
        """The deepest node of each code of three symbols."""
        if not hasattr(self, "_table"):
            code = np.arange(ALPHABET**3)
            out = np.zeros(len(code), np.int32)
            alive = code
            for shift in (12, 6, 0):
                to = self._step(out[alive], (code[alive] >> shift) % ALPHABET)
                alive, to = alive[to >= 0], to[to >= 0]
                out[alive] = to
            self._table = out
        return self._table

    def longest(self, stream: Stream) -> np.ndarray:
        """The node of the longest context before every symbol."""
        symbol = stream.symbol
        out = self._near()[triples(symbol)]
        node = self.row[out]
        at = np.flatnonzero(node > 0).astype(np.int32)  # with children; of depth 3, as shorter ones have been followed
        at = at[self.depth[out[at]] == 3]
        node = out[at]
        for k in range(4, int(self.depth[-1]) + 1):
            node = self._step(node, symbol[at - np.int32(k)])
            there = node >= 0
            at, node = at[there], node[there]
            if not len(at):
                break
            out[at] = node
        return out


def _merge(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    keys, counts = (np.concatenate(x) for x in zip(*parts, strict=True))
    if len(keys) and keys.min() >= 0 and keys.max() < 2**31 and counts.max() < 2**32:  # sorted as one number each
        both = np.sort(keys << 32 | counts)
        keys, counts = both >> 32, both & (2**32 - 1)
    else:
        order = np.argsort(keys, kind="stable")
        keys, counts = keys[order], counts[order]
    first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    return keys[first], np.add.reduceat(counts, first)


COUNTED = "bucket int, codes binary, counts binary"
STEPPED = "bucket int, first long, steps binary, counts binary"


def next_counts(rows: DataFrame, held, nodes: int) -> DataFrame:
    """How often each symbol follows each node as the longest context (code >= 0: node and symbol), and of every character
    (code -1 - character): packed arrays, one row a bucket of nodes. `held` is the broadcast trie."""
    buckets = parallelism(rows.sparkSession)
    narrow = np.int32 if nodes * ALPHABET < 2**31 else np.int64

    def run(batches):
        parts, emitted = [], np.zeros(_EMIT, np.int64)
        for piece in slices(batches, "text"):
            stream = Stream(Words(Texts(piece.column("text"))))
            codes = np.sort(held.value.longest(stream) * narrow(ALPHABET) + stream.symbol)
            first = np.flatnonzero(np.append(True, codes[1:] != codes[:-1]))
            parts.append((codes[first].astype(np.int64), np.diff(np.append(first, len(codes)))))
            emitted += np.bincount(stream.emit, minlength=_EMIT)
            if len(parts) >= 8:
                parts = [_merge(parts)]
        if parts:
            keys, counts = _merge(parts)
            seen = np.flatnonzero(emitted)
            keys, counts = np.concatenate([(-1 - seen)[::-1], keys]), np.concatenate([emitted[seen][::-1], counts])
            bucket = ((keys // ALPHABET) % buckets).astype(np.uint16 if buckets < 2**16 else np.int64)
            order = np.argsort(bucket, kind="stable")
            bounds = np.searchsorted(bucket[order], np.arange(buckets + 1)).tolist()
            keys, counts = keys[order], counts[order].astype(np.uint32)
            for k, (i, j) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)):  # codes rise within a bucket: steps are small
                for at in np.split(np.arange(i, j), np.flatnonzero(np.diff(keys[i:j]) >= 2**32) + 1) if j > i else ():
                    steps = np.diff(keys[at]).astype(np.uint32)
                    yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([int(keys[at[0]])]), pa.array([steps.tobytes()], pa.binary()), pa.array([counts[at].tobytes()], pa.binary())], ["bucket", "first", "steps", "counts"])

    def add(table: pa.Table) -> pa.Table:
        keys = [np.append(0, np.cumsum(np.frombuffer(x, np.uint32), dtype=np.int64)) + i for i, x in zip(table.column("first").to_pylist(), table.column("steps").to_pylist(), strict=True)]
        keys, counts = np.concatenate(keys), _joined(table, "counts", np.uint32)[0]
        keys, counts = _merge([(keys, counts.astype(np.int64))])
        return pa.table({"bucket": table.column("bucket").slice(0, 1), "codes": pa.array([keys.tobytes()], pa.binary()), "counts": pa.array([counts.tobytes()], pa.binary())})

    return rows.mapInArrow(run, STEPPED).groupBy("bucket").applyInArrow(add, COUNTED)


@dataclass
class Tree:
    """The contexts that stay, with log10 next-symbol probabilities, and log10 chances of characters within classes."""

    trie: Trie
    state: np.ndarray  # of each node: the row of its longest kept suffix
    logp: np.ndarray
    emission: np.ndarray

    def scores(self, words: Words) -> np.ndarray:
        """log10 probability of each text."""
        stream = Stream(words)
        state = self.state[self.trie.longest(stream)]
        return stream.sums(self.logp[state * np.int64(ALPHABET) + stream.symbol] + self.emission[stream.emit])


def grown(trie: Trie, code: np.ndarray, n: np.ndarray, least: float, prior: float = PRIOR, gain: float = GAIN) -> Tree:
    """The tree that the counts of next_counts leave of the candidates."""
    emitted = np.zeros(_EMIT)
    emitted[-1 - code[code < 0]] = n[code < 0]
    keys, counts = _merge([(code[code >= 0], n[code >= 0])])
    deepest = int(trie.depth[-1])
    levels = np.searchsorted(trie.depth, np.arange(deepest + 2))
    seen: list[tuple[np.ndarray, np.ndarray]] = [(keys[:0], counts[:0])] * (deepest + 1)
    above_it = (keys[:0], counts[:0])
    for d in range(deepest, -1, -1):  # a context is seen wherever a longer one is; nodes stand in order of depth
        i, j = np.searchsorted(keys, np.array([levels[d], levels[d + 1]]) * ALPHABET)
        seen[d] = _merge([(keys[i:j], counts[i:j]), above_it])
        node, symbol = np.divmod(seen[d][0], ALPHABET)
        above_it = (trie.suffix[node] * np.int64(ALPHABET) + symbol, seen[d][1])
    state = np.zeros(len(trie.suffix), np.int64)
    first = np.zeros((1, ALPHABET))
    first[0, seen[0][0]] = seen[0][1]
    rows = [(first + 0.5) / (first.sum() + 0.5 * ALPHABET)]
    rows_before, n_rows = rows[0], 1
    for d in range(1, deepest + 1):
        node, symbol = np.divmod(seen[d][0], ALPHABET)
        at = np.arange(levels[d], levels[d + 1])
        times = np.bincount(node - levels[d], weights=seen[d][1], minlength=len(at))
        state[at] = state[trie.suffix[at]]
        enough = np.flatnonzero(times >= least)
        place = np.full(len(at), -1)
        place[enough] = np.arange(len(enough))
        use = place[node - levels[d]] >= 0
        here = np.zeros((len(enough), ALPHABET))
        here[place[node[use] - levels[d]], symbol[use]] = seen[d][1][use]
        above = rows_before[state[at[enough]]]
        own = (here + prior * above) / (times[enough][:, None] + prior)
        stays = (here * np.log(own / above)).sum(1) > gain * (here > 0).sum(1)
        state[at[enough[stays]]] = n_rows + np.arange(int(stays.sum()))
        n_rows += int(stays.sum())
        rows_before = np.concatenate([rows_before, own[stays]])
    rows = rows_before
    needed = np.zeros(len(trie.suffix), bool)  # kept nodes and the way to them
    needed[0] = True
    for d in range(deepest, 0, -1):
        at = np.arange(levels[d], levels[d + 1])
        needed[at] |= state[at] != state[trie.suffix[at]]
        needed[trie.suffix[at[needed[at]]]] = True
    number = np.cumsum(needed) - 1
    rest = np.flatnonzero(needed)[1:]
    symbol = np.zeros(len(trie.suffix), np.int64)
    r, s = np.nonzero(trie.child >= 0)
    symbol[trie.child[r, s]] = s
    slim = Trie.of(trie.depth[rest], number[trie.suffix[rest]], symbol[rest])
    return Tree(slim, state[needed], np.log10(rows).astype(np.float32).ravel(), _emission(emitted))


def build(rows: DataFrame, least: float | None = None, chunk: int = CHUNK) -> Tree:
    """The tree of the texts of rows (text). Contexts and their counts come to the driver: see the bound above."""
    total = rows.agg(F.sum(F.octet_length(F.coalesce("text", F.lit("")))).alias("n"), F.count("*").alias("rows")).first()
    total = (total["n"] or 0) + total["rows"]
    if not total:
        trie = Trie.of(*[np.zeros(0, np.int64)] * 3)
        return Tree(trie, np.zeros(1, np.int64), np.full(ALPHABET, -np.log10(ALPHABET), np.float32), _emission(np.zeros(_EMIT)))
    least = max(LEAST, SUPPORT * total**POWER) if least is None else least
    found = materialise(proposed(rows, least, total, chunk), "contexts").toArrow()
    trie = Trie.from_codes(*(found.column(c).to_numpy() for c in ("depth", "parent", "symbol", "code")))
    del found
    held = rows.sparkSession.sparkContext.broadcast(trie)
    counts = materialise(next_counts(rows, held, len(trie.suffix)), "next-symbols").toArrow()
    held.unpersist()
    return grown(trie, _joined(counts, "codes", np.int64)[0], _joined(counts, "counts", np.int64)[0], least)


def _emission(emitted: np.ndarray) -> np.ndarray:
    """log10 chance of each character within its symbol's class."""
    used = np.ones(_EMIT, bool)
    used[65:91] = used[128:256] = False  # folded, or never emitted
    smooth = np.where(used, emitted + 0.5, 0.0)
    smooth[[0, 32]] = 1.0
    total = np.bincount(_CLASS, weights=smooth, minlength=ALPHABET)
    return np.log10(np.maximum(smooth, 1e-12) / np.maximum(total[_CLASS], 1e-12)).astype(np.float32)


PACKED = "bucket int, hashes binary, trained binary, pairs binary, pair_doc binary, pair_n binary, docs binary, n_docs int, idents binary, own binary"


def _pack(piece: pa.RecordBatch, tree: Tree, buckets: int):
    """One row a hash bucket: the slice's distinct words in it, their counts in training rows, and (document, occurrences) lists."""
    texts = Texts(piece.column("text"))
    words = Words(texts, fold=True)
    train = piece.column("train").to_numpy(zero_copy_only=False).astype(bool)
    hashes = np.concatenate([words.hash, np.full(texts.n, END_HASH)])
    doc = np.concatenate([words.doc, np.arange(texts.n)])
    keys, inverse = np.unique(hashes, return_inverse=True)
    rank = (mix(keys) % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(rank, kind="stable")  # words by bucket, then hash
    new_place = np.empty(len(keys), np.int64)
    new_place[order] = np.arange(len(keys))
    word = new_place[inverse]
    pair = np.sort(word * texts.n + doc)
    first = np.flatnonzero(np.append(True, pair[1:] != pair[:-1]))
    pair_n = np.diff(np.append(first, len(pair))).astype(np.uint32)
    pair_word, pair_doc = pair[first] // texts.n, (pair[first] % texts.n).astype(np.uint32)
    trained = np.bincount(pair_word, weights=pair_n * train[pair_doc], minlength=len(keys)).astype(np.uint32)
    pairs = np.bincount(pair_word, minlength=len(keys)).astype(np.uint32)
    keys = keys[order]
    word_at = np.searchsorted(rank[order], np.arange(buckets + 1))
    pair_at = np.concatenate([[0], np.cumsum(pairs, dtype=np.int64)])[word_at]
    ids, idents = (piece.column(c).to_numpy() for c in ("row", "doc_id"))
    in_a_row = bool((np.diff(ids) == 1).all())  # rows of a slice are numbered in a row: the first number tells them all
    ids, idents = (ids[:1] if in_a_row else ids).tobytes(), idents.tobytes()
    own = np.stack([words.count + 1.0, tree.scores(words)]).tobytes()
    home = int(keys[0] % np.uint64(buckets)) if len(keys) else 0
    rows = [(b, keys[i:j].tobytes(), trained[i:j].tobytes(), pairs[i:j].tobytes(), pair_doc[s:t].tobytes(), pair_n[s:t].tobytes(), ids, texts.n, *((idents, own) if b == home else (None, None))) for b in range(buckets) for i, j, s, t in [(word_at[b], word_at[b + 1], pair_at[b], pair_at[b + 1])] if j > i or b == home]
    kinds = [pa.int32(), *[pa.binary()] * 6, pa.int32(), *[pa.binary()] * 2]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["bucket", "hashes", "trained", "pairs", "pair_doc", "pair_n", "docs", "n_docs", "idents", "own"])


_NO_ID = -(2**63)
#: What a bucket adds to its documents, packed by hash of the document; one row more holds the bucket's own totals.
PARTIAL = "target int, ids binary, logs binary, known binary, own_ids binary, idents binary, own binary, train_tokens long, distinct long"
OWN, SUMS = ("n_tokens", "tree"), ("n_tokens", "tree", "logs", "known")
SUMMED = "row long, doc_id long, " + ", ".join(f"{c} double" for c in SUMS) + ", train_tokens long, distinct long"


def _joined(table: pa.Table, name: str, kind) -> tuple[np.ndarray, np.ndarray]:
    values = [np.frombuffer(x, kind) for x in table.column(name).to_pylist()]
    return np.concatenate(values) if values else np.zeros(0, kind), np.array([len(v) for v in values])


def _reduce(table: pa.Table, buckets: int) -> pa.Table:
    """Corpus counts of a bucket's words, and what they add to each document's sums: at most buckets + 1 rows."""
    hashes, _ = _joined(table, "hashes", np.uint64)
    trained, _ = _joined(table, "trained", np.uint32)
    pairs, _ = _joined(table, "pairs", np.uint32)
    pair_doc, pair_sizes = _joined(table, "pair_doc", np.uint32)
    pair_n, _ = _joined(table, "pair_n", np.uint32)
    keys, inverse = np.unique(hashes, return_inverse=True)
    count = np.bincount(inverse, weights=trained, minlength=len(keys))
    of_pair = np.repeat(count[inverse], pairs)
    sizes = table.column("n_docs").to_numpy().astype(np.int64)
    base = np.concatenate([[0], np.cumsum(sizes)])
    place = pair_doc + np.repeat(base[:-1], pair_sizes)
    n = int(base[-1])
    named = [np.frombuffer(x, np.int64) for x in table.column("docs").to_pylist()]
    flat = np.concatenate([x if len(x) == m else x[0] + np.arange(m) for x, m in zip(named, sizes.tolist(), strict=True)]) if named else np.zeros(0, np.int64)
    logs = np.bincount(place, weights=pair_n * np.log10(of_pair + 0.1), minlength=n)
    known = np.bincount(place, weights=pair_n * (of_pair > 0), minlength=n).astype(np.uint32)
    touched = np.flatnonzero(np.bincount(place, minlength=n) > 0)
    home = [(i, np.frombuffer(x, np.int64), np.frombuffer(y).reshape(len(OWN), -1)) for i, x, y in zip(base[:-1].tolist(), table.column("idents").to_pylist(), table.column("own").to_pylist(), strict=True) if x is not None]
    mine = np.concatenate([i + np.arange(len(x)) for i, x, _ in home]) if home else np.zeros(0, np.int64)
    idents = np.concatenate([x for _, x, _ in home]) if home else np.zeros(0, np.int64)
    own = np.concatenate([y.T for *_, y in home]) if home else np.zeros((0, len(OWN)))

    def dealt_out(ids: np.ndarray, *columns: np.ndarray):
        rank = (mix(ids.view(np.uint64)) % np.uint64(buckets)).astype(np.int64)
        order = np.argsort(rank, kind="stable")
        bounds = np.searchsorted(rank[order], np.arange(buckets + 1)).tolist()
        return [[c[order][i:j].tobytes() for c in (ids, *columns)] for i, j in zip(bounds[:-1], bounds[1:], strict=True)]

    parts = zip(dealt_out(flat[touched], logs[touched], known[touched]), dealt_out(flat[mine], idents, own), strict=True)
    rows = [(t, *x, *y, None, None) for t, (x, y) in enumerate(parts) if x[0] or y[0]]
    rows.append((-1, *[None] * 6, int(trained.sum(dtype=np.int64)), int((count > 0).sum())))
    kinds = [pa.int32(), *[pa.binary()] * 6, pa.int64(), pa.int64()]
    return pa.Table.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["target", "ids", "logs", "known", "own_ids", "idents", "own", "train_tokens", "distinct"])


def _by_document(table: pa.Table) -> pa.Table:
    """One row a document with its sums; of the totals' target, one row with the totals alone."""
    whole = [sum(x or 0 for x in table.column(c).to_pylist()) for c in ("train_tokens", "distinct")]
    names = ["row", "doc_id", *SUMS, "train_tokens", "distinct"]
    if table.column("target")[0].as_py() < 0:
        return pa.Table.from_arrays([*[pa.nulls(1, pa.int64())] * 2, *[pa.nulls(1, pa.float64())] * len(SUMS), *(pa.array([x], pa.int64()) for x in whole)], names)
    keys, idents = _joined(table, "own_ids", np.int64)[0], _joined(table, "idents", np.int64)[0]  # every row has its own part once
    own = _joined(table, "own", np.float64)[0].reshape(-1, len(OWN))
    order = np.argsort(keys, kind="stable")
    place = np.searchsorted(keys[order], _joined(table, "ids", np.int64)[0])
    sums = [np.bincount(place, weights=_joined(table, c, kind)[0], minlength=len(keys)) for c, kind in (("logs", np.float64), ("known", np.uint32))]
    columns = [pa.array(own[order, k].copy()) for k in range(len(OWN))] + [pa.array(x) for x in sums]
    return pa.Table.from_arrays([pa.array(keys[order]), pa.array(idents[order]), *columns, *[pa.nulls(len(keys), pa.int64())] * 2], names)


def scored(documents: DataFrame, train: Column, *, key: str = "doc_id", text: str = "text", least: float | None = None) -> DataFrame:
    """doc_id, n_tokens, n_known, train_tokens, base_score, score, one row a row; `train` marks the rows to learn from."""
    spark = documents.sparkSession
    rows = lean(documents).select(F.coalesce(F.col(key).cast("long"), F.lit(_NO_ID)).alias("doc_id"), F.col(text).alias("text"), F.coalesce(train, F.lit(False)).alias("train"))
    tree = build(rows.where("train").select("text"), least)
    held = spark.sparkContext.broadcast(tree)
    buckets = parallelism(spark)
    numbered = rows.withColumn("row", F.monotonically_increasing_id())  # what a row's sums are gathered by

    def run(batches):
        for piece in slices(batches, "text"):
            yield _pack(piece, held.value, buckets)

    partial = numbered.mapInArrow(run, PACKED).groupBy("bucket").applyInArrow(lambda t: _reduce(t, buckets), PARTIAL)
    sums = materialise(partial.groupBy("target").applyInArrow(lambda t: _by_document(t), SUMMED), "word-sums")
    totals = sums.where("row IS NULL").select(F.lit(1).alias("one"), F.col("train_tokens").alias("all_tokens"), F.col("distinct").alias("all_distinct"))  # one row
    out = sums.where("row IS NOT NULL").withColumn("one", F.lit(1)).join(F.broadcast(totals), "one")
    denominator = F.log10(F.col("all_tokens") + 0.1 * (F.col("all_distinct") + 1))
    n = F.col("n_tokens")
    return out.select(F.when(F.col("doc_id") != _NO_ID, F.col("doc_id")).alias("doc_id"), n.cast("long").alias("n_tokens"), F.col("known").cast("long").alias("n_known"), F.col("all_tokens").alias("train_tokens"), (F.col("logs") - n * denominator).alias("base_score"), F.col("tree").alias("score"))


def held_out(key: str = "doc_id") -> Column:
    """The rows kept from learning in the registered query."""
    return crc_mod(key, 10) == 0
