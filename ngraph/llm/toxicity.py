"""Toxicity by a support vector machine over a subsequence string kernel with Nystrom landmarks.

The kernel of two words counts their common subsequences of three letters within REACH places, each weighted
DECAY ** span, so that gaps and inserted characters only weaken a match; non-letters are dropped first and a few
digits and signs read as letters. Two sentences' kernel is the sum over their pairs of words.

The machine (squared hinge loss, kernel against landmarks, whitened) is trained on the sentences of labelled texts. A
text's label says only that some sentence of it is toxic, so training takes turns: fit, then let each toxic text's
highest sentence stand for it, against sentences of clean texts, the highest of them included. Once the sentences have
settled, a sentence is represented by its highest word, which keeps long sentences from drowning an insult; copies of
those words with a letter put in join the toxic side. The decision collapses to one weight per letter triple
(32 ** 3 numbers, a bounded broadcast). A text's decision is that of its highest sentence; a logistic curve, fitted on
labelled texts that the machine did not see, turns it into a score.

Fitting uses at most SAMPLE rows of each label, chosen by a hash of their id, and the bounds in Plan; scoring covers
every whole text in one map pass. Defined results: null and empty texts get the score of a text without words; repeated
rows score alike; with no labels of one of the classes, every score is 0 (under 1e-9); other columns pass through.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ngraph.llm.common import fresh, with_column
from ngraph.llm.textkernel import Texts, Words, flat_places

#: Bounds of the fitting sample: rows labelled 1 and rows labelled 0.
SAMPLE = (2000, 4000)
DECAY = 0.7
REACH = 6
THRESHOLD = 0.3
_COMBINATIONS = [(a, b) for b in range(2, REACH + 1) for a in range(1, b)]


@dataclass(frozen=True)
class Plan:
    """Bounds of training, all of them on the labelled sample alone."""

    landmarks: int = 384
    sentence_words: int = 16  # a longer sentence counts as several
    sentence_turns: int = 5
    word_turns: int = 6
    averaged: int = 4  # of the last of them
    toxic_sentences: int = 4000  # of toxic texts, in the first turn
    clean_sentences: int = 3500  # drawn anew each turn
    hard_sentences: int = 2500  # the highest of clean texts
    clean_words: int = 4000
    hard_words: int = 3000  # new ones each turn
    disguises: int = 2  # copies of each toxic word


def _symbols() -> np.ndarray:
    """Symbol of each byte: 1-26 letters, 27-31 classes of non-ASCII letters, 0 for what is dropped."""
    out = np.zeros(256, np.int32)
    for k in range(26):
        out[97 + k] = out[65 + k] = k + 1
    for sign, letter in zip(b"013457@$!", b"oieastasi", strict=True):
        out[sign] = letter - 96
    for tail in range(0x80, 0xC0):
        out[tail] = 27 + tail % 5
    return out


_SYMBOL = _symbols()


def _norms(longest: int) -> np.ndarray:
    """Scale of the features of a word of each length: root of the sum of squared weights of its triples."""
    n = np.arange(longest + 1)
    total = sum(np.maximum(n - b, 0) * DECAY ** (2 * (b + 1)) for _, b in _COMBINATIONS)
    return np.sqrt(np.maximum(total, 1e-12))


class Strings:
    """Letters of many strings in a row, and which string each belongs to."""

    def __init__(self, data: np.ndarray, start: np.ndarray, end: np.ndarray):
        length = end - start
        ends = np.cumsum(length)
        at = np.repeat(start - (ends - length), length) + np.arange(int(ends[-1]) if len(ends) else 0)
        symbol, owner = _SYMBOL[data[at]], np.repeat(np.arange(len(start)), length)
        keep = symbol > 0
        self.symbol, self.owner, self.n = symbol[keep], owner[keep], len(start)
        self.size = np.bincount(self.owner, minlength=self.n)
        self.left = np.cumsum(self.size)[self.owner] - np.arange(len(self.owner))  # letters of the string from here on
        self.norm = _norms(int(self.size.max(initial=0)))[self.size]

    @classmethod
    def of(cls, words: list[bytes]) -> Strings:
        ends = np.cumsum([len(w) for w in words]).astype(np.int64)
        return cls(np.frombuffer(b"".join(words), np.uint8), np.append(0, ends[:-1]), ends)

    @classmethod
    def joined(cls, a: Strings, b: Strings) -> Strings:
        out = cls.__new__(cls)
        out.symbol, out.owner, out.n = np.concatenate([a.symbol, b.symbol]), np.concatenate([a.owner, b.owner + a.n]), a.n + b.n
        out.size, out.left, out.norm = (np.concatenate(x) for x in ((a.size, b.size), (a.left, b.left), (a.norm, b.norm)))
        return out

    def triples(self):
        """(places, triple codes, weight) for each pair of gaps."""
        first, second = self.symbol << 10, self.symbol << 5
        n = len(self.symbol)
        for a, b in _COMBINATIONS:
            if n > b:
                yield b, first[: n - b] + second[a : n - b + a] + self.symbol[b:], DECAY ** (b + 1)

    def decision(self, weight: np.ndarray) -> np.ndarray:
        """Sum of the triples' weights over each string, scaled; strings of under three letters get 0."""
        total = np.zeros(len(self.symbol) + 1)
        for b, code, decay in self.triples():
            total[1 : len(code) + 1] += (decay * weight[code]) * (self.left[: len(code)] > b)
        sums = np.cumsum(total)
        ends = np.cumsum(self.size)
        return (sums[ends] - sums[ends - self.size]) / self.norm

    def features(self):
        """Sparse rows: owners, codes and scaled weights."""
        owners, codes, weights = [], [], []
        for b, code, decay in self.triples():
            ok = np.flatnonzero(self.left[: len(code)] > b)
            owners.append(self.owner[ok])
            codes.append(code[ok])
            weights.append(decay / self.norm[self.owner[ok]])
        return tuple(np.concatenate(x) if x else np.zeros(0, np.int64) for x in (owners, codes, weights))


def _dense(b: Strings, of: np.ndarray, n: int) -> np.ndarray:
    """Features of n small-side sets of strings, as columns."""
    out = np.zeros((n, 1 << 15), np.float32)
    owner, code, weight = b.features()
    np.add.at(out, (of[owner], code), weight)
    return np.ascontiguousarray(out.T)


def kernel(a: Strings, b: Strings, of_a: np.ndarray | None = None, of_b: np.ndarray | None = None) -> np.ndarray:
    """Scaled subsequence kernel of every string of a with every one of b (b is the small side).

    of_a and of_b (ascending) put strings together in sets; two sets' kernel is the sum over their pairs."""
    of_a, of_b = (np.arange(x.n) if of is None else of for x, of in ((a, of_a), (b, of_b)))
    by_code = _dense(b, of_b, int(of_b[-1]) + 1 if len(of_b) else 0)
    owner, code, weight = a.features()
    owner = of_a[owner]
    order = np.argsort(owner, kind="stable")
    owner, code, weight = owner[order], code[order], weight[order].astype(np.float32)
    out = np.zeros((int(of_a[-1]) + 1 if len(of_a) else 0, by_code.shape[1]), np.float32)
    for at in range(0, len(owner), 1 << 16):
        part = slice(at, at + (1 << 16))
        rows, first = np.unique(owner[part], return_index=True)
        out[rows] += np.add.reduceat(by_code[code[part]] * weight[part, None], first, axis=0)
    return out


def squared_hinge(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 1.0, steps: int = 30) -> np.ndarray:
    """Primal Newton solution of a linear machine with squared hinge loss; the last coefficient is the bias."""
    x = np.hstack([x, np.ones((len(x), 1))]).astype(np.float64)
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-3
    for _ in range(steps):
        margin = 1 - y * (x @ w)
        active = margin > 0
        xa, wa = x[active], weight[active]
        gradient = penalty * w - xa.T @ (wa * y[active] * margin[active])
        step = np.linalg.solve(np.diag(penalty) + (xa * wa[:, None]).T @ xa, gradient)
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    return w


@dataclass
class Model:
    weight: np.ndarray  # of each letter triple
    bias: float
    slope: float
    offset: float

    def decisions(self, column: pa.Array) -> np.ndarray:
        """The decision of each text's highest sentence, which is that of its highest word; -2 where it has none."""
        texts = Texts(column)
        words = Words(texts, fold=True)
        out = np.full(texts.n, -2.0)
        if not len(words.start):
            return out
        _, sample, inverse = np.unique(words.hash, return_index=True, return_inverse=True)
        value = Strings(texts.data, words.start[sample], words.end[sample]).decision(self.weight)[inverse] + self.bias
        full = words.count > 0
        out[full] = np.maximum.reduceat(value, words.first[:-1][full])
        start, end, doc = spelled(words)
        if len(start):
            np.maximum.at(out, doc, Strings(texts.data, start, end).decision(self.weight) + self.bias)
        return out

    def scores(self, column: pa.Array) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.decisions(column) + self.offset, -500, 500)))


def spelled(words: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs of three or more one-letter words of one text, as stretches of bytes."""
    single = words.end - words.start == 1
    joined = np.zeros(len(single) + 1, bool)  # word i goes on the run of word i - 1
    joined[1:-1] = single[1:] & single[:-1] & (words.doc[1:] == words.doc[:-1])
    head = np.flatnonzero(single & ~joined[:-1] & joined[1:])
    tail = np.flatnonzero(single & joined[:-1] & ~joined[1:])
    long = tail - head >= 2
    head, tail = head[long], tail[long]
    return words.start[head], words.end[tail], words.doc[head]


_STOP = np.zeros(256, bool)
_STOP[list(b".!?\n")] = True


class Sentences:
    """The sentences of some texts: runs of words up to a stop or a line's end."""

    def __init__(self, texts: list[str], longest: int):
        self.words = words = Words(Texts(pa.array(texts, pa.string())), fold=True)
        stops = np.concatenate([[0], np.cumsum(_STOP[words.texts.data])])[words.start]
        new = np.ones(len(stops), bool)
        new[1:] = (words.doc[1:] != words.doc[:-1]) | (stops[1:] != stops[:-1])
        first = np.flatnonzero(new)
        new |= (np.arange(len(new)) - first[np.cumsum(new) - 1]) % longest == 0
        self.first = np.flatnonzero(new)
        self.sentence = np.cumsum(new) - 1
        self.text = words.doc[self.first]
        _, self.sample, self.kind = np.unique(words.hash, return_index=True, return_inverse=True)
        self.strings = self._strings(np.arange(len(self.sample)))

    def __len__(self) -> int:
        return len(self.first)

    def _strings(self, kinds: np.ndarray) -> Strings:
        at = self.sample[kinds]
        return Strings(self.words.texts.data, self.words.start[at], self.words.end[at])

    def of(self, which: np.ndarray) -> tuple[Strings, np.ndarray]:
        """Words of the chosen sentences, and which of them each belongs to."""
        ends = np.append(self.first[1:], len(self.kind))
        places, bounds = flat_places(self.first[which], ends[which] - self.first[which])
        owner = np.repeat(np.arange(len(which)), np.diff(np.append(0, bounds)))
        return self._strings(self.kind[places]), owner

    def values(self, weight: np.ndarray) -> np.ndarray:
        """Decision of every word."""
        return self.strings.decision(weight)[self.kind]

    def highest(self, value: np.ndarray) -> np.ndarray:
        """The highest word of every sentence."""
        order = np.lexsort((-value, self.sentence))
        return order[self.first]  # sentences keep their places

    def witnesses(self, value: np.ndarray) -> np.ndarray:
        """The highest sentence of every text."""
        order = np.lexsort((-value, self.text))
        return order[np.append(True, self.text[order][1:] != self.text[order][:-1])]

    def word(self, i: int) -> bytes:
        return self.words.texts.data[self.words.start[i] : self.words.end[i]].tobytes()


def _disguised(words: list[bytes], rng: np.random.Generator, each: int = 2) -> list[bytes]:
    """Copies of the words with one letter put in somewhere inside."""
    out = []
    for w in words:
        for at in rng.integers(1, max(2, len(w)), each).tolist():
            out.append(w[:at] + bytes([97 + int(rng.integers(26))]) + w[at:])
    return out


def _machine(at: Strings, of_at: np.ndarray, toxic: list[np.ndarray], clean: list[np.ndarray], weight: list[float], ridge: float) -> tuple[np.ndarray, float]:
    """Weight of each letter triple, and the bias, of a machine on kernel rows against the landmarks `at`."""
    grid = kernel(at, at, of_at, of_at).astype(np.float64)
    values, vectors = np.linalg.eigh(grid)
    use = values > 1e-5 * values.max()
    whiten = vectors[:, use] / np.sqrt(values[use])
    x = np.concatenate([*toxic, *clean]) @ whiten
    n = sum(map(len, toxic))
    sign = np.r_[np.ones(n), -np.ones(len(x) - n)]
    w = squared_hinge(x, sign, np.concatenate([np.full(len(k), v) for k, v in zip([*toxic, *clean], weight, strict=True)]), ridge)
    owner, code, scaled = at.features()
    out = np.zeros(1 << 15)
    np.add.at(out, code, scaled * (whiten @ w[:-1])[of_at[owner]])
    return out, float(w[-1])


def _draw(rng: np.random.Generator, n: int, most: int) -> np.ndarray:
    return np.sort(rng.permutation(n)[:most])


def fit_machine(texts: list[str], y: np.ndarray, landmarks: int, plan: Plan) -> Model | None:
    """The machine on the sentences of labelled texts; None where one of the classes has no word."""
    toxic, clean = (Sentences([t for t, k in zip(texts, y, strict=True) if k == label], plan.sentence_words) for label in (1, 0))
    if not len(toxic) or not len(clean):
        return None
    rng = np.random.Generator(np.random.PCG64(7))
    pos, neg = _draw(rng, len(toxic), plan.toxic_sentences), _draw(rng, len(clean), plan.clean_sentences)
    for turn in range(plan.sentence_turns):
        half = min(len(pos), landmarks // 2)
        (a, of_a), (b, of_b) = toxic.of(pos[_draw(rng, len(pos), half)]), clean.of(neg[_draw(rng, len(neg), landmarks - half)])
        at, of_at = Strings.joined(a, b), np.concatenate([of_a, of_b + half])
        sides = [kernel(s, at, of, of_at) for s, of in (toxic.of(pos), clean.of(neg))]
        weight, _ = _machine(at, of_at, sides[:1], sides[1:], [2.0 if turn else 0.3, 1.0], 0.05 if turn else 1.0)
        sums = [np.add.reduceat(x.values(weight), x.first) for x in (toxic, clean)]
        pos = toxic.witnesses(sums[0])
        neg = np.union1d(_draw(rng, len(clean), plan.clean_sentences), np.argsort(-sums[1], kind="stable")[: plan.hard_sentences])
    negative = dict.fromkeys(clean.word(i) for i in _draw(rng, len(clean.kind), plan.clean_words).tolist())
    turns = []
    for _ in range(plan.word_turns):
        value = toxic.values(weight)
        best = toxic.highest(value)
        words = [toxic.word(i) for i in best[toxic.witnesses(value[best])].tolist()]
        value = clean.values(weight)
        best = clean.highest(value)
        known = len(negative)
        for i in best[np.argsort(-value[best], kind="stable")].tolist():
            negative[clean.word(i)] = None
            if len(negative) >= known + plan.hard_words:
                break
        ordinary = list(negative)
        half = min(len(words), landmarks // 2)
        at = Strings.of([*(words[i] for i in _draw(rng, len(words), half)), *(ordinary[i] for i in _draw(rng, len(ordinary), landmarks - half))])
        sides = [kernel(Strings.of(x), at) for x in (words, _disguised(words, rng, plan.disguises), ordinary)]
        weight, bias = _machine(at, np.arange(at.n), sides[:2], sides[2:], [2.0, 1.0, 1.0], 0.05)
        turns.append((weight, bias))
    weight, bias = (sum(x) / len(x) for x in zip(*turns[-plan.averaged :], strict=True))  # turns swap witnesses back and forth
    return Model(weight, bias, 1.0, 0.0)


def fit(texts: list[str], labels: list[int], landmarks: int = Plan.landmarks, plan: Plan = Plan()) -> Model:
    """Train on labelled texts: the machine on two thirds of each class, the logistic curve on the rest."""
    y = np.asarray(labels)
    held = np.zeros(len(y), bool)
    for label in (0, 1):
        held[np.flatnonzero(y == label)[2::3]] = True
    pick = lambda which: [t for t, w in zip(texts, which, strict=True) if w]
    model = fit_machine(pick(~held), y[~held], landmarks, plan)
    if model is None:
        return Model(np.zeros(1 << 15), 0.0, 0.0, -500.0)
    model.slope, model.offset = logistic(model.decisions(pa.array(pick(held), pa.string())), y[held]) if held.any() else (4.0, 0.0)
    return model


def logistic(value: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> tuple[float, float]:
    """Slope and offset of a logistic curve, by Newton steps with a small ridge."""
    x = np.stack([value, np.ones(len(value))], 1)
    w = np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -500, 500)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(2), x.T @ (p - y) + ridge * w)
        w -= np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return max(float(w[0]), 0.0), float(w[1])


def labelled_sample(documents: DataFrame, labels: DataFrame, usable, *, key: str = "doc_id", text: str = "text", label: str = "toxic", rows: tuple[int, int] = SAMPLE) -> DataFrame:
    """(id, t, y): at most `rows` texts labelled 1 and 0 among usable rows, by hash of their id."""
    known = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull()).select(F.col(key).alias("id"), F.col(label).cast("int").alias("y")).where(usable).dropDuplicates(["id"])
    pick = lambda y: known.where(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(rows[1 - y])
    sample = F.broadcast(pick(1).unionByName(pick(0)))  # sum(rows) ids at most
    return documents.select(F.col(key).alias("id"), F.coalesce(F.col(text), F.lit("")).alias("t")).join(sample, "id")


def fit_sample(sample: DataFrame, landmarks: int = Plan.landmarks) -> Model:
    """Train in one task on the bounded sample; the model's 32 ** 3 weights alone come to the driver."""
    from ngraph.llm.common import release_memory

    def train(table: pa.Table) -> pa.Table:
        rows = sorted(zip(table.column("id").to_pylist(), table.column("t").to_pylist(), table.column("y").to_pylist(), strict=True))
        m = fit([r[1] for r in rows], [r[2] for r in rows], landmarks)
        del rows
        release_memory()
        return pa.table({"weight": pa.array([m.weight.tobytes()], pa.binary()), "bias": [m.bias], "slope": [m.slope], "offset": [m.offset]})

    got = sample.withColumn("one", F.lit(1)).groupBy("one").applyInArrow(train, "weight binary, bias double, slope double, offset double").first()
    return Model(np.frombuffer(got["weight"]), got["bias"], got["slope"], got["offset"]) if got else Model(np.zeros(1 << 15), 0.0, 0.0, -500.0)


def scored(documents: DataFrame, model: Model, name: str = "score", text: str = "text") -> DataFrame:
    """documents with a score of 0 to 1 in a new column, named `name` unless the table has one of that name (then _name)."""
    held = documents.sparkSession.sparkContext.broadcast(model)

    def run(piece: pa.RecordBatch) -> pa.Array:
        return pa.array(held.value.scores(piece.column(text)))

    return with_column(documents, *fresh(documents, name), "double", run, text)

