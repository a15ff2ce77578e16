"""The suffix tree against a plain dictionary of contexts."""

import collections
import math
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from ngraph.llm import suffix_tree as S

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def characters(text):
    """(class, character) of each symbol of a text, its end included."""
    joined = " ".join(WORD.findall(text or ""))
    return [(" " if c == " " else c.lower() if c.isascii() else c) for c in joined] + [None]


def class_of(c):
    if c is None:
        return S.END
    if c.isascii():
        return int(S._CLASS[ord(c)])
    lead, tail = c.encode()
    return int(S._CLASS[256 + ((lead & 0x3F) + 1) * 64 + (tail & 0x3F)])


def brute(train, least):
    """Function from a text to its log10 probability."""
    seen, emitted = collections.defaultdict(collections.Counter), collections.Counter()
    for text in train:
        chars = characters(text)
        symbols = [S.END, *map(class_of, chars)]
        emitted.update(chars)
        for i in range(1, len(symbols)):
            for k in range(min(i, S.DEPTH) + 1):
                seen[tuple(symbols[i - k : i])[::-1]][symbols[i]] += 1
    contexts = sorted((c for c, n in seen.items() if c and sum(n.values()) >= least), key=len)
    total = sum(seen[()].values())
    rows = {(): np.array([(seen[()][s] + 0.5) / (total + 0.5 * S.ALPHABET) for s in range(S.ALPHABET)])}

    def state(context):
        while context not in rows:
            context = context[:-1]
        return context

    for c in contexts:
        above, here = rows[state(c[:-1])], np.array([seen[c][s] for s in range(S.ALPHABET)], float)
        own = (here + S.PRIOR * above) / (here.sum() + S.PRIOR)
        if (here * np.log(own / above)).sum() > S.GAIN * (here > 0).sum():
            rows[c] = own
    codes = np.zeros(S._EMIT)
    for c, n in emitted.items():
        codes[0 if c is None else ord(c) if c.isascii() else 256 + ((c.encode()[0] & 0x3F) + 1) * 64 + (c.encode()[1] & 0x3F)] += n
    emission = S._emission(codes)

    def score(text):
        out, chars = 0.0, characters(text)
        symbols = [S.END, *map(class_of, chars)]
        for i, c in enumerate(chars, 1):
            known = state(tuple(symbols[max(0, i - S.DEPTH) : i])[::-1])
            at = 0 if c is None else ord(c) if c.isascii() else 256 + ((c.encode()[0] & 0x3F) + 1) * 64 + (c.encode()[1] & 0x3F)
            out += math.log10(rows[known][symbols[i]]) + float(emission[at])
        return out

    return score, len(rows)


def texts_of(seed, n):
    rng = np.random.default_rng(seed)
    parts = ["the", "ing", "er", "on", "\u00e9", "st", "a", "\u00fcb", "xy", "7", "!"]
    return [" ".join("".join(rng.choice(parts, rng.integers(1, 4))) for _ in range(int(rng.integers(0, 60)))) + (".\n" if i % 3 else " THE the the  ") for i in range(n)]


@pytest.mark.parametrize("chunk", [1, 1 << 20])
def test_scores_equal_a_plain_tree(spark, chunk):
    texts = texts_of(1, 260)
    train = texts[:220]
    frame = spark.createDataFrame([(t,) for t in train], "text string").repartition(3)
    tree = S.build(frame, least=12, chunk=chunk)
    score, states = brute(train, 12)
    assert len(tree.logp) // S.ALPHABET == states > 60 and int(tree.trie.depth.max()) >= 5
    got = tree.scores(S.Words(S.Texts(pa.array([*texts, None, ""])), fold=True))
    assert got == pytest.approx([score(t) for t in [*texts, None, ""]], rel=1e-5)


def test_rows_that_share_an_id_have_their_own_scores(spark):
    rows = [(1, t) for t in texts_of(2, 5)] + [(None, t) for t in texts_of(3, 3)] + [(2, None)]
    got = S.scored(spark.createDataFrame(rows, "doc_id long, text string"), F.lit(True), least=5).collect()
    words = sorted((i if i is not None else -1, len(WORD.findall(t or "")) + 1) for i, t in rows)
    assert sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["n_tokens"]) for r in got) == words


def test_the_tree_grows_and_beats_the_unigram_base(spark):
    from ngraph.llm import queries

    rows = queries.op3_suffix_tree(spark, "/root/testdata/sf0.1").toPandas()
    held, seen = rows[rows["held_out"]], rows[~rows["held_out"]]
    assert held["score"].sum() > held["base_score"].sum() and seen["score"].sum() > seen["base_score"].sum()
