"""Graphs of texts: the bitwise Jaro matrix against pairs, and copies that share one list."""

import numpy as np

from ngraph.functions import jaro
from ngraph.functions import similarity as S
from ngraph.operators import exact


def test_matrix_equals_pairs():
    rng = np.random.default_rng(3)
    letters = list("abcdeé ß日")
    some = ["", "a", "ab", "x" * 64, "x" * 65, "ab" * 70] + ["".join(rng.choice(letters, rng.integers(0, n))) for n in (3, 10, 40, 70, 140, 200) for _ in range(8)]
    for options in ({}, {"boost": False}, {"unit": "char"}):
        pairs = [(x, y) for x in some for y in some[1:]]
        expected = jaro.similarity([x for x, _ in pairs], [y for _, y in pairs], **options)
        assert (jaro.matrix(some, some[1:], **options).ravel() == expected).all()


def test_copies_share_a_list_and_meet_once(spark, monkeypatch):
    rng = np.random.default_rng(4)
    words = ["the tale", "a tale", "tales", "the table", "stable", "", "one", "tone", "stone", "old stones"]
    texts = [words[i] for i in rng.integers(0, len(words), 90)] + ["the tale"] * 30 + [None, "last"]
    df = spark.createDataFrame([(int(i) + 5, t) for i, t in zip(rng.permutation(len(texts)), texts, strict=True)], "node_id long, point string")
    rows = sorted((r["node_id"], r["point"] or "") for r in df.collect())
    met = []
    tiles = exact._build_tiles
    monkeypatch.setattr(exact, "_build_tiles", lambda points, *a: met.append(points.count()) or tiles(points, *a))
    for sim in (S.jaro_plain(), S.jaro_winkler()):
        grid = sim.matrix(sim.prepare([t for _, t in rows]), sim.prepare([t for _, t in rows]))
        for k, blocks in ((4, None), (40, 3)):
            expected = set()
            for (i, _), sims in zip(rows, grid, strict=True):
                best = sorted((-s, j) for s, (j, _) in zip(sims.tolist(), rows, strict=True) if j != i)[:k]
                expected |= {(i, j, -s, r) for r, (s, j) in enumerate(best, 1)}
            assert {tuple(r) for r in exact.build_blocked(df, k, sim, blocks).collect()} == expected
    assert set(met) == {len(set(t for _, t in rows))}
