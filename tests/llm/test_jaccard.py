"""The Jaccard join's filters against brute force, and groups with a common prefix at two sizes."""

import time

import numpy as np

from ngraph.llm import jaccard


def test_partner_filter_equals_all_pairs():
    rng = np.random.default_rng(0)
    for _ in range(400):
        k, percent = int(rng.integers(1, 14)), int(rng.choice([60, 80, 85]))
        marks, n = np.sort(rng.integers(0, 4, k)).astype(np.uint64), rng.integers(1, 30, k)
        place = np.array([rng.integers(0, x - (percent * x + 99) // 100 + 1) for x in n])
        got = jaccard._has_partner(marks, n, place, percent)
        expected = [any(j != i and marks[i] == marks[j] and jaccard._may_link(n[i], n[j], place[i], place[j], percent) for j in range(k)) for i in range(k)]
        assert got.tolist() == expected


def test_cross_pairs_equal_all_pairs(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "LOT", 3)
    rng = np.random.default_rng(1)
    rows = []
    for node in range(300):
        n = int(rng.integers(5, 40))
        rows.append((int(rng.integers(0, 6)), node, int(rng.integers(0, 40)), n, int(rng.integers(0, n - (4 * n + 4) // 5 + 1)), bool(rng.random() < 0.5)))
    got = {tuple(r) for r in jaccard.cross_pairs(spark.createDataFrame(rows, "group long, node long, label long, n long, place int, stray boolean"), 80).collect()}
    expected = set()
    for g, a, la, na, pa, stray in rows:
        for h, b, lb, nb, pb, _ in rows:
            if stray and g == h and a != b and la != lb and jaccard._may_link(na, nb, pa, pb, 80):
                expected.add((min(a, b), max(a, b)))
    assert got == expected and len(got) > 100


def test_many_rows_with_one_common_prefix(spark):
    common = " ".join(f"c{i}" for i in range(20))  # 17 shingles of four words, and three of each row's own

    def seconds(n):
        rows = spark.range(n).selectExpr("id AS doc_id", f"concat('{common} a', id, ' b', id, ' d', id) AS text")
        start = time.time()
        assert jaccard.joined(rows, n=4, percent=85)[0].where("component = doc_key").count() == n
        return time.time() - start

    seconds(200)
    assert seconds(40_000) < 8 * seconds(10_000) + 5
